"""Structure and space measures of an index, and the size models of the structures
it is compared with."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.operators.build import Index
from cubetrie.operators.layout import described_nodes

#: Bytes that an object of a node costs beside its packed bits, fitted to the
#: published sizes at one million points in three dimensions.
NODE_OVERHEAD = 64
#: Bytes per entry of the other structures, constant and per
#: dimension; the first two are exact, the others lines through published sizes.
SIZE_MODELS = {"double_array": (0, 8), "object_array": (20, 8), "kd1": (71, 8), "kd2": (79, 8), "critbit1": (61, 9), "critbit2": (45, 8)}


def structure(ix: Index, nodes: DataFrame | None = None) -> DataFrame:
    """One row: entries, nodes, ratio, depth, forms, empty slots and infixes."""
    s = ix.spec
    n = nodes if nodes is not None else described_nodes(ix)
    hc = F.col("rep") == "HC"
    return n.agg(
        F.sum("n_p").alias("n_entries"), F.count("*").alias("n_nodes"), (F.sum("n_p") / F.count("*")).alias("entry_node_ratio"),
        F.max("layer").alias("max_layer"), F.avg(hc.cast("double")).alias("hc_share"),
        F.avg(F.when(hc, 1 - F.col("n_children") / F.lit(float(1 << min(s.k, 62))))).alias("hc_empty_share"), F.avg("infix_len").alias("avg_infix"),
    )


def space(ix: Index, nodes: DataFrame | None = None) -> DataFrame:
    """One row: packed bytes, modelled object bytes and saved bits per entry."""
    s = ix.spec
    n = nodes if nodes is not None else described_nodes(ix)
    bytes_ = F.ceil(F.col("bits") / 8)
    e = F.sum("n_p")
    stored = F.sum(F.col("n_p") * F.col("lp") * s.k + F.col("infix_len") * s.k + F.col("n_children") * s.k)
    return n.agg(e.alias("n_entries"), (F.sum(bytes_) / e).alias("packed_bytes"), ((F.sum(bytes_) + NODE_OVERHEAD * F.count("*")) / e).alias("object_bytes"), (e * s.k * s.w - stored).alias("shared_bits"))


def model_bytes(name: str, k: Column) -> Column:
    base, each = SIZE_MODELS[name]
    return F.lit(base) + F.lit(each) * k


def layer_histogram(nodes: DataFrame) -> DataFrame:
    return nodes.groupBy("layer").agg(F.count("*").alias("n_nodes"), F.sum("n_p").alias("n_p"))


def timed(run: Callable[[], DataFrame], per: int | None = None, runs: int = 3) -> dict[str, float]:
    """Mean, least and most microseconds per unit of ``per`` (rows returned if
    None) over ``runs`` runs after one to warm up."""
    rows = run().count()
    took = []
    for _ in range(runs):
        t = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        took.append((time.perf_counter() - t) * 1e6 / max(1, per if per is not None else rows))
    return {"mean_us": sum(took) / len(took), "min_us": min(took), "max_us": max(took), "rows": rows}


def trend(measured: DataFrame, cost: str, n: str) -> DataFrame:
    """Slope and correlation of a cost on log2 of the number of entries."""
    return measured.agg(F.regr_slope(F.col(cost), F.log2(n)).alias("slope"), F.corr(F.col(cost), F.log2(n)).alias("correlation"))


def skew(ix: Index) -> DataFrame:
    """One row: shards, points in the largest and the middle one, and their ratio: how
    unevenly the tasks over shards are loaded."""
    n = ix.shards.agg(F.count("*").alias("shards"), F.max("n").alias("largest"), F.percentile("n", F.lit(0.5)).alias("middle"))
    return n.withColumn("skew", F.col("largest") / F.col("middle"))


def read_cost(df: DataFrame) -> dict[str, int]:
    """Files that a query reads, and the exchanges of its plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {"files": len(df.inputFiles()), "exchanges": plan.count("Exchange hashpartitioning") + plan.count("Exchange rangepartitioning") + plan.count("Exchange RoundRobin"), "broadcasts": plan.count("BroadcastExchange")}
