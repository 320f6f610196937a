"""The experiment workloads: load, point, range and unload costs, space and node
counts of the trie and of the structures it is compared with, over the point sets
GEO (prices of lineitem and orders), CU (cube) and CL (clusters).

``run(spark, ID, sf_dir, ...)`` returns rows (workload, structure, dataset, n, k,
metric, value). Times are means of three runs after one to warm up, divided by
entries loaded, queries asked or rows returned. Node, slot and byte counts are
the evidence that carries over between machines; times compare shapes only.

    python -m cubetrie.workloads W13 /root/testdata/sf0.1 --n 1000000
"""

from __future__ import annotations

import argparse
import json
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubetrie.baselines import critbit, flat, kd
from cubetrie.functions import bits, encode
from cubetrie.operators import layout, measures, query, update
from cubetrie.operators.build import Index, build
from cubetrie.sources import datagen, store
from cubetrie.sources.scratch import scratch_table
from cubetrie.spec import CubeSpec

#: kd1 and kd2 are the kD-trees by insertion and by medians.
STRUCTURES = ("trie", "kd1", "kd2", "critbit", "flat")
LEAF, WARM_UP = 4096, 100_000


def points(spark: SparkSession, dataset: str, sf_dir: str, n: int, k: int) -> DataFrame:
    """``n`` points of a data set as columns x0.. (GEO has two, in supplier order)."""
    if dataset == "GEO":
        li, o = spark.read.parquet(f"{sf_dir}/lineitem.parquet"), spark.read.parquet(f"{sf_dir}/orders.parquet")
        g = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).orderBy("l_suppkey", "l_orderkey", "l_linenumber").limit(n)
        return g.select(F.col("l_extendedprice").alias("x0"), F.col("o_totalprice").alias("x1")).distinct()
    ids = datagen.ids(spark, n)
    if dataset == "CU":
        return datagen.cube(ids, k, uniform=datagen.uniform_hash).drop("id")
    return datagen.cluster(ids, k, {"CL4": 0.4, "CL5": 0.5, "CL": 0.5}[dataset], uniform=datagen.uniform_hash).drop("id")


def _dims(p: DataFrame) -> tuple[str, ...]:
    return tuple(c for c in p.columns if c.startswith("x"))


def trie_of(p: DataFrame, payload=()) -> Index:
    return build(p, CubeSpec.infer(p, _dims(p)), target_rows=200_000, payload=payload)


def _levels(count: int) -> int:
    return max(0, (max(1, -(-count // LEAF)) - 1).bit_length())


def built(p: DataFrame, structure: str) -> Callable[[], DataFrame]:
    """What loading a structure computes."""
    dims = list(_dims(p))
    if structure == "trie":
        return lambda: trie_of(p).nodes
    if structure == "critbit":
        return lambda: critbit.build(trie_of(p))
    if structure == "kd1":
        return lambda: kd.insertion_depths(trie_of(p, dims).entries, dims, dims, "shard")
    if structure == "kd2":
        return lambda: kd.median_cells(p, dims, leaf=LEAF)
    return lambda: p.select(*dims)


def warm_up(spark: SparkSession, rows: int = WARM_UP) -> None:
    """Load and query a set of random entries, so that no timing pays for what the
    first run of any code does."""
    ix = trie_of(datagen.cube(datagen.ids(spark, rows), 3, uniform=datagen.uniform_hash).drop("id"))
    ix.nodes.write.format("noop").mode("overwrite").save()
    query.range_query(ix, {0: 0}, {0: 1 << 62}).write.format("noop").mode("overwrite").save()


class Loaded:
    """A point set and every structure over it, all written before anything is timed."""

    def __init__(self, spark, dataset, sf_dir, n, k):
        self.p = _written(points(spark, dataset, sf_dir, n, k))
        self.dims, self.count = list(_dims(self.p)), self.p.count()
        self.ix = store.written(trie_of(self.p, self.dims))
        self.rows = self.ix.entries.select(*self.dims, "shard")
        self.cells, self.depth = _written(kd.median_cells(self.p, self.dims, leaf=LEAF)), _levels(self.count)

    def coded(self, df: DataFrame, keep=()) -> DataFrame:
        return _written(encode.encode(df, CubeSpec.infer(df, tuple(self.dims)), [*self.dims, *keep]))


def load_cost(spark, sf_dir, dataset, n, k, structures=STRUCTURES):
    p = _written(points(spark, dataset, sf_dir, n, k))
    count = p.count()
    return [(s, dataset, count, len(_dims(p)), "load_us_per_entry", measures.timed(built(p, s), count)["mean_us"]) for s in structures]


def point_cost(spark, sf_dir, dataset, n, k, m=10_000, structures=STRUCTURES):
    it = Loaded(spark, dataset, sf_dir, n, k)
    probes = _written(datagen.point_probes(it.p, it.dims, m))
    coded = it.coded(probes, ["stored"])
    placed = _written(it.ix.cut.shard_of(coded, it.ix.spec).select(*it.dims, "shard"))
    asked = probes.count()
    ways = {
        "trie": lambda: query.contains(it.ix, coded),
        "kd1": lambda: kd.insertion_contains(it.rows, placed, it.dims, it.dims, "shard"),
        "kd2": lambda: kd.contains(it.cells, probes, it.dims, it.depth),
        "critbit": lambda: critbit.contains(it.ix, coded),
        "flat": lambda: flat.contains(it.p, probes, it.dims),
    }
    out = [(s, dataset, it.count, len(it.dims), "point_us_per_query", measures.timed(ways[s], asked)["mean_us"]) for s in structures]
    hits = [(s, dataset, it.count, len(it.dims), "hit_share", ways[s]().where("found").count() / max(1, asked)) for s in structures]
    return out + hits


def range_cost(spark, sf_dir, dataset, n, k, share=None, m=20, structures=("trie", "kd2", "critbit", "flat")):
    """Batches of boxes: a share of the volume, or thin slices for clusters. With the
    times, how many rows come back and how many nodes of the trie one box visits."""
    it = Loaded(spark, dataset, sf_dir, n, k)
    d = len(it.dims)
    lo_hi = it.p.agg(*[F.min(c) for c in it.dims], *[F.max(c) for c in it.dims]).first()
    low, high = list(lo_hi[:d]), list(lo_hi[d:])
    boxes = _written(datagen.boxes_slice(spark, m, d) if share is None else datagen.boxes_volume(spark, m, low, high, share))
    edges = [f"{e}{i}" for i in range(d) for e in ("lo", "hi")]
    inside = F.lit(True)
    for i, c in enumerate(it.dims):
        inside = inside & F.col(c).between(F.col(f"lo{i}"), F.col(f"hi{i}"))
    coded = _written(boxes.select("qid", *[encode.encode_double(e).alias(e) for e in edges]))
    outline = kd.cells(it.cells, it.dims).withColumnsRenamed({f"{e}_{c}": f"{e}{i}" for i, c in enumerate(it.dims) for e in ("lo", "hi")})
    spans = _written(coded.select("qid", *edges, *[bits.zkey([f"{e}{i}" for i in range(d)], it.ix.spec.w).alias(f"{e}_key") for e in ("lo", "hi")]))
    codes = F.lit(True)
    for i, c in enumerate(it.ix.spec.codes):
        codes = codes & F.col(c).between(F.col(f"lo{i}"), F.col(f"hi{i}"))
    ways = {
        "trie": lambda: query.range_batch(it.ix, coded),
        "kd2": lambda: it.cells.join(query.meeting(outline, boxes, d, "cell", edges), "cell").where(inside),
        "critbit": lambda: it.ix.entries.join(F.broadcast(spans), F.col("zkey").between(F.col("lo_key"), F.col("hi_key"))).where(codes),  # m boxes
        "flat": lambda: it.p.join(F.broadcast(boxes), inside),  # m boxes
    }
    out = []
    for s in structures:
        t = measures.timed(ways[s])
        out += [(s, dataset, it.count, d, "range_us_per_row", t["mean_us"]), (s, dataset, it.count, d, "rows_returned", float(t["rows"]))]
    return [*out, ("trie", dataset, it.count, d, "nodes_visited_per_box", query.visits(it.ix, it.ix.nodes, coded).agg(F.avg("nodes_visited")).first()[0])]


def unload_cost(spark, sf_dir, dataset, n, k, structures=STRUCTURES, batches=2):
    """Delete everything in ``batches`` batches, in the order of loading and then in
    reverse."""
    it, out = Loaded(spark, dataset, sf_dir, n, k), []
    for way in ("load", "reverse"):
        part = F.floor(F.percent_rank().over(Window.orderBy(*[F.asc(c) if way == "load" else F.desc(c) for c in it.dims])) * batches)
        dealt = _written(it.coded(it.p).withColumn("batch", F.least(part, F.lit(batches - 1))))
        placed = _written(it.ix.cut.shard_of(dealt, it.ix.spec))

        def emptied(s, dealt=dealt, placed=placed):
            ix, cells, rows, plain = it.ix, it.cells, it.rows, it.p
            for b in range(batches):
                gone, at = dealt.where(F.col("batch") == b), placed.where(F.col("batch") == b)
                ix = {"trie": update.delete, "critbit": critbit.delete}[s](ix, gone) if s in ("trie", "critbit") else ix
                cells = kd.delete(cells, gone, it.dims, it.depth) if s == "kd2" else cells
                rows = rows.join(kd.insertion_delete(rows, at, it.dims, it.dims, "shard"), it.dims, "left_semi") if s == "kd1" else rows
                plain = plain.join(gone, it.dims, "left_anti") if s == "flat" else plain
            return {"kd1": rows, "kd2": cells, "flat": plain}.get(s, ix.entries)

        for s in structures:
            t = measures.timed(lambda s=s: emptied(s), it.count)
            out += [(s, dataset, it.count, len(it.dims), f"unload_{way}_us_per_entry", t["mean_us"]), (s, dataset, it.count, len(it.dims), f"left_after_{way}", float(t["rows"]))]
    return out


def space_cost(spark, sf_dir, dataset, n, k):
    p = points(spark, dataset, sf_dir, n, k)
    ix = store.written(trie_of(p))
    dims = len(_dims(p))
    described = _written(layout.described_nodes(ix))
    s, t = measures.space(ix, described).first(), measures.structure(ix, described).first()
    out = [("trie", dataset, s.n_entries, dims, m, float(v)) for m, v in (("packed_bytes", s.packed_bytes), ("object_bytes", s.object_bytes), ("nodes", t.n_nodes), ("hc_share", t.hc_share), ("hc_empty_share", t.hc_empty_share or 0.0), ("max_layer", t.max_layer))]
    return out + [(m, dataset, s.n_entries, dims, "object_bytes", float(base + each * dims)) for m, (base, each) in measures.SIZE_MODELS.items()]


def node_cost(spark, sf_dir, dataset, n, k):
    ix = store.written(trie_of(points(spark, dataset, sf_dir, n, k)))
    return [("trie", dataset, n, k, "nodes", float(ix.nodes.count()))]


def all_costs(spark, sf_dir, dataset, n, k, structures=("trie",)):
    costs = (load_cost, point_cost, range_cost, unload_cost)
    return [r for cost in costs for r in cost(spark, sf_dir, dataset, n, k, structures=structures)]


def _written(df: DataFrame) -> DataFrame:
    return scratch_table(df)


#: For each workload: the measure, its data sets, its dimensions and more options.
WORKLOADS: dict[str, tuple] = {
    "W1": (load_cost, ("GEO",), (2,), {}), "W2": (load_cost, ("CU",), (3,), {}), "W3": (load_cost, ("CL",), (3,), {}),
    "W4": (point_cost, ("GEO",), (2,), {}), "W5": (point_cost, ("CU",), (3,), {}), "W6": (point_cost, ("CL",), (3,), {}),
    "W7": (range_cost, ("GEO",), (2,), {"share": 0.01}), "W8": (range_cost, ("CU",), (3,), {"share": 0.001}), "W9": (range_cost, ("CL",), (3,), {}),
    "W10": (unload_cost, ("GEO", "CU", "CL"), (3,), {}), "W11": (space_cost, ("GEO", "CU", "CL"), (3,), {}), "W12": (space_cost, ("CL4", "CL5"), (3,), {}),
    "W13": (node_cost, ("CU", "CL4", "CL5"), (2, 3, 5, 10, 15), {}), "W15": (space_cost, ("CL4", "CL5", "CU"), (2, 3, 5, 10, 15), {}),
    "W16": (load_cost, ("CU", "CL"), (2, 3, 5, 8, 10), {}), "W17": (point_cost, ("CU", "CL"), (2, 3, 5, 8, 10), {}), "W18": (range_cost, ("CL4", "CL5"), (2, 3, 5, 8, 10, 12, 15), {}),
    "W19": (space_cost, ("CL4", "CL5", "CU"), (2, 4, 6, 10, 15), {}), "W20": (all_costs, ("CL4", "CL5"), (3,), {"structures": ("trie",)}),
}


def run(spark: SparkSession, workload: str, sf_dir: str, n: int = 20_000, k: tuple[int, ...] | None = None, warm: int = WARM_UP) -> DataFrame:
    """Rows of one workload. W14 and W21 to W25 work on given tables and are
    registered queries; W26 is the warm-up of ``warm`` random entries before it."""
    if warm:
        warm_up(spark, warm)
    measure, datasets, dims, options = WORKLOADS[workload]
    rows = [(workload, *r) for d in datasets for x in ((2,) if d == "GEO" else k or dims) for r in measure(spark, sf_dir, d, n, x, **options)]
    return spark.createDataFrame(rows, "workload string, structure string, dataset string, n long, k int, metric string, value double")


if __name__ == "__main__":
    parser = argparse.ArgumentParser(description="Run an experiment workload")
    parser.add_argument("workload")
    parser.add_argument("sf_dir")
    parser.add_argument("--n", type=int, default=20_000)
    parser.add_argument("--k", type=int, nargs="*")
    a = parser.parse_args()
    session = SparkSession.builder.config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    session.sparkContext.setLogLevel("OFF")
    for r in run(session, a.workload, a.sf_dir, a.n, tuple(a.k) if a.k else None).collect():
        print(json.dumps(r.asDict()))
