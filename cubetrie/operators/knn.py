"""Nearest neighbours over an index, exact in two rounds: the points around a probe in
key order give a radius, and only shards whose outline lies within it are searched."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.operators.build import Index
from cubetrie.operators.query import meeting

#: Shards side by side in key order are a probe's home if they hold so many points
#: for each neighbour asked for.
HOME_ROWS = 64


def _squared(xs, ys):
    out = None
    for x, y in zip(xs, ys):
        d = (F.col(x).cast("double") - F.col(y).cast("double")) * (F.col(x).cast("double") - F.col(y).cast("double"))
        out = d if out is None else out + d
    return out


def knn(ix: Index, probes: DataFrame, m: int, coords: list[str], entry_id: str, probe_id: str = "probe") -> DataFrame:
    """(probe, rank, id, dist2): the ``m`` entries nearest to each probe in squared
    Euclidean distance, ties to the smaller id. ``coords`` are payload columns of
    the index with the values behind the codes; ``probes`` holds ``probe_id``, the
    same coordinate columns, and the shard that its codes fall into. A probe whose
    home has fewer than ``m`` points is held against all shards."""
    k, q = len(coords), [f"q{i}" for i in range(len(coords))]
    e = ix.entries.select("shard", F.col(entry_id).alias("id"), *coords)
    edges = [F.min(c).cast("double").alias(f"lo{i}") for i, c in enumerate(coords)] + [F.max(c).cast("double").alias(f"hi{i}") for i, c in enumerate(coords)]
    outline = ix.entries.groupBy("shard").agg(F.count("*").alias("n"), F.min("zkey").alias("first"), *edges)
    before = F.sum("n").over(Window.orderBy("first").rowsBetween(Window.unboundedPreceding, -1))  # a row for each shard
    homes = outline.withColumn("home", F.floor(F.coalesce(before, F.lit(0)) / (HOME_ROWS * m))).select("shard", "home")

    p = probes.select(F.col(probe_id).alias("probe"), "shard", *[F.col(c).alias(x) for c, x in zip(coords, q)])
    near = p.join(homes, "shard").drop("shard").join(e.join(homes, "shard").drop("shard"), "home").withColumn("d", _squared(coords, q))
    nth = F.row_number().over(Window.partitionBy("probe").orderBy("d", "id"))
    radius = near.withColumn("nth", nth).where(F.col("nth") == m).select("probe", F.sqrt("d").alias("radius"))
    # a little slack, so that rounding of the box loses no shard
    wide = F.coalesce(F.col("radius") * (1 + 1e-9) + 1e-150, F.lit(float("inf")))
    boxes = p.join(radius, "probe", "left").select(F.col("probe").alias("qid"), *q, *[(F.col(x) - wide).alias(f"lo{i}") for i, x in enumerate(q)], *[(F.col(x) + wide).alias(f"hi{i}") for i, x in enumerate(q)])
    pairs = meeting(outline, boxes, k, "shard", q).withColumnRenamed("qid", "probe")
    found = pairs.join(e, "shard").withColumn("d", _squared(coords, q)).withColumn("rank", nth).where(F.col("rank") <= m)
    return found.select("probe", "rank", "id", F.col("d").alias("dist2"))
