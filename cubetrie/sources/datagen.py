"""Deterministic synthetic points and queries, from row ids alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CLUSTERS, HALF_SIDE = 10_000, 5e-6


def uniform_md5(seed: int, dim, row: Column) -> Column:
    """In [0, 1): the first 13 hex digits of md5('seed|dim|id'), the same in any
    engine."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|{dim}|"), row.cast("string")).cast("binary")), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def uniform_hash(seed: int, dim, row: Column) -> Column:
    """The same range from a 64-bit hash, fast, for bulk data."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(f"{seed}|{dim}"), row), 11).cast("double") * F.lit(2.0**-53)


def cube(rows: DataFrame, k: int, seed: int = 42, uniform=uniform_md5, row="id") -> DataFrame:
    """Points evenly spread over the unit cube: columns x0.. beside ``row``."""
    return rows.select(row, *[uniform(seed, i, F.col(row)).alias(f"x{i}") for i in range(k)])


def cluster(rows: DataFrame, k: int, offset: float, seed: int = 42, uniform=uniform_md5, row="id") -> DataFrame:
    """Points in 10,000 clusters on a line along the first dimension, all other
    dimensions at ``offset``, each cluster a small cube."""
    r = F.col(row)
    jitter = lambda i: (uniform(seed, f"j{i}", r) - 0.5) * F.lit(2 * HALF_SIDE)
    centre = F.floor(uniform(seed, "c", r) * CLUSTERS) / F.lit(float(CLUSTERS))
    return rows.select(row, (centre + jitter(0)).alias("x0"), *[(F.lit(offset) + jitter(i)).alias(f"x{i}") for i in range(1, k)])


def ids(spark: SparkSession, n: int, parts: int | None = None) -> DataFrame:
    return spark.range(0, n, 1, parts) if parts else spark.range(n)


def point_probes(points: DataFrame, dims: list[str], m: int, hit: float = 0.5, seed: int = 1) -> DataFrame:
    """About ``m`` probes: stored points picked by hash, and points that mix the
    bounds of the data evenly at random."""
    n = max(1, points.count())
    share = min(1.0, m * hit / n)
    hits = points.where(uniform_hash(seed, "hit", F.struct(*dims)) < share).select(*dims, F.lit(True).alias("stored"))
    lo_hi = points.agg(*[F.min(d).alias(f"lo_{d}") for d in dims], *[F.max(d).alias(f"hi_{d}") for d in dims])
    rows = points.sparkSession.range(max(0, m - int(m * hit)))
    bounds = lo_hi.first()
    miss = rows.select(*[(F.lit(bounds[f"lo_{d}"]) + uniform_hash(seed, d, F.col("id")) * F.lit(bounds[f"hi_{d}"] - bounds[f"lo_{d}"])).alias(d) for d in dims], F.lit(False).alias("stored"))
    return hits.unionByName(miss)


def boxes_volume(spark: SparkSession, m: int, lo: list[float], hi: list[float], share: float, seed: int = 2) -> DataFrame:
    """``m`` boxes of volume ``share`` of the data's: the edges of all dimensions but
    one are drawn, the last, of a drawn dimension, makes up the volume. Draws whose
    last edge would pass the data's are replaced by others."""
    k = len(lo)
    r = F.col("id")
    free = spark.range(m * 64)
    last = F.floor(uniform_hash(seed, "last", r) * k)
    edge = [F.when(last == i, F.lit(None)).otherwise(uniform_hash(seed, f"e{i}", r)) for i in range(k)]
    product = F.lit(1.0)
    for e in edge:
        product = product * F.coalesce(e, F.lit(1.0))
    rest = F.lit(share) / product
    made = free.select("id", rest.alias("rest"), *[F.coalesce(e, rest).alias(f"w{i}") for i, e in enumerate(edge)]).where("rest <= 1")
    made = made.orderBy("id").limit(m)
    cols = []
    for i in range(k):
        start = F.lit(lo[i]) + uniform_hash(seed, f"s{i}", r) * (1 - F.col(f"w{i}")) * F.lit(hi[i] - lo[i])
        cols += [start.alias(f"lo{i}"), (start + F.col(f"w{i}") * F.lit(hi[i] - lo[i])).alias(f"hi{i}")]
    return made.select(F.col("id").alias("qid"), *cols)


def boxes_slice(spark: SparkSession, m: int, k: int, width: float = 1e-4, x_max: float = 0.1, seed: int = 3) -> DataFrame:
    """``m`` thin slices across the first dimension, open in all others."""
    start = uniform_hash(seed, "x", F.col("id")) * F.lit(x_max)
    rest = [c for i in range(1, k) for c in (F.lit(0.0).alias(f"lo{i}"), F.lit(1.0).alias(f"hi{i}"))]
    return spark.range(m).select(F.col("id").alias("qid"), start.alias("lo0"), (start + width).alias("hi0"), *rest)
