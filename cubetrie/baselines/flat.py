"""Flat arrays: points as they come, every query a scan."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def range_query(df: DataFrame, bounds: dict[str, tuple]) -> DataFrame:
    """Rows whose columns lie within ``bounds`` (either end None: open)."""
    for c, (lo, hi) in bounds.items():
        if lo is not None:
            df = df.where(F.col(c) >= lo)
        if hi is not None:
            df = df.where(F.col(c) <= hi)
    return df


def contains(df: DataFrame, probes: DataFrame, dims: list[str]) -> DataFrame:
    return probes.join(df.select(*dims).distinct().withColumn("_hit", F.lit(True)), dims, "left").withColumn("found", F.coalesce("_hit", F.lit(False))).drop("_hit")


def as_objects(df: DataFrame, dims: list[str]) -> DataFrame:
    """Points as one array column of objects."""
    return df.select(F.array(*[F.col(d).cast("double") for d in dims]).alias("point"))
