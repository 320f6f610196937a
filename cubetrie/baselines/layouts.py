"""Plain Parquet without an index, in three orders: as the rows come, by one dimension,
and by interleaved key. What a box costs is the files whose outline it meets and the
rows in them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def files_met(rows: DataFrame, file: Column, dims: list[str], lo: dict[str, int], hi: dict[str, int]) -> DataFrame:
    """(files, met, rows_read, rows_found) if ``file`` says in which file a row stands."""
    inside = F.lit(True)
    for d in dims:
        inside = inside & (F.col(d) >= lo[d] if d in lo else F.lit(True)) & (F.col(d) <= hi[d] if d in hi else F.lit(True))
    own = rows.withColumn("file", file).groupBy("file").agg(F.count("*").alias("n"), F.count_if(inside).alias("found"), *[F.min(d).alias(f"lo_{d}") for d in dims], *[F.max(d).alias(f"hi_{d}") for d in dims])
    meets = F.lit(True)
    for d in dims:
        meets = meets & (F.col(f"hi_{d}") >= lo[d] if d in lo else F.lit(True)) & (F.col(f"lo_{d}") <= hi[d] if d in hi else F.lit(True))
    return own.agg(F.count("*").alias("files"), F.count_if(meets).alias("met"), F.sum(F.when(meets, F.col("n")).otherwise(0)).alias("rows_read"), F.sum("found").alias("rows_found"))
