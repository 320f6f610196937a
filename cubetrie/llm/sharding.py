"""Proportional stratified interleaving: rows are shuffled by a seeded hash
within their source, ranked, sorted by fractional rank and cut into shards, so
every shard holds every source in the proportion of the whole table.

DataFrame functions only. Ranks come without any single-task window: a
histogram of hash buckets gives each bucket's offset and rows are numbered
inside their bucket, so a source that holds a third of all rows is spread over
as many tasks as it has buckets.

Defined cases: a null source is a source of its own; null or repeated ids are
placed like others (rows equal in every used column are ranked together, as one
row of their number); a null text has no bytes; an empty table gives an empty result; other columns are
ignored."""

from __future__ import annotations

from math import ceil, log2

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.llm.common import fresh_names, materialize, row_digest, text_or_empty

#: A histogram has at most 2**MAX_BITS buckets for each source.
MAX_BITS = 16
ROWS_PER_BUCKET = 4096


def slim_rows(docs: DataFrame, id_col="doc_id", text_col="text", source_col="source") -> DataFrame:
    """(doc_id, source, size, text_crc32): all that placement needs of a document."""
    return docs.select(
        F.col(id_col).alias("doc_id"),
        F.col(source_col).alias("source"),
        (F.octet_length(text_or_empty(text_col)).cast("long") + 1).alias("size"),
        F.crc32(text_or_empty(text_col).cast("binary")).alias("text_crc32"),
    )


def assign_shards(slim: DataFrame, n_shards: int = 16, seed: int = 42) -> DataFrame:
    """``slim`` (see :func:`slim_rows`, more columns pass through) plus ``shard``
    and ``slot``; shard sizes differ by one row at most.

    Rows equal in all columns are ranked as one row of their number, so that no
    task sorts them, and stand side by side in the order."""
    extra = [c for c in slim.columns if c not in ("doc_id", "source", "size", "text_crc32")]
    order = ["h", "doc_id", "text_crc32", "size", *extra]
    total = slim.count()
    if not total:
        return slim.withColumns({"shard": F.lit(0), "slot": F.lit(0).cast("long")})
    bits = max(0, min(MAX_BITS, ceil(log2(max(1, total / ROWS_PER_BUCKET)))))
    bucket = lambda x: F.shiftrightunsigned(x, 64 - bits) if bits else F.lit(0).cast("long")

    keyed = (
        slim.groupBy(*slim.columns).agg(F.count("*").alias("n"))
        .withColumn("skey", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("")))
        .withColumn("h", F.xxhash64(F.lit(seed), "doc_id", "text_crc32", "size"))
        .withColumn("b", bucket(F.col("h")))
    )
    by_source = Window.partitionBy("skey")
    offsets = (
        keyed.groupBy("skey", "b").agg(F.sum("n").alias("c"))
        .withColumn("before", F.sum("c").over(by_source.orderBy("b")) - F.col("c"))
        .withColumn("n_source", F.sum("c").over(by_source))
        .drop("c")
    )
    # Signed h within a bucket is still one fixed total order.
    in_bucket = Window.partitionBy("skey", "b").orderBy(*order)
    ranked = (
        keyed.withColumn("r", F.sum("n").over(in_bucket.rowsBetween(Window.unboundedPreceding, 0)) - F.col("n"))
        .join(offsets, ["skey", "b"])
        .withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))))
        .withColumn("rank", F.col("before") + F.col("r") + F.col("copy"))
        .withColumn("frac", (F.col("rank") - 0.5) / F.col("n_source"))
        .withColumn("g", F.floor(F.col("frac") * (1 << bits)))
        .select("doc_id", "source", "size", "text_crc32", *extra, "skey", "rank", "frac", "g")
    )
    ranked = materialize(ranked, "ranked")
    starts = (
        ranked.groupBy("g").agg(F.count("*").alias("c"))
        .withColumn("start", F.sum("c").over(Window.orderBy("g")) - F.col("c"))
        .drop("c")
    )
    place = Window.partitionBy("g").orderBy("frac", "skey", "rank")
    return (
        ranked.withColumn("q", F.row_number().over(place))
        .join(F.broadcast(starts), "g")  # at most 2**MAX_BITS rows
        .withColumn("pos", F.col("start") + F.col("q") - 1)
        .withColumn("shard", F.expr(f"CAST(pos * {n_shards}L DIV {total}L AS INT)"))
        .withColumn("slot", F.expr(f"pos - ((shard * {total}L + {n_shards - 1}L) DIV {n_shards}L)"))
        .select("doc_id", "source", "size", "text_crc32", *extra, "shard", "slot")
    )


def shard_documents(docs: DataFrame, n_shards: int = 16, seed: int = 42) -> DataFrame:
    """Placement of every document: doc_id, source, size, text_crc32, shard, slot."""
    return assign_shards(materialize(slim_rows(docs), "slim"), n_shards, seed)


def shard_rows(docs: DataFrame, n_shards: int = 16, seed: int = 42) -> DataFrame:
    """All columns of ``docs`` plus ``shard`` and ``slot``. A column of ``docs``
    with one of these names is kept as ``input_shard`` or ``input_slot``.

    Rows equal in all columns are one row with several placements, so the texts
    are shuffled once, for the join with the placements; maps are compared by their
    JSON text."""
    for c in docs.columns:
        if c.lower() in ("shard", "slot"):
            docs = docs.withColumnRenamed(c, fresh_names(docs, f"input_{c}")[0])
    key = fresh_names(docs, "row_key")[0]
    rows = docs.withColumn(key, row_digest(docs))
    slim = rows.select(
        "doc_id", "source",
        (F.octet_length(text_or_empty("text")).cast("long") + 1).alias("size"),
        F.crc32(text_or_empty("text").cast("binary")).alias("text_crc32"), F.col(key).alias("row_key"),
    )
    placed = assign_shards(materialize(slim, "slim"), n_shards, seed).select(F.col("row_key").alias(key), "shard", "slot")
    return rows.dropDuplicates([key]).join(placed, key).drop(key)
