"""Mixing sources to target weights by hash-threshold histograms.

Every row gets a stable 63-bit hash. For each source the words are summed by
hash bucket; the running sums show in which bucket the source's budget ends, and
only that bucket is split again by the next hash bits until it holds one hash.
The mix is then a plain filter ``hash < threshold``: no row is ever sorted. Full
copies of a source come first, so the thresholds of the first and second copy
are nested.

DataFrame functions only. Defined cases: a null source is a source, last in
order; a null text has no words; a source without words has target 0; rows equal
in id and text share a hash and are taken together, whichever side is nearer to
the target; empty tables give empty results; other columns are ignored."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.llm.common import fresh_names, materialize, text_or_empty

HASH_BITS, LEVEL_BITS = 63, 12
WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5.0, 2.0, 1.0)
#: Thresholds are broadcast up to so many sources, and joined by a shuffle beyond.
BROADCAST_SOURCES = 100_000


def word_count(text_col: str) -> Column:
    return F.regexp_count(text_or_empty(text_col), F.lit(WORD)).cast("long")


def row_hash(id_col: str, text_col: str, seed: int) -> Column:
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col)), 1)


def source_key(source_col: str) -> Column:
    """Null-safe join key that sorts by code point with null last."""
    return F.coalesce(F.concat(F.lit("0"), F.col(source_col)), F.lit("1"))


def slim_rows(docs: DataFrame, seed: int = 42) -> DataFrame:
    return docs.select("doc_id", source_key("source").alias("skey"), word_count("text").alias("size"), row_hash("doc_id", "text", seed).alias("h"))


def with_running(rows: DataFrame, order: list[str], sums: dict[str, Column]) -> DataFrame:
    """``rows`` plus running sums over a global order that tells all rows apart. A range
    of the order is one partition; its sums start at those of the ranges before."""
    dealt = materialize(rows.repartitionByRange(*order).withColumn("part", F.spark_partition_id()), "ranges")
    totals = dealt.groupBy("part").agg(*[F.sum(c).alias(f"{n}_all") for n, c in sums.items()])
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    starts = totals.select("part", *[F.coalesce(F.sum(f"{n}_all").over(earlier), F.lit(0)).alias(f"{n}_start") for n in sums])
    inside = Window.partitionBy("part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    out = dealt.withColumns({n: F.sum(c).over(inside) for n, c in sums.items()}).join(F.broadcast(starts), "part")
    return out.withColumns({n: F.col(n) + F.col(f"{n}_start") for n in sums}).drop("part", *[f"{n}_start" for n in sums])


def source_targets(slim: DataFrame, weights=WEIGHTS, share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(skey, source_size, target): ``share`` of all words dealt by weight, no
    source above ``cap`` times its own words, the excess dealt again by weight.

    The fixed point of that dealing is a water level: sources sorted by the level
    at which they fill up, the first of them full. One row per source, of which there
    may be any number."""
    n = len(weights)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.col("nth") - 1) % n + 1).cast("int"))
    sources = with_running(slim.groupBy("skey").agg(F.sum("size").alias("source_size")), ["skey"], {"nth": F.lit(1).cast("long")})
    sources = sources.withColumn("w", weight).withColumn("full", F.col("source_size") * F.lit(float(cap))).withColumn("level", F.col("full") / F.col("w"))
    filled = with_running(sources, ["level", "skey"], {"full_to": F.col("full"), "w_to": F.col("w")})
    total = filled.agg(F.sum("source_size").alias("size"), F.sum("w").alias("w")).first()
    if total["size"] is None:
        return filled.select("skey", "source_size", F.col("full").alias("target"))
    # the level that the budget reaches if all sources before this one are full
    reach = (F.lit(total["size"] * float(share)) - (F.col("full_to") - F.col("full"))) / (F.lit(total["w"]) - (F.col("w_to") - F.col("w")))
    # the first source that does not fill up sets the water level
    first = filled.select("level", reach.alias("reach")).where("level > reach").agg(F.min(F.struct("level", "reach"))["reach"].alias("water")).first()
    water = F.lit(first["water"]).cast("double")
    target = F.when(water.isNull() | (F.col("level") <= water), F.col("full")).otherwise(water * F.col("w"))
    return filled.select("skey", "source_size", target.alias("target"))


def thresholds(slim: DataFrame, **kw) -> DataFrame:
    """(skey, source_size, target, copies, theta): rows of the source are taken
    ``copies`` times, and once more where ``h < theta``. ``slim`` is read once for
    every level of refinement, so hand in a written table."""
    targets = materialize(source_targets(slim, **kw), "targets")
    copies = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("int")
    state = targets.withColumn("copies", copies).withColumn("left", F.col("target") - F.col("copies") * F.col("source_size"))
    state = state.withColumns({"prefix": F.lit(0).cast("long"), "theta": F.lit(0).cast("long"), "open": F.col("left") > 0})
    shift = HASH_BITS
    while shift > 0:
        step = min(LEVEL_BITS, shift)
        inner = slim.join(state.where("open").select("skey", "prefix", "left"), "skey").where(F.shiftrightunsigned("h", shift) == F.col("prefix") if shift < 63 else F.lit(True))
        shift -= step
        run = Window.partitionBy("skey").orderBy("b")
        buckets = (
            inner.groupBy("skey", "left", F.shiftrightunsigned("h", shift).alias("b") if shift else F.col("h").alias("b"))
            .agg(F.sum("size").alias("s"), F.min("h").alias("lo"), F.max("h").alias("hi"))
            .withColumn("before", F.sum("s").over(run) - F.col("s"))
            .where((F.col("before") <= F.col("left")) & (F.col("left") < F.col("before") + F.col("s")))
        )
        edge = buckets.select("skey", "b", "lo", "hi", F.col("s").alias("edge_s"), (F.col("left") - F.col("before")).alias("rest"))
        whole = (F.col("rest") * 2 >= F.col("edge_s")).cast("long")
        still = F.coalesce(F.col("lo") < F.col("hi"), F.lit(False))
        state = state.join(edge, "skey", "left").select(
            "skey", "source_size", "target", "copies",
            F.when(still, F.col("rest")).otherwise(F.col("left")).alias("left"),
            F.when(still, F.col("b")).otherwise(F.col("prefix")).alias("prefix"),
            # one hash left: its rows are taken where that is nearer; no edge: the whole source fits
            F.when(~F.col("open"), F.col("theta")).when(still, F.lit(0)).when(F.col("b").isNull(), F.lit((1 << 63) - 1)).otherwise(F.col("lo") + whole).cast("long").alias("theta"),
            (F.col("open") & still).alias("open"),
        )
        state = materialize(state, "thresholds")
        if state.where("open").isEmpty():
            break
    return state.select("skey", "source_size", "target", "copies", "theta")


def with_thresholds(rows: DataFrame, marks: DataFrame) -> DataFrame:
    return rows.join(F.broadcast(marks) if marks.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES else marks, "skey", "left")


def times() -> Column:
    return F.col("copies") + (F.col("h") < F.col("theta")).cast("int")


def mix_sizes(docs: DataFrame, seed: int = 42, **kw) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken."""
    slim = materialize(slim_rows(docs, seed), "slim")
    return with_thresholds(slim, thresholds(slim, **kw)).select("doc_id", "size", "source_size", "target", (F.col("size") * times()).alias("taken"))


def mix_rows(docs: DataFrame, seed: int = 42, **kw) -> DataFrame:
    """The mixed corpus with the columns of ``docs``: a row stands in it as often
    as its source's budget takes it (0, 1 or 2 times)."""
    key, copies, theta, n, nth = fresh_names(docs, "mix_key", "mix_copies", "mix_theta", "mix_n", "mix_nth")
    found = thresholds(materialize(slim_rows(docs, seed), "slim"), **kw)
    marks = found.select(F.col("skey").alias(key), F.col("copies").alias(copies), F.col("theta").alias(theta))
    few = marks.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    times_taken = F.col(copies) + (row_hash("doc_id", "text", seed) < F.col(theta)).cast("int")
    return (
        docs.join(F.broadcast(marks) if few else marks, source_key("source") == F.col(key))
        .withColumn(n, times_taken).where(F.col(n) > 0)
        .withColumn(nth, F.explode(F.sequence(F.lit(1), F.col(n))))
        .select(*[F.col(f"`{c}`") for c in docs.columns])
    )
