"""Point and range queries over an index. Files are pruned by the boxes of their
shards, rows by the span of the interleaved key and by each dimension; shards that
lie wholly in the box skip the test."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.functions import bits
from cubetrie.operators.build import Index

MIN_LONG, MAX_LONG = -(1 << 63), (1 << 63) - 1
#: Probe sets and box tables are broadcast up to so many rows.
BROADCAST_ROWS = 100_000
#: Regions of nodes in more dimensions are tested in an Arrow call: the expressions make
#: more code than the JVM compiles.
MOST_EXPRESSIONS = 4


def _few(df: DataFrame) -> bool:
    return df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS


def contains(ix: Index, probes: DataFrame, strategy: str = "auto") -> DataFrame:
    """``probes`` (codes and more columns) plus ``found``. Only files that hold a
    probe's shard are read. Set semantics make the join one to one; a small probe set
    is broadcast against the entries and its hits, small too, against it."""
    codes = ix.spec.codes
    points = ix.around(probes).select(*codes)
    small = strategy == "broadcast" or (strategy == "auto" and _few(probes))
    if small:
        keys = probes.select(*codes).distinct()
        points = F.broadcast(points.join(F.broadcast(keys), codes, "left_semi"))
    return probes.join(points.withColumn("_hit", F.lit(True)), codes, "left").withColumn("found", F.coalesce("_hit", F.lit(False))).drop("_hit")


def contains_one(ix: Index, values: dict[int, int]) -> bool:
    """Is the point with these codes in the set? Equality on every dimension and, if
    all are given, on the key reaches the files."""
    df = _in_span(ix.near(values, values), ix, values, values)
    for i, v in values.items():
        df = df.where(F.col(f"d{i}") == v)
    return not df.limit(1).isEmpty()


def in_box(codes, lo: dict[int, int], hi: dict[int, int]) -> Column:
    test = F.lit(True)
    for i, c in enumerate(codes):
        if i in lo:
            test = test & (F.col(c) >= lo[i])
        if i in hi:
            test = test & (F.col(c) <= hi[i])
    return test


def code_bounds(w: int) -> tuple[int, int]:
    """The least and the largest code of ``w`` bits; 64 bits are signed."""
    return (MIN_LONG, MAX_LONG) if w == 64 else (0, (1 << w) - 1)


def key_of(values: list[int], w: int):
    """The interleaved key of one point, as the entries have it."""
    k = len(values)
    if k * w <= 62:
        return sum(((v >> b) & 1) << (b * k + k - 1 - i) for i, v in enumerate(values) for b in range(w))
    m = np.array([values], np.int64)
    return bits.interleave(m ^ np.int64(MIN_LONG) if w == 64 else m, w)[0].tobytes()


def _in_span(df: DataFrame, ix: Index, lo: dict[int, int], hi: dict[int, int]) -> DataFrame:
    """Rows with keys between those of the box's corners; none if the box lies beyond
    all codes."""
    s = ix.spec
    least, most = code_bounds(s.w)
    a, b = [max(lo.get(i, least), least) for i in range(s.k)], [min(hi.get(i, most), most) for i in range(s.k)]
    if any(x > most or y < least for x, y in zip(a, b)):
        return df.where(F.lit(False))
    return df.where((F.col("zkey") >= F.lit(key_of(a, s.w))) & (F.col("zkey") <= F.lit(key_of(b, s.w))))


def range_query(ix: Index, lo: dict[int, int], hi: dict[int, int], skip_covered: bool = False) -> DataFrame:
    """Entries in the box of codes ``lo`` .. ``hi`` (missing: open). Of a saved index
    only files with shards that the box meets are read. The key of the low corner and
    of the high corner bound the keys of all points between, which prunes the row
    groups of files sorted by key. ``skip_covered`` splits shards into those wholly
    inside, whose rows need no test, and the rest."""
    df = _in_span(ix.near(lo, hi), ix, lo, hi)
    if not skip_covered:
        return df.where(in_box(ix.spec.codes, lo, hi))
    boxes = F.broadcast(shard_classes(ix, lo, hi).select("shard", "covered"))  # overlapping shards only
    near = df.join(boxes, "shard")
    return near.where("covered").drop("covered").unionByName(near.where(~F.col("covered") & in_box(ix.spec.codes, lo, hi)).drop("covered"))


def shard_classes(ix: Index, lo: dict[int, int], hi: dict[int, int]) -> DataFrame:
    """Shards that the box meets, and whether it holds all their points."""
    meets = covered = F.lit(True)
    for i in range(ix.spec.k):
        if i in lo:
            meets, covered = meets & (F.col(f"hi{i}") >= lo[i]), covered & (F.col(f"lo{i}") >= lo[i])
        if i in hi:
            meets, covered = meets & (F.col(f"lo{i}") <= hi[i]), covered & (F.col(f"hi{i}") <= hi[i])
    return outlines(ix).where(meets).withColumn("covered", covered)


def outlines(ix: Index) -> DataFrame:
    """One row per shard with the box around its points; of a saved index as saved."""
    return ix.saved.outlines if ix.saved is not None else ix.shards


def range_batch(ix: Index, boxes: DataFrame) -> DataFrame:
    """(qid, entry..) for a table of boxes (qid, lo0.., hi0..). Boxes meet shards
    by their outlines; rows then join by shard and are tested, so no row meets a box
    that its shard does not meet."""
    s = ix.spec
    inside = F.lit(True)
    for i, c in enumerate(s.codes):
        inside = inside & F.col(c).between(F.col(f"lo{i}"), F.col(f"hi{i}"))
    edges = [f"{e}{i}" for i in range(s.k) for e in ("lo", "hi")]
    pairs = boxes_of_shards(ix, boxes, edges)
    return ix.entries.join(pairs, "shard").where(inside).drop(*edges)


#: Boxes are cut at so many places along the first dimension.
STRIPES = 256


def boxes_of_shards(ix: Index, boxes: DataFrame, keep: list[str]) -> DataFrame:
    """(shard, qid, ``keep`` of the box) for every shard that a box meets. Where one
    side is small it is broadcast. Where neither is, both are cut into stripes of the
    first dimension, of equal numbers of shards, and meet by stripe, so that no box is
    held against all shards."""
    return meeting(outlines(ix), boxes, ix.spec.k, "shard", keep)


def meeting(outline: DataFrame, boxes: DataFrame, k: int, name: str, keep: list[str]) -> DataFrame:
    """(``name``, qid, ``keep`` of the box) for the rows of ``outline`` (``name``,
    lo0.., hi0..) that meet a box."""
    outline = outline.select(name, *[F.col(f"lo{i}").alias(f"slo{i}") for i in range(k)], *[F.col(f"hi{i}").alias(f"shi{i}") for i in range(k)])
    meets = F.lit(True)
    for i in range(k):
        meets = meets & (F.col(f"shi{i}") >= F.col(f"lo{i}")) & (F.col(f"slo{i}") <= F.col(f"hi{i}"))
    columns = [name, "qid", *keep]
    if _few(boxes):
        return outline.join(F.broadcast(boxes), meets).select(*columns)
    if _few(outline):
        return boxes.join(F.broadcast(outline), meets).select(*columns)
    marks = sorted({r for r in outline.agg(F.percentile_approx("slo0", [x / STRIPES for x in range(1, STRIPES)], 10_000)).first()[0]})
    place = lambda c: F.aggregate(F.array(*[F.lit(m) for m in marks]), F.lit(0), lambda n, m: n + (c >= m).cast("int"))
    cut = lambda df, a, b: df.withColumn("stripe", F.explode(F.sequence(place(F.col(a)), place(F.col(b)))))
    both = cut(outline, "slo0", "shi0").join(cut(boxes.where("lo0 <= hi0"), "lo0", "hi0"), "stripe").where(meets)
    # a pair that meets in several stripes counts in the first of them
    return both.where(F.col("stripe") == place(F.greatest("slo0", "lo0"))).select(*columns)


def node_region(ix: Index) -> tuple[list[Column], list[Column]]:
    """Lowest and highest code of a node in each dimension."""
    s = ix.spec
    rest = (F.lit(s.w) - F.col("layer")).cast("int")
    ones = F.bitwise_not(F.call_function("shiftleft", F.lit(-1).cast("long"), rest))
    low = [F.call_function("shiftleft", F.col(p), rest) for p in ix.prefixes]
    high = [x.bitwiseOR(ones) for x in low]
    if s.w == 64:  # a shift by 64 is none, and the root holds codes of both signs
        low = [F.when(F.col("layer") == 0, F.lit(MIN_LONG)).otherwise(x) for x in low]
        high = [F.when(F.col("layer") == 0, F.lit(MAX_LONG)).otherwise(x) for x in high]
    return low, high


def nodes_in_box(ix: Index, nodes: DataFrame, lo: dict[int, int], hi: dict[int, int]) -> DataFrame:
    """Nodes that a descent with the box visits, and whether they are covered. In many
    dimensions the first alone is tested as an expression, and all in an Arrow call."""
    low, high = node_region(ix)
    least, most = code_bounds(ix.spec.w)
    a, b = [lo.get(i, least) for i in range(ix.spec.k)], [hi.get(i, most) for i in range(ix.spec.k)]
    if ix.spec.k > MOST_EXPRESSIONS:
        near = nodes.where((high[0] >= a[0]) & (low[0] <= b[0])).withColumn("_in", _region_in_box(a, b, ix.spec.w)("layer", *ix.prefixes))
        return near.where("_in > 0").withColumn("covered", F.col("_in") > 1).drop("_in")
    meets = covered = F.lit(True)
    for i in range(ix.spec.k):
        meets = meets & (high[i] >= a[i]) & (low[i] <= b[i])
        covered = covered & (low[i] >= a[i]) & (high[i] <= b[i])
    return nodes.where(meets).withColumn("covered", covered)


def _region_in_box(a: list[int], b: list[int], w: int):
    """Of a node (layer, prefix..): 2 where the box covers its region, 1 where it meets it."""

    @F.arrow_udf("int")
    def test(layer: pa.Array, *prefixes: pa.Array) -> pa.Array:
        rest = (w - layer.to_numpy(zero_copy_only=False)).astype(np.uint64)
        whole, ones = rest > 63, ~(np.uint64(MAX_LONG * 2 + 1) << np.minimum(rest, 63))
        meets, covered = np.ones(len(rest), bool), np.ones(len(rest), bool)
        for p, x, y in zip(prefixes, a, b):
            start = p.to_numpy(zero_copy_only=False).view(np.uint64) << np.minimum(rest, 63)
            # a shift by 64 is none, and the root holds codes of both signs
            low, high = np.where(whole, MIN_LONG, start.view(np.int64)), np.where(whole, MAX_LONG, (start | ones).view(np.int64))
            meets &= (high >= x) & (low <= y)
            covered &= (low >= x) & (high <= y)
        return pa.array(meets * 1 + (meets & covered), pa.int32())

    return test


def slots_in_box(ix: Index, nodes: DataFrame, lo: dict[int, int], hi: dict[int, int], form: str = "midpoint") -> DataFrame:
    """Slot addresses of the visited nodes that the two masks let through. They are
    counted, not searched for: the n-th has the bits of n at the places where the masks
    differ, so a node costs as many rows as it has such slots."""
    s = ix.spec
    least, most = code_bounds(s.w)
    m = [F.lit(lo.get(i, least)).cast("long") for i in range(s.k)], [F.lit(hi.get(i, most)).cast("long") for i in range(s.k)]
    m_low, m_high = bits.masks([F.col(p) for p in ix.prefixes], F.col("layer"), *m, s.w, form)
    met = nodes_in_box(ix, nodes, lo, hi).select("layer", *ix.prefixes, m_low.alias("m_low"), m_high.alias("m_high"))
    free = F.col("m_low").bitwiseXOR(F.col("m_high"))
    last = F.call_function("shiftleft", F.lit(1).cast("long"), F.bit_count(free).cast("int")) - 1
    every = met.where("m_low & ~m_high = 0").withColumn("n", F.explode(F.sequence(F.lit(0).cast("long"), last)))
    return every.withColumn("addr", bits.deposit(F.col("n"), free, s.k).bitwiseOR(F.col("m_low"))).drop("n")


def used_slots_in_box(ix: Index, nodes: DataFrame, used: DataFrame, lo: dict[int, int], hi: dict[int, int]) -> DataFrame:
    """(layer, prefix.., addr, kind, ok): the used slots of the visited nodes, and
    whether the masks let them through: what a descent tests."""
    s = ix.spec
    least, most = code_bounds(s.w)
    m = [F.lit(lo.get(i, least)).cast("long") for i in range(s.k)], [F.lit(hi.get(i, most)).cast("long") for i in range(s.k)]
    m_low, m_high = bits.masks([F.col(p) for p in ix.prefixes], F.col("layer"), *m, s.w)
    met = nodes_in_box(ix, nodes, lo, hi).select("layer", *ix.prefixes, m_low.alias("m_low"), m_high.alias("m_high"))
    rows = used.join(met, ["layer", *ix.prefixes])
    return rows.withColumn("ok", bits.slot_ok("addr", "m_low", "m_high")).select("layer", *ix.prefixes, "addr", "kind", "ok")


def visits(ix: Index, nodes: DataFrame, boxes: DataFrame) -> DataFrame:
    """(qid, nodes_visited): the nodes whose region a box of codes meets."""
    met = _met(ix, nodes, boxes).groupBy("qid").agg(F.count("*").alias("nodes_visited"))
    return boxes.select("qid").join(met, "qid", "left").select("qid", F.coalesce("nodes_visited", F.lit(0)).alias("nodes_visited"))


def _met(ix: Index, nodes: DataFrame, boxes: DataFrame) -> DataFrame:
    s, edges = ix.spec, [f"{e}{i}" for i in range(ix.spec.k) for e in ("lo", "hi")]
    low, high = node_region(ix)
    regions = nodes.select(F.struct("layer", *ix.prefixes).alias("node"), *[x.alias(f"lo{i}") for i, x in enumerate(low)], *[x.alias(f"hi{i}") for i, x in enumerate(high)])
    return meeting(regions, boxes, s.k, "node", edges).select("qid", "node.*", *edges)


def descend(ix: Index, boxes: DataFrame, nodes: DataFrame, used: DataFrame) -> DataFrame:
    """(qid, nodes_visited, slots_tested, entries_decoded, matches) of a table of boxes
    (qid, lo0.., hi0..), by the tables of nodes and used slots: nodes whose region the
    box meets, their slots, the postfixes behind slots that the masks let through, and
    the entries in the box. Codes are unsigned, of at most 62 bits."""
    s = ix.spec
    key = ["layer", *ix.prefixes]
    met = _met(ix, nodes, boxes)
    visited = met.groupBy("qid").agg(F.count("*").alias("nodes_visited"))
    m_low, m_high = bits.masks([F.col(p) for p in ix.prefixes], F.col("layer"), [F.col(f"lo{i}") for i in range(s.k)], [F.col(f"hi{i}") for i in range(s.k)], s.w)
    tests = met.select("qid", *key, m_low.alias("m_low"), m_high.alias("m_high")).join(used, key)
    passed = bits.slot_ok("addr", "m_low", "m_high") & (F.col("kind") == "postfix")
    slots = tests.groupBy("qid").agg(F.count("*").alias("slots_tested"), F.count_if(passed).alias("entries_decoded"))
    found = range_batch(ix, boxes).groupBy("qid").agg(F.count("*").alias("matches"))
    every = boxes.select("qid").join(visited, "qid", "left").join(slots, "qid", "left").join(found, "qid", "left")
    return every.select("qid", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("nodes_visited", "slots_tested", "entries_decoded", "matches")])
