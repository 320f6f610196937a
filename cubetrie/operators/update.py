"""Updates of an index. The shape depends on the set alone, so an update is a set
operation on the touched shards; node counts before and after follow from the
neighbours of each point."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.functions import bits
from cubetrie.operators.build import Cut, Index, distinct_entries, root_slots, shard_reps


def insert(ix: Index, points: DataFrame, cut: Cut) -> Index:
    """Index with the encoded ``points`` added; points already there stay as they
    were. They are looked for in the files that hold their shards only; to update the
    files of a saved index see :func:`cubetrie.sources.store.insert`."""
    s = ix.spec
    own = ix.entries.columns
    new = cut.shard_of(distinct_entries(points, s), s).withColumn("zkey", bits.zkey(s.codes, s.w))
    fresh = new.join(ix.around(points).select(*s.codes), s.codes, "left_anti")
    return Index(s, ix.entries.unionByName(fresh.select(*[c for c in own if c in fresh.columns]), allowMissingColumns=True), cut)


def delete(ix: Index, points: DataFrame) -> Index:
    """Index without the encoded ``points``."""
    return Index(ix.spec, ix.entries.join(points.select(*ix.spec.codes).distinct(), ix.spec.codes, "left_anti"), ix.cut)


def touched_shards(ix: Index, points: DataFrame, cut: Cut) -> DataFrame:
    """Shards that an update of ``points`` rewrites."""
    return cut.shard_of(points.select(*ix.spec.codes), ix.spec).select("shard").distinct()


def fingerprint(ix: Index) -> DataFrame:
    """One number for the shape: it is the same for every load order."""
    cols = ["layer", *ix.prefixes, "n_children", "n_p", "n_s"]
    return ix.nodes.agg(F.bit_xor(F.xxhash64(*[F.col(c).cast("long") for c in cols])).alias("fingerprint"), F.count("*").alias("n_nodes"))


def owners(ix: Index) -> DataFrame:
    """Each point with the layer of the node that holds its postfix. Points alone
    in their shard belong to a node above the shards."""
    top = shard_reps(ix).select("shard", F.greatest("lcp_left", "lcp_right", F.lit(0)).alias("outer"))
    own = F.greatest("lcp_left", "lcp_right")
    rows = ix.neighbours.withColumn("own", own).join(top, "shard")
    return rows.select(*ix.spec.codes, F.when(F.col("own") >= 0, F.col("own")).otherwise(F.col("outer")).alias("layer"))


def touched_by_delete(ix: Index, points: DataFrame) -> DataFrame:
    """For each point, deleted on its own: nodes modified and deleted, entries
    moved. A node left with one child hands it to its parent and vanishes."""
    s = ix.spec
    own = owners(ix).join(points.select(*s.codes).distinct(), s.codes, "left_semi")
    # a slot of the root that holds further points, which differ above their width, is not the point's own
    a = [f"a{i}" for i in range(s.k)]
    shared = root_slots(ix).where("n > 1").select(*a, F.lit(0).alias("layer"))
    own = own.withColumns({x: bits.prefix(c, 1, s.w).bitwiseAND(F.lit(1).cast("long")) for x, c in zip(a, s.codes)}).join(shared, [*a, "layer"], "left_anti")
    own = own.select(*s.codes, "layer", *[bits.prefix(c, F.col("layer"), s.w).alias(f"p{i}") for i, c in enumerate(s.codes)])
    met = own.join(ix.nodes, ["layer", *ix.prefixes])
    gone = ((F.col("layer") > 0) & (F.col("n_children") == 2)).cast("long")
    moved = gone * (F.col("n_p") == 2).cast("long")
    return met.select(*s.codes, F.lit(1).cast("long").alias("modified"), gone.alias("deleted"), moved.alias("moved"))


def touched_by_insert(ix: Index, points: DataFrame) -> DataFrame:
    """For each new point, inserted on its own: nodes created and modified, entries
    moved (a neighbour's postfix goes into the new node) and sub-nodes hung under
    the new node. Points already there touch nothing.

    A point's owner layer is the most it shares with any entry: with the entry
    before or after it in key order. The window runs over the shard; points whose
    shard has no entry are compared with the shards' own prefixes."""
    s = ix.spec
    new = points.select(*s.codes).distinct().join(ix.entries.select(*s.codes), s.codes, "left_anti")
    cut_layer = ix.shards.agg(F.max("shard_layer")).first()[0] or 0
    # one common layer, so that a point and its neighbours meet in one group
    group = F.concat_ws(":", *[bits.stem(c, cut_layer, s.w).cast("string") for c in s.codes])
    both = ix.entries.select(*s.codes, "zkey", F.lit(True).alias("there")).unionByName(new.withColumn("zkey", bits.zkey(s.codes, s.w)).withColumn("there", F.lit(False))).withColumn("g", group)
    inside = _nearest_known(both, Window.partitionBy("g"), s)
    # groups of the common layer without any entry: as few rows as points and shards
    reps = ix.entries.groupBy(group.alias("g")).agg(*[F.first(c).alias(c) for c in s.codes], F.min("zkey").alias("zkey"))
    alone = inside.where("layer IS NULL").select(*s.codes).withColumn("zkey", bits.zkey(s.codes, s.w)).withColumn("there", F.lit(False))
    outside = _nearest_known(reps.select(*s.codes, "zkey", F.lit(True).alias("there")).unionByName(alone), Window.partitionBy(), s)
    found = inside.where("layer IS NOT NULL").unionByName(outside.withColumn("layer", F.greatest("layer", F.lit(0))))
    found = found.withColumns({p: bits.prefix(c, F.col("layer"), s.w) for p, c in zip(ix.prefixes, s.codes)})
    # the neighbour's owner layer tells whether it stands alone below the new node's place
    near = owners(ix).select(*[F.col(c).alias(f"n{i}") for i, c in enumerate(s.codes)], F.col("layer").alias("near_layer"))
    out = found.join(ix.nodes.select("layer", *ix.prefixes, F.lit(True).alias("stood")), ["layer", *ix.prefixes], "left").join(near, [f"n{i}" for i in range(s.k)], "left")
    made = F.col("stood").isNull().cast("long")
    single = F.coalesce((F.col("near_layer") < F.col("layer")).cast("long"), F.lit(0))
    return out.select(*s.codes, made.alias("created"), F.lit(1).cast("long").alias("modified"), (made * single).alias("moved"), (made * (1 - single)).alias("reparented"))


def _nearest_known(rows: DataFrame, group, s) -> DataFrame:
    """Rows that are not ``there``: the layers shared with the nearest entry that
    is, before or after in key order, and that entry (n0..). What comes after is
    what came before in the reverse order: frames that only grow cost one pass."""
    known = [F.when(F.col("there"), F.col(c)) for c in s.codes]
    order = [*bits.above(s.codes, s.w), F.col("zkey")]
    past = group.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    ahead = group.orderBy(*[F.desc(c) for c in order]).rowsBetween(Window.unboundedPreceding, -1)
    a, b = [f"a{i}" for i in range(s.k)], [f"b{i}" for i in range(s.k)]
    near = rows.withColumns({x: F.last(c, True).over(past) for x, c in zip(a, known)} | {x: F.last(c, True).over(ahead) for x, c in zip(b, known)}).where("NOT there")
    near = near.withColumns({"x": bits.differing(s.codes, a), "y": bits.differing(s.codes, b)})
    near = near.withColumns({"l": F.lit(s.w) - bits.bit_length(F.col("x")), "r": F.lit(s.w) - bits.bit_length(F.col("y"))})
    before = F.coalesce(F.col("l") >= F.coalesce("r", F.lit(-1)), F.lit(False))
    return near.select(*s.codes, F.greatest("l", "r").alias("layer"), *[F.when(before, F.col(x)).otherwise(F.col(y)).alias(f"n{i}") for i, (x, y) in enumerate(zip(a, b))])
