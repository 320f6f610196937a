"""Node layout: parents and infixes, the choice between dense (HC) and sparse
(LHC) slots, and the slot tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.functions import bits
from cubetrie.operators import passes
from cubetrie.operators.build import Index, root_of, shard_reps, top_nodes
from cubetrie.spec import CubeSpec

#: Dense slots need 2^k places; above this many dimensions nodes are sparse.
MAX_DENSE_K = 16


def _enclosing(lcp: np.ndarray, outside: int) -> tuple[np.ndarray, np.ndarray]:
    """For each place between neighbours, in key order, the layer of the parent of
    the node that parts there: the larger of the nearest smaller values on both
    sides, ``outside`` beyond the ends. Also whether the place is its node's first.
    One pass of array operations for each value that occurs, of which there are no
    more than layers."""
    n = len(lcp)
    parent, first = np.full(n, outside), np.ones(n, bool)
    at = np.arange(n)
    for v in np.unique(lcp):
        own = np.flatnonzero(lcp == v)
        before = np.maximum.accumulate(np.where(lcp < v, at, -1))[own]
        after = np.minimum.accumulate(np.where(lcp < v, at, n)[::-1])[::-1][own]
        left, right = np.where(before >= 0, lcp[before], outside), np.where(after < n, lcp[np.minimum(after, n - 1)], outside)
        parent[own] = np.maximum(left, right)
        first[own[1:]] = before[1:] > own[:-1]  # a smaller value stands between two places of one value
    return parent, first


def parents(ix: Index) -> DataFrame:
    """(layer, prefix.., parent_layer): one pass over each shard in key order, and
    one over the shards for the nodes above them; -1 for the root and, as they share no
    bits with it, for nodes right below the root whose codes have bits above their width."""
    s = ix.spec
    reps = shard_reps(ix)
    top = reps.select("shard", F.greatest("lcp_left", "lcp_right", F.lit(0)).alias("outside"))
    rows = ix.neighbours.select("shard", "zkey", "lcp_left", *s.codes).join(top, "shard")
    found = rows.groupBy("shard").applyInArrow(_parents_of(s.codes), _schema(s.k))
    both = found.unionByName(_parents_above(ix, reps)).where("layer > 0")
    both = both.select("layer", _parent_layer(s).alias("parent_layer"), *[bits.prefix(f"d{i}", F.col("layer"), s.w).alias(f"p{i}") for i in range(s.k)])
    root = ix.shards.limit(1).select(F.lit(0).alias("layer"), F.lit(-1).alias("parent_layer"), *[F.lit(0).cast("long").alias(p) for p in ix.prefixes])
    return both.unionByName(root)


def _parents_above(ix: Index, reps: DataFrame) -> DataFrame:
    """(layer, parent_layer, codes) of the nodes above shards."""
    s = ix.spec
    high = [a.alias(f"a{i}") for i, a in enumerate(bits.above(s.codes, s.w))]  # shards are ordered by these first
    return reps.select(F.lit("").alias("shard"), *high, "zkey", "lcp_left", F.lit(-1).alias("outside"), *s.codes).groupBy("shard").applyInArrow(_parents_of(s.codes, [f"a{i}" for i in range(len(high))]), _schema(s.k))


def _parent_layer(s: CubeSpec) -> Column:
    """``parent_layer``, or what stands for the root where it is below 1."""
    outer = F.lit(0)
    for a in bits.above(s.codes, s.w):
        outer = F.when(a != 0, F.lit(-1)).otherwise(outer)
    return F.when(F.col("parent_layer") >= 1, F.col("parent_layer")).otherwise(outer)


def nodes_and_parents(ix: Index) -> DataFrame:
    """(layer, prefix.., n_children, n_p, n_s, parent_layer): every node of the trie with
    what ``Index.nodes`` and :func:`parents` say of it, by one pass over the points."""
    s, seen = ix.spec, passes.pass_over(ix)
    slim = Index(s, ix.entries)
    slim.shards = passes.shards(ix, seen)
    reps = shard_reps(slim)
    prefixes = [bits.prefix(c, F.col("layer"), s.w).alias(p) for c, p in zip(s.codes, ix.prefixes)]
    own = seen.where(F.col("kind") == passes.NODE).withColumnRenamed("n", "n_children")
    uppermost = own.where("parent_layer < 0").drop("parent_layer").withColumn("shard", passes.shard_name(s))
    uppermost = uppermost.join(reps.select("shard", F.greatest("lcp_left", "lcp_right", F.lit(0)).alias("parent_layer")), "shard")
    inner = own.where("parent_layer >= 0").unionByName(uppermost.select(*own.columns)).select("layer", *prefixes, "n_children", "n_p", _parent_layer(s).alias("parent_layer"))
    above = _parents_above(slim, reps).where("layer > 0").select("layer", *prefixes, _parent_layer(s).alias("parent_layer"))
    top = top_nodes(slim).join(above, ["layer", *ix.prefixes])
    root = passes.root(ix, seen).withColumn("parent_layer", F.lit(-1))
    return inner.unionByName(top).unionByName(root).withColumn("n_s", F.col("n_children") - F.col("n_p"))


def _schema(k: int) -> str:
    return "layer int, parent_layer int, " + ", ".join(f"d{i} long" for i in range(k))


def _parents_of(codes, high=()):
    def passed(key, t):
        t = t.sort_by([(c, "ascending") for c in (*high, "zkey")])
        layer, parent, keep = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        if t.num_rows > 1:
            lcp = t["lcp_left"].to_numpy()[1:].astype(np.int64)
            up, first = _enclosing(lcp, int(t["outside"][0].as_py()))
            keep = np.flatnonzero(first) + 1
            layer, parent = lcp[first], up[first]
        cols = {"layer": pa.array(layer, pa.int32()), "parent_layer": pa.array(parent, pa.int32())}
        return pa.table(cols | {c: t[c].take(pa.array(keep, pa.int64())) for c in codes})

    return passed


def choose_rep(nodes: DataFrame, k: int, w: int, model: str = "bits", slack: float = 0.0, previous: str | None = None) -> DataFrame:
    """``nodes`` plus lp, hc_bits, lhc_bits, rep and slot_bits. ``model`` takes the
    smaller form (dense where equal), or forces one; with ``previous``, the name of
    a column of earlier choices, a node changes its form only if that saves more
    than the share ``slack``."""
    full = 1 << k if k <= MAX_DENSE_K else None
    out = nodes.withColumn("lp", (F.lit(w - 1) - F.col("layer")).cast("long"))
    lhc = F.col("n_s") * k + F.col("n_p") * (F.lit(k) + F.lit(k) * F.col("lp"))
    hc = F.lit(None).cast("long") if full is None else F.lit(full).cast("long") + F.when(F.col("n_p") > 0, F.lit(k * full) * F.col("lp")).otherwise(F.lit(0))
    out = out.withColumns({"hc_bits": hc.cast("long"), "lhc_bits": lhc.cast("long")})
    smaller = F.when(F.col("hc_bits") <= F.col("lhc_bits"), F.lit("HC")).otherwise(F.lit("LHC"))
    if model in ("hc", "lhc"):
        if model == "hc" and full is None:
            raise ValueError(f"dense slots for k above {MAX_DENSE_K}")
        smaller = F.lit(model.upper())
    elif previous:
        held = F.when(F.col(previous) == "HC", F.col("hc_bits")).otherwise(F.col("lhc_bits"))
        best = F.least("hc_bits", "lhc_bits")
        smaller = F.when(F.col(previous).isNotNull() & (best >= held * (1 - slack)), F.col(previous)).otherwise(smaller)
    return out.withColumn("rep", smaller).withColumn("slot_bits", F.when(F.col("rep") == "HC", F.col("hc_bits")).otherwise(F.col("lhc_bits")))


def described_nodes(ix: Index, model: str = "bits") -> DataFrame:
    """Every node with parent, infix, both sizes, its form and all its bits."""
    s = ix.spec
    nodes = choose_rep(nodes_and_parents(ix), s.k, s.w, model)
    infix = F.when(F.col("parent_layer") < 0, F.lit(0)).otherwise(F.col("layer") - F.col("parent_layer") - 1)
    return nodes.withColumn("infix_len", infix.cast("long")).withColumn("bits", F.col("slot_bits") + F.col("infix_len") * s.k)


def depths(ix: Index, nodes: DataFrame | None = None) -> DataFrame:
    """(layer, prefix.., depth): the nodes on the path from the root, itself included.
    A node asks at each layer above it whether its prefix there is a node: a row of
    each node and layer."""
    n = (nodes if nodes is not None else ix.nodes).select("layer", *ix.prefixes)
    z = n.withColumn("z", F.explode(F.sequence(F.lit(0), F.col("layer"))))
    up = [F.when(F.col("z") == 0, F.lit(0).cast("long")).otherwise(F.call_function("shiftrightunsigned", F.col(p), (F.col("layer") - F.col("z")).cast("int"))).alias(f"u{i}") for i, p in enumerate(ix.prefixes)]
    asked = z.select("layer", *ix.prefixes, "z", *up)
    there = n.select(F.col("layer").alias("z"), *[F.col(p).alias(f"u{i}") for i, p in enumerate(ix.prefixes)])
    return asked.join(there, ["z", *[f"u{i}" for i in range(len(ix.prefixes))]]).groupBy("layer", *ix.prefixes).agg(F.count("*").alias("depth"))


def slots(ix: Index) -> DataFrame:
    """(layer, prefix.., addr, kind, child_layer): the used slots of every node;
    kind is ``postfix`` or ``node``. A slot of the root with several nodes behind it,
    whose codes differ above their width, has no child layer."""
    s = ix.spec
    top = shard_reps(ix).select("shard", F.greatest("lcp_left", "lcp_right", F.lit(0)).alias("outer"))
    own = F.greatest("lcp_left", "lcp_right")
    owned = ix.neighbours.select("shard", own.alias("own"), *s.codes).join(top, "shard").withColumn("layer", F.when(F.col("own") >= 0, F.col("own")).otherwise(F.col("outer")))
    postfixes = owned.select("layer", *[bits.prefix(c, F.col("layer"), s.w).alias(f"p{i}") for i, c in enumerate(s.codes)], bits.address(s.codes, F.col("layer"), s.w).alias("addr"), F.lit("postfix").alias("kind"), F.lit(None).cast("int").alias("child_layer"))
    inner = parents(ix).where("layer > 0").withColumn("parent_layer", F.greatest("parent_layer", F.lit(0))).withColumn("gap", F.col("layer") - F.col("parent_layer"))
    bit = lambda p: F.call_function("shiftrightunsigned", F.col(p), (F.col("gap") - 1).cast("int")).bitwiseAND(F.lit(1).cast("long"))
    addr = None
    for i, p in enumerate(ix.prefixes):
        t = F.shiftleft(bit(p), s.k - 1 - i)
        addr = t if addr is None else addr.bitwiseOR(t)
    up = lambda p: F.when(F.col("parent_layer") == 0, F.lit(0).cast("long")).otherwise(F.call_function("shiftrightunsigned", F.col(p), F.col("gap").cast("int")))
    subs = inner.select(F.col("parent_layer").alias("layer"), *[up(p).alias(p) for p in ix.prefixes], addr.alias("addr"), F.lit("node").alias("kind"), F.col("layer").alias("child_layer"))
    every = postfixes.unionByName(subs)
    if s.w == 64:
        return every
    alone = F.count("*") == 1
    kind, child = F.when(alone, F.first("kind")).otherwise(F.lit("node")), F.when(alone, F.first("child_layer"))
    return every.groupBy("layer", *ix.prefixes, "addr").agg(kind.alias("kind"), child.alias("child_layer"))


def dense_slots(ix: Index, nodes: DataFrame, used: DataFrame | None = None) -> DataFrame:
    """All 2^k slots, the empty ones too, of the dense nodes of ``nodes``."""
    key = ["layer", *ix.prefixes]
    if ix.spec.k > MAX_DENSE_K:
        raise ValueError(f"dense slots for k above {MAX_DENSE_K}")
    every = nodes.where("rep = 'HC'").select(*key, F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << ix.spec.k) - 1).cast("long"))).alias("addr"))
    return every.join(used if used is not None else slots(ix), [*key, "addr"], "left").withColumn("kind", F.coalesce("kind", F.lit("empty")))


def sparse_slots(used: DataFrame, prefixes: list[str]) -> DataFrame:
    """One row per node: its used slots as a map from address to kind, in order."""
    pairs = F.sort_array(F.collect_list(F.struct("addr", "kind")))
    return used.groupBy("layer", *prefixes).agg(F.map_from_entries(pairs).alias("slots"))


def lookup(used: DataFrame, asked: DataFrame, prefixes: list[str]) -> DataFrame:
    """``asked`` (layer, prefix.., addr) plus the kind found there (``empty`` if
    none) and the probes that a binary search over the node's slots takes."""
    key = ["layer", *prefixes]
    per_node = used.groupBy(*key).agg(F.count("*").alias("n"))
    found = asked.join(per_node, key, "left").join(used.select(*key, "addr", "kind"), [*key, "addr"], "left")
    probes = F.when(F.col("n").isNull(), F.lit(0)).otherwise(F.floor(F.log2(F.col("n") + 0.5)) + 1)
    return found.withColumn("kind", F.coalesce("kind", F.lit("empty"))).withColumn("probes", probes.cast("long")).drop("n")
