"""Nodes with their parents in one pass over the points.

Points are dealt by shard into groups, each in key order and passed over once: what
two neighbours share names their node, the nearest smaller values on both sides its
parent. Of each shard one row remains beside its nodes, from which the nodes above
shards follow. What the pass finds is written, so the points are read only once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.functions import bits
from cubetrie.operators.build import MAX_CUT, Cut, Index, root_of
from cubetrie.sources.scratch import scratch_table
from cubetrie.spec import CubeSpec

#: Shards are dealt into so many groups at most.
GROUPS = 4096
#: Points are counted by prefix in chunks of so many codes.
CHUNK_CODES = 1 << 22
#: Kinds of rows that a pass leaves.
NODE, SHARD, SLOT = 0, 1, 2


def _bit_length(x: np.ndarray) -> np.ndarray:
    """Number of bits of unsigned longs."""
    n = lambda y: np.frexp(y.astype(np.float64))[1].astype(np.int64)
    high = x >> np.uint64(32)
    return np.where(high > 0, n(high) + 32, n(x & np.uint64(0xFFFFFFFF)))


def order(codes: np.ndarray, w: int) -> np.ndarray:
    """Places of points (a row for each dimension) in order of the bits above the width,
    then of the interleaved key. Keys are made 64 bits at a time, of the bits in which
    points that are level so far differ, and only for those."""
    k, n = codes.shape
    places = [(i, b) for i in range(k) for b in range(63, w - 1, -1)] + [(i, b) for b in range(w - 1, -1, -1) for i in range(k)]
    one, sign = np.uint64(1), np.uint64(1 << 63 if w == 64 else 0)
    out, at, group = np.arange(n), np.arange(n), np.zeros(n, np.int64)
    while len(at) > 1 and places:
        rows = out[at]
        part = [c[rows].view(np.uint64) ^ sign for c in codes]
        first = np.flatnonzero(np.append(True, group[1:] != group[:-1]))[group]
        differ = [int(np.bitwise_or.reduce(c ^ c[first])) for c in part]
        places = [(i, b) for i, b in places if differ[i] >> b & 1]
        used, places = places[:64], places[64:]
        word = np.zeros(len(at), np.uint64)
        for i, b in used:
            word = word << one | part[i] >> np.uint64(b) & one
        del part, first
        by = np.lexsort((word, group))
        out[at], word, group = rows[by], word[by], group[by]
        new = np.append(True, (word[1:] != word[:-1]) | (group[1:] != group[:-1]))
        level = ~new | ~np.append(new[1:], True)
        at, group = at[level], (np.cumsum(new[level]) - 1)
    return out


def shared_layers(codes: np.ndarray, w: int) -> np.ndarray:
    """The layers that each point shares with the one before it, from the second."""
    differ = np.zeros(max(codes.shape[1] - 1, 0), np.uint64)
    for c in codes.view(np.uint64):
        differ |= c[1:] ^ c[:-1]
    return w - _bit_length(differ)


def _once(codes: np.ndarray, w: int) -> np.ndarray:
    """Places of the points in key order, each point once."""
    by = order(codes, w)
    return by[np.append(True, shared_layers(codes[:, by], w) < w)[: len(by)]]


def _trie(lcp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For the places between neighbours with the layers shared there, -1 between
    shards: each one's node (-1: none but the root), and of each node a place and
    the parent's layer, -1 if that lies outside the shard."""
    n, at = len(lcp), np.arange(len(lcp))
    node, places, parents, made = np.full(n, -1), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], 0
    for v in np.unique(lcp[lcp >= 1]):
        own, less = np.flatnonzero(lcp == v), lcp < v
        before = np.maximum.accumulate(np.where(less, at, -1))[own]
        after = np.minimum.accumulate(np.where(less, at, n)[::-1])[::-1][own]
        first = np.ones(len(own), bool)
        first[1:] = before[1:] > own[:-1]  # a smaller value stands between two places of one value
        up = np.maximum(np.where(before >= 0, lcp[before], -1), np.where(after < n, lcp[np.minimum(after, n - 1)], -1))
        node[own] = made + np.cumsum(first) - 1
        places.append(own[first])
        parents.append(up[first])
        made += int(first.sum())
    return node, np.concatenate(places), np.concatenate(parents)


def _owners(lcp: np.ndarray) -> tuple[np.ndarray, ...]:
    """:func:`_trie`, the node that owns each point (-1: none but the root), and the
    layers shared at both ends of each."""
    n, (node, place, parent) = len(lcp) + 1, _trie(lcp)
    ends = np.full(n + 1, -1)
    ends[1:n] = lcp
    right = ends[1:] > ends[:-1]
    owner = np.concatenate([node, [-1]])[np.arange(n) - ~right]  # of a point's two places the deeper; none before the first
    return node, place, parent, np.where(np.maximum(ends[1:], ends[:-1]) >= 1, owner, -1), ends


def _passed(names: list[str], w: int):
    def over(t: pa.Table) -> pa.Table:
        codes = _unpacked(t["packed"], len(names)) if "packed" in t.column_names else np.stack([t[c].to_numpy() for c in names])
        by = _once(codes, w)
        codes, shard_layer = codes[:, by], t["shard_layer"].to_numpy()[by].astype(np.int64)
        n = len(by)
        lcp = shared_layers(codes, w)
        lcp[lcp < shard_layer[1:]] = -1  # shards follow each other, and two of them share less than either's layer
        node, place, parent, owner, ends = _owners(lcp)
        owner = owner[owner >= 0]
        starts = np.flatnonzero(ends[:-1] < 0)
        slots = np.flatnonzero((ends[:-1] < 1) & (shard_layer == 0))  # in a shard of the root what shares its first layer is one slot
        stops = np.append(np.flatnonzero(ends[:-1] < 1), n)
        rows = [
            (NODE, lcp[place], parent, np.bincount(node[node >= 0], minlength=len(place)) + 1, np.bincount(owner, minlength=len(place)), place),
            (SHARD, shard_layer[starts], np.full(len(starts), -1), np.diff(np.append(starts, n)), np.zeros(len(starts), np.int64), starts),
            (SLOT, np.zeros(len(slots), np.int64), np.full(len(slots), -1), stops[np.searchsorted(stops, slots) + 1] - slots, np.zeros(len(slots), np.int64), slots),
        ]
        cols = [np.concatenate([np.full(len(r[-1]), r[0]) for r in rows]), *[np.concatenate([r[i] for r in rows]) for i in range(1, 5)]]
        at = np.concatenate([r[-1] for r in rows])
        made = dict(zip(("kind", "layer", "parent_layer", "n", "n_p"), cols)) | {"shard_layer": shard_layer[at]} | {c: x[at] for c, x in zip(names, codes)}
        return pa.table({c: pa.array(x, pa.int32() if c in ("kind", "layer", "parent_layer", "shard_layer") else pa.int64()) for c, x in made.items()})

    return over


def _packed(codes: np.ndarray) -> pa.Array:
    """Points as bytes, which pass to and from Python faster than a column each."""
    k, n = codes.shape
    offsets = np.arange(0, 8 * k * n + 1, 8 * k, dtype=np.int32)
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(codes.T))])


def _unpacked(packed: pa.ChunkedArray, k: int) -> np.ndarray:
    parts = [np.frombuffer(b.buffers()[2], np.int64, k * len(b), 8 * k * b.offset).reshape(-1, k) for b in packed.chunks if len(b)]
    return np.ascontiguousarray(np.concatenate([np.zeros((0, k), np.int64), *parts]).T)


def _stems(codes: np.ndarray, layer: int, w: int) -> np.ndarray:
    """:func:`cubetrie.functions.bits.stem` of points (a row for each dimension), unsigned."""
    u = codes.view(np.uint64)
    return np.zeros_like(u) if w == 64 and layer <= 0 else u >> np.uint64((w - layer) & 63)


def _counted(names: list[str], w: int, first: int, most: int, rows: int):
    def count(t: pa.Table) -> pa.RecordBatch:
        codes = np.stack([t[c].to_numpy() for c in names])
        codes = codes[:, _once(codes, w)]
        shared, found = shared_layers(codes, w), []
        for z in range(first, w + 1):
            starts = np.flatnonzero(np.append(True, shared < z))
            n = np.diff(np.append(starts, codes.shape[1]))
            if not (n > most).any():
                break
            found.append((np.full((n > most).sum(), z), n[n > most], *_stems(codes[:, starts[n > most]], z, w).view(np.int64)))
        cols = [np.concatenate(x) for x in zip(*found)] if found else [np.zeros(0, np.int64)] * (2 + len(names))
        return pa.record_batch([pa.array(cols[0], pa.int32()), *[pa.array(x, pa.int64()) for x in cols[1:]]], ["layer", "n", *names])

    def over(batches):
        held, n = [], 0
        for b in batches:
            held.append(b)
            n += b.num_rows
            if n >= rows:
                yield count(pa.Table.from_batches(held))
                held, n = [], 0
        if n:
            yield count(pa.Table.from_batches(held))

    return over


def heavy_prefixes(e: DataFrame, spec: CubeSpec, first: int, n: int, target: int) -> dict[tuple, int]:
    """(layer, prefix..) of the ``n`` written points ``e`` at layer ``first`` and below
    that may hold more than twice ``target`` points, and how many are known to be there.

    Each chunk of points counts its prefixes of all layers. Those it has few of are left
    out, so few that all chunks together leave out half a target at most: what reaches
    one and a half is taken, and nothing that holds more than two is missed. So many
    prefixes as the targets in the set, by layers, come to the driver."""
    rows = max(1, CHUNK_CODES // spec.k)
    most = target // (2 * (e.rdd.getNumPartitions() + n // rows))
    schema = "layer int, n long, " + ", ".join(f"{c} long" for c in spec.codes)
    counted = e.select(*spec.codes).mapInArrow(_counted(spec.codes, spec.w, first, most, rows), schema)
    heavy = counted.groupBy("layer", *spec.codes).agg(F.sum("n").alias("n")).where(F.col("n") > 3 * target // 2).toArrow()
    prefixes = [heavy[c].to_numpy().view(np.uint64).tolist() for c in spec.codes]
    return dict(zip(zip(heavy["layer"].to_pylist(), *prefixes), heavy["n"].to_pylist()))


def _factors(k: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(0, 1 << 63, k, np.uint64) * np.uint64(2) + np.uint64(1)


def _hash(stems: np.ndarray, factors: np.ndarray) -> np.ndarray:
    out = np.zeros(stems.shape[1], np.uint64)
    for x, f in zip(stems, factors):
        out = (out ^ x) * f
        out ^= out >> np.uint64(29)
    return out


def _lookups(cut: Cut, k: int) -> list[tuple]:
    """The steps of a cut as arrays, by the layer of the prefixes that they split:
    (step, layer, factors, hashes in order, prefixes, deeper)."""
    out = []
    for at, step in enumerate(cut.listed if cut.listed is not None else [step.collect() for step, _ in cut.steps]):
        by_layer: dict[int, list] = {}
        for split, deeper in step:
            z, *p = split.split(":")
            by_layer.setdefault(int(z), []).append([int(x) % (1 << 64) for x in p] + [deeper])
        for z, found in by_layer.items():
            table, seed = np.array(found, np.uint64).T, 0
            while len(np.unique(hashes := _hash(table[:k], factors := _factors(k, seed)))) < len(found):
                seed += 1
            by = np.argsort(hashes)
            out.append((at, z, factors, hashes[by], table[:k, by], table[k, by].astype(np.int64)))
    return out


def _layers(codes: np.ndarray, w: int, first: int, lookups: list[tuple]) -> np.ndarray:
    """The layers of the points' shards."""
    layer = np.full(codes.shape[1], first)
    for step in sorted({x[0] for x in lookups}):
        now = layer.copy()
        for _, z, factors, hashes, prefixes, deeper in (x for x in lookups if x[0] == step):
            at = np.flatnonzero(now == z)
            stems = _stems(codes[:, at], z, w)
            found = np.minimum(np.searchsorted(hashes, _hash(stems, factors)), len(hashes) - 1)
            same = (prefixes[:, found] == stems).all(axis=0)
            layer[at[same]] = deeper[found[same]]
    return layer


def _placed(names: list[str], w: int, first: int, lookups: list[tuple], groups: int):
    """(grp, shard_layer, packed): the points' groups, the layers of their shards, and
    their codes. Points that a batch holds more than once are passed on once."""

    def over(batches):
        for b in batches:
            codes = np.stack([b[c].to_numpy() for c in names])
            if len(np.unique(_hash(codes.view(np.uint64), _factors(len(names), 0)))) < codes.shape[1]:
                codes = codes[:, _once(codes, w)]
            layer, grp = _layers(codes, w, first, lookups), np.zeros(codes.shape[1], np.int64)
            for z in np.unique(layer):
                at = np.flatnonzero(layer == z)
                grp[at] = (_hash(_stems(codes[:, at], int(z), w), _factors(len(names), int(z) + 64)) >> np.uint64(32)).astype(np.int64) % groups
            yield pa.record_batch([pa.array(grp, pa.int32()), pa.array(layer, pa.int32()), _packed(codes)], ["grp", "shard_layer", "packed"])

    return over


def _at_hand(cut: Cut) -> bool:
    return all(rows <= MAX_CUT for _, rows in cut.steps)


def with_shard(e: DataFrame, cut: Cut, spec: CubeSpec) -> DataFrame:
    """``Cut.shard_of`` with the layer of the shard from an Arrow call, made only of rows
    that are asked for it."""
    if not _at_hand(cut):
        return cut.shard_of(e, spec)
    w, first, lookups = spec.w, cut.first, _lookups(cut, spec.k)

    @F.arrow_udf("int")
    def layers(*codes: pa.Array) -> pa.Array:
        return pa.array(_layers(np.stack([c.to_numpy(zero_copy_only=False) for c in codes]), w, first, lookups), pa.int32())

    return e.withColumn("shard_layer", layers(*spec.codes)).withColumn("shard", shard_name(spec))


def _dealt(ix: Index) -> DataFrame:
    """(grp, shard_layer, codes or packed): the points by groups of shards. With the steps of a cut
    at hand no shard is named as text, which in many dimensions is most of the work."""
    s = ix.spec
    if ix.points is None or ix.cut is None or not _at_hand(ix.cut):
        return ix.entries.select(F.pmod(F.xxhash64("shard"), F.lit(GROUPS)).cast("int").alias("grp"), "shard_layer", *s.codes)
    groups = min(GROUPS, 16 * max(ix.cut.parts, 4)) if ix.cut.parts else GROUPS
    rows = ix.points.mapInArrow(_placed(s.codes, s.w, ix.cut.first, _lookups(ix.cut, s.k), groups), "grp int, shard_layer int, packed binary")
    spark = ix.points.sparkSession  # shards differ in size: more tasks than cores
    return rows.repartition(max(8 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), "grp")


def pass_over(ix: Index) -> DataFrame:
    """(kind, layer, parent_layer, n, n_p, shard_layer, codes): the nodes inside shards
    but the root (n children; parent_layer -1 where the parent is outside), the shards
    (n points) and the root's slots in shards of layer 0 (n points), each with the
    codes of a point in it, of shards the lowest. Written."""
    s, rows = ix.spec, _dealt(ix)
    schema = "kind int, layer int, parent_layer int, n long, n_p long, shard_layer int, " + ", ".join(f"{c} long" for c in s.codes)
    return scratch_table(rows.groupBy("grp").applyInArrow(_passed(s.codes, s.w), schema))


def shards(ix: Index, seen: DataFrame) -> DataFrame:
    """The shards of ``seen`` in the form of ``Index.shards``, without their boxes."""
    s, layer = ix.spec, F.col("shard_layer")
    stems = [bits.stem(c, layer, s.w).alias(p) for c, p in zip(s.codes, ix.prefixes)]
    return seen.where(F.col("kind") == SHARD).select(shard_name(s), "shard_layer", "n", *stems, bits.zkey(s.codes, s.w).alias("min_zkey"))


def root(ix: Index, seen: DataFrame) -> DataFrame:
    """The root, from the shards and slots of ``seen``."""
    s, a = ix.spec, [f"a{i}" for i in range(ix.spec.k)]
    bit = lambda c: bits.prefix(c, 1, s.w).bitwiseAND(F.lit(1).cast("long"))
    under = (F.col("kind") == SLOT) | ((F.col("kind") == SHARD) & (F.col("shard_layer") > 0))
    found = seen.where(under).select(*[bit(c).alias(x) for c, x in zip(s.codes, a)], "n")
    return root_of(found.groupBy(*a).agg(F.sum("n").alias("n")), ix.prefixes)


def _topmost(names: list[str], w: int):
    """The nodes above shards but the root, with the codes of a point in each; a shard of
    one point is a postfix up here, a larger one a sub-node."""

    def over(t: pa.Table) -> pa.Table:
        codes = np.stack([t[c].to_numpy() for c in names])
        by = order(codes, w)
        codes = codes[:, by]
        lcp = shared_layers(codes, w)
        node, place, _, owner, _ = _owners(lcp)
        alone = owner[(owner >= 0) & (t["n"].to_numpy()[by] == 1)]
        made = {"layer": lcp[place], "n": np.bincount(node[node >= 0], minlength=len(place)) + 1, "n_p": np.bincount(alone, minlength=len(place))} | {c: x[place] for c, x in zip(names, codes)}
        return pa.table({c: pa.array(x, pa.int32() if c == "layer" else pa.int64()) for c, x in made.items()})

    return over


def nodes(ix: Index) -> DataFrame:
    """What ``Index.nodes`` is, from one pass over the points and one over the shards,
    in one task."""
    s, seen = ix.spec, pass_over(ix)
    schema = "layer int, n long, n_p long, " + ", ".join(f"{c} long" for c in s.codes)
    top = seen.where(F.col("kind") == SHARD).select("kind", "n", *s.codes).groupBy("kind").applyInArrow(_topmost(s.codes, s.w), schema)
    found = seen.where(F.col("kind") == NODE).select(*top.columns).unionByName(top)
    prefixes = [bits.prefix(c, F.col("layer"), s.w).alias(p) for c, p in zip(s.codes, ix.prefixes)]
    below = found.select("layer", *prefixes, F.col("n").alias("n_children"), "n_p")
    return below.unionByName(root(ix, seen)).withColumn("n_s", F.col("n_children") - F.col("n_p"))


def shard_name(spec: CubeSpec) -> Column:
    """The prefix of a point's shard as text, as :class:`cubetrie.operators.build.Cut` has it."""
    layer = F.col("shard_layer")
    return F.concat_ws(":", layer.cast("string"), *[bits.stem(c, layer, spec.w).cast("string") for c in spec.codes]).alias("shard")
