"""Near copies by the Jaccard similarity of word shingles.

Two texts are near copies if their sets of five-word shingles (lower case, hashed
to 64 bits) have a similarity of ``SIMILARITY`` or more. First candidates are those
whose SimHash fingerprints the Golay search finds within three bits (``simhash``). At a
similarity of 0.8 most fingerprints are further apart; further candidates share one of
``BANDS`` keys, each the hash of ``ROWS`` minima of the set under different
multipliers: a pair at 0.8 shares none with a chance of (1 - 0.8^4)^32, 5 in 10^8.
Every candidate is verified on the whole sets.

Texts of one set are one node. The nodes of a key are a bucket, and a bucket's
pivot is the node with most neighbours over all its buckets: in a family of edited
copies that is the text they were edited from, or one close to it. Two rounds find
all links that matter:

1. Each node is held against its pivots, which joins a family by one pair for each
   member, however many pairs of members are similar.
2. Nodes of one pivot that are still in different components are joined where they
   share a prefix. Put the shingles that the pivot lacks first and the others after
   them: two sets of a similarity of 0.8 share a shingle among the first fifth of
   each, and where it stands bounds what they can share at all. Copies edited too
   much to be linked begin with shingles of their own, and so meet nobody. Of those
   that meet, a pair is made only if the parities of the two sets, which differ in no
   more bits than the sets in shingles, leave room for the similarity.

No pair is made for each two members of a group.

Defined cases: texts without words (null, empty, white space) are one node; fewer
words than a shingle make one shingle; null ids come last; an empty table gives
an empty result."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.llm import simhash
from cubetrie.llm.common import materialize
from cubetrie.llm.components import connected_components

SHINGLE, SEED = 5, 42
#: The least similarity as a fraction: comparisons are in whole numbers.
SIMILARITY = (4, 5)
BANDS, ROWS = 32, 4
_random = np.random.default_rng(SEED)
_MASKS = _random.integers(0, 1 << 64, (BANDS * ROWS, 1), np.uint64)
_FACTORS = _random.integers(0, 1 << 64, (BANDS * ROWS, 1), np.uint64) | np.uint64(1)
CHUNK = 1024
#: Nodes of a pivot that one copy of its set is joined with.
STAR_ROWS = 4096
#: Longs of a set's parity.
PARITY = 8


def shingle_set(text: str | None) -> np.ndarray:
    """The different shingle hashes of a text, in order."""
    found = [np.frombuffer(d, np.uint64) for d, _ in simhash.shingle_digests(text, SHINGLE, SEED)]
    return np.unique(np.concatenate(found)) if found else np.zeros(0, np.uint64)


def band_keys(shingles: np.ndarray) -> np.ndarray:
    """``BANDS`` keys of a set of shingle hashes, none of an empty set."""
    if not len(shingles):
        return np.zeros(0, np.int64)
    least = np.full(BANDS * ROWS, (1 << 64) - 1, np.uint64)
    for at in range(0, len(shingles), CHUNK):
        np.minimum(least, ((shingles[at : at + CHUNK] ^ _MASKS) * _FACTORS).min(axis=1), out=least)
    rows = least.reshape(BANDS, ROWS)
    return np.array([xxhash.xxh64_intdigest(r.tobytes(), band) for band, r in enumerate(rows)], np.uint64).view(np.int64)


def parity(shingles: np.ndarray) -> np.ndarray:
    """``PARITY`` longs: bit i tells whether an odd number of the shingles fall on it.
    A shingle that only one of two sets has changes one bit, so the parities of two sets
    differ in as many bits as the sets in shingles at most."""
    on = np.bincount((shingles % np.uint64(64 * PARITY)).astype(np.int64), minlength=64 * PARITY) & 1
    return np.packbits(on.astype(np.uint8)).view(np.int64)


def _sketches(rows: DataFrame) -> DataFrame:
    """(_id, _th, node, n, bands, fp) of (_id, _th, text)."""

    def sketched(batches):
        for b in batches:
            nodes, sizes, bands, prints = [], [], [], []
            for t in b.column(2):
                prints.append(simhash.fingerprint(t.as_py()))
                s = shingle_set(t.as_py())
                nodes.append(xxhash.xxh128_digest(s.tobytes()))
                sizes.append(len(s))
                bands.append(band_keys(s))
            flat = pa.array(np.concatenate([*bands, np.zeros(0, np.int64)]))
            ends = pa.array(np.cumsum([0, *map(len, bands)]).astype(np.int32))
            columns = [b.column(0), b.column(1), pa.array(nodes, pa.binary()), pa.array(sizes, pa.int32()), pa.ListArray.from_arrays(ends, flat), pa.array(np.array(prints, np.uint64).view(np.int64))]
            yield pa.RecordBatch.from_arrays(columns, names=["_id", "_th", "node", "n", "bands", "fp"])

    return rows.mapInArrow(sketched, "_id long, _th long, node binary, n int, bands array<long>, fp long")


def _nodes(sketches: DataFrame) -> DataFrame:
    """A row for each set, with the first of its texts."""
    return sketches.groupBy("node").agg(F.min(F.struct("_id", "_th")).alias("least"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.min("fp").alias("fp"))


def _simhash_pairs(nodes: DataFrame) -> DataFrame:
    """(a, b): nodes whose fingerprints are within three bits, of all nodes of a
    fingerprint the first; the others of a fingerprint are held against it."""
    firsts = materialize(nodes.groupBy("fp").agg(F.min("node").alias("first"), F.count("*").alias("m")), "fp")
    same = simhash.joined_by_hot_key(nodes.select("fp", "node"), firsts, "fp", "m").where("node <> first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    of = lambda fp, end: firsts.select(F.col("fp").alias(fp), F.col("first").alias(end)).hint("merge")
    close = simhash.links(firsts).withColumnsRenamed({"a": "x", "b": "y"})
    return same.union(close.join(of("x", "a"), "x").join(of("y", "b"), "y").select("a", "b"))


def _sets(rows: DataFrame) -> DataFrame:
    """(node, shingles, parity) of (node, text)."""

    def hashed(batches):
        for b in batches:
            got = [shingle_set(t.as_py()) for t in b.column(1)]
            sets, parities = pa.array([s.tobytes() for s in got], pa.binary()), pa.array([parity(s) for s in got], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([b.column(0), sets, parities], names=["node", "shingles", "parity"])

    return rows.mapInArrow(hashed, "node binary, shingles binary, parity array<long>")


def _least_shared(m, n):
    """The least number of common shingles that makes sets of ``m`` and ``n`` similar
    enough (columns or arrays)."""
    over, under = SIMILARITY
    return -(-(m + n) * over // (over + under))


def prefix(own: np.ndarray, pivot: np.ndarray) -> np.ndarray:
    """The shingles of which a similar set must share one: those that ``pivot`` lacks,
    then the others, as many as any similar set may lack and one more."""
    over, under = SIMILARITY
    known = np.isin(own, pivot, assume_unique=True)
    return np.concatenate([own[~known], own[known]])[: len(own) - -(-len(own) * over // under) + 1]


def _common(x: np.ndarray, y: np.ndarray) -> int:
    return len(np.intersect1d(x, y, assume_unique=True))


def _held_against_pivots(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """(pivot, node, n, linked, prefix) of the pairs (pivot, node). A pivot's set is
    copied for every ``STAR_ROWS`` of its nodes, so that no task gets them all."""
    sizes = pairs.groupBy("pivot").agg(F.count("*").alias("m")).withColumn("copies", F.ceil(F.col("m") / STAR_ROWS).cast("int"))
    sizes = materialize(sizes, "pivots")
    dealt = simhash.joined_by_hot_key(pairs, sizes, "pivot", "m").withColumn("copy", F.pmod(F.xxhash64("node"), F.col("copies")).cast("int"))
    pivots = sets.select(F.col("node").alias("pivot"), F.col("shingles").alias("of_pivot")).join(sizes, "pivot")
    pivots = pivots.select("pivot", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("copy"), "of_pivot")
    over, under = SIMILARITY

    def held(batches):
        for b in batches:
            sizes, linked, first = [], [], []
            for x, p in zip(b.column(2), b.column(3)):
                x, p = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(p.as_buffer(), np.uint64)
                sizes.append(len(x))
                linked.append(_common(x, p) >= _least_shared(len(x), len(p)))
                first.append(prefix(x, p).view(np.int64))
            ends = pa.array(np.cumsum([0, *map(len, first)]).astype(np.int32))
            flat = pa.array(np.concatenate([*first, np.zeros(0, np.int64)]))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sizes, pa.int64()), pa.array(linked, pa.bool_()), pa.ListArray.from_arrays(ends, flat)], names=["pivot", "node", "n", "linked", "prefix"])

    both = dealt.select("pivot", "copy", "node").join(pivots, ["pivot", "copy"]).join(sets.select("node", "shingles"), "node")
    return both.select("pivot", "node", "shingles", "of_pivot").mapInArrow(held, "pivot binary, node binary, n long, linked boolean, prefix array<long>")


def _alike(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets are similar enough."""

    def verified(batches):
        for b in batches:
            keep = []
            for x, y in zip(b.column(2), b.column(3)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                keep.append(_common(x, y) >= _least_shared(len(x), len(y)))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    of = lambda end: sets.select(F.col("node").alias(end), F.col("shingles").alias(f"of_{end}"))
    return pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "of_a", "of_b").mapInArrow(verified, "a binary, b binary")


def _links(nodes: DataFrame, rows: DataFrame) -> DataFrame:
    """(a, b): links whose components are those of all near copies."""
    keys = nodes.select(F.explode("bands").alias("key"), "node")
    sizes = materialize(keys.groupBy("key").agg(F.count("*").alias("m")).where("m > 1"), "buckets")
    shared = materialize(simhash.joined_by_hot_key(keys, sizes.withColumn("size", F.col("m")), "key", "m"), "shared")
    central = shared.groupBy("node").agg(F.sum("size").alias("met"))
    alike = materialize(_simhash_pairs(nodes), "simhash")
    asked = central.select("node").union(alike.select("a")).union(alike.select("b")).distinct()
    reps = nodes.join(asked, "node").select("node", "least.*")
    sets = materialize(_sets(rows.join(reps, ["_id", "_th"]).dropDuplicates(["node"]).select("node", "text")), "sets")

    placed = materialize(shared.join(central, "node"), "central")
    pivots = placed.groupBy("key").agg(F.max(F.struct("met", "node"))["node"].alias("pivot"), F.count("*").alias("m"))
    pairs = simhash.joined_by_hot_key(placed.select("key", "node"), materialize(pivots, "pivots"), "key", "m").where("node <> pivot").select("pivot", "node").distinct()
    stars = materialize(_held_against_pivots(materialize(pairs, "pairs"), sets), "stars")
    links = materialize(stars.where("linked").select(F.col("pivot").alias("a"), F.col("node").alias("b")).union(_alike(alike, sets)), "links")
    labels = connected_components(links)

    # prefixes of nodes in different components of one pivot
    labelled = stars.join(labels, "node", "left").select("pivot", "node", "n", "prefix", F.coalesce("label", "node").alias("label"))
    labelled = labelled.join(labels.select(F.col("node").alias("pivot"), F.col("label").alias("home")), "pivot", "left").withColumn("home", F.coalesce("home", "pivot"))
    strange = labelled.where("label <> home").select("pivot").distinct()
    tokens = labelled.join(strange, "pivot", "left_semi").select("node", "n", "label", (F.col("label") == F.col("home")).alias("at_home"), "pivot", F.posexplode("prefix").alias("at", "shingle"))
    tokens = materialize(tokens.withColumn("token", F.xxhash64("pivot", "shingle")).drop("pivot", "shingle"), "tokens")
    rest = _candidates(tokens, sets.select("node", "parity")).distinct()
    return links.union(_alike(rest, sets))


def _candidates(tokens: DataFrame, parities: DataFrame | None = None) -> DataFrame:
    """(a, b), a < b: nodes of different components that share a token (token, node, n,
    label, at_home, at) where it stands early enough. Tokens with the same nodes, as those
    of a passage that many texts have, name the same pairs: they are one, at the first
    place that a node has any of them. With ``parities`` (node, parity) nodes whose
    parities differ in more bits than similar sets in shingles make no pair."""
    # a prefix matters where two components share it, and then only what leaves the pivot's own
    same = [F.bit_xor(F.xxhash64("node", F.lit(i))).alias(f"s{i}") for i in (0, 1)]
    mixed = tokens.groupBy("token").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("m"), *same).where("lo <> hi")
    x = tokens.join(mixed.select(F.col("token"), F.struct("m", "s0", "s1").alias("of")), "token").groupBy(F.col("of").alias("token"), "node")
    x = x.agg(F.min("at").alias("at"), F.first("n").alias("n"), F.first("label").alias("label"), F.every("at_home").alias("at_home"))
    x = materialize(x if parities is None else x.join(parities.hint("merge"), "node"), "classes")
    more = [] if parities is None else [F.col("parity").alias("parity_b")]
    y = x.select(*more, "token", F.col("node").alias("b"), F.col("n").alias("n_b"), F.col("label").alias("label_b"), F.col("at").alias("at_b"), F.col("at_home").alias("home_b"))
    least = F.expr(f"((n + n_b) * {SIMILARITY[0]} + {sum(SIMILARITY) - 1}) DIV {sum(SIMILARITY)}")
    able = (F.col("n") - F.col("at") >= least) & (F.col("n_b") - F.col("at_b") >= least) & (F.col("label") != F.col("label_b"))
    if parities is not None:
        bits = sum((F.bit_count(F.col("parity")[i].bitwiseXOR(F.col("parity_b")[i])) for i in range(PARITY)), F.lit(0))
        able = able & (bits <= F.col("n") + F.col("n_b") - 2 * least)
    once = F.col("home_b") | (F.col("node") < F.col("b"))
    return x.where("NOT at_home").join(y, "token").where(able & once).select(F.least("node", "b").alias("a"), F.greatest("node", "b").alias("b"))


def keep_one_of_each(docs: DataFrame, text_col="text", id_col="doc_id") -> DataFrame:
    """``docs`` with all its columns, less all but one document of each component
    of near copies: the one with the smallest id stays (of equal ids, one text and
    one row)."""
    rows, i, t = simhash.marked(docs, text_col, id_col)
    rows = rows.select(F.col(i).alias("_id"), F.col(t).alias("_th"), F.col(text_col).alias("text"))
    sketches = materialize(_sketches(rows), "sketches")
    nodes = materialize(_nodes(sketches), "nodes")
    labels = connected_components(materialize(_links(nodes, rows), "links"))
    label = F.coalesce(F.col("label"), F.col("node"))
    winners = nodes.select("node", "least").join(labels, "node", "left").groupBy(label.alias("label")).agg(F.min("least").alias("w")).select("w._id", "w._th").distinct()
    return simhash.rows_of(docs, winners, text_col, id_col)
