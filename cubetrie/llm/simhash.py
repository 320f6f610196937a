"""SimHash near-duplicates through Golay-code fuzzy hashing.

A fingerprint has 64 bits, each the majority of that bit in the hashes of the
text's word shingles. Fingerprints are cut into three segments of 22, 21 and 21
bits. Among any 3 wrong bits at most one segment holds two or more, so two
segments at least have one wrong bit or none; there the own Golay index of one
fingerprint is among the near indices of the other. Joining own index pairs with
near index pairs therefore finds every pair within 3 bits, and each candidate is
verified on the whole fingerprint.

Only distinct fingerprints are joined: all texts of a fingerprint stand behind
one node that keeps their smallest id, so a group of exact copies of any size
adds one node and no pair.

Defined cases: a text without words (null, empty, white space) has fingerprint 0
and is linked like any other; fewer words than a shingle make one shingle; null
ids belong to components but never name one, unless all are null; repeated rows
stay repeated; an empty table gives an empty result."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.llm import golay
from cubetrie.llm.common import fresh_names, materialize
from cubetrie.llm.components import connected_components

SHINGLE, SEED, DISTANCE = 3, 42, 3
SEGMENTS = ((42, 22), (21, 21), (0, 21))
PAIRS = ((0, 1), (0, 2), (1, 2))
_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
CHUNK = 1 << 16
#: Fingerprints that one task gives keys to.
KEYED_ROWS = 8192
#: See :func:`joined_by_hot_key`.
HOT_KEYS, HOT_LEAST = 4096, 256


def shingle_digests(text: str | None, shingle: int, seed: int):
    """(8-byte hashes of at most ``CHUNK`` shingles end to end, number of shingles
    of the whole text), chunk by chunk; nothing for a text without words."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return
    n = max(1, len(words) - shingle + 1)
    line, digest = b" ".join(words), xxhash.xxh64_digest
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.append(0, ends[:-1] + 1)[:n].tolist()
    ends = ends[min(shingle, len(words)) - 1 :].tolist()
    for at in range(0, n, CHUNK):
        yield b"".join([digest(line[s:e], seed) for s, e in zip(starts[at : at + CHUNK], ends[at : at + CHUNK])]), n


def fingerprint(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """The 64-bit fingerprint of a text, as an unsigned number."""
    ones, n = np.zeros(64, np.int64), 0
    for hashes, n in shingle_digests(text, shingle, seed):
        ones += np.unpackbits(np.frombuffer(hashes, np.uint8)).reshape(-1, 64).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n).tobytes(), "big")


def fingerprints(docs: DataFrame, text_col="text", id_col="doc_id", shingle: int = SHINGLE, keep: str | None = None) -> DataFrame:
    """(doc_id, fp): fp is the fingerprint as a signed long; the column ``keep``
    passes through."""
    more = [keep] if keep else []

    def hashed(batches):
        for b in batches:
            got = np.array([fingerprint(t.as_py(), shingle) for t in b.column(b.num_columns - 1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(got)], names=names)

    names = ["doc_id", *more, "fp"]
    rows = docs.select(F.col(id_col).alias("doc_id"), *more, F.col(text_col).alias("text"))
    return rows.mapInArrow(hashed, ", ".join(f"{n} {t}" for n, t in rows.dtypes[:-1]) + ", fp long")


def _segments(fp: np.ndarray) -> list[np.ndarray]:
    u = fp.view(np.uint64)
    return [((u >> np.uint64(at)) & np.uint64((1 << n) - 1)).astype(np.int64) for at, n in SEGMENTS]


def _keyed(nodes: DataFrame, near: bool) -> DataFrame:
    """(k, fp): one key for each pair of segments from own indices, or from all
    combinations of near indices."""

    def keys(batches):
        for b in batches:
            fp = b.column(0).to_numpy(zero_copy_only=False)
            for at in range(0, len(fp), 4096):
                part = np.ascontiguousarray(fp[at : at + 4096])
                of = [golay.near_indices(s) if near else golay.index(s)[:, None] for s in _segments(part)]
                for p, (x, y) in enumerate(PAIRS):
                    k = ((p << 24) | (of[x][:, :, None] << 12) | of[y][:, None, :]).reshape(len(part), -1)
                    who = np.repeat(part, k.shape[1])
                    k = k.reshape(-1)
                    if near:  # indices that fill up are repeated
                        row = np.repeat(np.arange(len(part)), len(k) // max(1, len(part)))
                        once = np.unique((row.astype(np.int64) << 26) | k)
                        k, who = once & ((1 << 26) - 1), part[once >> 26]
                    yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int32)), pa.array(who)], names=["k", "fp"])

    return nodes.select("fp").mapInArrow(keys, "k int, fp long")


def links(nodes: DataFrame) -> DataFrame:
    """(a, b), a < b: all pairs of different fingerprints within ``DISTANCE`` bits.
    ``nodes`` holds distinct fingerprints."""
    nodes = nodes.repartition(-(-nodes.count() // KEYED_ROWS) or 1)  # each makes over a hundred keys
    own, near = _keyed(nodes, False).withColumnRenamed("fp", "a"), _keyed(nodes, True).withColumnRenamed("fp", "b")
    close = (F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= DISTANCE)
    return own.hint("merge").join(near, (own.k == near.k) & close).select("a", "b").distinct()


def _grouped(prints: DataFrame) -> DataFrame:
    """(fp, label) for every distinct fingerprint of ``prints`` that is linked to
    another: label names its component."""
    nodes = materialize(prints.select("fp").distinct(), "nodes")
    return connected_components(materialize(links(nodes), "links")).withColumnRenamed("node", "fp")


def near_duplicates(docs: DataFrame, text_col="text", id_col="doc_id", shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp, component_id) for every document."""
    prints = materialize(fingerprints(docs, text_col, id_col, shingle), "fp")
    least = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")), "least")
    joined = _grouped(prints).hint("merge").join(least, "fp")
    named = joined.groupBy("label").agg(F.min("least").alias("c"))
    changed = joined.join(named.hint("merge"), "label").select("fp", F.col("c").alias("linked"))
    whole = materialize(least.join(changed.hint("merge"), "fp", "left").select("fp", "n", F.coalesce("linked", "least").alias("component_id")), "whole")
    return joined_by_hot_key(prints, whole, "fp", "n").select("doc_id", "fp", "component_id")


def joined_by_hot_key(rows: DataFrame, table: DataFrame, key: str, n: str) -> DataFrame:
    """``rows`` joined with ``table``, which has each key of ``rows`` once, and in
    the column ``n`` how many rows have it. A key with more than a ``HOT_KEYS``-th
    of all rows is joined by broadcast, for there are fewer than ``HOT_KEYS``; so a
    task gets no larger a group than that share."""
    total = table.agg(F.sum(n)).first()[0] or 0
    limit = max(HOT_LEAST, total // HOT_KEYS)
    hot = table.where(F.col(n) > limit).drop(n)
    mark = F.broadcast(hot.select(key).withColumn("_hot", F.lit(True)))  # HOT_KEYS rows at most
    split = rows.join(mark, key, "left")
    cold = split.where("_hot IS NULL").drop("_hot").join(table.where(F.col(n) <= limit).drop(n).hint("merge"), key)
    return cold.unionByName(rows.join(F.broadcast(hot), key))  # HOT_KEYS rows at most


def marked(docs: DataFrame, text_col="text", id_col="doc_id") -> tuple[DataFrame, str, str]:
    """``docs`` plus two columns, and their names, which ``docs`` does not have:
    the id as a long (null ids last) and a hash of the text."""
    i, t = fresh_names(docs, "_id", "_th")
    return docs.withColumns({i: F.coalesce(F.col(id_col).cast("long"), F.lit((1 << 63) - 1)), t: F.xxhash64(text_col)}), i, t


def rows_of(docs: DataFrame, winners: DataFrame, text_col="text", id_col="doc_id") -> DataFrame:
    """The rows of ``docs`` named by ``winners`` (_id, _th), one for each."""
    rows, i, t = marked(docs, text_col, id_col)
    names = [F.col(f"`{c}`") for c in docs.columns]
    return rows.join(winners.select(F.col("_id").alias(i), F.col("_th").alias(t)), [i, t], "left_semi").dropDuplicates([i, t]).select(*names)


def keep_one_of_each(docs: DataFrame, text_col="text", id_col="doc_id", shingle: int = SHINGLE) -> DataFrame:
    """``docs`` with all its columns, less all but one document of each component:
    the one with the smallest id stays (of equal ids, one text and one row)."""
    hashed = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("_th"))
    prints = materialize(fingerprints(hashed, "text", "doc_id", shingle, keep="_th"), "fp")
    no_id = F.coalesce(F.col("doc_id").cast("long"), F.lit((1 << 63) - 1))
    first = prints.groupBy("fp").agg(F.min(F.struct(no_id.alias("_id"), "_th")).alias("least"))
    label = F.coalesce(F.col("label"), F.col("fp"))
    winners = first.join(_grouped(prints), "fp", "left").groupBy(label.alias("label")).agg(F.min("least").alias("w")).select("w._id", "w._th").distinct()
    return rows_of(docs, winners, text_col, id_col)
