"""Exact removal of repeated byte strings over a whole corpus.

A byte goes if some ``LENGTH``-byte string over it starts earlier too: in a
smaller document id, or earlier in the same document. Sorting every suffix of
the corpus would shuffle it a hundred times over; it is enough to sort the
suffixes at anchors. An anchor is a place whose ``GRAM``-byte string has the
smallest hash in some ``LENGTH``-byte window around it, a choice that hangs on the
window's bytes alone, so that equal windows hold an anchor at the same place.

1. Documents are packed into blocks of a few megabytes, a written table.
2. Blocks send the hashes of their anchors, dealt by hash into parts; a part says
   which hashes stand in more than one block. No text moves.
3. For anchors seen twice a block sends the bytes around them to their part; all
   but the first of equal surroundings are settled within the block.
4. A part orders the surroundings, to the right of the anchor and backwards to the
   left of it, by deep-shallow sorting, and reads from the common prefixes of
   neighbours which windows are equal. All of a window's holders but the first
   lose it.
5. Blocks gather their marks and cut the bytes.

An anchor string with very many different surroundings would make its part large:
one that stands in more than ``HOT_BLOCKS`` blocks, or with more than ``HOT_ROWS``
surroundings in all. The windows around it are dealt one by one instead, each by
its own hash, of which a block sends the first holder with its bytes; the part
sorts them in the same way, and only equal bytes count as equal. So no part gets
more than one row a block of any window however often it stands.

Defined cases: a null text is empty; texts shorter than a window lose nothing;
null ids come after all others, rows of one id (or none) follow each other in
the order in which the written blocks hold them; an empty table gives an empty
result; other columns are ignored. Texts of any length stay whole in one block;
work inside a block goes by bounded pieces."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.llm.common import flat_bytes, materialize, slices
from cubetrie.llm.suffixsort import deep_shallow_sort, neighbour_lcp

LENGTH, GRAM = 100, 32
LEFT = LENGTH - GRAM  # an anchor starts at most so many bytes after its window
BLOCK_BYTES, PART_BYTES = 4 << 20, 16 << 20
#: An anchor string that stands in more blocks than this, or has more different
#: surroundings in all (as rounded up to a power of two in each block), is hot.
HOT_BLOCKS, HOT_ROWS = 256, 1 << 15
#: Anchors that stand so often in a block have their surroundings counted there.
OFTEN = 16
_PIECE = 1 << 17
_BASE = 0x9E3779B97F4A7C15
_NO_ID = np.iinfo(np.int64).max


def _sliding(x: np.ndarray, n: int, op) -> np.ndarray:
    """``op`` over every run of ``n`` neighbours."""
    size = 1
    while size * 2 <= n:
        x = op(x[: len(x) - size], x[size:])
        size *= 2
    return op(x[: len(x) - (n - size)], x[n - size :]) if n > size else x


def gram_hashes(data: np.ndarray) -> np.ndarray:
    h, size, power = data.astype(np.uint64) + np.uint64(1), 1, _BASE
    while size < GRAM:
        h = h[:-size] * np.uint64(power) + h[size:]
        size, power = size * 2, power * power % (1 << 64)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(29))


def anchors(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places, hashes) of the anchors of a byte array."""
    n, span = len(data), LEFT + 1
    places, hashes = [], []
    for at in range(0, max(0, n - LENGTH + 1 + LEFT), _PIECE):
        # anchors in [at, at + _PIECE): windows from LEFT before to the anchor itself
        lo, hi = max(0, at - LEFT), min(n, at + _PIECE + LENGTH - 1)
        if hi - lo < LENGTH:
            continue
        h = gram_hashes(data[lo:hi])
        key = (h >> np.uint64(32)).astype(np.uint32)
        least = _sliding(key, span, np.minimum)
        padded = np.zeros(len(key) + LEFT, np.uint32)
        padded[LEFT : LEFT + len(least)] = least
        chosen = np.flatnonzero(_sliding(padded, span, np.maximum) == key)
        chosen = chosen[(chosen + lo >= at) & (chosen + lo < at + _PIECE)]
        places.append(chosen + lo)
        hashes.append(h[chosen])
    return (np.concatenate(places), np.concatenate(hashes)) if places else (np.zeros(0, np.int64), np.zeros(0, np.uint64))


def _pack(x: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=5).compress(np.ascontiguousarray(x).tobytes())


def _unpack(raw: bytes, kind) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), kind)


def pack_blocks(docs: DataFrame, text_col="text", id_col="doc_id", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Written table (block, n_bytes, ids, sizes, body): documents of a block in
    the order of their ids."""

    def packed(batches):
        block = TaskContext.get().partitionId() << 32
        for whole in batches:
            for b in slices(whole, "text", block_bytes):
                b = b.take(pa.compute.sort_indices(b.column(0)))  # nulls last
                data, offsets = flat_bytes(b.column(1))
                ids = pa.ListArray.from_arrays(pa.array([0, b.num_rows], pa.int32()), b.column(0).cast(pa.int64()))
                sizes = pa.ListArray.from_arrays(pa.array([0, b.num_rows], pa.int32()), pa.array(np.diff(offsets), pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([len(data)], pa.int64()), ids, sizes, pa.array([_pack(data)], pa.binary())], names=["block", "n_bytes", "ids", "sizes", "body"])
                block += 1

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return materialize(rows.mapInArrow(packed, "block long, n_bytes long, ids array<long>, sizes array<long>, body binary"), "blocks")


def _part_of(hashes: np.ndarray, parts: int) -> np.ndarray:
    return ((hashes >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)


def _distinct(data: np.ndarray, parts: int):
    """Anchors of a block: places, the number of each one's distinct hash, the
    distinct hashes in order, how often each stands here, and its part."""
    places, hashes = anchors(data)
    # anchors are small in the upper half of their hash: the lower one deals evenly
    hashes = (hashes << np.uint64(32)) | (hashes >> np.uint64(32))
    distinct, which, counts = np.unique(hashes, return_inverse=True, return_counts=True)
    return places, which, distinct, counts, _part_of(distinct, parts)


def _bounds(places: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each place its document, and the bytes that belong to it on both sides."""
    ends = np.cumsum(sizes)
    doc = np.searchsorted(ends, places, "right")
    if not len(places):
        return doc, places, places
    return doc, np.minimum(places - (ends[doc] - sizes[doc]), LEFT), np.minimum(ends[doc] - places, LENGTH)


def _variety(data: np.ndarray, sizes: np.ndarray, places: np.ndarray, which: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Power of two, rounded up, of the different surroundings that each distinct
    anchor has in a block."""
    many = counts.astype(np.int64).copy()
    some = np.flatnonzero((counts >= OFTEN)[which])
    if len(some):
        _, left, right = _bounds(places[some], sizes)
        first = _equal_rows(_surrounding_rows(_around(data, places[some], left, right), left, right, which[some]))
        own = np.bincount(which[some][first == np.arange(len(some))], minlength=len(counts))
        many = np.where(counts >= OFTEN, own, many)
    return np.ceil(np.log2(np.maximum(many, 1))).astype(np.uint8)


def shared_anchors(blocks: DataFrame, parts: int, hot_blocks: int = HOT_BLOCKS, hot_rows: int = HOT_ROWS) -> DataFrame:
    """(block, part, bits, hot): for the distinct anchor hashes that a block has in
    a part, in order, whether another block has the hash too and whether it is hot
    (packed bits; hot is empty where none is). A hash takes seven bytes: six of its
    own and one for its variety."""

    def sent(batches):
        for b in batches:
            for block, body, sizes in zip(b.column(0).to_pylist(), b.column(1), b.column(2).to_pylist()):
                data = _unpack(body.as_py(), np.uint8)
                places, which, distinct, counts, part = _distinct(data, parts)
                if not len(distinct):
                    continue
                heads = np.flatnonzero(np.append(True, np.diff(part) != 0))  # parts follow the hashes' order
                seven = np.empty((len(distinct), 7), np.uint8)
                seven[:, :6] = np.ascontiguousarray(distinct.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6])
                seven[:, 6] = _variety(data, np.array(sizes, np.int64), places, which, counts)
                raw = [seven[x:y].tobytes() for x, y in zip(heads, np.append(heads[1:], len(part)))]
                yield pa.RecordBatch.from_arrays([pa.array(part[heads], pa.int32()), pa.array([block] * len(heads), pa.int64()), pa.array(raw, pa.binary())], names=["part", "block", "hashes"])

    def judged(key, t):
        raw = t["hashes"].to_pylist()
        counts = [len(r) // 7 for r in raw]
        seven = np.frombuffer(b"".join(raw), np.uint8).reshape(-1, 7)
        six = np.zeros((len(seven), 8), np.uint8)
        six[:, :6] = seven[:, :6]
        h = six.view("<u8").reshape(-1)
        _, which, n = np.unique(h, return_inverse=True, return_counts=True)
        rows = np.bincount(which, np.exp2(seven[:, 6].astype(np.float64)))
        twice, many = (n > 1)[which], ((n > hot_blocks) | (rows > hot_rows))[which]
        ends = np.cumsum(counts)
        bits = [np.packbits(twice[e - c : e]).tobytes() for e, c in zip(ends, counts)]
        hot = [np.packbits(many[e - c : e]).tobytes() if many[e - c : e].any() else b"" for e, c in zip(ends, counts)]
        return pa.table({"block": t["block"], "part": t["part"], "bits": pa.array(bits, pa.binary()), "hot": pa.array(hot, pa.binary())})

    return blocks.select("block", "body", "sizes").mapInArrow(sent, "part int, block long, hashes binary").groupBy("part").applyInArrow(judged, "block long, part int, bits binary, hot binary")


def _around(data: np.ndarray, places: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Bytes of each anchor: LEFT before it, backwards, then LENGTH from it on; 0
    beyond its document."""
    out = np.zeros((len(places), LEFT + LENGTH), np.uint8)
    for at in range(0, len(places), 1 << 14):
        p = places[at : at + (1 << 14), None]
        back, on = np.arange(1, LEFT + 1), np.arange(LENGTH)
        own = out[at : at + (1 << 14)]
        own[:, :LEFT] = np.where(back <= left[at : at + (1 << 14), None], data[np.maximum(p - back, 0)], 0)
        own[:, LEFT:] = np.where(on < right[at : at + (1 << 14), None], data[np.minimum(p + on, len(data) - 1)], 0)
    return out


def _equal_rows(rows: np.ndarray) -> np.ndarray:
    """For each row the index of the first row equal to it."""
    if not len(rows):
        return np.zeros(0, np.int64)
    flat = np.ascontiguousarray(rows).view(f"V{rows.shape[1]}").reshape(-1)
    _, first, which = np.unique(flat, return_index=True, return_inverse=True)
    return first[which]


def _surrounding_rows(around: np.ndarray, left: np.ndarray, right: np.ndarray, *more: np.ndarray) -> np.ndarray:
    """Rows that are equal where surroundings are: their bytes, where the document
    ends on both sides, and further numbers."""
    sides = [left.astype(np.uint8)[:, None], right.astype(np.uint8)[:, None]]
    return np.concatenate([around, *sides, *[np.ascontiguousarray(m.astype(np.int64)).view(np.uint8).reshape(len(around), 8) for m in more]], axis=1)


_PLACE_VALUES = np.random.default_rng(7).integers(0, 1 << 63, LENGTH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def window_hashes(data: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Hashes of the windows at ``starts``, to deal them by."""
    out = np.zeros(len(starts), np.uint64)
    for at in range(0, len(starts), 1 << 14):
        rows = data[starts[at : at + (1 << 14), None] + np.arange(LENGTH)].astype(np.uint64) + np.uint64(1)
        h = (rows * _PLACE_VALUES).sum(axis=1, dtype=np.uint64)
        h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
        out[at : at + (1 << 14)] = h ^ (h >> np.uint64(32))
    return out


def _equal_windows(data: np.ndarray, starts: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """For each window the index of the first one equal to it, by the bytes of all
    windows that share a hash. ``starts`` rise."""
    out = np.arange(len(starts))
    order = np.argsort(hashes, kind="stable")
    tied = np.zeros(len(order), bool)
    same = hashes[order[1:]] == hashes[order[:-1]]
    tied[1:] |= same
    tied[:-1] |= same
    places = order[tied]
    # a bounded number of windows at a time, whole groups of one hash each
    heads = np.flatnonzero(np.append(True, hashes[places[1:]] != hashes[places[:-1]])) if len(places) else np.zeros(0, np.int64)
    at = 0
    while at < len(heads):
        stop = max(at + 1, int(np.searchsorted(heads, heads[at] + (1 << 16))))
        own = np.sort(places[heads[at] : heads[stop] if stop < len(heads) else len(places)])
        out[own] = own[_equal_rows(data[starts[own][:, None] + np.arange(LENGTH)])]
        at = stop
    return out


def _first_of_equals(rows: np.ndarray, *age: np.ndarray) -> np.ndarray:
    """Mask of the rows that hold their bytes first, by the ages given (the last one
    counts most): equal rows stand side by side once sorted."""
    by_age = np.lexsort(age)
    order = deep_shallow_sort(rows[by_age])  # equal rows stay in order of age
    new = neighbour_lcp(rows[by_age], order) < rows.shape[1]
    out = np.zeros(len(rows), bool)
    out[by_age[order[new]]] = True
    return out


SURROUNDINGS = "part int, block long, around binary, left binary, right binary, place binary, doc binary, start binary, stop binary"


def surroundings(blocks: DataFrame, shared: DataFrame, parts: int) -> DataFrame:
    """The bytes around anchors seen twice (part below ``parts``), the windows of hot
    anchors (part from ``parts`` on), and the marks (start, stop in the block) settled
    within a block, which pass through some part on their way."""
    none = b""

    def hot_windows(number, data, places, left, right, id_of, ends, parts):
        """Rows of a block for the windows of its hot anchors."""
        if not len(places):
            return []
        low = np.maximum(LENGTH - right, 0)
        n = left - low + 1
        starts = np.unique(np.repeat(places - left, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
        hashes = window_hashes(data, starts)
        first = _equal_windows(data, starts, hashes) == np.arange(len(starts))
        out = [(number % parts, number, none, none, none, none, none, _pack(starts[~first]), _pack(starts[~first] + LENGTH))]
        starts, hashes = starts[first], hashes[first]
        to = parts + _part_of(hashes, parts)
        order = np.argsort(to, kind="stable")
        heads = np.flatnonzero(np.append(True, np.diff(to[order]) != 0))
        doc = id_of[np.searchsorted(ends, starts, "right")]
        for a, b in zip(heads, np.append(heads[1:], len(order))):
            s = order[a:b]
            out.append((int(to[s[0]]), number, _pack(data[starts[s][:, None] + np.arange(LENGTH)]), none, none, _pack(starts[s]), _pack(doc[s]), none, none))
        return out

    def sent(key, block, bits):
        rows = []
        if block.num_rows:
            number = block["block"][0].as_py()
            data = _unpack(block["body"][0].as_py(), np.uint8)
            sizes, ids = np.array(block["sizes"][0].as_py(), np.int64), block["ids"][0].as_py()
            ends = np.cumsum(sizes)
            places, which, distinct, counts, part = _distinct(data, parts)
            twice, many = counts > 1, np.zeros(len(counts), bool)
            heads = np.flatnonzero(np.append(True, np.diff(part) != 0)) if len(part) else np.zeros(0, np.int64)
            span = {int(part[a]): (a, b) for a, b in zip(heads, np.append(heads[1:], len(part)))}
            for p, raw, hot in zip(bits["part"].to_pylist(), bits["bits"].to_pylist(), bits["hot"].to_pylist()):
                a, b = span[p]
                twice[a:b] |= np.unpackbits(np.frombuffer(raw, np.uint8), count=b - a).astype(bool)
                if hot:
                    many[a:b] = np.unpackbits(np.frombuffer(hot, np.uint8), count=b - a).astype(bool)
            of_place, hot = part[which], many[which]
            keep = twice[which]
            places, of_place, hot = places[keep], of_place[keep], hot[keep]
            doc, left, right = _bounds(places, sizes)
            able = left + right >= LENGTH
            id_of = np.array([_NO_ID if i is None else i for i in ids], np.int64)
            rows += hot_windows(number, data, places[able & hot], left[able & hot], right[able & hot], id_of, ends, parts)
            able &= ~hot
            places, of_place, doc, left, right = places[able], of_place[able], doc[able], left[able], right[able]
            around = _around(data, places, left, right)
            first = _equal_rows(_surrounding_rows(around, left, right))
            again = first != np.arange(len(first))
            rows.append((number % parts, number, none, none, none, none, none, _pack((places - left)[again].astype(np.int64)), _pack((places + right)[again].astype(np.int64))))
            stays = np.flatnonzero(~again)
            stays = stays[np.argsort(of_place[stays], kind="stable")]
            of = of_place[stays]
            heads = np.flatnonzero(np.append(True, np.diff(of) != 0)) if len(of) else np.zeros(0, np.int64)
            for a, b in zip(heads, np.append(heads[1:], len(of))):
                s = stays[a:b]
                rows.append((int(of[a]), number, _pack(around[s]), _pack(left[s].astype(np.uint8)), _pack(right[s].astype(np.uint8)), _pack(places[s].astype(np.int64)), _pack(id_of[doc[s]]), none, none))
        names = ["part", "block", "around", "left", "right", "place", "doc", "start", "stop"]
        kinds = [pa.int32(), pa.int64(), *[pa.binary()] * 7]
        return pa.table({n: pa.array([r[k] for r in rows], t) for k, (n, t) in enumerate(zip(names, kinds))})

    return blocks.groupBy("block").cogroup(shared.groupBy("block")).applyInArrow(sent, SURROUNDINGS)


def repeated_windows(around: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For rows in order of age: the furthest left and the furthest right byte, as
    lengths from the anchor, of windows that an older row holds too; -1, -1 where
    there is none."""
    n = len(around)
    far_left, far_right = np.full(n, -1, np.int64), np.full(n, -1, np.int64)
    sides = []
    for rows in (around[:, :LEFT], around[:, LEFT:]):
        order = deep_shallow_sort(rows)
        lcp = neighbour_lcp(rows, order)
        sides.append((order, lcp))
    classes = np.zeros((2, n), np.int64)
    for j in range(LEFT + 1):
        for side, depth in ((0, j), (1, LENGTH - j)):
            order, lcp = sides[side]
            classes[side, order] = np.cumsum(lcp < depth)
        some = np.flatnonzero((left >= j) & (right >= LENGTH - j))
        if len(some) < 2:
            continue
        key = classes[1, some] * (n + 1) + classes[0, some]
        order = np.argsort(key, kind="stable")
        same = key[order[1:]] == key[order[:-1]]
        younger = some[order[1:][same]]
        far_left[younger] = np.maximum(far_left[younger], j)
        far_right[younger] = np.maximum(far_right[younger], LENGTH - j)
    return far_left, far_right


def settle(found: DataFrame, parts: int) -> DataFrame:
    """(block, start, stop) marks, packed, from the surroundings of each part."""

    def marks(block, start, stop):
        order = np.argsort(block, kind="stable")
        of = block[order]
        heads = np.flatnonzero(np.append(True, np.diff(of) != 0)) if len(of) else np.zeros(0, np.int64)
        tails = np.append(heads[1:], len(of))
        return pa.table({
            "block": pa.array(of[heads], pa.int64()),
            "start": pa.array([_pack(start[order[a:b]]) for a, b in zip(heads, tails)], pa.binary()),
            "stop": pa.array([_pack(stop[order[a:b]]) for a, b in zip(heads, tails)], pa.binary()),
        })

    def judged(key, t):
        settled = pa.compute.greater(pa.compute.binary_length(t["start"]), 0)
        passed = t.filter(settled).select(["block", "start", "stop"])
        t = t.filter(pa.compute.invert(settled))
        return pa.concat_tables([passed, own_marks(key, t)]) if t.num_rows else passed

    def own_marks(key, t):
        blocks = t["block"].to_pylist()
        get = lambda name, kind: [_unpack(x, kind) for x in t[name].to_pylist()]
        place = get("place", np.int64)
        counts = [len(p) for p in place]
        block = np.repeat(np.array(blocks, np.int64), counts)
        place, doc = np.concatenate(place), np.concatenate(get("doc", np.int64))
        if key[0].as_py() >= parts:
            gone = ~_first_of_equals(np.concatenate(get("around", np.uint8)).reshape(-1, LENGTH), place, block, doc)
            return marks(block[gone], place[gone], place[gone] + LENGTH)
        left, right = np.concatenate(get("left", np.uint8)).astype(np.int64), np.concatenate(get("right", np.uint8)).astype(np.int64)
        around = np.concatenate(get("around", np.uint8)).reshape(-1, LEFT + LENGTH)
        age = np.lexsort((place, block, doc))
        block, place, left, right, around = block[age], place[age], left[age], right[age], around[age]
        first = _equal_rows(_surrounding_rows(around, left, right))
        own = np.flatnonzero(first == np.arange(len(first)))
        start, stop = place - left, place + right
        gone = first != np.arange(len(first))
        far_left, far_right = repeated_windows(around[own], left[own], right[own])
        start[own], stop[own] = place[own] - far_left, place[own] + far_right
        gone[own] = far_left >= 0
        return marks(block[gone], start[gone], stop[gone])

    return found.groupBy("part").applyInArrow(judged, "block long, start binary, stop binary")


def repeated_spans(docs: DataFrame, text_col="text", id_col="doc_id", block_bytes: int = BLOCK_BYTES, part_bytes: int = PART_BYTES, hot_blocks: int = HOT_BLOCKS, hot_rows: int = HOT_ROWS) -> DataFrame:
    """One row per document: doc_id, n_bytes, the removed byte spans (array of
    start, stop), and the kept bytes."""
    blocks = pack_blocks(docs, text_col, id_col, block_bytes)
    total = blocks.agg(F.sum("n_bytes")).first()[0] or 0
    parts = int(total // part_bytes) + 1
    found = surroundings(blocks, shared_anchors(blocks, parts, hot_blocks, hot_rows), parts)
    marks = settle(found, parts)

    def cut(key, block, marks):
        out = {"doc_id": [], "n_bytes": [], "spans": [], "kept": []}
        if block.num_rows:
            data = _unpack(block["body"][0].as_py(), np.uint8)
            sizes = block["sizes"][0].as_py()
            change = np.zeros(len(data) + 1, np.int32)
            for a, b in zip(marks["start"].to_pylist(), marks["stop"].to_pylist()):
                np.add.at(change, _unpack(a, np.int64), 1)
                np.add.at(change, _unpack(b, np.int64), -1)
            gone = np.cumsum(change)[:-1] > 0
            at = 0
            for i, n in zip(block["ids"][0].as_py(), sizes):
                own = gone[at : at + n]
                edges = np.flatnonzero(np.diff(np.concatenate([[0], own.view(np.int8), [0]])))
                out["doc_id"].append(i)
                out["n_bytes"].append(n)
                out["spans"].append([{"start": int(x), "stop": int(y)} for x, y in zip(edges[::2], edges[1::2])])
                out["kept"].append(data[at : at + n][~own].tobytes())
                at += n
        span = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))
        return pa.table({"doc_id": pa.array(out["doc_id"], pa.int64()), "n_bytes": pa.array(out["n_bytes"], pa.int64()), "spans": pa.array(out["spans"], span), "kept": pa.array(out["kept"], pa.binary())})

    schema = "doc_id long, n_bytes long, spans array<struct<start:long,stop:long>>, kept binary"
    return blocks.groupBy("block").cogroup(marks.groupBy("block")).applyInArrow(cut, schema)
