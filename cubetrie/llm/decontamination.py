"""Benchmark decontamination with training suffix arrays.

Every slice of the training documents (a few megabytes, a shard of its own) gets
an array of its word suffixes in order, words compared by a 16-bit code and
suffixes to a window's depth. Every test suffix, cut to its window of ten words, is
found by binary search in the array of every shard; the full 64-bit hashes of all
words verify each hit. Hits of one item that follow each other in the document and
in the item alike make up the longest verbatim matches, with their places in both.

A document is never shuffled and its words never leave the task. The test side is
a word hash and two places for each word, sorted once on the driver and broadcast in
blocks of at most ``BLOCK_BYTES`` of benchmark text, which takes some four times
that. A larger benchmark takes a pass over the documents for each block; results are
written after each pass and its block is released.

Words: maximal runs of letters and digits after lower-casing A-Z, every byte of
128 and above counting as a letter. An item of fewer words than a window is one
window. Defined cases: null and empty texts have no words, items without words
match nothing; a null item id is the empty string, and repeated item ids count
once; repeated documents are judged each; an empty benchmark hits nothing; other
columns are ignored or passed through."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.llm.common import flat_bytes, materialize, slices, text_or_empty

WINDOW = 10
SLICE_BYTES = 4 << 20
BLOCK_BYTES = 16 << 20
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_WORD = np.zeros(256, bool)
_IS_WORD[48:58] = _IS_WORD[97:123] = _IS_WORD[128:] = True
#: Random odd multipliers by place in the word; longer words take another hash.
_PLACES = 4096
_MULTIPLIER = np.random.default_rng(20240607).integers(0, 1 << 63, _PLACES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


@dataclass
class Words:
    """Words of texts laid end to end: ``hashes`` and ``doc`` of each word."""

    hashes: np.ndarray
    doc: np.ndarray
    n_docs: int

    def per_doc(self) -> np.ndarray:
        return np.bincount(self.doc, minlength=self.n_docs)


def words_of(data: np.ndarray, offsets: np.ndarray) -> Words:
    n = len(offsets) - 1
    low = _LOWER[data]
    is_word = _IS_WORD[low]
    edge = np.zeros(len(low) + 1, bool)
    edge[1:-1] = is_word[1:] != is_word[:-1]
    edge[offsets] = True
    cuts = np.flatnonzero(edge)
    if len(low) == 0:
        return Words(np.zeros(0, np.uint64), np.zeros(0, np.int64), n)
    starts, stops = cuts[:-1], cuts[1:]
    keep = is_word[starts]
    starts, stops = starts[keep], stops[keep]
    lengths = stops - starts
    if not len(starts):
        return Words(np.zeros(0, np.uint64), np.zeros(0, np.int64), n)
    letters = low[is_word].astype(np.uint64) + np.uint64(1)
    first = np.cumsum(lengths) - lengths
    place = np.arange(len(letters)) - np.repeat(first, lengths)
    sums = np.add.reduceat(letters * _MULTIPLIER[place % _PLACES], first)
    hashes = _mixed(sums + lengths.astype(np.uint64))
    for k in np.flatnonzero(lengths > _PLACES):
        hashes[k] = xxhash.xxh64_intdigest(low[starts[k] : stops[k]].tobytes())
    hashes[hashes < np.uint64(1 << 48)] |= np.uint64(1 << 48)  # code 0 is kept for ends of documents
    return Words(hashes, np.searchsorted(offsets, starts, "right") - 1, n)


def _packed(codes: np.ndarray) -> np.ndarray:
    """Rows of 16-bit codes, four of them to a number."""
    return np.bitwise_or.reduce(codes.reshape(len(codes), -1, 4) << np.array([48, 32, 16, 0], np.uint64), axis=2)


class SuffixArray:
    """Suffixes of the words of one shard, in order to a depth of ``4 * parts``."""

    def __init__(self, words: Words, parts: int):
        n = len(words.hashes)
        self.at = np.arange(n) + words.doc  # one place more after each document
        self.full = np.zeros(n + words.n_docs + 4 * parts + 4, np.uint64)
        self.full[self.at] = words.hashes
        self.word = np.zeros(len(self.full), np.int64)
        self.word[self.at] = np.arange(n)
        code = self.full >> np.uint64(48)
        four = (code[:-3] << np.uint64(48)) | (code[1:-2] << np.uint64(32)) | (code[2:-1] << np.uint64(16)) | code[3:]
        order = self.at[np.argsort(four[self.at])]
        first = four[order]
        tied = np.zeros(n, bool)
        if n:
            same = first[1:] == first[:-1]
            tied[1:] |= same
            tied[:-1] |= same
        if tied.any():
            some = order[tied]
            order[tied] = some[np.lexsort((some, *[four[some + 4 * p] for p in reversed(range(parts))]))]
        self.order, self.keys = order, [first, *[four[order + 4 * p] for p in range(1, parts)]]

    def ranges(self, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bounds in the array of all suffixes between the rows of ``low`` and
        ``high``, arrays of (windows, parts)."""
        begin = np.searchsorted(self.keys[0], low[:, 0], "left")
        end = np.searchsorted(self.keys[0], high[:, 0], "right")
        for part in range(1, len(self.keys)):
            # beyond the window's words low and high span all codes: nothing to narrow
            narrow = (begin < end) & (low[:, part] > 0)
            for k in np.flatnonzero(narrow):
                own = self.keys[part][begin[k] : end[k]]
                begin[k], end[k] = begin[k] + np.searchsorted(own, low[k, part], "left"), begin[k] + np.searchsorted(own, high[k, part], "right")
        return begin, end


@dataclass
class Windows:
    """The windows of a block of benchmark items. ``words`` are the items' word
    hashes end to end, ``window`` zeros after each item; a window is the place where
    it starts. Places of equal windows are a group of ``places``."""

    words: np.ndarray
    window: int
    places: np.ndarray  # starts of all windows, equal ones side by side
    group: np.ndarray  # CSR: where each distinct window's places begin, and the end
    item: np.ndarray  # the item of each place of ``words``
    start: np.ndarray  # the first place of each item
    item_ids: list[str]

    def __len__(self) -> int:
        return len(self.group) - 1

    @property
    def parts(self) -> int:
        return -(-self.window // 4)

    def rows(self, which: np.ndarray) -> np.ndarray:
        """Word hashes of distinct windows, 0 beyond the end of an item."""
        return self.words[self.places[self.group[which]][:, None] + np.arange(self.window)]

    def bounds(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rows = self.rows(which)
        codes = np.zeros((len(rows), 4 * self.parts), np.uint64)
        codes[:, : self.window] = rows >> np.uint64(48)
        beyond = np.ones(codes.shape, bool)
        beyond[:, : self.window] = rows == 0
        return _packed(codes), _packed(np.where(beyond, np.uint64(0xFFFF), codes))


def windows_of(item_ids: list[str], texts: list[str], window: int = WINDOW) -> Windows:
    data, offsets = flat_bytes(pa.array(texts, pa.string()))
    found = words_of(data, offsets)
    counts = found.per_doc() if len(texts) else np.zeros(0, np.int64)
    n_items = len(counts)
    start = np.cumsum(counts + window) - (counts + window)
    words = np.zeros(int((counts + window).sum()) + window, np.uint64)
    words[np.arange(len(found.hashes)) + found.doc * window] = found.hashes
    item = np.repeat(np.arange(n_items, dtype=np.int32), counts + window)
    n_windows = np.where(counts > 0, np.maximum(1, counts - window + 1), 0)
    places = np.repeat(start, n_windows) + np.arange(n_windows.sum()) - np.repeat(np.cumsum(n_windows) - n_windows, n_windows)
    # equal windows side by side: order by one word after the other, last first
    order = np.lexsort([words[places + k] for k in reversed(range(window))]) if len(places) else np.zeros(0, np.int64)
    places = places[order]
    new = np.ones(len(places), bool)
    for at in range(1, len(places), 1 << 18):
        here = places[at - 1 : at + (1 << 18)]
        rows = words[here[:, None] + np.arange(window)]
        new[at : at + len(here) - 1] = (rows[1:] != rows[:-1]).any(axis=1)
    return Windows(words, window, places, np.append(np.flatnonzero(new), len(places)), item, start, item_ids)


@dataclass
class Matches:
    mask: np.ndarray  # words hit
    items: list[np.ndarray]  # items found in each document
    #: (document, item, start in the document, start in the item, length in words):
    #: the longest match of each document and item, the first of equals
    longest: list[tuple[int, int, int, int, int]]


def find_matches(words: Words, tests: Windows, places_too: bool = True) -> Matches:
    """For the documents of one shard: words hit, items found and, unless only the
    words are asked for, the longest match of each document and item."""
    n = len(words.hashes)
    none = np.zeros(0, np.int64)
    found = Matches(np.zeros(n, bool), [none] * words.n_docs, [])
    if not n or not len(tests):
        return found
    suffixes = SuffixArray(words, tests.parts)
    at_parts, of_parts = [], []
    for lo in range(0, len(tests), 1 << 18):
        which = np.arange(lo, min(len(tests), lo + (1 << 18)))
        begin, end = suffixes.ranges(*tests.bounds(which))
        some = np.flatnonzero(begin < end)
        runs = end[some] - begin[some]
        of = np.repeat(which[some], runs)
        place = suffixes.order[np.repeat(begin[some] - (np.cumsum(runs) - runs), runs) + np.arange(runs.sum())]
        true = np.ones(len(place), bool)
        for k in range(tests.window):
            word = tests.words[tests.places[tests.group[of]] + k]
            true &= (suffixes.full[place + k] == word) | (word == 0)
        at_parts.append(suffixes.word[place[true]])
        of_parts.append(of[true])
    at, of = np.concatenate(at_parts), np.concatenate(of_parts)
    if not len(at):
        return found
    length = (tests.rows(of) > 0).sum(axis=1) if len(at) < 1 << 16 else np.concatenate([(tests.rows(of[k : k + (1 << 16)]) > 0).sum(axis=1) for k in range(0, len(of), 1 << 16)])
    hit = np.zeros(n + 1, np.int64)
    np.add.at(hit, at, 1)
    np.add.at(hit, at + length, -1)
    found.mask = np.cumsum(hit)[:n] > 0
    if not places_too:
        return found
    doc = words.doc[at]
    order = np.lexsort((at, doc))
    heads = np.flatnonzero(np.append(True, np.diff(doc[order]) > 0))
    for a, b in zip(heads, np.append(heads[1:], len(order))):
        own = order[a:b]
        best = _longest(tests, at[own], of[own], length[own])
        d = int(doc[own[0]])
        found.items[d] = np.array(sorted(best), np.int64)
        found.longest += [(d, i, p, q, m) for i, (m, p, q) in sorted(best.items())]
    return found


def _longest(tests: Windows, at: np.ndarray, of: np.ndarray, length: np.ndarray) -> dict[int, tuple[int, int, int]]:
    """{item: (length, place in the document's shard, place in the item)} of one
    document. Places are walked from the last: a window at p and q goes on one word
    longer where one matched at p + 1 and q + 1, so repeated windows cost their
    places and not their runs."""
    best: dict[int, tuple[int, int, int]] = {}
    after_at, after, reach = -2, np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.argsort(at, kind="stable")
    heads = np.flatnonzero(np.append(True, np.diff(at[order]) > 0))
    for a, b in reversed(list(zip(heads, np.append(heads[1:], len(order))))):
        p = int(at[order[a]])
        groups = [tests.places[tests.group[of[k]] : tests.group[of[k] + 1]] for k in order[a:b]]
        q = np.concatenate(groups)
        own = np.repeat(length[order[a:b]], [len(g) for g in groups])
        by = np.argsort(q, kind="stable")
        q, own = q[by], own[by]
        if after_at == p + 1 and len(after):
            where = np.minimum(np.searchsorted(after, q + 1), len(after) - 1)
            own = np.where(after[where] == q + 1, np.maximum(own, reach[where] + 1), own)
        after_at, after, reach = p, q, own
        items = tests.item[q]
        top = np.lexsort((q, -own, items))
        first = np.append(True, np.diff(items[top]) > 0) if len(top) else np.zeros(0, bool)
        for k in top[first]:
            i = int(items[k])
            if i not in best or own[k] >= best[i][0]:
                best[i] = int(own[k]), p, int(q[k] - tests.start[i])
    return best


def _spans(mask: np.ndarray) -> list[dict]:
    edges = np.flatnonzero(np.diff(np.concatenate([[0], mask.astype(np.int8), [0]])))
    return [{"start": int(a), "stop": int(b)} for a, b in zip(edges[::2], edges[1::2])]


def benchmark_blocks(bench: DataFrame, text_col="text", id_col="item_id", window: int = WINDOW):
    """(number of blocks, windows) of the benchmark, block by block; one block, and
    its ``BLOCK_BYTES`` of text, is on the driver at a time."""
    rows = bench.select(F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("i"), text_or_empty(text_col).alias("t"))
    total = rows.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    n = int(total // BLOCK_BYTES) + 1
    for k in range(n):
        own = rows if n == 1 else rows.where(F.pmod(F.xxhash64("i", "t"), F.lit(n)) == k)
        got = own.collect()
        yield n, windows_of([r.i for r in got], [r.t for r in got], window)


MATCH = "array<struct<item:string,start:int,item_start:int,length:int>>"
RESULT = f"n_words long, spans array<struct<start:int,stop:int>>, matches {MATCH}"
_SPAN = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
_MATCH = pa.list_(pa.struct([("item", pa.string()), ("start", pa.int32()), ("item_start", pa.int32()), ("length", pa.int32())]))


def contamination(docs: DataFrame, bench: DataFrame, text_col="text", id_col="doc_id", window: int = WINDOW) -> DataFrame:
    """One row per document: doc_id, n_words, spans of hit words, and for each item
    found its longest verbatim match (the item's id as a string, the match's first
    word in the document and in the item, its length in words), items in order."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = rows.dtypes[0][1]
    blocks = benchmark_blocks(bench, window=window)
    for nth, (n, tests) in enumerate(blocks):
        shared = docs.sparkSession.sparkContext.broadcast(tests)
        rows = rows.mapInArrow(_pass(shared), f"doc_id {kind}, text string, {RESULT}")
        if nth + 1 < n:  # the next block's pass starts from files, and this block goes
            rows = materialize(rows, "matches")
            shared.unpersist()
    return rows.drop("text").withColumn("items", F.transform("matches", lambda m: m["item"]))


def _pass(shared):
    def searched(batches):
        tests = shared.value
        for whole in batches:
            for b in slices(whole, "text", SLICE_BYTES):
                words = words_of(*flat_bytes(b.column(1)))
                found = find_matches(words, tests)
                counts = words.per_doc()
                first = np.cumsum(counts) - counts
                earlier = [b.column(i).to_pylist() for i in (3, 4)] if b.num_columns > 2 else [[[]] * b.num_rows] * 2
                best = [{m["item"]: m for m in e} for e in earlier[1]]  # by item: blocks share no item but by its id
                for d, i, p, q, length in found.longest:
                    name = tests.item_ids[i]
                    if name not in best[d] or best[d][name]["length"] < length:
                        best[d][name] = {"item": name, "start": p - int(first[d]), "item_start": q, "length": length}
                spans = []
                some = set(words.doc[found.mask].tolist())
                for d in range(b.num_rows):
                    if d not in some:
                        spans.append(earlier[0][d])
                        continue
                    own = found.mask[first[d] : first[d] + counts[d]].copy()
                    for s in earlier[0][d]:
                        own[s["start"] : s["stop"]] = True
                    spans.append(_spans(own))
                matches = [[m[name] for name in sorted(m)] for m in best]
                yield pa.RecordBatch.from_arrays(
                    [b.column(0), b.column(1), pa.array(counts, pa.int64()), pa.array(spans, _SPAN), pa.array(matches, _MATCH)],
                    names=["doc_id", "text", "n_words", "spans", "matches"],
                )

    return searched


def drop_contaminated(docs: DataFrame, bench: DataFrame, text_col="text", window: int = WINDOW) -> DataFrame:
    """The rows of ``docs``, with all their columns, of which no word is hit."""
    for nth, (n, tests) in enumerate(benchmark_blocks(bench, window=window)):
        shared = docs.sparkSession.sparkContext.broadcast(tests)

        def clean(batches, shared=shared):
            tests = shared.value
            for whole in batches:
                for b in slices(whole, text_col, SLICE_BYTES):
                    words = words_of(*flat_bytes(b.column(b.schema.get_field_index(text_col))))
                    keep = np.ones(b.num_rows, bool)
                    keep[words.doc[find_matches(words, tests, False).mask]] = False
                    yield b.filter(pa.array(keep))

        docs = docs.mapInArrow(clean, docs.schema)
        if nth + 1 < n:
            docs = materialize(docs, "clean")
            shared.unpersist()
    return docs
