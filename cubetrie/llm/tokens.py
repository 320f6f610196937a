"""Exact token counts by a two-tier lookup on the map side.

Texts are cut into pre-tokens as the tokenizer does. The first tier is a compact
table of the lengths of frequent pre-tokens, broadcast to all tasks; what it lacks
is encoded once by the tokenizer's own model and remembered in a bounded cache of
the worker. No pre-token is ever shuffled. The table and the caches decide speed
only: every count is the library's.

How texts are cut is read from the tokenizer's file. Where it splits by one
expression (and then maps bytes), that expression is run here, on texts in lower
case if they are of plain Latin characters and else on what the library's own
normalizer makes of them. Expression engines may know different versions of
Unicode, so each character is held once against the library's own cutting; texts
with one that differs, and all texts of files that cut in another way, are cut by
the library. Special tokens in a text are found first, as the library does.

The table's words come from a bounded sample: the ``SAMPLE_ROWS`` rows with the
smallest hash. Defined cases: a null text counts as empty, 0 tokens; null and
repeated ids pass through; an empty table gives an empty result; a file that is not
of the ``tokenizers`` library raises its error."""

from __future__ import annotations

import json
import os
from collections import Counter

import pyarrow as pa
import pyarrow.compute  # noqa: F401
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SAMPLE_ROWS, TABLE_WORDS, CACHE_WORDS, LONGEST_CACHED = 2000, 50_000, 400_000, 48
#: Printable ASCII and Latin-1, which lower-casing and composition treat one by one.
PLAIN = regex.compile("[\t\n\r\x20-\x7e\xa1-\xff]*")


def _steps(part: dict | None, inner: str) -> list[dict]:
    if not part:
        return []
    return part[inner] if part["type"] == "Sequence" else [part]


class Cutter:
    """Cuts texts into pre-tokens as a tokenizer's file says."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        raw = json.loads(self.tokenizer.to_str())
        added = raw.get("added_tokens") or []
        #: special tokens that take their surroundings along are left to the library
        self.simple = not any(t[k] for t in added for k in ("single_word", "lstrip", "rstrip", "normalized"))
        names = sorted((t["content"] for t in added), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, names))) if names else None
        split, *rest = _steps(raw.get("pre_tokenizer"), "pretokenizers") or [{"type": ""}]
        alone = split["type"] == "Split" and split.get("invert") and split.get("behavior") == "Removed" and "Regex" in split["pattern"]
        maps = all(r["type"] == "ByteLevel" and not r["use_regex"] and not r["add_prefix_space"] for r in rest)
        self.find = regex.compile(split["pattern"]["Regex"]).findall if alone and maps else None
        kinds = [s["type"] for s in _steps(raw.get("normalizer"), "normalizers")]
        white = [s for s in _steps(raw.get("normalizer"), "normalizers") if s["type"] == "Replace"]
        spaces = all(s["pattern"] == {"Regex": r"\s+"} and s["content"] == " " for s in white)
        # white space is cut away by the expression, so one kind is as good as another
        self.lowers = self.find is not None and "Lowercase" in kinds and set(kinds) <= {"NFC", "Replace", "Lowercase"} and spaces and r"\s" in split["pattern"]["Regex"]
        self.known: set[str] = set()
        self.differing: set[str] = set()

    def _agrees(self, text: str) -> bool:
        """Does the expression cut every character of ``text`` as the library does?"""
        for c in set(text) - self.known:
            self.known.add(c)
            tried = f"a{c}1{c}.{c}a"
            if [p for p, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(tried)] != [q for p in self.find(tried) for q, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(p)]:
                self.differing.add(c)
        return not (self.differing and self.differing & set(text))

    def _part(self, text: str) -> list[str]:
        if self.lowers and PLAIN.fullmatch(text):
            return self.find(text.lower())
        if self.tokenizer.normalizer is not None:
            text = self.tokenizer.normalizer.normalize_str(text)
        if self.find is not None and self._agrees(text):
            return self.find(text)
        return [text]

    def pieces(self, text: str) -> tuple[list[str], int]:
        """Pre-tokens of a text, and how many special tokens stand between them."""
        if self.special is None or not self.special.search(text):
            return self._part(text), 0
        parts = self.special.split(text)
        return [p for t in parts for p in self._part(t)], len(parts) - 1

    def length(self, piece: str) -> int:
        """Tokens of a pre-token (or of a normalized text that the library cuts)."""
        cut = self.tokenizer.pre_tokenizer
        inner = [p for p, _ in cut.pre_tokenize_str(piece)] if cut is not None else [piece]
        return sum(len(self.tokenizer.model.tokenize(p)) for p in inner if p)

    def whole(self, text: str) -> int:
        return len(self.tokenizer.encode(text, add_special_tokens=False).ids)


class Counters:
    """One per worker: the tokenizer, the broadcast table and the cache."""

    def __init__(self, path: str, table: dict[str, int]):
        self.cutter, self.table, self.cache = Cutter(path), table, {}
        #: pre-tokens found in the table, in the cache, and encoded
        self.served = [0, 0, 0]

    def count(self, text: str) -> int:
        if not text:
            return 0
        if not self.cutter.simple:
            return self.cutter.whole(text)
        words, special = self.cutter.pieces(text)
        found = list(map(self.table.get, words))
        missed = [w for w, n in zip(words, found) if n is None] if None in found else []
        total = special + (sum(found) if not missed else sum(n for n in found if n is not None))
        self.served[0] += len(words) - len(missed)
        for w in missed:
            n = self.cache.get(w)
            if n is None:
                n = self.cutter.length(w)
                self.served[2] += 1
                if len(w) <= LONGEST_CACHED:
                    if len(self.cache) >= CACHE_WORDS:
                        self.cache.clear()
                    self.cache[w] = n
            else:
                self.served[1] += 1
            total += n
        return total


_workers: dict[str, Counters] = {}


def counters(path: str, table) -> Counters:
    key = f"{path}|{table.id if hasattr(table, 'id') else 0}"
    if key not in _workers:
        _workers.clear()
        _workers[key] = Counters(path, table.value if hasattr(table, "value") else table)
    return _workers[key]


def frequent_lengths(docs: DataFrame, path: str, text_col="text", id_col="doc_id") -> dict[str, int]:
    """Lengths of the most frequent pre-tokens of the sample, counted in a task;
    at most ``TABLE_WORDS`` short words come to the driver."""

    def most(batches):
        seen, cutter = Counter(), Cutter(path)
        for b in batches:
            for t in b.column(0).to_pylist():
                if t and cutter.simple:
                    seen.update(w for w in cutter.pieces(t)[0] if len(w) <= LONGEST_CACHED)
        words = [w for w, _ in seen.most_common(TABLE_WORDS)]
        yield pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array([cutter.length(w) for w in words], pa.int32())], names=["w", "n"])

    # ids alone give the bound on the hash, so that few texts travel to the one task
    h = F.xxhash64(id_col)
    bound = docs.select(h.alias("h")).orderBy("h").limit(SAMPLE_ROWS).agg(F.max("h")).first()[0]
    sample = docs.where(h <= F.lit(bound)).select(F.col(text_col).alias("text")).limit(SAMPLE_ROWS)
    return {r.w: r.n for r in sample.mapInArrow(most, "w string, n int").collect()}


def token_counts(docs: DataFrame, path: str, text_col="text", id_col="doc_id") -> DataFrame:
    """(doc_id, n_bytes, n_tokens) of every text."""
    table = docs.sparkSession.sparkContext.broadcast(frequent_lengths(docs, path, text_col, id_col))

    def counted(batches):
        own = counters(path, table)
        for b in batches:
            texts = b.column(1)
            sizes = pa.compute.fill_null(pa.compute.binary_length(texts), 0).cast(pa.int64())
            n = [own.count(t.as_py() or "") for t in texts]
            yield pa.RecordBatch.from_arrays([b.column(0), sizes, pa.array(n, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    kind = dict(docs.dtypes)[id_col]
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(counted, f"doc_id {kind}, n_bytes long, n_tokens long")
