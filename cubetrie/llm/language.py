"""Language identification by compression.

Each language has a raw-content zstandard dictionary made of its own texts. A text
is put in lower case, runs of anything but letters and the marks that belong to
them become one space, and it is cut into pieces of a few kilobytes; each piece is
compressed with every dictionary, and the language whose dictionary gives the
smallest total wins. When the best two totals differ by less than a margin, the
decision is rejected: ``lang`` is then ``und`` while ``best`` still names the winner.

Dictionaries come from a bounded sample (``SAMPLE_ROWS`` texts of each language
with the smallest hash, of each ``SNIPPET_BYTES`` about its middle, ``DICT_BYTES``
in all); texts to classify are used whole. Dictionaries are handed to the tasks in
blocks of ``BLOCK_LANGUAGES``, so that any number of languages can be learned: a
task keeps the least sizes of a text from block to block.

Defined cases: a null text, or one without a letter, is ``und`` with score 0;
rows with null text or language are not learned from; an empty table, or one
without labelled rows, gives ``und``; equal sizes go to the language whose name
sorts first; other columns are ignored."""

from __future__ import annotations

import math

import pyarrow as pa
import pyarrow.compute  # noqa: F401
import regex
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.llm.common import materialize

SAMPLE_ROWS, DICT_BYTES, SNIPPET_BYTES, BLOCK_LANGUAGES = 64, 64 << 10, 4096, 256
PIECE_BYTES, LEVEL, MARGIN = 2048, 9, 0.01
#: Bytes saved on the runner-up that make the winner e times likelier.
SCALE = 6.0
_GAPS = regex.compile(r"[^\p{L}\p{M}]+")
_ASCII_GAPS = regex.compile(r"[^a-z]+")


def letters(text: str) -> str:
    low = text.lower()
    return (_ASCII_GAPS if low.isascii() else _GAPS).sub(" ", low)


def dictionaries(rows: DataFrame, text_col="text", lang_col="lang", id_col="doc_id") -> DataFrame:
    """Written table (block, lang, content): the dictionary of each language of
    ``rows``, snippets of its sampled texts, each from the text's middle, which
    holds less boilerplate."""
    pick = Window.partitionBy("lang").orderBy("h", "text")
    sample = (
        rows.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull() & (F.length(text_col) > 0))
        .select(F.col(lang_col).alias("lang"), F.xxhash64(id_col).alias("h"), F.expr(f"substring(`{text_col}`, greatest(1, CAST(length(`{text_col}`) / 2 AS INT) - {SNIPPET_BYTES // 4}), {SNIPPET_BYTES // 2})").alias("text"))
        .withColumn("nth", F.row_number().over(pick)).where(F.col("nth") <= SAMPLE_ROWS)
    )
    joined = sample.groupBy("lang").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("nth", "text"))), lambda x: x["text"]), "\n").alias("content"))
    joined = materialize(joined, "dictionaries")
    blocks = -(-joined.count() // BLOCK_LANGUAGES) or 1
    return joined.select(F.pmod(F.xxhash64("lang"), F.lit(blocks)).cast("int").alias("block"), "lang", "content")


class Classifier:
    """Compressors of a block of languages; made once in a worker."""

    def __init__(self, dicts: dict[str, bytes]):
        self.langs = sorted(dicts)
        self.compress = []
        for lang in self.langs:
            content = letters(dicts[lang].decode("utf-8", "replace")).encode()[-DICT_BYTES:]
            d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=LEVEL)
            self.compress.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=False, write_checksum=False).compress)

    def sizes(self, text: str | None) -> list[int]:
        """Compressed bytes of a text by language; none if it has no letter."""
        if not text or not any(map(str.isalpha, text)):
            return []
        raw = letters(text).encode("utf-8", "surrogatepass")
        pieces = [raw[i : i + PIECE_BYTES] for i in range(0, len(raw), PIECE_BYTES)]
        return [sum(len(c(p)) for p in pieces) for c in self.compress]

    def judge(self, text: str | None, state: tuple | None = None) -> tuple:
        """(best, least, second, mass) over the languages of this block and of those
        that ``state`` has seen: the winner, the two least sizes, and the sum of
        exp((least - size) / SCALE)."""
        best, least, second, mass = state or (None, math.inf, math.inf, 0.0)
        for lang, size in zip(self.langs, self.sizes(text)):
            if (size, lang) < (least, best or ""):
                mass = mass * _share(size - least) + 1.0
                best, least, second = lang, size, least
            else:
                mass += _share(least - size)
                second = min(second, size)
        return best, least, second, mass


def _share(saved: float) -> float:
    return math.exp(max(-700.0, saved / SCALE)) if saved > -math.inf else 0.0


STATE = "best string, least double, second double, mass double"


def identify(docs: DataFrame, dicts: DataFrame, text_col="text", id_col="doc_id", keep: dict[str, Column] | None = None) -> DataFrame:
    """(doc_id, *keep, lang, best, score) for every whole text of ``docs``; ``keep``
    names more columns to pass through."""
    keep = keep or {}
    text = "text" + "_" * sum(n.startswith("text") for n in keep)
    rows = docs.select(F.col(id_col).alias("doc_id"), *[c.alias(n) for n, c in keep.items()], F.col(text_col).alias(text))
    fixed = rows.dtypes
    spark = docs.sparkSession

    def judged(shared):
        def run(batches):
            own = Classifier(shared.value)
            for b in batches:
                at = len(fixed)
                states = zip(*[b.column(i).to_pylist() for i in range(at, at + 4)]) if b.num_columns > at else [None] * b.num_rows
                found = [own.judge(t.as_py(), s) for t, s in zip(b.column(at - 1), states)]
                cols = [pa.array([f[0] for f in found], pa.string())] + [pa.array([f[i] for f in found], pa.float64()) for i in (1, 2, 3)]
                yield pa.RecordBatch.from_arrays([*b.columns[:at], *cols], names=[*[n for n, _ in fixed], "best", "least", "second", "mass"])

        return run

    schema = ", ".join(f"`{n}` {t}" for n, t in fixed) + ", " + STATE
    blocks = [r[0] for r in dicts.select("block").distinct().orderBy("block").collect()]
    for block in blocks or [-1]:
        content = {r.lang: r.content.encode() for r in dicts.where(F.col("block") == block).collect()}
        rows = rows.mapInArrow(judged(spark.sparkContext.broadcast(content)), schema)  # the sample's bound
    none = F.col("best").isNull()
    narrow = F.col("second") - F.col("least") < MARGIN * F.col("least")
    best = F.coalesce("best", F.lit("und"))
    return rows.select(
        "doc_id", *keep, F.when(narrow, F.lit("und")).otherwise(best).alias("lang"), best.alias("best"), F.when(none, F.lit(0.0)).otherwise(1.0 / F.col("mass")).alias("score")
    )
