"""Toxicity: a linear classifier on character n-grams whose features are scaled
by naive Bayes log-count ratios.

Features are the presence of hashed n-grams of the lower-cased text. On labelled
texts the ratio r of smoothed document frequencies in toxic and clean texts is
taken for each feature; a logistic regression is then fitted on features scaled
by r. Both are linear, so a score is one sum of r*w over the n-grams of a text.

The fit uses a bounded sample: the ``MAX_TOXIC`` toxic and ``MAX_CLEAN`` clean
labelled texts with the smallest hash, and is made in a task. All features take part whose frequencies in
the two classes lie ``SEPARATION`` standard errors apart, however many they are:
the others carry noise. Texts to score are used whole.

Defined cases: a null text counts as empty and scores as the intercept alone; an
id labelled twice is toxic if any label says so; null labels and unlabelled rows
are not learned from; without rows of both classes every score is the share of
toxic labels (0 if none); other columns are ignored or passed through."""


from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.llm.common import materialize

MAX_TOXIC, MAX_CLEAN, SEPARATION, LEAST_TEXTS = 3000, 5000, 5.0, 4
FIT_TASKS = 12
ORDERS = (3, 4, 5, 6, 7)
BITS = 20
BLOCK = 1 << 18
ALPHA, PENALTY, ROUNDS = 1.0, 0.001, 300
_MULT = np.uint64(0x9E3779B97F4A7C15)


def hashed_grams(text: str):
    """Hash buckets of the n-grams of ``text``, block by block, so that a very
    long text needs little memory. Spaces at both ends mark word borders."""
    codes = np.frombuffer((" " + text.lower() + " ").encode("utf-32-le", "surrogatepass"), np.uint32)
    longest = max(ORDERS)
    for at in range(0, max(1, len(codes) - 1), BLOCK):
        part = codes[at : at + BLOCK + longest - 1].astype(np.uint64)
        h = np.zeros(len(part), np.uint64)
        for n in range(1, longest + 1):
            if len(part) < n:
                break
            h = h[: len(part) - n + 1] * _MULT + part[n - 1 :] + np.uint64(n)
            if n in ORDERS:
                yield ((h[:BLOCK] * _MULT) >> np.uint64(64 - BITS)).astype(np.int32)


def present(text: str | None, wanted: np.ndarray | None = None) -> np.ndarray:
    """Sorted distinct buckets of ``text``, of those ``wanted`` marks if given."""
    found = [np.unique(g if wanted is None else g[wanted[g]]) for g in hashed_grams(text or "")]
    return np.unique(np.concatenate(found)) if found else np.zeros(0, np.int32)


@dataclass
class Model:
    buckets: np.ndarray
    weights: np.ndarray
    bias: float

    def table(self) -> np.ndarray:
        out = np.zeros(1 << BITS, np.float32)
        out[self.buckets] = self.weights
        return out

    def score(self, texts, wanted: np.ndarray, table: np.ndarray) -> np.ndarray:
        z = np.array([self.bias + float(table[present(t, wanted)].sum(dtype=np.float64)) for t in texts])
        return 1.0 / (1.0 + np.exp(-np.clip(z, -60, 60)))


def labelled_sample(docs: DataFrame, labels: DataFrame, learn: Column, text_col="text", id_col="doc_id") -> DataFrame:
    """(text, toxic) of the sample; ``learn`` says which labelled ids may be used."""
    marks = labels.where("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).where(learn)
    least = lambda rows, n: rows.orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    picked = least(marks.where("toxic > 0"), MAX_TOXIC).unionByName(least(marks.where("toxic <= 0"), MAX_CLEAN))
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    # MAX_TOXIC + MAX_CLEAN ids at most
    return texts.join(F.broadcast(picked), "doc_id").select("text", "toxic")


def fit(sample: DataFrame) -> Model:
    """Fit on a sample of (text, toxic). Two passes: document frequencies of all
    features, then the texts' chosen features, both made on the executors."""

    def frequencies(batches):
        counts = np.zeros((2, 1 << BITS), np.int32)
        seen = np.zeros(2, np.int64)
        for b in batches:
            for t, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                counts[int(y > 0), present(t)] += 1
                seen[int(y > 0)] += 1
        some = np.flatnonzero(counts.any(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(np.append(some, -1), pa.int32()), pa.array(np.append(counts[0, some], seen[0]), pa.int64()), pa.array(np.append(counts[1, some], seen[1]), pa.int64())], names=["f", "clean", "toxic"])

    # the sample is written once and dealt evenly: it is read twice
    sample = materialize(sample, "labelled").repartition(FIT_TASKS)
    sums = sample.mapInArrow(frequencies, "f int, clean long, toxic long").groupBy("f").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    sums = materialize(sums, "frequencies")
    ends = sums.where("f = -1").first()
    n = (ends.clean, ends.toxic) if ends else (0, 0)
    if not n[0] or not n[1]:
        share = n[1] / max(1, sum(n))
        return Model(np.zeros(0, np.int32), np.zeros(0), float(np.log(max(share, 1e-9) / max(1 - share, 1e-9))))
    p, q = (F.col("toxic") + ALPHA) / (n[1] + 2 * ALPHA), (F.col("clean") + ALPHA) / (n[0] + 2 * ALPHA)
    both = (F.col("toxic") + F.col("clean") + ALPHA) / (sum(n) + 2 * ALPHA)
    # how far the frequencies lie apart, in standard errors
    apart = F.abs(p - q) / F.sqrt(both * F.greatest(1 - both, F.lit(1e-9)) * (1 / n[0] + 1 / n[1]))
    best = sums.where((F.col("f") >= 0) & (F.col("clean") + F.col("toxic") >= LEAST_TEXTS)).select("f", F.log(p / q).alias("ratio"), apart.alias("apart"))
    chosen = best.where(F.col("apart") >= SEPARATION).select("f", "ratio").toPandas().sort_values("f")  # 2**BITS rows at most
    if not len(chosen):
        return Model(np.zeros(0, np.int32), np.zeros(0), float(np.log(n[1] / n[0])))
    buckets, ratio = chosen.f.to_numpy().astype(np.int32), chosen.ratio.to_numpy()

    def chosen_features(batches):
        wanted = np.zeros(1 << BITS, bool)
        wanted[buckets] = True
        for b in batches:
            got = [np.searchsorted(buckets, present(t, wanted)).astype(np.int32).tobytes() for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(got, pa.binary()), b.column(1).cast(pa.int32())], names=["x", "y"])

    def fitted(batches):
        """The weights, and the bias under -1: one task over the rows of the sample."""
        rows = [(y, x) for b in batches for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist())]
        rows.sort()
        weights, bias = _regress([np.frombuffer(x, np.int32) for _, x in rows], np.array([y > 0 for y, _ in rows], np.float64), ratio)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(buckets, -1), pa.int32()), pa.array(np.append(weights, bias))], names=["f", "weight"])

    features = materialize(sample.mapInArrow(chosen_features, "x binary, y int"), "features")
    found = features.repartition(1).mapInArrow(fitted, "f int, weight double").toPandas().sort_values("f")  # 2**BITS rows and one at most
    return Model(found.f.to_numpy()[1:].astype(np.int32), found.weight.to_numpy()[1:], float(found.weight.iloc[0]))


def _regress(rows: list[np.ndarray], y: np.ndarray, ratio: np.ndarray) -> tuple[np.ndarray, float]:
    """Logistic regression on features scaled by ``ratio``, the classes weighed
    alike, by accelerated gradient steps with an L2 penalty."""
    sizes = np.array([len(r) for r in rows])
    col = np.concatenate(rows) if rows else np.zeros(0, np.int32)
    row = np.repeat(np.arange(len(rows), dtype=np.int32), sizes)
    ratio = ratio.astype(np.float32)
    x = ratio[col]
    share = y.mean()
    each = np.where(y > 0, 0.5 / share, 0.5 / (1 - share)) / len(y)
    w = v = np.zeros(len(ratio))
    dot = lambda u: np.bincount(row, x * u.astype(np.float32)[col], len(y))
    b = c = 0.0
    # a bound on the curvature: the largest sum of squares of a row
    step = 4.0 / (np.bincount(row, x * x, len(y)).max(initial=1.0) * 1.0 + 1.0)
    for k in range(ROUNDS):
        z = dot(v) + c
        g = each * (1 / (1 + np.exp(-np.clip(z, -60, 60))) - y)
        w_next = v - step * (np.bincount(col, x * g.astype(np.float32)[row], len(ratio)) + PENALTY * v / 100)
        b_next = c - step * g.sum()
        m = k / (k + 3)
        v, c = w_next + m * (w_next - w), b_next + m * (b_next - b)
        w, b = w_next, b_next
    return w * ratio, float(b)


def score_column(spark, model: Model, text_col="text") -> Column:
    """Score in 0..1 of a text column, as a vectorised expression; the model has
    2**BITS weights at most."""
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def scored(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        own = shared.value
        table = own.table()
        wanted = table != 0
        for texts in batches:
            yield pd.Series(own.score(texts, wanted, table))

    return scored(F.col(text_col))


def drop_toxic(docs: DataFrame, labels: DataFrame, learn: Column, cut: float = 0.7) -> DataFrame:
    """The rows of ``docs``, with all their columns, that score below ``cut``."""
    model = fit(labelled_sample(docs, labels, learn))
    return docs.where(score_column(docs.sparkSession, model) < cut)
