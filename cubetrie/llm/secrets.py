"""Secret scans over a trigram inverted index.

Each rule's expression gives a Boolean trigram query; the index lists, for every
trigram that some rule asks for, the texts that hold it; intersecting the lists
gives candidates and only those are searched with the expression. Rules without
a mandatory trigram scan every text. DataFrame functions only.

A text is keyed by its id and its 64-bit hash, so null and repeated ids are fine:
a key shared by two texts can only add a candidate, and every match is found in
the row's own text. Defined cases: a null or empty text has no spans; an empty
table gives an empty result; other columns are ignored."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.llm.common import materialize, text_or_empty
from cubetrie.llm.trigrams import trigram_query

#: Candidate keys are broadcast up to so many (16 bytes each), and joined by a
#: shuffle beyond.
BROADCAST_KEYS = 200_000


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    #: matches whose group has fewer characters are dropped after matching
    group: int = 0
    least: int = 0


#: The three base kinds, in the order of listing.
BASE = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]{16,}"),
    Rule("hex", r"[0-9a-f]{24,}"),
)
#: Public formats of further credentials.
MORE = (
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
)


def query_trigrams(rules) -> list[str]:
    return sorted({t for r in rules for s in trigram_query(r.pattern) or () for t in s})


def trigram_index(docs: DataFrame, rules, id_col="doc_id", text_col="text") -> DataFrame:
    """Postings (trigram, doc_id, th) of the trigrams that ``rules`` ask for."""
    grams = F.array(*[F.lit(t) for t in query_trigrams(rules)])
    return (
        docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_or_empty(text_col)).alias("th"), F.lower(text_or_empty(text_col)).alias("low"))
        .select("doc_id", "th", F.explode(F.filter(grams, lambda t: F.contains(F.col("low"), t))).alias("trigram"))
    )


def candidates(postings: DataFrame, rules) -> DataFrame:
    """(doc_id, th, kinds): texts whose postings satisfy the queries of ``kinds``."""
    spark = postings.sparkSession
    plans = [(r.kind, n, t, len(s)) for r in rules for n, s in enumerate(trigram_query(r.pattern) or ()) for t in s]
    plan = spark.createDataFrame(plans, "kind string, term int, trigram string, need int")
    met = (
        postings.join(F.broadcast(plan), "trigram")  # as many rows as the rules have trigrams
        .groupBy("doc_id", "th", "kind", "term", "need").agg(F.count_distinct("trigram").alias("got"))
        .where("got = need")
    )
    return met.groupBy("doc_id", "th").agg(F.collect_set("kind").alias("kinds"))


def running_sum(steps: Column) -> Column:
    """Running sums of an array of ints. Each round adds the sum that ends twice as
    far back, so n numbers take n log n steps, and no list is copied for each."""
    one = F.lit(1)
    shifted = lambda a, d: F.concat(F.array_repeat(F.lit(0), F.least(d, F.size(a))), F.slice(a, one, F.greatest(F.size(a) - d, F.lit(0))))
    rounds = F.sequence(F.lit(0), F.length(F.bin(F.size(steps))))  # the last ones find nothing further back
    return F.aggregate(rounds, steps, lambda a, r: F.zip_with(a, shifted(a, F.call_function("shiftleft", one, r)), lambda x, y: x + y))


def spans_of(text: Column, rule: Rule, when: Column) -> Column:
    """Array of (start, stop, kind) in code points: the pieces between matches
    and the matches themselves, laid end to end, give the positions."""
    every = lambda group: F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(group))
    # a list of one, so that each expression is run once however often it is used
    once = F.array(F.struct(every(0).alias("found"), (every(rule.group) if rule.group else F.lit(None).cast("array<string>")).alias("own"), F.split(text, rule.pattern, -1).alias("pieces")))
    kept = F.transform(once, lambda m: _spans(m["found"], m["own"] if rule.group else m["found"], m["pieces"], rule))[0]
    none = F.array().cast("array<struct<start:int,stop:int,kind:string>>")
    return F.when(when & text.rlike(rule.pattern), kept).otherwise(none)


def _spans(found: Column, own: Column, pieces: Column, rule: Rule) -> Column:
    gaps = F.slice(pieces, F.lit(1), F.size(found))
    ends = running_sum(F.zip_with(gaps, found, lambda p, m: F.length(p) + F.length(m)))
    sized = F.zip_with(found, own, lambda m, g: F.struct(F.length(m).alias("hit"), F.length(g).alias("own")))
    spans = F.zip_with(ends, sized, lambda e, x: F.struct((e - x["hit"]).alias("start"), e.alias("stop"), F.lit(rule.kind).alias("kind"), (x["own"] >= rule.least).alias("ok")))
    return F.transform(F.filter(spans, lambda s: s["ok"]), lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), s["kind"].alias("kind")))


def secret_spans(docs: DataFrame, rules=BASE + MORE, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per document: doc_id and ``spans``, an array of (start, nth, stop,
    kind) in order of start, then of the rules' listing."""
    indexed = [r for r in rules if trigram_query(r.pattern) is not None]
    found = materialize(candidates(materialize(trigram_index(docs, indexed, id_col, text_col), "postings"), indexed), "candidates")
    few = found.limit(BROADCAST_KEYS + 1).count() <= BROADCAST_KEYS
    marks = found.select(F.col("doc_id").alias("_id"), F.col("th").alias("_th"), "kinds")
    rows = docs.select(F.col(id_col).alias("doc_id"), text_or_empty(text_col).alias("text")).withColumn("th", F.xxhash64("text"))
    rows = rows.join(F.broadcast(marks) if few else marks, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("th") == F.col("_th")), "left")
    cols = []
    for nth, r in enumerate(rules):
        when = F.coalesce(F.array_contains("kinds", r.kind), F.lit(False)) if r in indexed else F.lit(True)
        cols.append(F.transform(spans_of(F.col("text"), r, when), _ranked(nth)))
    return rows.select("doc_id", F.array_sort(F.concat(*cols)).alias("spans"))


def _ranked(nth: int):
    return lambda s: F.struct(s["start"].alias("start"), F.lit(nth).alias("nth"), s["stop"].alias("stop"), s["kind"].alias("kind"))


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")
