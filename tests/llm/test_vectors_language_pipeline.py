"""Nearest neighbours, language identification, the registered queries and the
pipeline."""

import math
import random
import re
import unicodedata
import zlib
from collections import Counter

import numpy as np
import pytest
import zstandard
from pyspark.sql import functions as F

import corpus_pipeline
from cubetrie.llm import ann, contract, hnsw, language


def test_hnsw_recall():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(1500, 24)).astype(np.float32)
    x /= np.linalg.norm(x, axis=1)[:, None]
    graph = hnsw.build(x)
    ids, _ = hnsw.search(graph, x[::20], 6, 96)
    best = np.argsort(-(x[::20] @ x.T), axis=1)[:, :6]
    assert np.mean([len(set(a) & set(b)) / 6 for a, b in zip(ids.tolist(), best.tolist())]) > 0.95
    assert all(hnsw.search(hnsw.build(x[:n]), x[:1], n, 8)[0].tolist() for n in (1, 2, 3))


def vector_rows():
    rng = random.Random(3)
    rows = [(i, [rng.gauss(0, 1) for _ in range(8)], 1) for i in range(300)]
    same = [0.5] * 8
    rows += [(300 + i, list(same), 0) for i in range(120)]  # one very common vector
    rows += [(500, None, 0), (501, [], 0), (502, [0.0] * 8, 0), (503, [1.0] * 7 + [None], 0), (504, [1.0] * 7 + [math.nan], 0), (505, [math.inf] + [1.0] * 7, 0), (None, [1.0] * 8, 0)]
    rows += [(550, [1.0, 2.0], 0), (600, [2.0, 1.0], 0), (0, rows[0][1], 1)]
    return rows


def test_nearest_neighbours(spark):
    rows = vector_rows()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int").repartition(4)
    got = ann.nearest_neighbours(df, F.col("vec_id") % 50 == 0, 5).collect()
    kept = {}
    for i, v, _ in rows:
        if i is not None and v and all(c is not None and math.isfinite(c) for c in v) and any(v):
            kept[i] = np.array(v, np.float32).astype(float)
    hit = total = 0
    for qid in [i for i in kept if i % 50 == 0]:
        q = kept[qid]
        best = sorted((-round(float(v @ q / np.linalg.norm(v) / np.linalg.norm(q)), 12), i) for i, v in kept.items() if i != qid and len(v) == len(q))[:5]
        own = sorted((r for r in got if r.query_id == qid), key=lambda r: r["rank"])
        assert [r["rank"] for r in own] == list(range(1, len(best) + 1))
        hit += len({i for _, i in best} & {r.vec_id for r in own})
        total += len(best)
        for r in own:
            v = kept[r.vec_id]
            assert abs(r.score - v @ q / np.linalg.norm(v) / np.linalg.norm(q)) < 1e-12
    assert hit / total >= 0.9
    vectors = ann.vectors_of(df)
    exact = ann.exact_neighbours(vectors, vectors.where("vec_id = 350")).orderBy("rank").collect()
    assert [r.vec_id for r in exact] == [300, 301, 302, 303, 304]  # ties go to the smaller id
    assert [r.vec_id for r in sorted((r for r in got if r.query_id == 350), key=lambda r: r["rank"])] == [300, 301, 302, 303, 304]
    assert ann.nearest_neighbours(df.limit(0), F.col("vec_id") % 50 == 0).count() == 0


def test_parallel_vectors_tie(spark):
    rng = random.Random(4)
    base = [rng.gauss(0, 1) for _ in range(6)]
    rows = [(i, [x * (1 + i % 7) for x in base]) for i in range(400)] + [(1000 + i, [rng.gauss(0, 1) for _ in range(6)]) for i in range(50)] + [(7, [9.0] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = ann.nearest_neighbours(df, F.col("vec_id") == 50).orderBy("rank").collect()
    assert [r.vec_id for r in got] == [0, 1, 2, 3, 4] and all(abs(r.score - 1) < 1e-12 for r in got)
    # an id with two vectors stands for the smaller one
    assert ann.vectors_of(df).where("vec_id = 7").collect()[0].v == min([x * 1 for x in base], [9.0] * 6)


def test_recall_over_shards_and_query_blocks(spark, data, monkeypatch):
    rows = spark.read.parquet(f"{data.replace('0.001', '0.1')}/embeddings.parquet")
    vectors = ann.vectors_of(rows)
    queries = vectors.where("vec_id % 10 = 0")
    monkeypatch.setattr(ann, "QUERY_BYTES", 40_000)
    index = ann.build_index(vectors, shard_rows=500)
    assert index.count() >= 3
    got = {(r.query_id, r.vec_id) for r in ann.search_index(index, queries).collect()}
    want = {(r.query_id, r.vec_id) for r in ann.exact_neighbours(vectors, queries).collect()}
    assert len(got) == len(want) and len(got & want) / len(want) >= 0.9


def plain_sizes(text, dicts):
    """Compressed bytes by language, each piece with a compressor of its own."""
    kept = "".join(c if unicodedata.category(c)[0] in "LM" else " " for c in text.lower())
    raw = re.sub(" +", " ", kept).encode()
    out = {}
    for lang, content in dicts.items():
        own = re.sub(" +", " ", "".join(c if unicodedata.category(c)[0] in "LM" else " " for c in content.lower())).encode()[-language.DICT_BYTES :]
        d = zstandard.ZstdCompressionDict(own, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        compressor = zstandard.ZstdCompressor(level=language.LEVEL, dict_data=d, write_content_size=False, write_checksum=False)
        out[lang] = sum(len(compressor.compress(raw[i : i + language.PIECE_BYTES])) for i in range(0, len(raw), language.PIECE_BYTES))
    return out


def test_language(spark, data, monkeypatch):
    docs = spark.read.parquet(f"{data.replace('0.001', '0.01')}/documents.parquet")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    dicts = language.dictionaries(docs.where(~held))
    contents = {r.lang: r.content for r in dicts.collect()}
    assert sorted(contents) == ["de", "en", "es", "fr"]
    got = language.identify(docs.where(held), dicts, keep={"lang_true": F.col("lang"), "text": F.col("text")}).collect()
    assert np.mean([r.best == r.lang_true for r in got]) > 0.93
    for r in got[:25]:  # the choice, its score and the rejection, from sizes taken anew
        sizes = plain_sizes(r.text, contents)
        least = min(sizes.values())
        best = min(k for k, v in sizes.items() if v == least)
        second = sorted(sizes.values())[1]
        assert r.best == best and r.lang == ("und" if second - least < language.MARGIN * least else best)
        assert abs(r.score - 1 / sum(math.exp(-min(700, (v - least) / language.SCALE)) for v in sizes.values())) < 1e-9
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "123 !?"), (4, "x"), (None, "ein der und " * 50)], "doc_id long, text string")
    by = {r.doc_id: r for r in language.identify(odd, dicts).collect()}
    assert all(by[i].best == "und" and by[i].score == 0 for i in (1, 2, 3)) and by[4].best in contents and by[None].best == "de"
    assert language.identify(odd, dicts.limit(0)).where("best <> 'und'").count() == 0
    assert language.dictionaries(docs.limit(0)).count() == 0
    # blocks of one or two languages judge as one block does
    monkeypatch.setattr(language, "BLOCK_LANGUAGES", 1)
    apart = language.dictionaries(docs.where(~held))
    assert apart.select("block").distinct().count() > 1
    again = {r.doc_id: (r.lang, r.best, round(r.score, 9)) for r in language.identify(docs.where(held), apart).collect()}
    assert again == {r.doc_id: (r.lang, r.best, round(r.score, 9)) for r in got}


def test_marks_belong_to_their_letters():
    assert language.letters("हिन्दी, ไทยนี้ 12 É_x") == "हिन्दी ไทยนี้ é x"


def test_more_languages_than_a_block_holds(spark):
    many = spark.range(300).select(F.col("id").alias("doc_id"), F.format_string("w%1$dq w%1$dx w%1$dy ", F.col("id")).alias("text"), F.col("id").cast("string").alias("lang"))
    many = many.withColumn("text", F.translate(F.repeat("text", 30), "0123456789", "abcdefghij"))
    found = language.identify(many, language.dictionaries(many)).collect()
    assert np.mean([r.best == str(r.doc_id) for r in found]) > 0.95


COLUMNS = {
    "op1": {"doc_id", "held_out", "score", "predicted"}, "op2": {"query_id", "rank", "vec_id", "score"}, "op3": {"doc_id", "held_out", "lang_pred", "score"},
    "op4": {"doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"}, "op5": {"doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"},
    "op6": {"doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"}, "op7": {"doc_id", "n_bytes", "n_tokens", "over_limit"},
    "op8": {"doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"}, "op9": {"doc_id", "size", "source_size", "target", "taken"}, "op10": {"doc_id", "fingerprint", "component_id"},
}


@pytest.mark.parametrize("name", sorted(contract.QUERIES))
def test_registered_query(spark, data, name):
    df = contract.QUERIES[name](spark, data)
    assert COLUMNS[name.split("_")[0]] <= set(df.columns)
    n = df.count()
    assert n == (50 if name.startswith("op2") else spark.read.parquet(f"{data}/documents.parquet").count())
    if name.startswith(("op1_", "op3_")):
        modulus, rest = (3, 1) if name.startswith("op1_") else (5, 0)
        assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % modulus == rest) for r in df.select("doc_id", "held_out").collect())


def test_pipeline(spark, data):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "simhash", "decontamination", "mixing", "sharding"]
    first = docs = spark.read.parquet(f"{data}/documents.parquet")
    counts = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, data)
        if name != "sharding":
            assert docs.columns == first.columns
        docs = docs.cache()
        counts.append(docs.count())
    assert counts[0] >= counts[1] >= counts[2] >= counts[3] > 0 and counts[4] == counts[5]
    assert {"shard", "slot"} <= set(docs.columns)
    assert max(Counter(r.shard for r in docs.collect()).values()) - counts[5] // 16 <= 1
    assert corpus_pipeline.run(spark, data).count() == counts[5]


def test_pipeline_stages_on_odd_rows(spark, docs, data):
    plain = docs.select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, plain, data)
        assert out.count() <= 2 * plain.count()
        assert stage(spark, plain.limit(0), data).count() == 0


CLASHES = ["_id", "_th", "shard", "slot", "_mix_n", "mix_key", "mix_n", "row_key", "skey", "size", "h", "n", "label", "input_shard"]


def test_pipeline_keeps_columns_of_any_name(spark, docs, data):
    """Values of columns whose names the stages use, and of a map, stay as they are."""
    wide = docs.select("doc_id", "text", "lang", "source", "n_chars", *[F.xxhash64(F.lit(c), "doc_id", "text").alias(c) for c in CLASHES], F.create_map(F.lit("k"), F.col("doc_id")).alias("m"))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, wide, data)
        if name != "sharding":
            assert out.columns == wide.columns
        names = {c: c for c in CLASHES}
        if name == "sharding":
            names |= {"shard": "input_shard_", "slot": "input_slot"}
            assert len(set(out.columns)) == len(out.columns) and {"shard", "slot"} <= set(out.columns)
        wrong = None
        for c, found in names.items():
            bad = ~F.col(found).eqNullSafe(F.xxhash64(F.lit(c), "doc_id", "text"))
            wrong = bad if wrong is None else wrong | bad
        assert out.count() > 0 and out.where(wrong | ~F.col("m")["k"].eqNullSafe(F.col("doc_id"))).count() == 0
        out.write.format("noop").mode("overwrite").save()
