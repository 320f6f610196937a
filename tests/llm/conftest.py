import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, shard int, size string, rank int, block long"


def passage(rng, n):
    return " ".join(rng.choice(["alder", "birch", "cedar", "Elm", "fir", "gorse", "hazel", "ivy", "juniper", "larch", "maple", "oak", "pine"]) + str(rng.randrange(400)) for _ in range(n))


@pytest.fixture(scope="session")
def docs(spark):
    """Copies, near copies, repeated passages, nulls in every column, empty and
    long texts, repeated rows and columns whose names the operators use."""
    rng = random.Random(5)
    shared, rows = passage(rng, 40), []
    for i in range(120):
        text = passage(rng, rng.randrange(0, 120))
        if i % 7 == 0:
            text = f"{text}\n{shared}\n{passage(rng, 8)}"
        if i % 11 == 0 and rows:
            text = rows[rng.randrange(len(rows))][1] or ""
        rows.append((i, text, "ab"[i % 2], ["s0", "s1", "s2"][min(i % 5, 2)], len(text), 0.5, 1, "x", 2, 3))
    rows += [
        (200, None, "a", "s0", None, None, None, None, None, None), (201, "", "b", None, 0, 1.0, 1, "", 1, 1), (202, " \n\t ", "a", "s1", 4, 1.0, 1, "", 1, 1),
        (203, "ÀÉ ñandú Straße 東京 " * 30, "a", "s1", 5, 1.0, 1, "", 1, 1), (204, "word " * 4000, "b", "s2", 5, 1.0, 1, "", 1, 1),
        (205, shared, None, "s2", 5, 1.0, 1, "", 1, 1), (206, "a" * 3000, "a", "s2", 5, 1.0, 1, "", 1, 1), (207, "ab" * 700 + passage(rng, 30), "a", "s2", 5, 1.0, 1, "", 1, 1),
        (None, passage(rng, 50), "a", "s0", 5, 1.0, 1, "", 1, 1), (None, None, None, None, None, None, None, None, None, None),
        (208, "again and again " * 3, "a", "s0", 5, 1.0, 1, "", 1, 1), (208, "again and again " * 3, "a", "s0", 5, 1.0, 1, "", 1, 1),
    ]
    rng.shuffle(rows)
    return spark.createDataFrame(rows, SCHEMA).repartition(5).cache()


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def rows(docs):
    return docs.collect()
