"""Every registered query of the core against DuckDB on the smallest tables."""

import duckdb
import pytest

from cubetrie.queries import ORACLES, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: The same method in fewer dimensions runs in its place.
SLOW = {"embedding_nodes_k15"}
KINDS = {"bigint": "BIGINT", "double": "DOUBLE", "string": "VARCHAR", "boolean": "BOOLEAN"}


@pytest.fixture(scope="module")
def duck(data):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    return con


def rows_of(rows):
    return sorted((tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(set(ORACLES) - SLOW))
def test_query_matches_sql(spark, data, duck, name):
    df = QUERIES[name](spark, data)
    cols = sorted(df.columns)
    got = rows_of(tuple(r) for r in df.select(*[f"`{c}`" for c in cols]).collect())
    duck.execute(ORACLES[name])
    names = [d[0] for d in duck.description]
    kinds = {d[0]: str(d[1]) for d in duck.description}
    order = sorted(range(len(names)), key=lambda i: names[i])
    want = rows_of(tuple(r[i] for i in order) for r in duck.fetchall())
    assert sorted(names) == cols
    assert got == want
    assert all(KINDS.get(t) is None or KINDS[t] in kinds[c].upper() or "BOOL" in kinds[c].upper() or "NUMBER" in kinds[c].upper() for c, t in df.dtypes)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_query_without_sql_runs(spark, data, name):
    assert QUERIES[name](spark, data).count() > 0
