"""Counts and sizes of the experiment workloads as queries: what they report that does
not hang on a clock, over the synthetic sets with as many points as ``orders`` has."""

from __future__ import annotations

from pyspark.sql import functions as F

from cubetrie.operators import layout, measures
from cubetrie.operators import query as q
from cubetrie.operators.build import build
from cubetrie.queries.core import _codes, _u
from cubetrie.queries.registry import bits_sql, nodes_cte, query, table
from cubetrie.sources import datagen, store
from cubetrie.sources.scratch import scratch_table
from cubetrie.spec import CubeSpec

_IDS = "(SELECT row_number() OVER (ORDER BY o_orderkey) - 1 AS id FROM orders)"
SPACE_K, VISIT_K = (2, 3, 5, 10, 15), (3, 8, 12, 15)


def _points_sql(dataset: str, k: int) -> str:
    jitter = lambda i: f"(({_u(f'j{i}')} - 0.5) * 1e-5)"
    if dataset == "CU":
        cols = [f"{_u(str(i))} AS x{i}" for i in range(k)]
    else:
        off = {"CL4": 0.4, "CL5": 0.5}[dataset]
        cols = [f"floor({_u('c')} * 10000) / 10000.0 + {jitter(0)} AS x0", *[f"{off} + {jitter(i)} AS x{i}" for i in range(1, k)]]
    return f"SELECT id, {', '.join(cols)} FROM {_IDS}"


def _codes_sql(dataset: str, k: int) -> str:
    return "SELECT DISTINCT " + ", ".join(f"{bits_sql(f'x{i}')} AS d{i}" for i in range(k)) + f" FROM ({_points_sql(dataset, k)})"


def _points(spark, sf, dataset: str, k: int):
    ids = spark.range(table(spark, sf, "orders").count())
    p = datagen.cube(ids, k) if dataset == "CU" else datagen.cluster(ids, k, {"CL4": 0.4, "CL5": 0.5}[dataset])
    return p.drop("id")


def _index(spark, sf, dataset: str, k: int):
    p = _points(spark, sf, dataset, k)
    return store.written(build(p, CubeSpec.infer(p, tuple(f"x{i}" for i in range(k)))))


def _space_sql(dataset: str, k: int) -> str:
    names = [f"p{i}" for i in range(k)]
    up = " AND ".join(f"a.{p} = (CASE WHEN z = 0 THEN 0 ELSE m.{p} >> CAST(m.layer - z AS BIGINT) END)" for p in names)
    mine, keys = ", ".join(f"m.{p}" for p in names), ", ".join(names)
    full = 1 << k
    return f"""(WITH {nodes_cte(_codes_sql(dataset, k), k, 64)}, par AS (SELECT m.layer, {mine}, max(z) AS above FROM n m, generate_series(0, 63) g(z) JOIN n a ON a.layer = z AND {up} WHERE z < m.layer GROUP BY ALL),
d AS (SELECT n.*, coalesce(above, -1) AS above, 63 - n.layer AS lp FROM n LEFT JOIN par USING (layer, {keys})),
b AS (SELECT *, CASE WHEN above < 0 THEN 0 ELSE layer - above - 1 END * {k} + least({full} + CASE WHEN n_p > 0 THEN {k * full} * lp ELSE 0 END, n_s * {k} + n_p * ({k} + {k} * lp)) AS bits FROM d)
SELECT {k} AS k, CAST(sum(n_p) AS BIGINT) AS n_entries, count(*) AS n_nodes, CAST(sum(bits) AS BIGINT) AS bits, round((sum(ceil(bits / 8.0)) + {measures.NODE_OVERHEAD} * count(*)) / sum(n_p), 6) AS object_bytes,
CAST({8 * k} AS BIGINT) AS double_array, CAST({8 * k + 20} AS BIGINT) AS object_array FROM b)"""


def _space(name: str, dataset: str):
    @query(" UNION ALL ".join(f"SELECT * FROM {_space_sql(dataset, k)}" for k in SPACE_K), name)
    def run(spark, sf):
        """Nodes, bits and bytes of an entry by number of dimensions."""
        out = None
        for k in SPACE_K:
            n = layout.described_nodes(_index(spark, sf, dataset, k))
            total = n.agg(
                F.lit(k).alias("k"), F.sum("n_p").alias("n_entries"), F.count("*").alias("n_nodes"), F.sum("bits").alias("bits"),
                F.round((F.sum(F.ceil(F.col("bits") / 8)) + measures.NODE_OVERHEAD * F.count("*")) / F.sum("n_p"), 6).alias("object_bytes"),
            ).withColumns({m: measures.model_bytes(m, F.col("k")).cast("long") for m in ("double_array", "object_array")})
            out = total if out is None else out.unionByName(total)
        return out


_space("space_cube_by_k", "CU")
_space("space_cluster04_by_k", "CL4")
_space("space_cluster05_by_k", "CL5")

_SLICE = (0.05, 0.0501)


def _visits_sql(dataset: str, k: int) -> str:
    a, b = (f"(SELECT {bits_sql(f'CAST({v} AS DOUBLE)')})" for v in _SLICE)
    zero, one = (f"(SELECT {bits_sql(f'CAST({v} AS DOUBLE)')})" for v in (0, 1))
    side = "(CAST(1 AS HUGEINT) << CAST(64 - layer AS HUGEINT))"
    least = lambda i: f"(CASE WHEN layer = 0 THEN CAST(-9223372036854775808 AS HUGEINT) ELSE CAST(p{i} AS HUGEINT) * {side} END)"
    most = lambda i: f"(CASE WHEN layer = 0 THEN CAST(9223372036854775807 AS HUGEINT) ELSE CAST(p{i} AS HUGEINT) * {side} + {side} - 1 END)"
    meets = " AND ".join(f"{least(i)} <= {b if i == 0 else one} AND {most(i)} >= {a if i == 0 else zero}" for i in range(k))
    found = " AND ".join(f"d{i} BETWEEN {a if i == 0 else zero} AND {b if i == 0 else one}" for i in range(k))
    return f"""SELECT '{dataset}' AS dataset, {k} AS k, v AS nodes_visited, m AS matches FROM (WITH {nodes_cte(_codes_sql(dataset, k), k, 64)}
SELECT (SELECT count(*) FROM n WHERE {meets}) AS v, (SELECT count(*) FROM e WHERE {found}) AS m)"""


def _drawn(spark, sf, k: int):
    """The numbers that the points of the cluster sets hang on, drawn and written once for
    all sets of up to ``k`` dimensions."""
    ids = spark.range(table(spark, sf, "orders").count())
    draws = ["c", *[f"j{i}" for i in range(k)]]
    return scratch_table(ids.select("id", *[datagen.uniform_md5(42, d, F.col("id")).alias(d) for d in draws]))


@query(" UNION ALL ".join(_visits_sql(d, k) for d in ("CL4", "CL5") for k in VISIT_K))
def slice_visits_by_k(spark, sf):
    """Nodes that a thin slice visits in the two cluster sets, by number of dimensions."""
    a, b, zero, one = _codes(spark, [*_SLICE, 0.0, 1.0])
    drawn, out = _drawn(spark, sf, max(VISIT_K)), None
    for dataset in ("CL4", "CL5"):
        for k in VISIT_K:
            p = datagen.cluster(drawn, k, {"CL4": 0.4, "CL5": 0.5}[dataset], uniform=lambda _, draw, __: F.col(draw)).drop("id")
            ix = store.written(build(p, CubeSpec.infer(p, tuple(f"x{i}" for i in range(k))), one_pass=True))
            lo, hi = {i: a if i == 0 else zero for i in range(k)}, {i: b if i == 0 else one for i in range(k)}
            v = q.nodes_in_box(ix, ix.nodes, lo, hi).agg(F.count("*").alias("nodes_visited"))
            m = q.range_query(ix, lo, hi).agg(F.count("*").alias("matches"))
            x = v.crossJoin(m).select(F.lit(dataset).alias("dataset"), F.lit(k).alias("k"), "nodes_visited", "matches")  # one row each
            x = scratch_table(x)  # one plan for all sets takes much of the driver's memory
            out = x if out is None else out.unionByName(x)
    return out


@query(" UNION ALL ".join(f"SELECT {part} AS part, k, n_nodes, n_entries FROM (SELECT 3 AS k, count(*) AS n_nodes, CAST(sum(n_p) AS BIGINT) AS n_entries FROM (WITH {nodes_cte(_codes_sql('CL5', 3) + f' WHERE id % 4 < {part}', 3, 64)} SELECT * FROM n))" for part in (1, 2, 4)))
def nodes_by_size(spark, sf):
    """Nodes of growing sets: a quarter, half and all of the clusters."""
    ids, out = spark.range(table(spark, sf, "orders").count()), None
    for part in (1, 2, 4):
        p = datagen.cluster(ids.where(F.col("id") % 4 < part), 3, 0.5).drop("id")
        n = build(p, CubeSpec.infer(p, ("x0", "x1", "x2"))).nodes
        x = n.agg(F.count("*").alias("n_nodes"), F.sum("n_p").alias("n_entries")).select(F.lit(part).alias("part"), F.lit(3).alias("k"), "*")
        out = x if out is None else out.unionByName(x)
    return out
