"""What larger tables bring: keys that need more bits than the width their cube
declares, and streams of more rows than the driver should hold."""

import os

import duckdb
import pytest

from cubetrie.queries import ORACLES, QUERIES

TABLES = "region nation customer supplier part orders lineitem events".split()
WIDE = ["map_functions", "critbit_layers", "critbit_nodes", "critbit_prefix_bits", "deinterleave_roundtrip", "delete_batch_nodes", "descend_counts", "dims_permutation", "insert_batch_nodes", "interleave_string", "layer_histogram", "neighbour_lcp", "nodes_touched", "nodes_touched_delete", "pack_unpack_shards", "pivot_layers", "trie_nodes_2d", "trie_nodes_by_layers", "bytes_per_entry", "slots_dense"]


@pytest.fixture(scope="module")
def wide(data, tmp_path_factory):
    """The tables with copies of lineitem whose keys are shifted beyond 16 and 20 bits."""
    path, con = tmp_path_factory.mktemp("wide"), duckdb.connect()
    for t in TABLES:
        if t != "lineitem":
            os.symlink(f"{data}/{t}.parquet", path / f"{t}.parquet")
    moved = "l_orderkey + i * 900000 AS l_orderkey, l_partkey + i * (50000 + i) AS l_partkey, l_suppkey + i * 21000 AS l_suppkey"
    con.execute(f"COPY (SELECT l.* REPLACE ({moved}) FROM '{data}/lineitem.parquet' l, generate_series(0, 3) g(i) WHERE l_orderkey < 400) TO '{path}/lineitem.parquet' (FORMAT parquet)")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}/{t}.parquet'")
    return str(path), con


@pytest.mark.parametrize("name", WIDE)
def test_keys_wider_than_declared(spark, wide, name):
    path, con = wide
    df = QUERIES[name](spark, path)
    cols = sorted(df.columns)
    plain = lambda rows: sorted((tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in rows), key=repr)
    want = con.execute(f"SELECT {', '.join(cols)} FROM ({ORACLES[name]})").fetchall()
    assert plain(tuple(r) for r in df.select(*cols).collect()) == plain(want)


#: Queries that differed from their SQL on larger tables.
SHIFTED = [
    "critbit_nodes",  # F10
    "critbit_prefix_bits",  # F11
    "deinterleave_roundtrip",  # F12
    "delete_batch_nodes",  # F13
    "insert_batch_nodes",  # F16
    "interleave_string",  # F17
    "layer_histogram",  # F18
    "neighbour_lcp",  # F19
    "nodes_touched",  # F20
    "pack_unpack_shards",  # F21
]


@pytest.fixture(scope="module")
def shifted(data, tmp_path_factory):
    """Six copies of the first orders' lineitem, their keys shifted end to end."""
    path, con = tmp_path_factory.mktemp("shifted"), duckdb.connect()
    moved = "l_orderkey + i * 150000 AS l_orderkey, l_partkey + i * 20000 AS l_partkey, l_suppkey + i * 1000 AS l_suppkey"
    con.execute(f"COPY (SELECT l.* REPLACE ({moved}) FROM '{os.path.dirname(data)}/sf0.1/lineitem.parquet' l, generate_series(0, 5) g(i) WHERE l_orderkey < 300) TO '{path}/lineitem.parquet' (FORMAT parquet)")
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{path}/lineitem.parquet'")
    return str(path), con


@pytest.mark.parametrize("name", SHIFTED)
def test_shifted_copies(spark, shifted, name):
    test_keys_wider_than_declared(spark, shifted, name)


def test_whole_set_is_packed_by_shards(spark, wide):
    path, con = wide
    got = QUERIES["packed_bits_whole"](spark, path).collect()
    assert [(r.n, r.bits, r.bytes) for r in got] == con.execute(f"SELECT n, bits, bytes FROM ({ORACLES['packed_bits_whole']})").fetchall()


@pytest.mark.parametrize("layers", [0, 3, 5])
def test_parts_of_a_set_have_the_bits_of_the_whole(spark, layers):
    from cubetrie.operators import shards
    from cubetrie.operators.build import build
    from cubetrie.spec import CubeSpec

    points = spark.range(400).selectExpr("id * 7919 % 64 AS d0", "id * 104729 % 61 AS d1", "id % 7 AS d2")
    packed = lambda z: build(points, CubeSpec(("d0", "d1", "d2"), (6, 6, 6)), layers=z, encoded=True)
    whole = shards.pack_shards(packed(0)).first()
    parts = shards.pack_whole(packed(layers)).collect()
    assert (sum(r.n for r in parts), sum(r.body_bits for r in parts)) == (whole.n, whole.body_bits)
    assert all(len(r.body) == -(-r.body_bits // 8) for r in parts) and (len(parts) > 3 or layers != 3)


def test_nodes_above_shards_follow_the_bits_above_the_width(spark):
    from cubetrie.operators import layout
    from cubetrie.operators.build import build, nodes_by_layers, root_slots
    from cubetrie.spec import CubeSpec

    spec = CubeSpec(("d0", "d1"), (6, 6))
    points = spark.range(400).selectExpr("id * 7919 % 500 AS d0", "id * 104729 % 300 AS d1")
    ix = build(points, spec, layers=3, encoded=True)
    rows = lambda df, *c: sorted(tuple(r) for r in df.select(*c).collect())
    key = ["layer", "p0", "p1"]
    assert rows(layout.parents(ix), *key) == rows(nodes_by_layers(ix.entries, spec), *key)
    assert rows(layout.slots(ix).where("layer = 0"), "addr") == rows(root_slots(ix).selectExpr("a0 * 2 + a1 AS addr"), "addr")
    nodes = rows(ix.nodes, *key)
    up = {n: max((z for z in range(n[0]) if (z, n[1] >> (n[0] - z), n[2] >> (n[0] - z)) in nodes), default=-1) for n in nodes}
    assert {tuple(r[:3]): r[3] for r in rows(layout.parents(ix), *key, "parent_layer")} == up


@pytest.mark.parametrize("name", ["stream_dedupe", "stream_sinks", "stream_static_box", "stream_events_session"])
def test_streams_hold_no_rows_in_the_driver(spark, data, name):
    held = lambda: sum(spark.table(t.name).count() for t in spark.catalog.listTables() if t.isTemporary and t.name.startswith(("stream_", "sink_")))
    before = held()
    QUERIES[name](spark, data)
    assert held() - before <= 1


def test_sessions_are_written_once_and_are_those_of_several_batches(spark, data):
    from cubetrie.queries import streams
    from cubetrie.streaming import ingest

    once = QUERIES["stream_events_session"](spark, data)
    assert {f.split("/batch=")[1].split("/")[0] for f in once.inputFiles()} == {"0"}
    several = streams._final(ingest.sessions(streams._source(spark, data), late=None)).selectExpr("user_id", "unix_micros(w.start) AS start", "n")
    assert sorted(map(tuple, several.collect())) == sorted(map(tuple, once.collect()))


@pytest.mark.parametrize("name", ["cte_recursive", "slot_filter", "space_models", "table4_bits", "udtf_slots"])
def test_queries_read_a_given_table(spark, data, name):
    assert [f.rsplit("/", 1)[-1] for f in QUERIES[name](spark, data).inputFiles()] == ["lineitem.parquet"]


def test_bit_patterns_at_the_exponent_border(spark, data):
    got = {r.x: r.code for r in QUERIES["table4_bits"](spark, data).collect()}
    assert {0.39999: 4600877199177713619, 0.4: 4600877379321698714, 0.5: 4602678819172646912}.items() <= got.items()


@pytest.mark.parametrize("w, layers, low, high", [(6, 0, 0, 64), (6, 3, 0, 64), (6, 2, 0, 500), (6, 0, 0, 500), (64, 0, -50, 50), (64, 59, -50, 50), (64, 0, 3, 4)])
def test_one_pass_finds_nodes_and_parents(spark, w, layers, low, high):
    from cubetrie.operators import layout
    from cubetrie.operators.build import build
    from cubetrie.spec import CubeSpec

    points = spark.range(300).selectExpr(f"{low} + pmod(id * 7919 + id * id, {high - low}) AS d0", f"{low} + pmod(id * 104729, {high - low}) AS d1", "id % 3 AS d2")
    ix = build(points, CubeSpec(("d0", "d1", "d2"), (w, w, w)), layers=layers, encoded=True)
    cols = ["layer", *ix.prefixes, "n_children", "n_p", "n_s", "parent_layer"]
    rows = lambda df: sorted(tuple(r) for r in df.select(*cols).collect())
    assert rows(layout.nodes_and_parents(ix)) == rows(ix.nodes.join(layout.parents(ix), ["layer", *ix.prefixes]))


def test_sizes_of_nodes_read_the_points_once(spark, data):
    assert not [f for f in QUERIES["node_rep_choice_3d"](spark, data).inputFiles() if f.endswith("lineitem.parquet")]


def test_thin_slices_draw_points_once_and_name_no_shard_as_text(spark, data, monkeypatch):
    """of 84 draws a row 16 are left, and shards are told apart by number."""
    from cubetrie.operators.build import Cut
    from cubetrie.sources import datagen

    draws, uniform = [], datagen.uniform_md5
    monkeypatch.setattr(datagen, "uniform_md5", lambda seed, dim, row: draws.append(dim) or uniform(seed, dim, row))
    monkeypatch.setattr(Cut, "shard_of", None)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{data}/orders.parquet'")
    got = QUERIES["slice_visits_by_k"](spark, data).collect()
    assert sorted(map(tuple, got)) == sorted(con.execute(ORACLES["slice_visits_by_k"]).fetchall())
    assert sorted(draws) == sorted(["c", *[f"j{i}" for i in range(15)]])


@pytest.mark.parametrize("target", [None, 4, 20])
@pytest.mark.parametrize("w, low, high", [(6, 0, 64), (64, -50, 50), (64, 3, 40), (20, 0, 5)])
def test_one_pass_over_written_points_has_the_nodes_and_entries(spark, w, low, high, target):
    from cubetrie.operators import query as q
    from cubetrie.operators.build import build, nodes_by_layers
    from cubetrie.spec import CubeSpec

    spec = CubeSpec(tuple(f"d{i}" for i in range(6)), (w,) * 6)
    codes = [f"{low} + pmod(id * {7919 + 2 * i} + id * id * {i % 3}, {high - low}) AS d{i}" for i in range(6)]
    points = spark.range(200).selectExpr(*codes)
    points = points.unionByName(points.limit(50)).unionByName(spark.range(300).selectExpr(*[f"{low} + 1L AS d{i}" for i in range(6)]))
    ix, plain = build(points, spec, target_rows=target, encoded=True, one_pass=True), build(points, spec, layers=0, encoded=True)
    rows = lambda df, *c: sorted(tuple(r) for r in df.select(*c).collect())
    cols = ["layer", *ix.prefixes, "n_children", "n_p", "n_s"]
    if w < 64:
        assert rows(ix.nodes, *cols) == rows(nodes_by_layers(plain.entries, spec), *cols)
    assert rows(ix.nodes, *cols) == rows(plain.nodes, *cols)
    assert rows(ix.entries, *spec.codes, "zkey") == rows(plain.entries, *spec.codes, "zkey")
    if target and w == 64:
        assert ix.entries.groupBy("shard").count().agg({"count": "max"}).first()[0] <= 2 * target
        assert rows(ix.entries, "shard", *spec.codes) == rows(ix.cut.shard_of(ix.points.distinct(), spec), "shard", *spec.codes)
    box = {i: low + 2 for i in range(5)}, {0: low + 30, 1: high}
    met = [r for r in rows(plain.nodes, "layer", *ix.prefixes) if all((r[0] == 0 and w == 64) or ((r[i + 1] << (w - r[0])) + (1 << (w - r[0])) > box[0].get(i, -(1 << 63)) and r[i + 1] << (w - r[0]) <= box[1].get(i, 1 << 63)) for i in range(6))] if low >= 0 else None
    got = rows(q.nodes_in_box(ix, ix.nodes, *box), "layer", *ix.prefixes)
    assert met is None or got == met
