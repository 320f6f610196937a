"""Worked examples, invariants and properties of the trie."""

import math
import random
import struct

import numpy as np
import pytest
from pyspark.sql import functions as F

from cubetrie.baselines import kd
from cubetrie.functions import bits, encode
from cubetrie.operators import layout, measures, update
from cubetrie.operators import query as q
from cubetrie.operators.build import Cut, Index, build, nodes_by_layers
from cubetrie.operators.local import LocalTrie, Visit, local_of, pack, unpack
from cubetrie.operators.shards import pack_shards, unpack_shards
from cubetrie.queries import QUERIES
from cubetrie.sources import datagen
from cubetrie.spec import CubeSpec


def index_of(spark, points, k, w, **kw):
    df = spark.createDataFrame(points, ", ".join(f"x{i} long" for i in range(k)))
    return build(df, CubeSpec.infer(df, tuple(f"x{i}" for i in range(k)), (w,) * k), **kw)


def described(ix):
    return sorted(tuple(r) for r in layout.described_nodes(ix).select("layer", "n_p", "n_s", "infix_len", "rep", "slot_bits").collect())


EXAMPLES = [
    # points, k, w, (layer, n_p, n_s, infix, rep, bits)
    ([(2,)], 1, 4, [(0, 1, 0, 0, "LHC", 4)]),
    ([(2,), (1,)], 1, 4, [(0, 0, 1, 0, "LHC", 1), (2, 2, 0, 1, "HC", 4)]),
    ([(1, 8), (3, 8), (3, 10)], 2, 4, [(0, 0, 1, 0, "LHC", 2), (2, 3, 0, 1, "HC", 12)]),
    ([(a << 3, b << 3) for a in (0, 1) for b in (0, 1)], 2, 4, [(0, 4, 0, 0, "HC", 28)]),
    ([(0,), (1,), (2,), (4,), (8,)], 1, 4, [(0, 1, 1, 0, "LHC", 5), (1, 1, 1, 0, "LHC", 4), (2, 1, 1, 0, "LHC", 3), (3, 2, 0, 0, "HC", 2)]),
]


@pytest.mark.parametrize("points, k, w, want", EXAMPLES)
@pytest.mark.parametrize("layers", [0, 2])
def test_worked_examples(spark, points, k, w, want, layers):
    assert described(index_of(spark, points, k, w, layers=layers)) == want


def test_full_bottom_nodes(spark):
    points = [(a << 7 | i, b << 7 | j) for a in (0, 1) for b in (0, 1) for i in (0, 1) for j in (0, 1)]
    nodes = layout.described_nodes(index_of(spark, points, 2, 8))
    rows = nodes.agg(F.count("*"), F.sum("bits"), F.sum((F.col("rep") == "HC").cast("int")), F.max("infix_len")).first()
    assert tuple(rows) == (5, 68, 5, 6)


def test_double_codes_keep_order(spark):
    rng = random.Random(5)
    xs = [0.0, -0.0, 1.0, -1.0, math.inf, -math.inf, 5e-324, -5e-324, 2.2250738585072014e-308, 1.7976931348623157e308, 0.39999, 0.4, -0.4]
    xs += [x for x in (struct.unpack("<d", rng.randbytes(8))[0] for _ in range(500)) if x == x]
    df = spark.createDataFrame([(x,) for x in xs], "x double").withColumn("c", encode.encode_double("x"))
    got = df.withColumn("y", encode.decode_double("c")).collect()
    for x, c, y in got:
        raw = struct.unpack("<q", struct.pack("<d", abs(x)))[0]
        assert c == (~raw if x < 0 else raw) and y == x
    order = sorted(got, key=lambda r: r.c)
    assert all(a.x <= b.x for a, b in zip(order, order[1:]))
    assert encode.encode_double("x") is not None
    nan, null = spark.createDataFrame([(math.nan,), (None,)], "x double").select(encode.encode_double("x")).collect()
    assert nan[0] > max(r.c for r in got) and null[0] is None


def test_interleaving_agrees_and_inverts(spark):
    rng = random.Random(1)
    rows = [(rng.getrandbits(16), rng.getrandbits(16)) for _ in range(200)]
    df = spark.createDataFrame(rows, "d0 long, d1 long")
    got = df.select("d0", "d1", bits.zkey_long(["d0", "d1"], 16).alias("z"), bits.zkey_binary(["d0", "d1"], 16).alias("b"), bits.zkey_string(["d0", "d1"], 16).alias("s")).collect()
    for r in got:
        assert int.from_bytes(r.b, "big") == r.z == int(r.s, 2)
    m = np.array([[-5, 7], [1 << 62, -(1 << 63)]], np.int64)
    assert (bits.deinterleave(bits.interleave(m, 64), 2, 64) == m).all()


def test_mask_forms(spark):
    """The fixed masks pass exactly the slots that meet the box; comparing with the
    node's corners, or taking both tests as AND, loses some."""
    lost = {"corner": 0, "printed": 0}
    boxes = [((0, 1), (7, 6)), ((1, 0), (7, 7)), ((2, 3), (5, 5)), ((0, 0), (6, 7))]
    nodes = spark.createDataFrame([(z, a, b) for z in range(3) for a in range(1 << z) for b in range(1 << z)], "layer int, p0 long, p1 long")
    for lo, hi in boxes:
        def run(form, test):
            m = bits.masks([F.col("p0"), F.col("p1")], F.col("layer"), [F.lit(v).cast("long") for v in lo], [F.lit(v).cast("long") for v in hi], 3, form)
            s = nodes.select("*", m[0].alias("l"), m[1].alias("u")).withColumn("h", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(3).cast("long"))))
            return {tuple(r) for r in s.where(bits.slot_ok("h", "l", "u", test)).select("layer", "p0", "p1", "h").collect()}

        want = set()
        for z, a, b in [tuple(r) for r in nodes.collect()]:
            half = 1 << (2 - z)
            corner = (a << (3 - z), b << (3 - z))
            if any(c > y or c + 2 * half - 1 < x for c, x, y in zip(corner, lo, hi)):
                continue
            for h in range(4):
                sub = (corner[0] + (h >> 1) * half, corner[1] + (h & 1) * half)
                if all(c <= y and c + half - 1 >= x for c, x, y in zip(sub, lo, hi)):
                    want.add((z, a, b, h))
        met = {n[:3] for n in want}
        fixed = {s for s in run("midpoint", "fixed") if s[:3] in met}
        assert fixed == want
        lost["corner"] += len(want - run("corner", "fixed"))
        lost["printed"] += len(want - run("midpoint", "printed"))
    assert lost["corner"] and lost["printed"]


def test_next_slot_visits_the_allowed_slots(spark):
    rows = [(lo, hi, h) for lo in range(8) for hi in range(8) if lo & ~hi == 0 for h in range(8) if h | lo == h and h & hi == h and h != hi]
    got = spark.createDataFrame(rows, "l long, u long, h long").select("*", bits.next_slot("h", "l", "u").alias("n")).collect()
    for r in got:
        assert r.n == min(x for x in range(r.h + 1, 8) if x | r.l == x and x & r.u == x)


def random_points(rng, n, k, w):
    return list({tuple(rng.getrandbits(w) if rng.random() < 0.5 else rng.getrandbits(max(1, w // 3)) for _ in range(k)) for _ in range(n)})


@pytest.mark.parametrize("seed, k, w", [(1, 1, 8), (2, 2, 8), (3, 3, 6), (4, 2, 16)])
def test_bulk_build_equals_insertion(spark, seed, k, w):
    rng = random.Random(seed)
    points = random_points(rng, 120, k, w)
    local = local_of(points, k, w)
    want = {(z, p, c, n) for z, p, c, n in local.shape()}
    for kw in ({"layers": 0}, {"layers": 2}, {"target_rows": 10}):
        ix = index_of(spark, points, k, w, **kw)
        got = {(r.layer, tuple(r[f"p{i}"] for i in range(k)), r.n_children, r.n_p) for r in ix.nodes.collect()}
        assert got == want
        deep = {(r.layer, tuple(r[f"p{i}"] for i in range(k)), r.parent_layer) for r in layout.parents(ix).collect()}
        assert deep == {(n.layer, n.prefix, above) for n, above in local.nodes()}
    by_layers = nodes_by_layers(ix.entries, ix.spec)
    assert {(r.layer, r.n_children, r.n_p) for r in by_layers.collect()} == {(z, c, n) for z, _, c, n in want}
    total = ix.nodes.agg(F.sum("n_p"), F.sum("n_s"), F.count("*"), F.max("layer")).first()
    assert total[0] == len(points) and total[1] == total[2] - 1 and total[3] < w


def test_signed_codes(spark):
    rows = [(-5.0, 1.0), (-0.5, 2.0), (0.0, -3.0), (7.5, 4.0), (1e300, -1e-300)]
    df = spark.createDataFrame(rows, "x double, y double")
    ix = build(df, CubeSpec.infer(df, ("x", "y")))
    assert ix.nodes.agg(F.sum("n_p")).first()[0] == 5
    first = ix.entries.orderBy("zkey").select(encode.decode_double("d0")).first()[0]
    assert first < 0  # negative numbers come first in key order


def test_updates_touch_at_most_two_nodes(spark):
    rng = random.Random(9)
    points = random_points(rng, 80, 2, 8)
    ix = index_of(spark, points, 2, 8, layers=2)
    new = [p for p in random_points(rng, 40, 2, 8) if p not in set(points)]
    got = update.touched_by_insert(ix, spark.createDataFrame(new, "d0 long, d1 long")).collect()
    assert len(got) == len(new)
    for r in got:
        t = local_of(points, 2, 8).insert((r.d0, r.d1))
        assert (r.created, r.modified, r.moved, r.reparented) == (t.created, t.modified, t.moved, t.reparented)
        assert r.created + r.modified <= 2 and r.moved <= 1
    for r in update.touched_by_delete(ix, ix.entries).collect():
        t = local_of(points, 2, 8).delete((r.d0, r.d1))
        assert (r.modified, r.deleted, r.moved) == (t.modified, t.deleted, t.moved)


def test_insert_and_delete_undo_each_other(spark):
    rng = random.Random(3)
    points = random_points(rng, 100, 2, 8)
    ix = index_of(spark, points[:60], 2, 8, layers=2)
    more = spark.createDataFrame(points[60:], "d0 long, d1 long")
    print_of = lambda i: tuple(update.fingerprint(i).first())
    grown = update.insert(ix, more, Cut(2))
    assert print_of(grown) == print_of(index_of(spark, points, 2, 8, layers=3))
    assert print_of(update.delete(grown, more)) == print_of(ix)
    assert print_of(index_of(spark, points[::-1], 2, 8, layers=0)) == print_of(grown)


def test_local_trie_and_blob():
    rng = random.Random(7)
    for k, w in ((1, 8), (2, 8), (3, 5)):
        points = random_points(rng, 150, k, w)
        trie = local_of(points, k, w)
        assert sorted(unpack(pack(trie), k, w)) == sorted(points)
        lo, hi = (2,) * k, (1 << (w - 1),) * k
        seen = Visit()
        assert sorted(trie.range(lo, hi, seen)) == sorted(p for p in points if all(a <= v <= b for v, a, b in zip(p, lo, hi)))
        assert seen.nodes <= len(list(trie.nodes()))
        assert all(trie.contains(p) for p in points)
        for p in points:
            trie.delete(p)
        assert trie.n == 0 and not trie.root.slots


@pytest.mark.parametrize("k, w, n", [(1, 8, 60), (2, 8, 150), (3, 5, 200), (4, 20, 200), (2, 64, 150), (2, 8, 1), (17, 6, 40)])
def test_packed_bits_are_those_of_the_measure(spark, k, w, n):
    rng = random.Random(k * w)
    points = random_points(rng, n, k, w) if w < 64 else [(a - (1 << 63), b - (1 << 63)) for a, b in random_points(rng, n, 2, 64)]
    ix = index_of(spark, points, k, w, layers=0)
    blob = pack_shards(ix).first()
    assert blob.body_bits == layout.described_nodes(ix).agg(F.sum("bits")).first()[0] and len(blob.body) == -(-blob.body_bits // 8)
    for parts in (ix, index_of(spark, points, k, w, layers=2)):
        assert sorted(tuple(r) for r in unpack_shards(pack_shards(parts), k, w).collect()) == sorted(points)


def test_shard_blobs_and_descents(spark):
    rng = random.Random(11)
    points = random_points(rng, 200, 2, 10)
    ix = index_of(spark, points, 2, 10, layers=3)
    back = unpack_shards(pack_shards(ix), 2, 10).collect()
    assert sorted(tuple(r) for r in back) == sorted(points)
    boxes = [(0, 10, 500, 10, 700), (1, 0, 1023, 0, 1023), (2, 300, 200, 0, 1023), (3, 77, 77, 0, 1023)]
    table = spark.createDataFrame(boxes, "qid long, lo0 long, hi0 long, lo1 long, hi1 long")
    trie = local_of(points, 2, 10)
    for r in q.descend(ix, table, ix.nodes, layout.slots(ix)).collect():
        seen, (_, a, b, c, d) = Visit(), boxes[r.qid]
        n = len(trie.range((a, c), (b, d), seen)) if a <= b else 0
        if a <= b:
            assert (r.nodes_visited, r.slots_tested, r.entries_decoded, r.matches) == (seen.nodes, seen.slots, seen.entries, n)
        assert r.matches == n


def test_edge_boxes(spark):
    rng = random.Random(2)
    points = random_points(rng, 150, 2, 8)
    ix = index_of(spark, points, 2, 8, layers=2)
    for lo, hi in (({}, {}), ({0: 5, 1: 5}, {0: 5, 1: 5}), ({0: 9}, {0: 3}), ({0: 300}, {}), ({0: -4}, {1: 1 << 40}), ({0: 3}, {1: 40})):
        want = sorted(p for p in points if all(p[i] >= v for i, v in lo.items()) and all(p[i] <= v for i, v in hi.items()))
        for skip in (False, True):
            assert sorted((r.d0, r.d1) for r in q.range_query(ix, lo, hi, skip).collect()) == want


def test_duplicate_and_null_policies(spark):
    df = spark.createDataFrame([(1, 1, "a"), (1, 1, "b"), (2, None, "c")], "x long, y long, t string")
    spec = lambda **kw: CubeSpec.infer(df, ("x", "y"), (8, 8), **kw)
    assert build(df, spec()).entries.count() == 1
    grouped = build(df, spec(duplicates="group"), payload=["t"]).entries.first()
    assert [p.t for p in grouped.payload] == ["a", "b"]
    assert build(df, spec(null_policy="lowest")).entries.count() == 2
    with pytest.raises(Exception, match="share a point"):
        build(df, spec(duplicates="error"), layers=0).entries.collect()
    assert CubeSpec.from_json(spec().to_json()) == spec()


def test_empty_index(spark):
    df = spark.createDataFrame([], "x long, y long")
    ix = build(df, CubeSpec.infer(df, ("x", "y"), (8, 8)))
    assert ix.nodes.count() == 0 and ix.shards.count() == 0 and q.range_query(ix, {}, {}).count() == 0


def test_node_counts_of_clusters(spark):
    """The two cluster offsets differ only in the exponent border between them;
    the one at the border has more nodes, the more so the more dimensions."""
    ids = datagen.ids(spark, 20_000, 4)
    n = {}
    for k in (2, 5):
        for off in (0.4, 0.5):
            p = datagen.cluster(ids, k, off, uniform=datagen.uniform_hash)
            n[k, off] = build(p, CubeSpec.infer(p, tuple(f"x{i}" for i in range(k))), layers=14).nodes.count()
    assert n[2, 0.5] > n[2, 0.4] and n[5, 0.5] / n[5, 0.4] > n[2, 0.5] / n[2, 0.4]


def test_kd_trees():
    rng = random.Random(4)
    points = random_points(rng, 200, 2, 8)
    tree = kd.InsertionTree(2)
    for p in points:
        tree.insert(p)
    found, visited = tree.range((10, 10), (90, 200))
    assert sorted(found) == sorted(p for p in points if 10 <= p[0] <= 90 and 10 <= p[1] <= 200) and visited <= len(points)


def test_size_models(spark):
    row = spark.range(1).select(*[measures.model_bytes(m, F.lit(3)).alias(m) for m in measures.SIZE_MODELS]).first()
    assert (row.double_array, row.object_array, row.kd1, row.kd2, row.critbit1, row.critbit2) == (24, 44, 95, 103, 88, 69)


def test_plans_push_filters_and_shuffle_once(spark, data, tmp_path):
    from cubetrie.sources import store

    li = spark.read.parquet(f"{data}/lineitem.parquet")
    ix = build(li, CubeSpec.infer(li, ("l_partkey", "l_suppkey"), (16, 16)), layers=8)
    path = str(tmp_path / "index")
    store.save(ix, path)
    plan = q.range_query(store.load(spark, path), {0: 100}, {0: 300})._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(zkey), IsNotNull(d0), GreaterThanOrEqual(zkey" in plan.replace("\n", "") or "GreaterThanOrEqual(zkey" in plan
    from cubetrie.operators.build import inner_nodes

    saved = Index(ix.spec, store.load(spark, path).entries)
    assert inner_nodes(saved)._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1
    assert "Python" not in inner_nodes(saved)._jdf.queryExecution().toString()


def test_versions_of_a_saved_index(spark, tmp_path):
    from cubetrie.sources import store

    rng = random.Random(6)
    points = random_points(rng, 200, 2, 8)
    cut, path = Cut(3), str(tmp_path / "index")
    store.save(index_of(spark, points[:150], 2, 8, cut=cut), path, group_rows=20)
    old = store.load(spark, path)
    more = spark.createDataFrame(points[150:], "d0 long, d1 long")
    assert store.insert(old, more) == 2
    now = store.load(spark, path)
    rows = lambda ix: sorted((r.d0, r.d1) for r in ix.entries.collect())
    assert rows(now) == sorted(points) and rows(old) == rows(store.load(spark, path, 1)) == sorted(points[:150])
    gone = now.entries.select("d0", "d1")
    with pytest.raises(store.ConcurrentUpdate):
        store.delete(old, gone)
    assert store.delete(now, gone) == 3
    assert store.load(spark, path).entries.count() == 0
    assert index_of(spark, points, 2, 8, cut=cut).nodes.count() > 1


def test_one_of_two_writers_wins(spark, tmp_path):
    from concurrent.futures import ThreadPoolExecutor

    from cubetrie.sources import store

    path = str(tmp_path / "index")
    store.save(index_of(spark, [(i, i) for i in range(50)], 2, 8, layers=2), path)
    old = store.load(spark, path)

    def add(k):
        try:
            return store.insert(old, spark.createDataFrame([(100 + k, 3)], "d0 long, d1 long"))
        except store.ConcurrentUpdate:
            return None

    with ThreadPoolExecutor(4) as pool:
        assert sorted(pool.map(add, range(4)), key=str) == [2, None, None, None]
    assert store.load(spark, path).entries.count() == 51


def test_queries_and_updates_read_only_the_files_they_meet(spark, tmp_path):
    """Doubles of both signs, whose keys are bytes."""
    from cubetrie.sources import store

    p = datagen.cube(spark.range(3000), 3, uniform=datagen.uniform_hash).drop("id").select(F.col("x0") - 0.5, F.col("x1") * 100, "x2").toDF("x0", "x1", "x2")
    ix, path = build(p, CubeSpec.infer(p, ("x0", "x1", "x2")), target_rows=50), str(tmp_path / "index")
    store.save(ix, path, group_rows=30)
    saved = store.load(spark, path)
    files = lambda df: len(df.inputFiles())
    groups = saved.saved.outlines.select("file").distinct().count()
    assert groups > 64 and files(saved.entries) == groups
    lo, hi = (spark.createDataFrame([r], "x double, y double, z double").select(*[encode.encode_double(c) for c in "xyz"]).first() for r in ((-0.1, 20.0, 0.5), (0.1, 30.0, 0.8)))
    found = q.range_query(saved, dict(enumerate(lo)), dict(enumerate(hi)))
    want = p.where("x0 BETWEEN -0.1 AND 0.1 AND x1 BETWEEN 20 AND 30 AND x2 BETWEEN 0.5 AND 0.8").count()
    assert found.count() == want > 0 and files(found) < groups / 3
    one = saved.entries.limit(1).select("d0", "d1", "d2")
    assert files(saved.around(one)) == 1 and q.contains(saved, one).first().found
    assert q.contains_one(saved, dict(enumerate(one.first()))) and not q.contains_one(saved, {0: 1, 1: 2, 2: 3})
    assert store.delete(saved, one) == 2
    now = store.load(spark, path)
    assert now.entries.count() == 2999
    kept = {r.file for r in now.saved.outlines.select("file").distinct().collect()}
    assert len(kept & {r.file for r in saved.saved.outlines.select("file").distinct().collect()}) == groups - 1


@pytest.mark.parametrize("k", [2, 3, 10])
def test_cut_has_no_heavy_shard(spark, k):
    ids = spark.range(8000)
    dims = [f"x{i}" for i in range(k)]
    odd = spark.createDataFrame([tuple([-1.0] * k)], ", ".join(f"{d} double" for d in dims))
    sets = [datagen.cube(ids, k, uniform=datagen.uniform_hash).drop("id").union(odd), datagen.cluster(ids, k, 0.4, uniform=datagen.uniform_hash).drop("id"), datagen.cluster(ids, k, 0.5, uniform=datagen.uniform_hash).drop("id")]
    sets.append(sets[0].withColumn("x0", F.when(F.col("x0") < 0.5, 0.0).otherwise(F.col("x0"))))
    for p in sets:
        ix = build(p, CubeSpec.infer(p, tuple(dims)), target_rows=400)
        sizes = [r["n"] for r in ix.shards.select("n").collect()]
        assert sum(sizes) == p.distinct().count() and max(sizes) <= 800 and len(sizes) >= 10
        if k == 2:
            assert ix.nodes.count() == build(p, CubeSpec.infer(p, tuple(dims)), layers=0).nodes.count()


def test_boxes_meet_shards_by_stripes(spark, monkeypatch):
    rng = random.Random(8)
    points = random_points(rng, 400, 2, 10)
    ix = index_of(spark, points, 2, 10, target_rows=10)
    boxes = [(i, *sorted(rng.randrange(1024) for _ in range(2)), *sorted(rng.randrange(1024) for _ in range(2))) for i in range(40)] + [(90, 7, 3, 0, 9)]
    table = spark.createDataFrame(boxes, "qid long, lo0 long, hi0 long, lo1 long, hi1 long")
    want = sorted((i, a, b) for i, x, y, u, v in boxes for a, b in points if x <= a <= y and u <= b <= v)
    for limit in (q.BROADCAST_ROWS, 45, 3):
        monkeypatch.setattr(q, "BROADCAST_ROWS", limit)
        assert sorted((r.qid, r.d0, r.d1) for r in q.range_batch(ix, table).collect()) == want


def test_insertion_trees_replay_the_load(spark, data):
    from cubetrie.queries.core import LOAD_ORDER, _insertion_points

    _, e = _insertion_points(spark, data)
    want = {}
    for r in sorted(e.collect(), key=lambda r: tuple(r[c] for c in LOAD_ORDER)):
        want.setdefault(r.shard, []).append((r.x, r.y))
    for r in QUERIES["kd_insertion_depths"](spark, data).collect():
        depths, nodes = [], []
        for p in want[r.shard]:  # depth: how many earlier points lie on the path
            box, d = [(-math.inf, math.inf)] * 2, 0
            for at, p0 in nodes:
                if all(a <= v < b for v, (a, b) in zip(p, at)):
                    d = max(d, len(p0[1]) + 1)
                    last = (at, p0)
            path = [] if not nodes else [*last[1][1], last[1][0]]
            box = [(-math.inf, math.inf)] * 2
            for z, anc in enumerate(path):
                lo, hi = box[z % 2]
                box[z % 2] = (anc[z % 2], hi) if p[z % 2] >= anc[z % 2] else (lo, anc[z % 2])
            nodes.append((box, (p, path)))
            depths.append(len(path))
        assert (r["n"], r.max_depth, r.sum_depth) == (len(depths), max(depths), sum(depths))


def test_every_hundredth_point_has_its_neighbours(spark, data):
    li, o = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("lineitem", "orders"))
    totals = {r.o_orderkey: r.o_totalprice for r in o.select("o_orderkey", "o_totalprice").collect()}
    seen = {}
    for r in sorted(li.select("l_orderkey", "l_linenumber", "l_extendedprice").collect()):
        if r.l_orderkey in totals:
            seen.setdefault((r.l_extendedprice, totals[r.l_orderkey]), len(seen) + 1)
    want = set()
    for (px, py), probe in seen.items():
        if probe % 100 == 0:
            near = sorted(((x - px) * (x - px) + (y - py) * (y - py), i) for (x, y), i in seen.items())[:5]
            want |= {(probe, k + 1, i) for k, (_, i) in enumerate(near)}
    got = QUERIES["knn_exact"](spark, data).collect()
    assert {(r.probe, r["rank"], r.id) for r in got} == want and len(got) == 5 * (len(seen) // 100)
