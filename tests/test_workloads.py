"""Every experiment workload at a small size, and published node counts."""

import os

import pytest

from cubetrie import workloads
from cubetrie.operators.build import build
from cubetrie.sources import datagen
from cubetrie.spec import CubeSpec

SMALL = {"W13": (2,), "W15": (2,), "W16": (2,), "W17": (2,), "W18": (3,), "W19": (4,)}
#: Thousands of nodes of a million points, as published, by k.
PUBLISHED = {
    "CU": {2: 623, 3: 450, 5: 284, 10: 199, 15: 138},
    "CL4": {2: 684, 3: 534, 5: 397, 10: 139, 15: 54},
    "CL5": {2: 718, 3: 629, 5: 743, 10: 995, 15: 932},
}


@pytest.mark.parametrize("name", sorted(workloads.WORKLOADS, key=lambda w: int(w[1:])))
def test_workload_runs(spark, data, name, monkeypatch):
    """Each structure answers alike: the same rows returned, the same hits, nothing left."""
    from cubetrie.operators import measures

    def once(run, per=None, runs=1):  # one run, as what it returns and not its time is tested
        rows = run().count()
        return {"mean_us": 1.0, "min_us": 1.0, "max_us": 1.0, "rows": rows}

    monkeypatch.setattr(measures, "timed", once)
    got = workloads.run(spark, name, data, n=300, k=SMALL.get(name), warm=0).collect()
    assert got and all(r.value is not None and r.value >= 0 and r.workload == name for r in got)
    by = {}
    for r in got:
        by.setdefault((r.dataset, r.k, r.metric), {})[r.structure] = r.value
    for (_, _, metric), values in by.items():
        if metric in ("rows_returned", "hit_share"):
            assert len(set(values.values())) == 1
        if metric.startswith("left_after"):
            assert set(values.values()) == {0.0}
    if name == "W4":
        assert {r.structure for r in got} == set(workloads.STRUCTURES)


def test_warm_up(spark):
    workloads.warm_up(spark, 500)


CELLS = [("CU", 2), ("CL4", 3)] if not os.environ.get("ALL_CELLS") else [(d, k) for d, row in PUBLISHED.items() for k in row]


@pytest.mark.parametrize("dataset, k", CELLS)
def test_published_node_counts(spark, dataset, k):
    """A million points; ALL_CELLS=1 runs all fifteen cells."""
    ids = datagen.ids(spark, 1_000_000, 8)
    p = datagen.cube(ids, k, uniform=datagen.uniform_hash) if dataset == "CU" else datagen.cluster(ids, k, {"CL4": 0.4, "CL5": 0.5}[dataset], uniform=datagen.uniform_hash)
    n = build(p, CubeSpec.infer(p, tuple(f"x{i}" for i in range(k)))).nodes.count()
    assert abs(n / 1000 - PUBLISHED[dataset][k]) <= 0.01 * PUBLISHED[dataset][k] + 1


def test_size_grows_away_at_the_exponent_border(spark):
    from cubetrie.operators import measures

    size = {}
    for offset in (0.4, 0.5):
        p = datagen.cluster(datagen.ids(spark, 40_000, 4), 5, offset, uniform=datagen.uniform_hash)
        size[offset] = measures.space(build(p, CubeSpec.infer(p, tuple(f"x{i}" for i in range(5))))).first().object_bytes
    assert size[0.5] > size[0.4]
