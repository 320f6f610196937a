"""kD-trees: the first replays insertions in load order, round robin over the
dimensions, and so depends on that order; the second is built in bulk by medians,
one level of the whole tree at a time."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.operators.query import BROADCAST_ROWS
from cubetrie.sources.scratch import scratch_table


#: Cells of up to so many rows are sorted by one task each; larger ones are ranked by
#: range partitions of all rows.
WINDOW_ROWS = 1_000_000


def _turn(dims: list[str], level: int) -> list[str]:
    return [dims[(level + i) % len(dims)] for i in range(len(dims))]


def _ranks(rows: DataFrame, order: list[str], large: bool) -> DataFrame:
    """``rows`` plus ``_r``, the place in its cell by ``order``, and ``_n``, the rows
    of the cell."""
    own = Window.partitionBy("cell")
    if not large:
        return rows.withColumns({"_r": F.row_number().over(own.orderBy(*order)), "_n": F.count("*").over(own)})
    # a range of the order is one partition: its place is the rows of earlier ranges and its own number
    dealt = scratch_table(rows.repartitionByRange("cell", *order).withColumn("_part", F.spark_partition_id()))
    sizes = dealt.groupBy("cell", "_part").agg(F.count("*").alias("_c"))
    offsets = sizes.withColumns({"_before": F.sum("_c").over(own.orderBy("_part")) - F.col("_c"), "_n": F.sum("_c").over(own)}).drop("_c")
    inside = F.row_number().over(Window.partitionBy("cell", "_part").orderBy(*order))
    return dealt.withColumn("_r", inside).join(F.broadcast(offsets), ["cell", "_part"]).withColumn("_r", F.col("_r") + F.col("_before")).drop("_before", "_part")  # ranges times cells


def median_cells(e: DataFrame, dims: list[str], leaf: int = 64, levels: int | None = None, window_rows: int = WINDOW_ROWS) -> DataFrame:
    """``e`` plus ``cell`` (a path of 0 and 1) and ``depth``: cells are halved at
    their exact middle row in dimension depth mod k, ties broken by the other
    dimensions, so sizes of a level differ by one row at most. A level's cells are
    split side by side; ``e`` holds distinct points."""
    n = e.count()
    depth = levels if levels is not None else max(0, (max(1, -(-n // leaf)) - 1).bit_length())
    out = e.withColumn("cell", F.lit(""))
    for z in range(depth):
        ranked = _ranks(out, _turn(dims, z), (n >> z) > window_rows)
        out = ranked.withColumn("cell", F.concat("cell", F.when(F.col("_r") * 2 <= F.col("_n") + 1, F.lit("0")).otherwise(F.lit("1")))).drop("_r", "_n")
    return out.withColumn("depth", F.lit(depth))


def cells(celled: DataFrame, dims: list[str]) -> DataFrame:
    """Outline and size of each cell."""
    return celled.groupBy("cell").agg(F.count("*").alias("n"), *[F.min(d).alias(f"lo_{d}") for d in dims], *[F.max(d).alias(f"hi_{d}") for d in dims])


def splits(celled: DataFrame, dims: list[str], level: int) -> DataFrame:
    """(cell, split): the inner nodes of a level, each with the last point of its left
    half, dimensions in the order that the level compares."""
    left = celled.where(F.substring("cell", level + 1, 1) == "0")
    return left.groupBy(F.substring("cell", 1, level).alias("cell")).agg(F.max(F.array(*_turn(dims, level))).alias("split"))


def locate(celled: DataFrame, points: DataFrame, dims: list[str], depth: int) -> DataFrame:
    """``points`` plus the ``cell`` in which a descent from the root ends. Inner nodes
    are a table of their level; small ones are broadcast."""
    out = points.withColumn("cell", F.lit(""))
    for z in range(depth):
        level = splits(celled, dims, z)
        out = out.join(F.broadcast(level) if 1 << z <= BROADCAST_ROWS else level, "cell", "left")
        side = F.when(F.array(*_turn(dims, z)) <= F.col("split"), F.lit("0")).otherwise(F.lit("1"))
        out = out.withColumn("cell", F.concat("cell", side)).drop("split")
    return out


def range_query(celled: DataFrame, dims: list[str], bounds: dict[str, tuple]) -> DataFrame:
    """Cells that the box meets, then their rows tested."""
    met = cells(celled, dims)
    for d, (lo, hi) in bounds.items():
        met = met.where((F.col(f"hi_{d}") >= lo) & (F.col(f"lo_{d}") <= hi))
    rows = celled.join(met.select("cell"), "cell", "left_semi")
    for d, (lo, hi) in bounds.items():
        rows = rows.where(F.col(d).between(lo, hi))
    return rows


def contains(celled: DataFrame, probes: DataFrame, dims: list[str], depth: int) -> DataFrame:
    """Each probe descends to a cell and is looked for there."""
    hit = celled.select("cell", *dims).withColumn("_hit", F.lit(True))
    found = locate(celled, probes, dims, depth).join(hit, ["cell", *dims], "left")
    return found.withColumn("found", F.coalesce("_hit", F.lit(False))).drop("_hit", "cell")


def delete(celled: DataFrame, gone: DataFrame, dims: list[str], depth: int) -> DataFrame:
    """Rows left after deleting points, each looked for in its cell; cells keep their
    outline until rebuilt."""
    return celled.join(locate(celled, gone.select(*dims).distinct(), dims, depth), ["cell", *dims], "left_anti")


class InsertionTree:
    """The first tree, in memory: a node holds one point and splits by dimension
    depth mod k."""

    def __init__(self, k: int):
        self.k, self.root, self.depths = k, None, []

    def insert(self, p) -> int:
        node, depth = self.root, 0
        if node is None:
            self.root = [p, None, None]
            return 0
        while True:
            if node[0] == p:
                return -1
            side = 1 + (p[depth % self.k] >= node[0][depth % self.k])
            depth += 1
            if node[side] is None:
                node[side] = [p, None, None]
                return depth
            node = node[side]

    def find(self, p) -> tuple[bool, int]:
        """Is the point there, and how many nodes were visited?"""
        node, depth, visited = self.root, 0, 0
        while node is not None:
            visited += 1
            if node[0] == p:
                return True, visited
            node = node[1 + (p[depth % self.k] >= node[0][depth % self.k])]
            depth += 1
        return False, visited

    def range(self, lo, hi) -> tuple[list, int]:
        out, visited, stack = [], 0, [(self.root, 0)] if self.root else []
        while stack:
            node, depth = stack.pop()
            visited += 1
            p, d = node[0], depth % self.k
            if all(a <= v <= b for v, a, b in zip(p, lo, hi)):
                out.append(p)
            if node[1] is not None and lo[d] < p[d]:
                stack.append((node[1], depth + 1))
            if node[2] is not None and hi[d] >= p[d]:
                stack.append((node[2], depth + 1))
        return out, visited


def _tree(t: pa.Table, dims: list[str], order: list[str]) -> tuple[InsertionTree, list[int]]:
    tree = InsertionTree(len(dims))
    t = t.sort_by([(c, "ascending") for c in order])
    return tree, [tree.insert(p) for p in zip(*[t[d].to_pylist() for d in dims])]


def _by_shard(e: DataFrame, dims: list[str], order: list[str], shard: str) -> DataFrame:
    return e.select(*dims, *[c for c in order if c not in dims], F.col(shard).cast("string").alias("_shard"))


def insertion_depths(e: DataFrame, dims: list[str], order: list[str], shard: str) -> DataFrame:
    """(shard, n, max_depth, sum_depth) of the first tree, built shard by shard in
    the order of columns that tell all rows apart. Shards must be of bounded size, as
    those of an index are."""

    def replay(key, t):
        _, depths = _tree(t, dims, order)
        kept = [d for d in depths if d >= 0]
        return pa.table({"shard": pa.array([str(key[0].as_py())]), "n": pa.array([len(kept)], pa.int64()), "max_depth": pa.array([max(kept, default=0)], pa.int64()), "sum_depth": pa.array([sum(kept)], pa.int64())})

    return _by_shard(e, dims, order, shard).groupBy("_shard").applyInArrow(replay, "shard string, n long, max_depth long, sum_depth long")


def insertion_range(e: DataFrame, dims: list[str], order: list[str], shard: str, lo: list, hi: list) -> DataFrame:
    """(``dims``, visited): the points in a box, each with the nodes that its shard's
    first tree visited to find them."""
    kinds = dict(e.dtypes)

    def search(key, t):
        tree, _ = _tree(t, dims, order)
        found, visited = tree.range(lo, hi)
        columns = {d: pa.array([p[i] for p in found], t.schema.field(d).type) for i, d in enumerate(dims)}
        return pa.table(columns | {"visited": pa.array([visited] * len(found), pa.int64())})

    return _by_shard(e, dims, order, shard).groupBy("_shard").applyInArrow(search, ", ".join(f"{d} {kinds[d]}" for d in dims) + ", visited long")


def insertion_contains(e: DataFrame, probes: DataFrame, dims: list[str], order: list[str], shard: str) -> DataFrame:
    """(``dims``, found, visited) of ``probes``, which hold the column ``shard`` too."""
    kinds = dict(e.dtypes)

    def search(key, t, asked):
        tree, _ = _tree(t, dims, order)
        got = [tree.find(p) for p in zip(*[asked[d].to_pylist() for d in dims])]
        return pa.table({d: asked[d] for d in dims} | {"found": pa.array([f for f, _ in got], pa.bool_()), "visited": pa.array([v for _, v in got], pa.int64())})

    rows = _by_shard(e, dims, order, shard).groupBy("_shard")
    asked = probes.select(*dims, F.col(shard).cast("string").alias("_shard")).groupBy("_shard")
    return rows.cogroup(asked).applyInArrow(search, ", ".join(f"{d} {kinds[d]}" for d in dims) + ", found boolean, visited long")


def insertion_delete(e: DataFrame, gone: DataFrame, dims: list[str], order: list[str], shard: str) -> DataFrame:
    """(``dims``) left when the points ``gone`` (with the column ``shard``) are found in
    their shard's first tree and taken out of it."""
    found = insertion_contains(e, gone, dims, order, shard).where("found").select(*dims)
    return e.join(found, dims, "left_anti").select(*dims)
