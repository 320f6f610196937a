"""Approximate nearest neighbours by cosine: one HNSW graph per shard, stored as
flat neighbour arrays, the shards' results merged.

A node is a direction: the vector divided by its largest component and rounded to 40
binary places, so that parallel vectors are one node. It carries the smallest ids of its vectors, one
more than a query asks for, so a vector that a third of all rows share costs one
node, and parallel vectors tie. Nodes are dealt by hash into shards; graphs are
built one shard per task and written to the shared folder, one row per shard of
flat arrays: ids, directions, levels, and the links of all layers end to end.

A search broadcasts queries in blocks of at most ``QUERY_BYTES`` and walks every
shard's graph in place: no graph is copied or shuffled, and a shard answers a query
with ``k`` rows. The whole beam is scored again in double precision before the
``k`` best are taken, and a window merges the shards' answers.

A shard holds ``SHARD_ROWS`` nodes or more: as many as deal the nodes evenly over
the cores, up to ``SHARD_BYTES`` of directions, for the work of a search grows with
the number of shards.

Defined cases: vectors that are null, empty, zero or hold null or non-finite
components take no part; vectors are compared with those of their own dimension;
an id with several vectors stands for the smallest of them, in the order of arrays,
and a query never finds its own id; ties go to the smaller id; fewer candidates
than asked for give fewer rows; an empty table gives an empty result; other columns
are ignored."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cubetrie.llm import hnsw
from cubetrie.llm.common import materialize

SHARD_ROWS, SHARD_BYTES, QUERY_BYTES, BEAM = 8192, 64 << 20, 32 << 20, 128


def usable(vec_col: str) -> Column:
    """True for vectors that take part."""
    v = F.col(vec_col).cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return F.coalesce((F.size(v) > 0) & finite & F.exists(v, lambda x: x != 0), F.lit(False))


def vectors_of(rows: DataFrame, vec_col="embedding", id_col="vec_id") -> DataFrame:
    """(vec_id, v): the vectors that take part, one for each id."""
    kept = rows.where(usable(vec_col) & F.col(id_col).isNotNull())
    return kept.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).alias("v")).groupBy("vec_id").agg(F.min("v").alias("v"))


def direction(v: Column) -> Column:
    """A vector divided by its largest component, in steps of 2^-40."""
    wide = v.cast("array<double>")
    largest = F.array_max(F.transform(wide, F.abs))
    step = F.lit(float(1 << 40))
    return F.transform(wide, lambda x: F.rint(x / largest * step) / step + F.lit(0.0))  # no negative zero


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = column.combine_chunks()
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), -1) if len(flat) else np.zeros((0, 1))


INDEX = "dim int, shard int, n int, ids binary, held binary, directions binary, levels binary, links binary"


def build_index(vectors: DataFrame, keep_ids: int = 6, shard_rows: int | None = None) -> DataFrame:
    """The graphs of all shards as a written table, a row per shard: its nodes'
    ids (int64, as many as ``held`` says for each), directions (double), levels and
    links (int32, the tables of all layers, lowest first)."""
    first = Window.partitionBy("v").orderBy("vec_id")
    kept = vectors.select("vec_id", direction(F.col("v")).alias("v")).withColumn("nth", F.row_number().over(first)).where(F.col("nth") <= keep_ids)
    nodes = materialize(kept.groupBy("v").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")).withColumn("dim", F.size("v")), "ann_nodes")
    cores = vectors.sparkSession.sparkContext.defaultParallelism
    most = F.greatest(F.lit(1024.0), F.lit(SHARD_BYTES / 8) / F.col("dim"))
    per_shard = F.lit(float(shard_rows)) if shard_rows else F.least(most, F.greatest(F.lit(float(SHARD_ROWS)), F.col("n") / cores))
    sizes = nodes.groupBy("dim").agg(F.count("*").alias("n")).select("dim", F.ceil(F.col("n") / per_shard).cast("int").alias("shards"))
    # one row for each dimension that occurs
    total = sizes.agg(F.sum("shards")).first()[0] or 1
    dealt = nodes.join(sizes, "dim").withColumn("shard", F.pmod(F.xxhash64("v"), F.col("shards")).cast("int")).drop("shards")

    def graph(key, t):
        t = t.sort_by([("first_id", "ascending")])
        x = _matrix(t["v"]).astype(np.float64)
        g = hnsw.build((x / np.linalg.norm(x, axis=1)[:, None]).astype(np.float32))
        ids = t["ids"].combine_chunks()
        raw = [ids.flatten().to_numpy().astype(np.int64), pa.compute.list_value_length(ids).to_numpy().astype(np.int32), x, g.level.astype(np.int32), np.concatenate([z.astype(np.int32).reshape(-1) for z in g.neighbours])]
        row = [pa.array([key[0].as_py()], pa.int32()), pa.array([key[1].as_py()], pa.int32()), pa.array([len(x)], pa.int32()), *[pa.array([r.tobytes()], pa.binary()) for r in raw]]
        return pa.table(dict(zip(("dim", "shard", "n", "ids", "held", "directions", "levels", "links"), row)))

    return materialize(dealt.withColumn("first_id", F.col("ids")[0]).repartition(2 * int(total), "dim", "shard").groupBy("dim", "shard").applyInArrow(graph, INDEX), "ann_graphs")


def _graph_of(row: dict) -> tuple[hnsw.Graph, np.ndarray, list[np.ndarray]]:
    """The graph of an index row, its directions as unit vectors in double
    precision, and the ids of its nodes."""
    n = row["n"]
    x = np.frombuffer(row["directions"], np.float64).reshape(n, -1)
    unit = x / np.linalg.norm(x, axis=1)[:, None]
    level, links = np.frombuffer(row["levels"], np.int32).astype(np.int64), np.frombuffer(row["links"], np.int32).astype(np.int64)
    tables, at = [], 0
    for z in range(int(level.max()) + 1):
        width = 2 * hnsw.LINKS if z == 0 else hnsw.LINKS
        tables.append(links[at : at + n * width].reshape(n, width))
        at += n * width
    held = np.frombuffer(row["held"], np.int32)
    ids = np.split(np.frombuffer(row["ids"], np.int64), np.cumsum(held)[:-1])
    return hnsw.Graph(unit.astype(np.float32), level, tables, 0), unit, ids


FOUND = "query_id long, vec_id long, score double"


def _answers(row: dict, who: np.ndarray, y: np.ndarray, k: int, beam: int):
    """(query_id, vec_id, score) of the ``k`` best of one shard for unit queries ``y``."""
    graph, unit, ids_of = _graph_of(row)
    out = [], [], []
    step = 1024
    for at in range(0, len(y), step):
        q = y[at : at + step]
        found, _ = hnsw.search(graph, q.astype(np.float32), min(beam, len(unit)), beam)
        for i, nodes in enumerate(found):
            nodes = nodes[nodes >= 0]
            cos = unit[nodes] @ q[i]
            # of equal directions, and equal cosines, the smaller ids; fewer nodes than k have no better ones left out
            tie = np.rint(cos * 1e11)
            own, best = who[at + i], []
            for j in np.argsort(-tie, kind="stable"):
                if len(best) >= k and -tie[j] > best[k - 1][0]:
                    break
                best += [(-tie[j], v, cos[j]) for v in ids_of[nodes[j]].tolist() if v != own]
                best.sort()
                del best[k:]
            for _, v, c in best:
                out[0].append(own)
                out[1].append(v)
                out[2].append(c)
    return out


def search_index(index: DataFrame, queries: DataFrame, k: int = 5, beam: int = BEAM) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` nearest of every row of
    ``queries`` (vec_id, v), its own id left out."""
    spark = queries.sparkSession
    asked = materialize(queries.select("vec_id", direction(F.col("v")).alias("v")).withColumn("dim", F.size("v")), "ann_queries")
    values = asked.agg(F.sum("dim")).first()[0] or 0
    blocks = int(8 * values // QUERY_BYTES) + 1
    shards = index.count()
    graphs = index.repartition(max(1, 2 * shards))  # a task for each shard, or a few

    def walk(shared):
        def run(batches):
            by_dim = shared.value
            for b in batches:
                for row in b.to_pylist():
                    if row["dim"] in by_dim:
                        who, y = by_dim[row["dim"]]
                        q, v, c = _answers(row, who, y, k, beam)
                        yield pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(v, pa.int64()), pa.array(c, pa.float64())], names=["query_id", "vec_id", "score"])

        return run

    parts = spark.createDataFrame([], FOUND)
    for block in range(blocks):
        own = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == block).toArrow()  # QUERY_BYTES, more or less
        by_dim = {}
        for dim in set(own["dim"].to_pylist()):
            t = own.filter(pa.compute.equal(own["dim"], dim))
            y = _matrix(t["v"]).astype(np.float64)
            by_dim[dim] = t["vec_id"].to_numpy(), y / np.linalg.norm(y, axis=1)[:, None]
        shared = spark.sparkContext.broadcast(by_dim)
        parts = parts.unionByName(materialize(graphs.mapInArrow(walk(shared), FOUND), "ann_found"))
        shared.unpersist()
    return _ranked(parts, k)


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, p: s + p)
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def _ranked(pairs: DataFrame, k: int) -> DataFrame:
    """The ``k`` best of each query. Cosines that differ by rounding alone, beyond
    eleven digits, are a tie."""
    order = Window.partitionBy("query_id").orderBy(F.desc(F.rint(F.col("score") * F.lit(1e11))), "vec_id")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def exact_neighbours(vectors: DataFrame, queries: DataFrame, k: int = 5) -> DataFrame:
    """The same by brute force, for measuring recall on small tables."""
    q = queries.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"))
    pairs = vectors.join(q, (F.size("v") == F.size("q")) & (F.col("vec_id") != F.col("query_id"))).withColumn("score", cosine(F.col("v"), F.col("q")))
    return _ranked(pairs, k)


def nearest_neighbours(rows: DataFrame, is_query: Column, k: int = 5, vec_col="embedding", id_col="vec_id") -> DataFrame:
    """(query_id, rank, vec_id, score): scores are taken again from the vectors as
    they were given."""
    vectors = materialize(vectors_of(rows, vec_col, id_col), "ann_vectors")
    found = search_index(build_index(vectors, k + 1), vectors.where(is_query), k).select("query_id", "vec_id")
    asked = vectors.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"))
    return _ranked(found.join(vectors, "vec_id").join(asked, "query_id").select("query_id", "vec_id", cosine(F.col("v"), F.col("q")).alias("score")), k)
