"""Per-shard passes in Arrow: packed bit strings."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.functions import bits
from cubetrie.operators.build import Index, shard_reps
from cubetrie.operators.packing import Shape, addresses, below_root, body_of, pack, shape_of, unpack


def pack_shards(ix: Index) -> DataFrame:
    """(shard, n, head, body, body_bits, above): the two bit strings of each shard, how
    many bits of the body are used: those that the size measure counts, and the bits that
    the codes of the shard have above their width."""
    k, w = ix.spec.k, ix.spec.w

    def packed(key, t):
        t = t.sort_by("zkey")
        points = np.stack([t[f"d{i}"].to_numpy() for i in range(k)], axis=1)
        # keys put negative codes first, slots last
        points = points[np.argsort(addresses(points, np.zeros(len(points), np.int64), w), kind="stable")]
        high = points[0] >> w if w < 64 else np.zeros(k, np.int64)  # one for a shard
        head, body, bits = pack(points, k, w)
        return pa.table({"shard": t["shard"].slice(0, 1), "n": pa.array([t.num_rows], pa.int64()), "head": pa.array([head], pa.binary()), "body": pa.array([body], pa.binary()), "body_bits": pa.array([bits], pa.int64()), "above": pa.array([high], pa.list_(pa.int64()))})

    return ix.entries.select("shard", "zkey", *ix.spec.codes).groupBy("shard").applyInArrow(packed, "shard string, n long, head binary, body binary, body_bits long, above array<long>")


def pack_whole(ix: Index) -> DataFrame:
    """(part, n, body, body_bits): the body of the whole set in parts, which end to end
    have the bits that the size measure counts: the root's string, those of the nodes
    above shards, and those of the nodes of each shard of two points or more. ``n``
    counts the postfixes. A task packs a shard, and one the nodes above them."""
    s = ix.spec
    k, w = s.k, s.w
    schema = "part string, n long, body binary, body_bits long"

    def part(name, shape, points):
        body, used = body_of(shape, points, k, w) if len(shape.layer) else (b"", 0)
        posts = int((shape.child < 0).sum())
        return pa.table({"part": [name], "n": pa.array([posts], pa.int64()), "body": pa.array([body], pa.binary()), "body_bits": pa.array([used], pa.int64())})

    def sorted_points(t):
        t = t.sort_by("zkey")
        points = np.stack([t[c].to_numpy() for c in s.codes], axis=1)
        order = np.argsort(addresses(points, np.zeros(len(points), np.int64), w), kind="stable")  # slots of negative codes last
        return points[order], t["n"].to_numpy()[order]

    def hung(points, outside):
        """The layer of the parent of top nodes: the root is none of codes with bits above their width."""
        return outside if outside > 0 or w == 64 or not (points[0] >> w).any() else -1

    def inside(key, t):
        points, _ = sorted_points(t)
        return part(t["shard"][0].as_py(), below_root(shape_of(points, w), hung(points, t["outside"][0].as_py())), points)

    def above(key, t):
        points, n = sorted_points(t)
        shape = shape_of(points, w)
        shape.child = np.where((shape.child < 0) & (n[shape.point] > 1), len(points), shape.child)  # a shard's own nodes stand there
        return part("above", below_root(shape, hung(points, 0)), points)

    def root(key, t):
        t = t.sort_by("addr")
        points, m, zero = np.stack([t[c].to_numpy() for c in s.codes], axis=1), t.num_rows, np.zeros(1, np.int64)
        return part("root", Shape(zero, zero - 1, zero, np.zeros(m, np.int64), t["addr"].to_numpy(), np.where(t["n"].to_numpy() > 1, 1, -1), np.arange(m)), points)

    tops = shard_reps(ix).where("n > 1").select("shard", "n", F.greatest("lcp_left", "lcp_right", F.lit(0)).alias("outside"))
    shards = ix.entries.select("shard", "zkey", *s.codes).join(tops, "shard").groupBy("shard").applyInArrow(inside, schema)
    low = [F.col(f"lo{i}").alias(c) for i, c in enumerate(s.codes)]  # of a shard of one point, the point
    high = [a.alias(f"a{i}") for i, a in enumerate(bits.above(s.codes, w))]
    reps = ix.shards.select("n", F.col("min_zkey").alias("zkey"), *low)
    tree = reps.select("*", *high, F.lit(0).alias("all")).groupBy("all", *[f"a{i}" for i in range(len(high))]).applyInArrow(above, schema)
    each = ix.shards.where("shard_layer > 0").select("n", *low).unionByName(ix.entries.where("shard_layer = 0").select(F.lit(1).cast("long").alias("n"), *s.codes))
    slots = each.groupBy(bits.address(s.codes, 0, w).alias("addr")).agg(F.sum("n").alias("n"), *[F.min(c).alias(c) for c in s.codes])
    return slots.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(root, schema).unionByName(tree).unionByName(shards)


def unpack_shards(shards: DataFrame, k: int, w: int) -> DataFrame:
    """Entries of packed shards."""

    def read(batches):
        for b in batches:
            for head, body, above in zip(*[c.to_pylist() for c in b.columns]):
                points = unpack(head, body, k, w) | (np.array(above, np.int64) << min(w, 63))
                yield pa.RecordBatch.from_arrays([pa.array(points[:, i]) for i in range(k)], names=[f"d{i}" for i in range(k)])

    return shards.select("head", "body", "above").mapInArrow(read, ", ".join(f"d{i} long" for i in range(k)))
