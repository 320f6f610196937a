"""A plain quadtree without prefix sharing: every prefix with two points or more
below it is a node, also where it has one child only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.functions import bits
from cubetrie.operators.build import Index
from cubetrie.operators.query import in_box, nodes_in_box


def nodes(ix: Index, layers: tuple[int, ...] | None = None) -> DataFrame:
    """(layer, prefix.., n): n points below; the root always stands. It makes a row
    of each point and layer (of ``layers``, all if None), as a tree without sharing
    does."""
    s = ix.spec
    each = ix.entries.select(*s.codes).withColumn("layer", F.explode(F.array(*[F.lit(z) for z in (range(s.w) if layers is None else layers)])))
    p = [bits.prefix(c, F.col("layer"), s.w).alias(f"p{i}") for i, c in enumerate(s.codes)]
    return each.select("layer", *p).groupBy("layer", *ix.prefixes).agg(F.count("*").alias("n")).where((F.col("n") > 1) | (F.col("layer") == 0))


def visited(ix: Index, tree: DataFrame, lo: dict[int, int], hi: dict[int, int]) -> DataFrame:
    """The nodes of ``tree`` (see :func:`nodes`) that a descent with the box visits, and
    whether each is covered."""
    return nodes_in_box(ix, tree, lo, hi)


def range_query(ix: Index, tree: DataFrame, lo: dict[int, int], hi: dict[int, int], layer: int) -> DataFrame:
    """Entries of the box, by the nodes of one layer: those of covered nodes without a
    test, those of nodes that the box meets in part, and those that stand alone above
    the layer, with one."""
    s = ix.spec
    p = {f"p{i}": bits.prefix(c, layer, s.w) for i, c in enumerate(s.codes)}
    at = visited(ix, tree.where(F.col("layer") == layer), lo, hi).select(*ix.prefixes, "covered")
    every = tree.where(F.col("layer") == layer).select(*ix.prefixes, F.lit(True).alias("stands"))
    rows = ix.entries.withColumns(p).join(every, ix.prefixes, "left").join(at, ix.prefixes, "left")
    inside = in_box(s.codes, lo, hi)
    kept = rows.where(F.coalesce("covered", F.lit(False)) | ((F.col("covered").isNotNull() | F.col("stands").isNull()) & inside))
    return kept.drop(*ix.prefixes, "stands", "covered")
