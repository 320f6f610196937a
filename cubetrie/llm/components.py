"""Connected components of a large sparse graph by repeated DataFrame joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.llm.common import materialize


def connected_components(edges: DataFrame, src="a", dst="b") -> DataFrame:
    """(node, label): the smallest node of its component for every node of
    ``edges``. Each round takes the least label of the neighbours and then the
    label of the label, so labels travel twice as far each time; the rounds are
    written to the shared folder. No table is broadcast: of each round the driver would
    hold one, as long as its plan lives. Nodes without an edge are not in the result."""
    both = materialize(edges.select(F.col(src).alias("node"), F.col(dst).alias("other")).union(edges.select(F.col(dst), F.col(src))).distinct(), "edges")
    labels = materialize(both.groupBy("node").agg(F.least(F.col("node"), F.min("other")).alias("label")), "labels")
    while True:
        around = both.join(labels.select(F.col("node").alias("other"), F.col("label").alias("l")).hint("shuffle_hash"), "other").groupBy("node").agg(F.min("l").alias("l"))
        least = labels.join(around.hint("shuffle_hash"), "node").select("node", F.col("label").alias("old"), F.least("label", "l").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("further"))
        found = materialize(least.join(jump.hint("shuffle_hash"), "label").select("node", "old", F.least("label", "further").alias("label")), "labels")
        if found.where("old <> label").isEmpty():
            return found.select("node", "label")
        labels = found.select("node", "label")
