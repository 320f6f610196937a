"""The format ``cubetrie``: a Python data source over the outlines of a saved index's
groups, which prunes groups by pushed box filters before rows are read.

The source itself reads the small outline table (one row per group of files, handed
over as an option), so that it works on any store; :func:`read` then reads the files
that are left, whose row groups Spark prunes."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, InputPartition, LessThanOrEqual

from cubetrie.operators.query import in_box
from cubetrie.sources import store

class ShardOutlines(DataSource):
    @classmethod
    def name(cls):
        return "cubetrie"

    def schema(self):
        k = int(self.options["k"])
        return "file string, " + ", ".join(f"lo{i} long, hi{i} long" for i in range(k))

    def reader(self, schema):
        return OutlineReader(json.loads(self.options["outlines"]), int(self.options["k"]))


class OutlineReader(DataSourceReader):
    def __init__(self, rows, k):
        self.rows, self.k, self.tests = rows, k, []

    def pushFilters(self, filters):
        kinds = {GreaterThanOrEqual: lambda a, b: a >= b, LessThanOrEqual: lambda a, b: a <= b, EqualTo: lambda a, b: a == b}
        for f in filters:
            name = f.attribute[0] if hasattr(f, "attribute") else ""
            if type(f) in kinds and name[:2] in ("lo", "hi"):
                place = 1 + 2 * int(name[2:]) + (name[:2] == "hi")
                self.rows = [r for r in self.rows if kinds[type(f)](r[place], f.value)]
            yield f  # Spark tests again, which is cheap on outlines

    def partitions(self):
        return [InputPartition(0)]

    def read(self, partition):
        for r in self.rows:
            yield tuple(r)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(ShardOutlines)


def outlines(spark: SparkSession, path: str) -> DataFrame:
    """(file, lo0, hi0, ..) of the groups of the saved index."""
    ix = store.load(spark, path)
    k = ix.spec.k
    each = ix.saved.outlines.groupBy("file").agg(*[f(f"{e}{i}").alias(f"{e}{i}") for i in range(k) for e, f in (("lo", F.min), ("hi", F.max))])
    rows = each.select("file", *[c for i in range(k) for c in (f"lo{i}", f"hi{i}")]).collect()  # a row for each group of millions
    return spark.read.format("cubetrie").option("k", k).option("outlines", json.dumps([list(r) for r in rows])).load()


def read(spark: SparkSession, path: str, lo: dict[int, int] | None = None, hi: dict[int, int] | None = None) -> DataFrame:
    """Entries of the saved index in the box ``lo`` .. ``hi``, from the groups that
    meet it."""
    kept, ix = outlines(spark, path), store.load(spark, path)
    for i, v in (lo or {}).items():
        kept = kept.where(F.col(f"hi{i}") >= v)
    for i, v in (hi or {}).items():
        kept = kept.where(F.col(f"lo{i}") <= v)
    return ix.saved.read(kept).where(in_box(ix.spec.codes, lo or {}, hi or {}))
