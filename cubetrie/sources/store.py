"""A saved index: Parquet files of entries in key order, outlines of the shards, and
a manifest file for each version.

Shards follow each other in key order, and as many as make up ``GROUP_ROWS`` points
are a group: a directory, written by a task of its own, of whatever number the size
of the index asks for. The outlines say which group holds a shard and what box its
points lie in, so a query reads only the groups that it meets, for codes of any
width and number, and an update reads and writes only those that it touches. Groups
that an update leaves alone are shared by the versions, so readers of an older one
go on undisturbed.

A version is committed by putting its manifest where none was: of two writers that
start from one version, one fails."""

from __future__ import annotations

import json
import os
import uuid
from dataclasses import dataclass

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubetrie.functions import bits
from cubetrie.operators.build import Cut, Index, distinct_entries
from cubetrie.sources.scratch import scratch_table
from cubetrie.spec import CubeSpec

GROUP_ROWS = 4_000_000
#: Groups of shards are broadcast up to so many shards, and joined beyond.
BROADCAST_SHARDS = 100_000


class ConcurrentUpdate(RuntimeError):
    """Another writer has put a newer version in place."""


@dataclass(frozen=True)
class Files:
    """What a version of an index reads: see :class:`cubetrie.operators.build.Saved`."""

    path: str
    version: int
    schema: T.StructType
    outlines: DataFrame

    def read(self, outlines: DataFrame) -> DataFrame:
        spark = outlines.sparkSession
        files = sorted(r[0] for r in outlines.select("file").distinct().collect())  # a row for each group
        return spark.read.schema(self.schema).parquet(*[f"{self.path}/{f}" for f in files]) if files else spark.createDataFrame([], self.schema)


def _claim(spark: SparkSession, path: str, text: str) -> None:
    """Put a small file where none is, or raise ConcurrentUpdate."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = target.getFileSystem(spark._jsc.hadoopConfiguration())
    if fs.getScheme() == "file":  # Hadoop's own check of a local file is not atomic
        final = target.toUri().getPath()
        os.makedirs(os.path.dirname(final), exist_ok=True)
        draft = f"{os.path.dirname(final)}/.{uuid.uuid4().hex}"
        with open(draft, "w") as f:
            f.write(text)
        try:
            os.link(draft, final)
        except FileExistsError:
            raise ConcurrentUpdate(f"{path} is there already") from None
        finally:
            os.remove(draft)
        return
    try:
        out = fs.create(target, False)
    except Py4JJavaError as e:
        if "FileAlreadyExists" in str(e.java_exception):
            raise ConcurrentUpdate(f"{path} is there already") from None
        raise
    out.write(bytearray(text.encode()))
    out.close()


def _grouped(outlines: DataFrame, group_rows: int) -> DataFrame:
    """``outlines`` plus ``grp``: shards side by side in key order, a group each
    ``group_rows`` points. One task over as many rows as there are shards."""
    before = F.sum("n").over(Window.orderBy("min_zkey").rowsBetween(Window.unboundedPreceding, -1))
    return outlines.withColumn("grp", F.floor(F.coalesce(before, F.lit(0)) / group_rows).cast("int"))


def _write(ix: Index, path: str, version: int, group_rows: int) -> DataFrame:
    """Write the entries in groups; the outlines of their shards, with their files."""
    ix, folder = written(ix), f"v{version}_{uuid.uuid4().hex}"
    outlines = scratch_table(_grouped(ix.shards, group_rows))
    shards = outlines.count()
    if shards:
        groups = outlines.agg(F.max("grp")).first()[0] + 1
        of = outlines.select("shard", "grp")
        rows = ix.entries.join(F.broadcast(of) if shards <= BROADCAST_SHARDS else of, "shard").select(*ix.entries.columns, "grp")
        rows.repartitionByRange(groups, "grp").sortWithinPartitions("grp", "zkey").write.partitionBy("grp").parquet(f"{path}/{folder}")
    return outlines.withColumn("file", F.concat(F.lit(f"{folder}/grp="), F.col("grp").cast("string"))).drop("grp")


def _commit(spark: SparkSession, path: str, version: int, spec: CubeSpec, schema: T.StructType, cut: Cut | None, outlines: DataFrame) -> None:
    folder = f"outlines/{version}_{uuid.uuid4().hex}"
    outlines.write.parquet(f"{path}/{folder}")
    steps = []
    for step, rows in cut.steps if cut else ():
        name = f"cut/{uuid.uuid4().hex}"
        step.write.parquet(f"{path}/{name}")
        steps.append([name, rows])
    text = {"spec": json.loads(spec.to_json()), "schema": schema.jsonValue(), "version": version, "outlines": folder, "first": cut.first if cut else None, "steps": steps}
    _claim(spark, f"{path}/manifest/{version:08d}.json", json.dumps(text))


def save(ix: Index, path: str, group_rows: int = GROUP_ROWS) -> None:
    """Write a new index as version 1."""
    outlines = _write(ix, path, 1, group_rows)
    _commit(ix.entries.sparkSession, path, 1, ix.spec, ix.entries.schema, ix.cut, outlines)


def manifest(spark: SparkSession, path: str, version: int | None = None) -> dict:
    """The manifest of a version, the latest by default."""
    rows = spark.read.text(f"{path}/manifest", wholetext=True).select("value", F.col("_metadata.file_name").alias("name"))
    wanted = rows.where(F.col("name") == f"{version:08d}.json") if version else rows.orderBy(F.desc("name"))
    for r in wanted.limit(2).collect():
        try:
            return json.loads(r["value"])
        except json.JSONDecodeError:  # a version that is being put in place
            continue
    raise FileNotFoundError(f"no version {version or ''} in {path}")


def load(spark: SparkSession, path: str, version: int | None = None) -> Index:
    """The index as of a version, the latest by default."""
    m = manifest(spark, path, version)
    schema = T.StructType.fromJson(m["schema"])
    files = Files(path, m["version"], schema, spark.read.parquet(f"{path}/{m['outlines']}"))
    cut = Cut(m["first"], tuple((spark.read.parquet(f"{path}/{name}"), rows) for name, rows in m["steps"])) if m["first"] is not None else None
    return Index(CubeSpec.from_json(json.dumps(m["spec"])), files.read(files.outlines), cut, files)


def _replace(ix: Index, points: DataFrame, change, group_rows: int) -> int:
    """Commit the next version of a saved index, in which the groups that hold the
    shards of ``points`` are written anew with what ``change`` makes of their entries."""
    spark, s, files = ix.entries.sparkSession, ix.spec, ix.saved
    if files is None or ix.cut is None:
        raise ValueError("the index must have been loaded and know its cut")
    version = files.version + 1
    if manifest(spark, files.path)["version"] != files.version:
        raise ConcurrentUpdate(f"version {files.version} is no longer the latest")
    placed = scratch_table(ix.cut.shard_of(points, s).withColumn("zkey", bits.zkey(s.codes, s.w)))
    met = scratch_table(files.outlines.join(placed.select("shard").distinct(), "shard", "left_semi").select("file").distinct())
    there = files.read(met)
    wrote = _write(Index(s, change(there, placed), ix.cut), files.path, version, group_rows)
    kept = files.outlines.join(met, "file", "left_anti").select(*wrote.columns)
    _commit(spark, files.path, version, s, files.schema, ix.cut, kept.unionByName(wrote))
    return version


def insert(ix: Index, points: DataFrame, group_rows: int = GROUP_ROWS) -> int:
    """Add encoded ``points`` (codes and payload) to a saved index: the number of the
    version that has them. Points already there stay as they were."""
    s = ix.spec

    def grown(there: DataFrame, placed: DataFrame) -> DataFrame:
        fresh = placed.join(there.select(*s.codes), s.codes, "left_anti")
        return there.unionByName(fresh.select(*[c for c in there.columns if c in fresh.columns]), allowMissingColumns=True)

    return _replace(ix, distinct_entries(points, s), grown, group_rows)


def delete(ix: Index, points: DataFrame, group_rows: int = GROUP_ROWS) -> int:
    """Take encoded ``points`` out of a saved index: the number of the version."""
    s = ix.spec
    return _replace(ix, points.select(*s.codes).distinct(), lambda there, placed: there.join(placed.select(*s.codes), s.codes, "left_anti"), group_rows)


def written(ix: Index) -> Index:
    """The index with its entries written to the scratch folder: what is derived
    from it then starts from files. One built for one pass has its points there."""
    if ix.points is not None:
        return ix
    return Index(ix.spec, scratch_table(ix.entries), ix.cut)
