"""Helpers shared by the text operators: written cut points in the folder that
the cluster shares, stable hashes, and bounded slices of Arrow batches."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


_temporary: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """A folder of this application in the one that ``spark.checkpoint.dir`` names.
    Where that is unset, a temporary folder on a single machine, an error on a
    cluster, whose machines would not see it."""
    app = spark.sparkContext.applicationId
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that all machines share")
        if app not in _temporary:
            _temporary[app] = tempfile.mkdtemp(prefix="shared_")
        found = _temporary[app]
    return f"{found.rstrip('/')}/{app}"


def remove_written(spark: SparkSession) -> None:
    """Delete all tables that :func:`materialize` wrote in this application; call
    it when no result of an operator will be read any more."""
    path = spark._jvm.org.apache.hadoop.fs.Path(shared_dir(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def fresh_names(df: DataFrame, *wanted: str) -> list[str]:
    """Names like ``wanted`` that ``df`` does not have, whatever the case of their
    letters."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def has_map(kind: T.DataType) -> bool:
    """Does a value of this type hold a map? Maps are neither hashed nor compared."""
    if isinstance(kind, T.MapType):
        return True
    if isinstance(kind, T.ArrayType):
        return has_map(kind.elementType)
    return isinstance(kind, T.StructType) and any(has_map(f.dataType) for f in kind.fields)


def row_digest(df: DataFrame) -> Column:
    """A 256-bit digest of all columns of a row; maps count as their JSON text."""
    plain = [F.to_json(F.struct(F.col(f"`{f.name}`"))).alias(f.name) if has_map(f.dataType) else F.col(f"`{f.name}`") for f in df.schema.fields]
    return F.sha2(F.to_json(F.struct(*plain), {"ignoreNullFields": "false"}), 256)


def materialize(df: DataFrame, label: str = "t") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: later
    stages start from files that outlive any executor."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}_{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def id_remainder(id_col: str, modulus: int) -> Column:
    """crc32 of the id written as text, modulo ``modulus`` (null for a null id)."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % modulus


def text_or_empty(text_col: str) -> Column:
    return F.coalesce(F.col(text_col), F.lit(""))


def slices(batch: pa.RecordBatch, text_col: str, max_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Zero-copy slices of ``batch`` whose text column holds at most
    ``max_bytes`` bytes each; a single longer text is a slice of its own."""
    i = batch.schema.get_field_index(text_col)
    sizes = pa.compute.fill_null(pa.compute.binary_length(batch.column(i)), 0).to_pylist()
    start, held = 0, 0
    for k, n in enumerate(sizes):
        if k > start and held + n > max_bytes:
            yield batch.slice(start, k - start)
            start, held = k, 0
        held += n
    if start < batch.num_rows:
        yield batch.slice(start)


def flat_bytes(column: pa.Array):
    """(uint8 view of the texts laid end to end, int64 offsets of length n+1)
    of a string column; nulls count as empty texts."""
    import numpy as np

    texts = pa.compute.fill_null(column, "")
    if not pa.types.is_large_string(texts.type):
        texts = texts.cast(pa.large_string())
    buffers = texts.buffers()
    offsets = np.frombuffer(buffers[1], np.int64, len(texts) + 1, texts.offset * 8) if len(texts) else np.zeros(1, np.int64)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]
