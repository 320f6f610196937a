"""A folder for written intermediate tables that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


_temporary: dict[str, str] = {}


def scratch_dir(spark: SparkSession) -> str:
    """A folder of this application in the one that ``spark.checkpoint.dir`` names.
    Where that is unset, a temporary folder on a single machine, an error on a
    cluster, whose machines would not see it."""
    app = spark.sparkContext.applicationId
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that all machines share")
        if app not in _temporary:
            _temporary[app] = tempfile.mkdtemp(prefix="cube_")
        found = _temporary[app]
    return f"{found.rstrip('/')}/{app}"


def remove_scratch(spark: SparkSession) -> None:
    """Delete all tables that :func:`scratch_table` wrote in this application; call it
    when nothing derived from them will be read any more."""
    path = spark._jvm.org.apache.hadoop.fs.Path(scratch_dir(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def scratch_table(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read again."""
    path = f"{scratch_dir(df.sparkSession)}/table_{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
