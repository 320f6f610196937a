"""Incremental loading of an index from a stream, and event-time aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubetrie.functions.encode import encode
from cubetrie.operators.build import Cut, build
from cubetrie.sources import store
from cubetrie.spec import CubeSpec


def stream_index(source: DataFrame, spec: CubeSpec, path: str, cut: Cut, checkpoint: str, payload=()):
    """Start a query that inserts every micro-batch into the saved index at
    ``path``. A replayed batch changes nothing, as the index is a set."""

    def add(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        points = encode(batch, spec, payload)
        try:
            there = store.load(spark, path)
        except Exception as e:  # no index yet
            if "PATH_NOT_FOUND" not in str(e):
                raise
            store.save(build(points, spec, cut, encoded=True), path)
            return
        store.insert(there, points)  # reads and writes the groups of its shards only

    return source.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed(events: DataFrame, time: str = "ts", size: str = "1 day", slide: str | None = None, late: str | None = "1 hour", keys=()) -> DataFrame:
    """Counts and sums of events by tumbling or sliding windows."""
    rows = events.withWatermark(time, late) if late else events
    w = F.window(time, size, slide) if slide else F.window(time, size)
    return rows.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def sessions(events: DataFrame, time: str = "ts", gap: str = "30 minutes", late: str | None = "1 hour", key: str = "user_id") -> DataFrame:
    rows = events.withWatermark(time, late) if late else events
    return rows.groupBy(F.session_window(time, gap).alias("w"), key).agg(F.count("*").alias("n"))
