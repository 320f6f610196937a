"""Streaming queries over ``events``. Each runs the available data to its end and
returns the final table."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from cubetrie.queries.registry import query, table
from cubetrie.sources import store
from cubetrie.sources.scratch import scratch_dir
from cubetrie.spec import CubeSpec
from cubetrie.streaming import ingest


STATE_CLASS = "spark.sql.streaming.stateStore.providerClass"
STATE_ON_DISK = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def _source(spark, sf, per_trigger=3):
    """``events`` as a stream of ten files by time."""
    path = f"{scratch_dir(spark)}/stream_{uuid.uuid4().hex}"
    e = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    e.repartitionByRange(10, "ts").write.parquet(path)
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def _final(df, mode="complete"):
    """The table that a stream leaves, in files: what all batches gave, or in mode
    ``complete`` the last of them."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/stream_{uuid.uuid4().hex}"
    out = df.writeStream.outputMode(mode).option("checkpointLocation", f"{path}_log").trigger(availableNow=True)
    done = []

    def put(batch, batch_id):
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")  # a replayed batch replaces itself
        done.append(f"{path}/batch={batch_id}")

    kept = spark.conf.get(STATE_CLASS, None)
    spark.conf.set(STATE_CLASS, STATE_ON_DISK)  # state grows with the table
    try:
        run = out.format("parquet").option("path", path).start() if mode == "append" else out.foreachBatch(put).start()
        run.awaitTermination()
    finally:
        spark.conf.unset(STATE_CLASS) if kept is None else spark.conf.set(STATE_CLASS, kept)
    found = [path] if mode == "append" else done[-1:] if mode == "complete" else sorted(set(done))
    return spark.read.schema(df.schema).parquet(*found) if found else spark.createDataFrame([], df.schema)


_DAY = "SELECT epoch_us(date_trunc('day', ts)) AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL"


@query(_DAY)
def stream_events_tumbling(spark, sf):
    return _final(ingest.windowed(_source(spark, sf), late=None)).select(F.unix_micros("w.start").alias("start"), "n", "total")


@query("SELECT s * 21600000000 AS start, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT value, unnest([epoch_us(ts) // 21600000000 - k FOR k IN [0, 1, 2, 3]]) AS s FROM events) GROUP BY ALL")
def stream_events_sliding(spark, sf):
    return _final(ingest.windowed(_source(spark, sf), slide="6 hours", late=None)).select(F.unix_micros("w.start").alias("start"), "n", "total")


@query("""WITH a AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM b GROUP BY user_id, s""")
def stream_events_session(spark, sf):
    # one batch: each reads and writes the state of its users' sessions, and writes all sessions so far
    return _final(ingest.sessions(_source(spark, sf, 100), late=None)).select("user_id", F.unix_micros("w.start").alias("start"), "n")


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedupe(spark, sf):
    s = _source(spark, sf, 100)  # one batch: nothing is late
    twice = s.unionByName(s).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return _final(twice.select("event_id"), "append").agg(F.count("*").alias("n"))


@query()
def stream_late(spark, sf):
    return _final(ingest.windowed(_source(spark, sf), late="1 hour"), "append").agg(F.count("*").alias("closed_windows"), F.sum("n").alias("n"))


@query("SELECT DISTINCT epoch_us(ts) AS d0, user_id AS d1 FROM events")
def stream_index_final(spark, sf):
    from cubetrie.operators.build import Cut

    path = f"{scratch_dir(spark)}/index_{uuid.uuid4().hex}"
    source = _source(spark, sf)
    spec = CubeSpec(("ts", "user_id"), (64, 64))
    ingest.stream_index(source, spec, path, Cut(20), f"{path}_log").awaitTermination()
    return store.load(spark, path).entries.select("d0", "d1")


@query("SELECT event_id FROM events WHERE (value BETWEEN 10 AND 20 AND user_id < 50) OR (value BETWEEN 100 AND 110 AND user_id >= 50)")
def stream_static_box(spark, sf):
    boxes = spark.createDataFrame([(10.0, 20.0, 0, 49), (100.0, 110.0, 50, 1 << 40)], "lo double, hi double, ulo long, uhi long")
    e = _source(spark, sf)
    inside = F.col("value").between(F.col("lo"), F.col("hi")) & F.col("user_id").between(F.col("ulo"), F.col("uhi"))
    return _final(e.join(F.broadcast(boxes), inside).select("event_id"), "append")


@query("""SELECT shard, n, common, CASE WHEN differing = 0 THEN 64 ELSE 64 - length(bin(differing)) END AS shared_layers FROM (
SELECT user_id % 4 AS shard, count(*) AS n, bit_and(epoch_us(ts)) AS common, xor(bit_and(epoch_us(ts)), bit_or(epoch_us(ts))) AS differing FROM events GROUP BY ALL)""")
def stream_state_shard(spark, sf):
    """For each shard, kept as state: points seen, the bits that all their codes have, and
    how many leading layers they share."""

    def grown(key, batches, state):
        n, every, some = state.get if state.exists else (0, -1, 0)
        for b in batches:
            codes = b["code"].to_numpy(np.int64)
            n, every, some = n + len(codes), every & int(np.bitwise_and.reduce(codes)), some | int(np.bitwise_or.reduce(codes))
        state.update((n, every, some))
        yield pd.DataFrame({"shard": [key[0]], "n": [n], "common": [every], "shared_layers": [64 - (every ^ some).bit_length()]})

    rows = _source(spark, sf).select((F.col("user_id") % 4).alias("shard"), F.unix_micros("ts").alias("code")).groupBy("shard")
    got = rows.applyInPandasWithState(grown, "shard long, n long, common long, shared_layers long", "n long, every long, some long", "update", "NoTimeout")
    last = _final(got, "update").groupBy("shard").agg(F.max(F.struct("n", "common", "shared_layers")).alias("x"))
    return last.select("shard", "x.*")


@query("SELECT 'memory' AS sink, count(*) AS n FROM events UNION ALL SELECT 'parquet', count(*) FROM events UNION ALL SELECT 'foreach', count(*) FROM events")
def stream_sinks(spark, sf):
    base = f"{scratch_dir(spark)}/sink_{uuid.uuid4().hex}"
    # a memory table is in the driver: it gets the count, of all events, and not the events
    name = f"sink_{uuid.uuid4().hex}"
    counted = _source(spark, sf).agg(F.count("*").alias("n"))
    counted.writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", f"{base}_ml").trigger(availableNow=True).start().awaitTermination()
    a = spark.table(name).agg(F.coalesce(F.max("n"), F.lit(0)).alias("n"))
    _source(spark, sf).select("event_id").writeStream.format("parquet").option("path", f"{base}_p").option("checkpointLocation", f"{base}_pl").trigger(availableNow=True).start().awaitTermination()
    b = spark.read.parquet(f"{base}_p").agg(F.count("*").alias("n"))

    def write(batch, batch_id):
        batch.write.mode("overwrite").parquet(f"{base}_f/batch={batch_id}")  # a replayed batch replaces itself

    _source(spark, sf).select("event_id").writeStream.foreachBatch(write).option("checkpointLocation", f"{base}_fl").trigger(availableNow=True).start().awaitTermination()
    c = spark.read.parquet(f"{base}_f").agg(F.count("*").alias("n"))
    named = [x.select(F.lit(sink).alias("sink"), "n") for x, sink in ((a, "memory"), (b, "parquet"), (c, "foreach"))]
    return named[0].unionByName(named[1]).unionByName(named[2])
