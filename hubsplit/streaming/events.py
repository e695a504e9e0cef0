"""Streams over the events table: file source, event-time windows, de-duplication, running in-degrees.

A drained stream must equal the batch query over all events, which is what the oracles compute.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import cut, shared_folder

#: State lies in RocksDB, outside the heap and within a bound, as results of a stream may hold as many keys as the input.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "400",
}


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs the stream over what is there and returns its result table."""
    spark = stream.sparkSession
    name = f"stream_{uuid.uuid4().hex}"
    running = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    running.awaitTermination()
    return spark.table(name)


def _run(stream: DataFrame, sink: str, mode: str) -> str:
    """Runs the stream over what is there, with state and output below the shared folder; returns their folder."""
    spark = stream.sparkSession
    folder = f"{shared_folder(spark)}/stream_{uuid.uuid4().hex}"
    before = {k: spark.conf.get(k, None) for k in STATE}
    try:
        for k, v in STATE.items():
            spark.conf.set(k, v)
        writer = stream.writeStream.format(sink).outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True)
        running = writer.start(f"{folder}/rows") if sink == "parquet" else writer.start()  # takes the settings with it
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    running.awaitTermination()
    return folder


def appended(stream: DataFrame) -> DataFrame:
    """As drained in append mode, for results of any size: rows go to files, not to the driver."""
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{_run(stream, 'parquet', 'append')}/rows")


def final_state(stream: DataFrame) -> DataFrame:
    """(key, value) of the only stateful operator when the stream is drained: in complete mode its result, of any size."""
    folder = _run(stream, "noop", "complete")
    return stream.sparkSession.read.format("statestore").load(f"{folder}/state").select("key", "value")


def tumbling(spark: SparkSession, sf_dir: str, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    out = drained(event_stream(spark, sf_dir).withWatermark("ts", "10 minutes").groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")))
    return out.select(F.unix_seconds("w.start").alias("start_s"), "event_type", "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    twice = event_stream(spark, sf_dir)
    twice = twice.select("event_id", "user_id", "ts", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    return appended(twice.withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    users = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drained(event_stream(spark, sf_dir).join(users, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")))


def running_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """In-degree of event types as events come in: the table a drifting hub set is watched by."""
    return drained(event_stream(spark, sf_dir).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.count(F.lit(1)).alias("n"))).select("event_type", "n")


def append_edges(layout, batch: DataFrame):
    """A micro-batch of new edges joins a stored layout by its current hubs; results never depend on which vertices are hubs."""
    from ..layout.builder import HubSplit

    key = F.broadcast(layout.hubs.select(F.col("id").alias("dst"), "hub_rank"))
    new = batch.select("src", "dst").distinct()
    flipped = layout.flipped.unionByName(new.join(key, "dst").select(F.expr(f"hub_rank div {layout.h} + 1").alias("block"), "src", "dst", "hub_rank")).distinct()
    sparse = layout.sparse.unionByName(new.join(key.select("dst"), "dst", "left_anti").select("src", "dst")).distinct()
    return HubSplit(cut(flipped), cut(sparse), layout.hubs, layout.h, layout.blocks)
