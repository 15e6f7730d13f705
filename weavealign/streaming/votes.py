"""Arriving votes and elements: windows, sessions, duplicates, and matching against a static index."""

from __future__ import annotations

import datetime
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.kept import folder, remove

PROVIDER = "spark.sql.streaming.stateStore.providerClass"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
BOUNDED = "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage"
MEMORY = "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB"
#: No vote is as late as this.
END = datetime.datetime(9999, 12, 1)


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream: event_type is the function, value its vote (below 15: 0, above 70: 1, else abstain)."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return with_votes(spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir))


def with_votes(events: DataFrame) -> DataFrame:
    vote = F.when(F.col("value") < 15, 0).when(F.col("value") > 70, 1).otherwise(-1)
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("curator"), F.col("event_type").alias("lf"), vote.alias("vote"))


def tumbling(votes: DataFrame, width: str = "1 day") -> DataFrame:
    w = votes.withWatermark("ts", "1 hour") if votes.isStreaming else votes
    g = w.groupBy(F.window("ts", width), "lf").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("vote") >= 0).alias("n_votes"))
    return g.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "lf", "n", "n_votes")


def sliding(votes: DataFrame) -> DataFrame:
    w = votes.withWatermark("ts", "1 hour") if votes.isStreaming else votes
    g = w.groupBy(F.window("ts", "2 days", "1 day"), "lf").agg(F.count_if(F.col("vote") >= 0).alias("n_votes"))
    return g.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "lf", "n_votes")


def sessions(votes: DataFrame, gap: str = "30 minutes") -> DataFrame:
    w = votes.withWatermark("ts", "1 hour") if votes.isStreaming else votes
    g = w.groupBy(F.session_window("ts", gap), "curator").agg(F.count(F.lit(1)).alias("n"))
    return g.select("curator", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def deduplicated(votes: DataFrame) -> DataFrame:
    return votes.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])


def ended(votes: DataFrame) -> DataFrame:
    """The stream and one last row at END, so that the watermark passes all real rows and nothing stays open behind it."""
    spark = votes.sparkSession
    at = folder(spark, "end")
    row = spark.range(1).select(*[(F.lit(END) if f.name == "ts" else F.lit(None)).cast(f.dataType).alias(f.name) for f in votes.schema])
    row.write.parquet(at)
    return votes.union(spark.readStream.schema(votes.schema).parquet(at))


def drain(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """All that is available now, through a memory table: for results of a bounded number of rows."""
    name = f"weavealign_{uuid.uuid4().hex[:8]}"
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def drain_files(stream: DataFrame) -> DataFrame:
    """All that is available now, appended to files by the executors: for results that grow with the input.

    The state lies in RocksDB with a bound on its memory, not in the executors' heap.
    """
    spark = stream.sparkSession
    out, log = folder(spark, "drained"), folder(spark, "progress")
    own = {PROVIDER: ROCKS, BOUNDED: "true", MEMORY: "300"}
    before = {k: spark.conf.get(k, None) for k in own}
    for k, v in own.items():
        spark.conf.set(k, v)
    try:
        stream.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", log).trigger(availableNow=True).start().awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    remove(spark, log)
    return spark.read.schema(stream.schema).parquet(out)
