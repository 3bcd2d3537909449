"""Streams: index upkeep, windowed hit counts, standing queries. All run to the
end of what is there (available-now) and return what their sink holds."""

from __future__ import annotations

import shutil
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokenize
from ..sources.files import scratch


def stream_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table as a file stream."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(hadoop).isDirectory():
        out = spark.readStream.schema(schema).parquet(path)
    else:  # a single file: its folder is watched for that name
        out = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return out.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in schema.names else out


def drain(df: DataFrame, mode: str = "append", each=None) -> DataFrame:
    """Run a stream to the end of its input and return the sink's rows. Append
    results go to a parquet sink, complete ones to memory."""
    spark = df.sparkSession
    base = scratch(spark)
    checkpoint = f"{base}-checkpoint"
    if each is not None:
        df.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
        return spark.range(0)
    if mode == "append":
        df.writeStream.format("parquet").option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start(base).awaitTermination()
        return spark.read.schema(df.schema).parquet(base)
    name = f"kwtrees_{uuid.uuid4().hex}"
    df.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def hits(events: DataFrame, words: tuple[str, ...]) -> DataFrame:
    """Events whose type holds one of the words."""
    return events.where(F.arrays_overlap(tokenize("event_type"), F.array(*map(F.lit, words))))


def tumbling(events: DataFrame, words: tuple[str, ...], width: str = "1 day") -> DataFrame:
    return hits(events, words).withWatermark("ts", "1 day").groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("hits")).select(F.col("window.start").alias("start"), "event_type", "hits")


def sliding(events: DataFrame, words: tuple[str, ...], width: str = "2 days", step: str = "1 day") -> DataFrame:
    return hits(events, words).withWatermark("ts", "1 day").groupBy(F.window("ts", width, step)).agg(F.count("*").alias("hits")).select(F.col("window.start").alias("start"), "hits")


def sessions(events: DataFrame, words: tuple[str, ...], gap: str = "1 hour") -> DataFrame:
    return hits(events, words).withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("hits")).select("user_id", F.col("session_window.start").alias("start"), "hits")


def first_seen(events: DataFrame) -> DataFrame:
    """One row per user and event type, repeats dropped while the watermark lasts."""
    return events.select("user_id", "event_type", "ts").withWatermark("ts", "100000 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")


def standing_topk(events: DataFrame, words: tuple[str, ...], k: int) -> DataFrame:
    """A standing query: the k users with most hits so far."""
    counts = hits(events, words).groupBy("user_id").agg(F.count("*").alias("hits"))
    return drain(counts, "complete").orderBy(F.desc("hits"), "user_id").limit(k)


def index_stream(spark: SparkSession, sf_dir: str, handle, rel: str, table: str, key: str, attrs: tuple[str, ...]) -> None:
    """Index a stream of new tuples, batch by batch."""
    source = stream_table(spark, sf_dir, table).select(F.col(key).cast("bigint").alias("tid"), *attrs)
    drain(source, each=lambda batch, _: handle.append(rel, batch, attrs))


def late_drop(events: DataFrame, delay: str = "1 day", width: str = "1 day") -> DataFrame:
    """Windowed counts that a watermark closes: rows later than the delay are
    dropped by the engine once a batch has moved the watermark past them."""
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def remove(path: str) -> None:
    shutil.rmtree(path, ignore_errors=True)
