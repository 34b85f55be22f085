"""Streams of events: a filter join against a fixed side, and windows over the bytes that are shipped.

A reducer's own side must be static (or bounded by a watermark): a vector that grows would have dropped earlier rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitejoin.functions import bitvector
from sitejoin.functions.hashing import jk
from sitejoin.sources.sinks import shared_folder
from sitejoin.sources.workloads import side_a

WATERMARK = "1 day"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; its times become zoned for watermarks."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    src = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return src.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now into Parquet in the shared folder, and read that."""
    top = shared_folder(stream.sparkSession)
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", f"{top}/data").outputMode("append")
    else:  # a complete aggregate: each batch replaces the table
        writer = stream.writeStream.outputMode("complete").foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{top}/data"))
    writer.option("checkpointLocation", f"{top}/state").trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{top}/data")


def filter_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streaming events reduced by the fixed side's vector, then joined with it."""
    s = side_a(spark, sf_dir).df
    t = events(spark, sf_dir).where("event_id < 2000").select(F.col("event_id").alias("b_id"), jk("event_id", 1, 3000).alias("k"), "event_type")
    kept = bitvector.probe(t, bitvector.positions(s, "k"), "k")
    return drain(kept.join(s, "k")).select("a_id", "b_id", "k")


def _bytes() -> F.Column:
    return F.length("props").cast("bigint") + 66


def tumbling_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = events(spark, sf_dir).withWatermark("ts", WATERMARK)
    rows = s.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("msgs"), F.sum(_bytes()).alias("bytes"))
    return drain(rows, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("window_start"), "event_type", "msgs", "bytes")


def sliding_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = events(spark, sf_dir).withWatermark("ts", WATERMARK)
    rows = s.groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("msgs"), F.sum(_bytes()).alias("bytes"))
    return drain(rows, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("window_start"), "msgs", "bytes")


def session_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = events(spark, sf_dir).withWatermark("ts", WATERMARK)
    rows = s.groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("msgs"))
    return drain(rows, "complete").select(F.col("session_window.start").cast("timestamp_ntz").alias("session_start"), "user_id", "msgs")


def dedupe_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loopback duplicates: each event arrives twice and is kept once."""
    s = events(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).withWatermark("ts", WATERMARK)
    return drain(s.dropDuplicatesWithinWatermark(["event_id"])).groupBy("event_type").agg(F.count("*").alias("kept"))


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams: purchases within an hour after a click of the same user."""
    a = events(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("ts").alias("click_ts"))
    b = events(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("buyer"), F.col("ts").alias("bought_ts"))
    a, b = a.withWatermark("click_ts", WATERMARK), b.withWatermark("bought_ts", WATERMARK)
    near = F.expr("buyer = user_id and bought_ts >= click_ts and bought_ts <= click_ts + interval 1 hour")
    return drain(a.join(b, near)).select("click_id", "purchase_id", "user_id")


TUMBLING_SQL = "select date_trunc('day', ts) window_start, event_type, count(*) msgs, sum(length(props) + 66)::bigint bytes from events group by 1, 2"
SLIDING_SQL = """select window_start, count(*) msgs, sum(length(props) + 66)::bigint bytes from
  (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) window_start, props from events) group by 1"""
SESSION_SQL = """select min(ts) session_start, user_id, count(*) msgs from (
  select *, sum(fresh) over (partition by user_id order by ts, event_id) session from (
    select *, case when ts < lag(ts) over (partition by user_id order by ts, event_id) + interval 6 hours then 0 else 1 end fresh from events))
  group by user_id, session"""
DEDUPE_SQL = "select event_type, count(*) kept from events group by 1"
INTERVAL_SQL = """select a.event_id click_id, b.event_id purchase_id, a.user_id from events a join events b on a.user_id = b.user_id
  and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour"""
