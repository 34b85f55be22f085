"""Sinks and importers around the engine."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """A new folder below spark.checkpoint.dir, or a local one of our own where it is unset (tests)."""
    top = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="sitejoin-")
    return f"{top.rstrip('/')}/sitejoin-{uuid.uuid4().hex}"


def write_runs(df: DataFrame, path: str) -> None:
    """Counters or ledgers as Parquet, partitioned by run."""
    df.write.mode("append").partitionBy("run_id").parquet(path)


def write_indexed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table bucketed and sorted on its join column: Spark's stand-in for a stored index on it."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def discard(df: DataFrame) -> None:
    """Run a plan for its time only."""
    df.write.format("noop").mode("overwrite").save()


def read_extract(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """A site's extract in csv, json, orc, parquet or text, with a declared schema."""
    reader = spark.read.schema(schema) if kind != "text" else spark.read
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)


def read_remote(spark: SparkSession, url: str, table: str, **options: str) -> DataFrame:
    """A table of a real remote site over JDBC; filters and columns are pushed to it."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, **options).load()
