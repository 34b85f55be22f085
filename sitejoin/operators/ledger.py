"""Ledgers: a row for each transfer between sites, from one-row counts of the frames that crossed."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sitejoin.sources.catalog import SiteContext

COLUMNS = ["step_no", "step_name", "from_site", "to_site", "tuples", "payload_bytes", "msgs", "bytes"]
EMPTY = "step_no int, step_name string, from_site int, to_site int, tuples bigint, payload_bytes bigint, msgs bigint, bytes bigint"


def _row(no: int, name: str, ends: tuple[int, int], counts: DataFrame, payload: Column, msgs: Column, ctx: SiteContext) -> DataFrame:
    return counts.select(
        F.lit(no).alias("step_no"), F.lit(name).alias("step_name"), F.lit(ends[0]).alias("from_site"), F.lit(ends[1]).alias("to_site"),
        F.col("tuples").cast("bigint").alias("tuples"), payload.cast("bigint").alias("payload_bytes"), msgs.cast("bigint").alias("msgs"),
        (payload + msgs * ctx.envelope).cast("bigint").alias("bytes"),
    )


def ship(no: int, name: str, ends: tuple[int, int], df: DataFrame, width: int, ctx: SiteContext) -> DataFrame:
    """All rows of a frame in blocks; an empty transfer is still one message."""
    payload = F.col("tuples") * width
    return _row(no, name, ends, df.agg(F.count("*").alias("tuples")), payload, F.greatest(F.lit(1), F.ceil(payload / ctx.block)), ctx)


def vector(no: int, ends: tuple[int, int], set_bits: DataFrame, bits: int, ctx: SiteContext) -> DataFrame:
    """A bit vector: its size does not depend on how many bits are set."""
    size = F.lit(bits // 8)
    return _row(no, "vector", ends, set_bits.agg(F.count("*").alias("tuples")), size, F.greatest(F.lit(1), F.ceil(size / ctx.block)), ctx)


def ledger(*rows: DataFrame, spark=None) -> DataFrame:
    """The steps of one run; none for a local run."""
    return reduce(DataFrame.unionByName, rows) if rows else spark.createDataFrame([], EMPTY)


def totals(steps: DataFrame) -> DataFrame:
    return steps.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("tuples", "payload_bytes", "msgs", "bytes")])
