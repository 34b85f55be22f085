"""Bit vectors over join keys: as positions, as packed bitmap rows, and as arrays tested in Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sitejoin.functions.hashing import BITS, jk

#: A vector whose rows (16 bytes a set position, or packed bitmaps) take at most so many bytes may be broadcast; beyond it,
#: it is joined as a partitioned table.
BROADCAST_BYTES, POSITION_BYTES = 64 << 20, 16
#: A filter that keeps more than this share is not worth its scan.
USELESS = 0.8


def plan_form(bits: int, ratio: float | None = None) -> str:
    """How to hold a vector: 'positions' (broadcast), 'partitioned', or 'skip' where it would filter nothing."""
    if ratio is not None and ratio > USELESS:
        return "skip"
    return "positions" if bits * POSITION_BYTES <= BROADCAST_BYTES else "partitioned"


def slots(key: Column | str, bits: int = BITS, hashes: int = 1) -> list[Column]:
    return [jk(key, 2 + h, bits) for h in range(hashes)]


def positions(df: DataFrame, key: str, bits: int = BITS, hashes: int = 1) -> DataFrame:
    """Distinct set positions (pos) of the non-null keys: at most ``bits`` rows, bounded per task by partial distinct."""
    return df.where(F.col(key).isNotNull()).select(F.explode(F.array(*slots(key, bits, hashes))).alias("pos")).distinct()


def probe(df: DataFrame, vector: DataFrame, key: str, bits: int = BITS, hashes: int = 1) -> DataFrame:
    """Rows whose ``hashes`` positions are all set; null keys never pass."""
    form = plan_form(bits)
    for h in range(hashes):
        v = vector.select(F.col("pos").alias(f"_pos{h}"))
        v = F.broadcast(v) if form == "positions" else v.hint("merge")
        df = df.withColumn(f"_pos{h}", slots(key, bits, hashes)[h]).join(v, f"_pos{h}", "left_semi").drop(f"_pos{h}")
    return df


def bitmaps(df: DataFrame, key: str, bits: int = BITS) -> DataFrame:
    """(bucket, bitmap): the vector packed into rows of 4 KB, made by aggregation with partial maps."""
    pos = df.where(F.col(key).isNotNull()).select((jk(key, 2, bits) + 1).alias("p"))
    return pos.groupBy(F.bitmap_bucket_number("p").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bitmap"))


def probe_bitmaps(df: DataFrame, maps: DataFrame, key: str, bits: int = BITS) -> DataFrame:
    """The rows that ``probe`` keeps, by joining bitmap rows on their bucket and testing one bit."""
    at = df.withColumn("_p", jk(key, 2, bits) + 1).withColumn("bucket", F.bitmap_bucket_number("_p"))
    maps = F.broadcast(maps) if bits // 8 <= BROADCAST_BYTES else maps
    bit = F.expr("cast(bitmap_bit_position(_p) as int)")
    at = at.join(maps, "bucket").withColumn("_bit", bit)
    byte = F.expr("cast(conv(hex(substring(bitmap, _bit div 8 + 1, 1)), 16, 10) as int)")
    return at.where((F.shiftright(byte, 0).bitwiseAND(F.expr("cast(shiftleft(1, _bit % 8) as int)"))) > 0).drop("_p", "_bit", "bucket", "bitmap")


def probe_array(df: DataFrame, key: str, vector: np.ndarray, bits: int = BITS, hashes: int = 1) -> DataFrame:
    """The rows that ``probe`` keeps, by an Arrow-batched test against a packed array of checked size."""
    if vector.nbytes > BROADCAST_BYTES:
        raise ValueError("this vector is too large to send to every task")
    names = [f"_pos{h}" for h in range(hashes)]
    df = df.withColumns(dict(zip(names, slots(key, bits, hashes))))

    def test(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            keep = np.ones(len(b), bool)
            for n in names:
                p = b[n].fillna(0).to_numpy(np.int64)
                keep &= ((vector[p >> 3] >> (p & 7)) & 1).astype(bool) & b[n].notna().to_numpy()
            yield b.loc[keep].drop(columns=names)

    return df.mapInPandas(test, df.drop(*names).schema)
