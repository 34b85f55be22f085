"""Connected components of an edge list, by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitejoin.llm.common import Scratch, release


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One contraction: each node's neighbours (larger ones, or smaller ones and itself) are hung on its smallest."""
    if large:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    joined = both.join(low, "u")
    if large:
        return joined.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
    return out.where("u <> v").distinct()


def _mark(edges: DataFrame) -> tuple:
    """Count and 128 bits of a set of edges."""
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.bit_xor(F.xxhash64(F.lit(1), "v", "u"))).first())


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, label) for every node with an edge; label is the smallest node of its component.

    ``edges`` has two columns of one ordered type. Loops and repeated edges are fine; an empty list gives an empty
    frame. No component or edge is gathered on the driver, which sees one count and two checksums per round. The result
    is a table in the shared folder; tables of earlier rounds are deleted.
    """
    u, v = edges.columns
    scratch = Scratch(edges.sparkSession)
    now = scratch.table(edges.select(F.col(u).alias("u"), F.col(v).alias("v")).where("u <> v").distinct(), "edges")
    before = None
    while (mark := _mark(now)) != before and mark[0]:
        before = mark
        release(edges.sparkSession)
        now = scratch.table(_star(_star(now, True), False), "edges")
    return now.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(
        now.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct()
    )
