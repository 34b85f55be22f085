"""Tables and the sites that hold them."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The default site map; any other gives the same rows and another ledger.
SITES = {
    "orders": 1, "customer": 1, "labels": 1, "lineitem": 2, "events": 2, "documents": 2, "part": 3, "supplier": 3, "nation": 3,
    "region": 3, "benchmark": 3, "pages": 3, "conversations": 3, "embeddings": 3,
}


@dataclass(frozen=True)
class SiteContext:
    """What a ledger needs to know: blocks, widths, the message envelope and where the query is asked."""

    block: int = 4096
    width: int = 66
    key: int = 4
    envelope: int = 156
    query_site: int = 1
    bits: int = 16384
    sites: dict[str, int] = field(default_factory=lambda: dict(SITES))


@dataclass(frozen=True)
class Relation:
    """A frame at a site with its join columns and modelled tuple width."""

    df: DataFrame
    site: int
    on: tuple[str, ...] = ("k",)
    width: int = 66

    def at(self, df: DataFrame) -> "Relation":
        return Relation(df, self.site, self.on, self.width)


def load(spark: SparkSession, sf_dir: str, name: str, columns: dict[str, str] | None = None) -> DataFrame:
    """A table; with ``columns`` (name to type) only these, checked against the footer's schema."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if columns is None:
        return df
    found = dict(df.dtypes)
    if wrong := {c: (k, found.get(c)) for c, k in columns.items() if found.get(c) != k}:
        raise TypeError(f"{name}: {wrong}")
    return df.select(*columns)


def statistics(df: DataFrame, key: str, exact: bool = False) -> DataFrame:
    """One row of statistics: cardinality, distinct keys (a sketch unless exact), tuple and key bytes."""
    distinct = F.count_distinct(key) if exact else F.approx_count_distinct(key, 0.01)
    widths = sum((F.length(F.col(c).cast("string")) for c in df.columns), F.lit(0))
    return df.agg(F.count("*").alias("cardinality"), distinct.alias("distinct_keys"), F.round(F.avg(widths), 2).alias("text_bytes"))


_DISTINCT: dict[tuple[int, tuple[str, ...]], int] = {}


def distinct_keys(r: Relation) -> int:
    """Distinct join keys of a relation by a sketch (1 %), kept for the same plan as a catalog keeps its statistics."""
    known = r.df.semanticHash(), r.on
    if known not in _DISTINCT:
        if len(_DISTINCT) >= 256:
            _DISTINCT.clear()
        _DISTINCT[known] = r.df.agg(F.approx_count_distinct(F.struct(*r.on), 0.01)).first()[0]
    return _DISTINCT[known]
