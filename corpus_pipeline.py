"""The corpus pipeline: toxic documents out, one of each group of copies, sources mixed, then token ids."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitejoin.llm import bpe, minhash, mixing, toxicity
from sitejoin.llm.common import read, table
from sitejoin.llm.queries import vocabulary


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored below a half; the tagger learns from the labels in ``sf_dir``. Rows keep their columns."""
    tagger = toxicity.train(docs, read(spark, sf_dir, "labels"))
    return docs.where(~toxicity.rejects(tagger)(F.col("text")))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies, that of the smallest id; other texts of its id and empty texts stay."""
    return minhash.distinct_documents(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole documents as often as the mix takes them; those without words are no part of a mix."""
    return mixing.copies(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document and their digests."""
    return bpe.encode(docs, vocabulary(), ("ids", "n_tokens", "ids_sha256", "decoded_sha256"))


STAGES = [("toxicity", drop_toxic), ("near_dedup", drop_copies), ("source_mix", mix_sources), ("bpe", encode)]
#: SQL can express neither the tagger's training nor the encoder.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages from ``documents`` on; each result is written as Parquet in the shared folder and read again."""
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = table(stage(spark, docs, sf_dir), name)
    name, stage = STAGES[-1]
    return table(stage(spark, docs, sf_dir), name)
