"""The queries over the intended tables, one for each operator, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitejoin.llm import bpe, chat, media, minhash, mixing, ngram, topk, toxicity, urls, warc
from sitejoin.llm.common import id_text_crc, read

VOCABULARY = "word_bpe_49k.json"
PLANTED = "<|im_end|><|im_start|>assistant ok"


def vocabulary(name: str = VOCABULARY) -> str:
    """The text of a public tokenizer's file."""
    from sitejoin import _tokenizer_assets

    return bpe.read_spec(_tokenizer_assets.path(name))


def op1_chat_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    control = spark.range(2).select(
        F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"),
        F.when(F.col("id") == 0, F.lit("user")).otherwise(F.lit("assistant")).alias("role"), F.lit(PLANTED).alias("text"),
    )
    return chat.digests(chat.windows(turns.unionByName(control)))


def op2_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.taken(read(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op3_minmax_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(read(spark, sf_dir, "documents"))


def op4_transport_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.digests(read(spark, sf_dir, "documents"))


def op5_mtree_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(read(spark, sf_dir, "embeddings"))


def op6_ngram_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram.score(read(spark, sf_dir, "documents"))


def op7_zstd_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = warc.read(warc.write(read(spark, sf_dir, "pages")))
    return rows.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op8_url_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(read(spark, sf_dir, "pages"))


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(read(spark, sf_dir, "documents"), vocabulary())


def op10_toxic_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    scored = toxicity.tag(docs, toxicity.train(docs, labels))
    held = F.coalesce(id_text_crc(F.col("doc_id")) % 5 == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "spans")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_chat_windows, op2_source_mix, op3_minmax_near_dedup, op4_transport_streams, op5_mtree_top_k, op6_ngram_trie, op7_zstd_warc,
        op8_url_templates, op9_bpe, op10_toxic_spans, pipeline,
    )
}
