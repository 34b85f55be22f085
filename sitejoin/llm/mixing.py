"""Mixing sources to target weights by a low-discrepancy schedule, with DataFrame functions only.

Each source has slots for its whole target at equal distances, shifted by golden-ratio points. The j-th slot of a source
takes the j-th block of equal size from the source's shuffled words, which repeat when they end.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sitejoin.llm.common import WORD, cut

SLOT_WORDS, EPOCHS, WEIGHTS = 64, 3, 3
#: The golden ratio's fraction on a circle of 2^31 points, as an odd step.
CIRCLE, STEP = 1 << 31, 1_327_217_885
#: A task lays out a run of so many slots of a source; slots within a cell are offset by the cells' totals before it.
RUN, CELLS = 4096, 1024


def sizes(docs: DataFrame) -> DataFrame:
    """(doc_id, source, size, order): words of the whole text and the shuffle's order, from the id's digest."""
    order = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    return docs.select(
        F.col("doc_id").cast("bigint"), "source", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), order.alias("order")
    )


def targets(rows: DataFrame, repeat: int = WEIGHTS, most: int = EPOCHS) -> DataFrame:
    """(source_id, source, source_size, weight, target): weights 1, 2, 3, ... by code point (null last), shared water.

    With all sources that stop at ``most`` times their size taken out, the rest share what is left by weight; the
    stopped ones are a prefix of the order by size over weight.
    """
    s = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
    s = s.withColumn("source_id", F.row_number().over(Window.orderBy(F.asc_nulls_last("source"))))
    s = s.withColumn("weight", (F.col("source_id") - 1) % repeat + 1)
    s = s.withColumn("cap", F.col("source_size") * most)
    ratio = Window.orderBy(F.col("cap") / F.col("weight"), "source_id")
    s = s.withColumns(
        {
            "below": F.coalesce(F.sum("cap").over(ratio.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)),
            "before": F.coalesce(F.sum("weight").over(ratio.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)),
            "total": F.sum("source_size").over(Window.partitionBy()),
            "weights": F.sum("weight").over(Window.partitionBy()),
        }
    )
    s = s.withColumn("level", (F.col("total") - F.col("below")) / (F.col("weights") - F.col("before")))
    free = F.min(F.when(F.col("cap") >= F.col("level") * F.col("weight"), F.struct(F.col("cap") / F.col("weight"), "source_id", "level")))
    s = s.withColumn("open", free.over(Window.partitionBy())["level"])
    share = F.least(F.col("cap").cast("double"), F.col("open") * F.col("weight"))
    return s.select("source_id", "source", "source_size", "weight", "total", F.coalesce(share, F.col("cap").cast("double")).alias("target"))


def schedule(goal: DataFrame, slot_words: int = SLOT_WORDS) -> DataFrame:
    """(slot, source_id, rank): the source of each slot and the slot's number within it, from 0.

    Every rank below a source's quota has one slot. A source's slots lie at equal distances, and its golden-ratio point
    says where between two of them they begin; slots are numbered from 0 by place, source and rank.
    """
    quota = F.ceil(F.floor("target") / slot_words).cast("long")
    g = goal.select("source_id", quota.alias("quota")).where("quota > 0")
    runs = g.withColumn("run", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("quota") - 1) / RUN)))).repartition("source_id", "run")
    ranks = F.sequence(F.col("run") * RUN, F.least((F.col("run") + 1) * RUN, "quota") - 1)
    slots = runs.withColumn("rank", F.explode(ranks)).drop("run")
    shift = F.col("source_id") % CIRCLE * STEP % CIRCLE / CIRCLE
    slots = slots.withColumn("place", (F.col("rank") + shift) / F.col("quota")).withColumn("cell", F.floor(F.col("place") * CELLS))
    cells = slots.groupBy("cell").agg(F.count("*").alias("n"))
    cells = cells.withColumn("skip", F.sum("n").over(Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")).drop("n")
    nth = F.row_number().over(Window.partitionBy("cell").orderBy("place", "source_id", "rank"))
    return slots.withColumn("nth", nth).join(F.broadcast(cells), "cell").select((F.col("skip") + F.col("nth") - 1).alias("slot"), "source_id", "rank")


def mix(docs: DataFrame, slot_words: int = SLOT_WORDS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The mix's three frames: documents with size and place, targets, and fragments (slot, source_id, doc_id, words).

    A fragment names the words that a slot takes from one document; the last slot of a source stops at its target.
    Shuffled order is that of md5 digests of ids. Null texts have no words and are never taken; a null source is a
    source of its own, the last; repeated rows are documents of their own; other columns are ignored; an empty table
    gives empty frames. Sums over a source go through cells of the shuffle, so that a hot source is on many tasks.
    """
    rows = cut(sizes(docs))
    goal = cut(targets(rows))
    rows = rows.join(goal.select("source_id", "source_size", "target", F.col("source").alias("s")), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    cell = F.substring("order", 1, 3)
    rows = rows.withColumn("cell", cell)
    own = Window.partitionBy("source_id", "cell").orderBy("order", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    cells = rows.groupBy("source_id", "cell").agg(F.sum("size").alias("n"))
    along = Window.partitionBy("source_id").orderBy("cell").rowsBetween(Window.unboundedPreceding, 0)
    cells = cells.withColumn("skip", F.sum("n").over(along) - F.col("n")).drop("n")
    rows = rows.withColumn("upto", F.sum("size").over(own)).withColumn("nth", F.row_number().over(own)).join(cells, ["source_id", "cell"])
    rows = cut(rows.withColumn("begin", F.col("skip") + F.col("upto") - F.col("size")).drop("skip", "upto", "source"))
    round_ = F.explode(F.sequence(F.lit(0), F.lit(EPOCHS - 1)))
    spans = rows.where("size > 0").select("doc_id", "order", "nth", "source_id", "size", "target", "begin", "source_size", round_.alias("epoch"))
    spans = spans.withColumn("a", F.col("epoch") * F.col("source_size") + F.col("begin"))
    spans = spans.withColumn("b", F.least(F.col("a") + F.col("size"), F.floor("target"))).where("a < b")
    first, last = F.floor(F.col("a") / slot_words), F.floor((F.col("b") - 1) / slot_words)
    blocks = spans.select("doc_id", "order", "nth", "source_id", "a", "b", F.explode(F.sequence(first, last)).alias("rank"))
    words = F.least("b", (F.col("rank") + 1) * slot_words) - F.greatest("a", F.col("rank") * slot_words)
    blocks = blocks.withColumn("words", words).drop("a", "b")
    # Sizes of exploded frames are guessed too small: a hint keeps the schedule from being broadcast.
    return rows, goal, blocks.join(schedule(goal, slot_words).hint("merge"), ["source_id", "rank"])


def taken(docs: DataFrame, slot_words: int = SLOT_WORDS) -> DataFrame:
    """(doc_id, size, source_size, target, taken) of each row: the words that the mix takes from it."""
    rows, _, fragments = mix(docs, slot_words)
    keys = ["source_id", "order", "nth"]
    got = fragments.groupBy(*keys).agg(F.sum("words").alias("taken"))
    out = rows.join(got, keys, "left")
    return out.select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), "order", "nth", "source_id")


def copies(docs: DataFrame) -> DataFrame:
    """The mixed corpus: each document of ``docs`` as often as the mix takes it, to the nearest whole copy."""
    n = F.floor((F.col("taken") * 2 + F.col("size")) / (F.col("size") * 2)).cast("int")
    times = taken(docs).where("size > 0").withColumn("times", n).where("times > 0")
    times = times.groupBy("doc_id").agg(F.max("times").alias("__times")).select(F.col("doc_id").alias("__mixed_id"), "__times")
    joined = docs.join(times, docs["doc_id"].cast("bigint").eqNullSafe(F.col("__mixed_id")))
    return joined.withColumn("__nth", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*[docs[c] for c in docs.columns])
