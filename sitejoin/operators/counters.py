"""Counter snapshots: merge rules, removal of the instrument's own cost, and the walk over a session's processes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sitejoin.sources.literals import literal_rows

#: (process, parent, site); processes 5 and 6 are loopbacks into sites that were reached before.
TREE = [(1, None, 1), (2, 1, 2), (3, 1, 3), (4, 2, 3), (5, 2, 1), (6, 4, 2), (7, 3, 3)]
SITE_COUNTERS, PROCESS_COUNTERS = ("page_io", "instructions"), ("messages", "bytes")


def session_tree(spark: SparkSession) -> DataFrame:
    return literal_rows(spark, TREE, "process_id int, parent_id int, site int")


TREE_SQL = "(values " + ", ".join(f"({p}, {'null' if q is None else q}, {s})" for p, q, s in TREE) + ") t(process_id, parent_id, site)"


def walk(tree: DataFrame, most: int = 100) -> DataFrame:
    """Each process with its depth below the root. Levels are joined on the parent until none is left."""
    level = tree.where("parent_id is null").select("process_id", "site", F.lit(0).alias("depth"))
    found = level
    for d in range(1, most):
        level = tree.join(level.select(F.col("process_id").alias("parent_id")), "parent_id").select("process_id", "site", F.lit(d).alias("depth"))
        if level.isEmpty():
            break
        found = found.unionByName(level)
    return found


def snapshot(spark: SparkSession, sf_dir: str, seq_no: int) -> DataFrame:
    """A raw snapshot over the session tree: site counters repeat for each process of a site, process counters do not.

    Values come from the events at hand: cumulative counts up to the snapshot's place in the stream.
    """
    e = spark.read.parquet(f"{sf_dir}/events.parquet").where(F.col("event_id") < 100 * (seq_no + 1))
    base = e.agg(F.count("*").alias("n"), F.sum(F.col("event_id") % 7).alias("m"))
    kinds = F.array(
        *[F.struct(F.lit("storage").alias("component"), F.lit(c).alias("counter")) for c in SITE_COUNTERS],
        *[F.struct(F.lit("comms").alias("component"), F.lit(c).alias("counter")) for c in PROCESS_COUNTERS],
    )
    rows = session_tree(spark).crossJoin(F.broadcast(base)).withColumn("c", F.explode(kinds)).select("process_id", "site", "c.*", "n", "m")
    value = F.when(F.col("component") == "storage", F.col("n") * F.col("site") + F.length("counter")).otherwise(F.col("m") * F.col("process_id"))
    return rows.select(F.lit(seq_no).alias("seq_no"), "component", "site", "process_id", "counter", value.cast("bigint").alias("value"))


def snapshot_sql(seq_no: int) -> str:
    return f"""select {seq_no}::int seq_no, component, site, process_id, counter,
      (case when component = 'storage' then n * site + length(counter) else m * process_id end)::bigint as value
      from {TREE_SQL}, (select count(*) n, sum(event_id % 7) m from events where event_id < {100 * (seq_no + 1)}) b,
      (values ('storage', 'page_io'), ('storage', 'instructions'), ('comms', 'messages'), ('comms', 'bytes')) k(component, counter)"""


def merge(raw: DataFrame) -> DataFrame:
    """One value for each snapshot, site and counter: the first arrival of site counters, the sum of process counters."""
    keys = ["seq_no", "component", "site", "counter"]
    first = F.row_number().over(Window.partitionBy(*keys).orderBy("process_id"))
    storage = raw.where("component = 'storage'").withColumn("nth", first).where("nth = 1").select(*keys, "value")
    comms = raw.where("component = 'comms'").groupBy(*keys).agg(F.sum("value").alias("value"))
    return storage.unionByName(comms)


MERGE_SQL = """merged as (select seq_no, component, site, counter, case when component = 'storage' then min_by(value, process_id) else sum(value) end::bigint as value
  from raw group by seq_no, component, site, counter)"""


def net(merged: DataFrame, before: int, after: int, idle: tuple[int, int]) -> DataFrame:
    """Counters between two snapshots without what two snapshots in a row cost by themselves."""
    of = lambda k, name: merged.where(F.col("seq_no") == k).select("component", "site", "counter", F.col("value").alias(name))
    on = ["component", "site", "counter"]
    j = of(before, "v0").join(of(after, "v1"), on).join(of(idle[0], "i0"), on).join(of(idle[1], "i1"), on)
    return j.select(*on, (F.col("v1") - F.col("v0") - (F.col("i1") - F.col("i0"))).alias("net_value"))
