"""The experiments' tables on the given ones, as Spark frames and as SQL text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitejoin.functions.hashing import jk, jk_sql
from sitejoin.sources.catalog import Relation, load

DOMAIN, GRID = 3000, (100, 500, 1000, 1500, 2000, 2500, 3000, 4000, 6000)


def ids_below(df: DataFrame, key: str, below: int | None) -> DataFrame:
    return df if below is None else df.where(F.col(key) < below)


def side_a(spark: SparkSession, sf_dir: str, n: int | None = 1000, domain: int = DOMAIN, width: int = 66) -> Relation:
    """A(n): the first n orders (all with None) with a uniform key; at the first site."""
    o = ids_below(load(spark, sf_dir, "orders"), "o_orderkey", n)
    return Relation(o.select(F.col("o_orderkey").alias("a_id"), jk("o_orderkey", 0, domain).alias("k"), F.col("o_orderpriority").alias("priority")), 1, ("k",), width)


def side_b(spark: SparkSession, sf_dir: str, n: int | None = 2000, domain: int = DOMAIN, width: int = 66) -> Relation:
    """B(n): the first n events (all with None) with a uniform key; at the second site."""
    e = ids_below(load(spark, sf_dir, "events"), "event_id", n)
    return Relation(e.select(F.col("event_id").alias("b_id"), jk("event_id", 1, domain).alias("k"), "event_type"), 2, ("k",), width)


def a_sql(n: int | None = 1000, domain: int = DOMAIN) -> str:
    first = "" if n is None else f" where o_orderkey < {n}"
    return f"select o_orderkey a_id, {jk_sql('o_orderkey', 0, domain)} k, o_orderpriority priority from orders{first}"


def b_sql(n: int | None = 2000, domain: int = DOMAIN) -> str:
    first = "" if n is None else f" where event_id < {n}"
    return f"select event_id b_id, {jk_sql('event_id', 1, domain)} k, event_type from events{first}"


def urgent_orders(spark: SparkSession, sf_dir: str) -> tuple[Relation, Relation]:
    """Selective orders at site 1 against all line items at site 2."""
    o = load(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT' and o_totalprice < 50000")
    i = load(spark, sf_dir, "lineitem")
    return (
        Relation(o.select(F.col("o_orderkey").alias("k"), "o_totalprice"), 1),
        Relation(i.select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"), 2),
    )


URGENT_S = "select o_orderkey k, o_totalprice from orders where o_orderpriority = '1-URGENT' and o_totalprice < 50000"
URGENT_T = "select l_orderkey k, l_linenumber, l_partkey, l_suppkey, l_quantity from lineitem"


def near_one(spark: SparkSession, sf_dir: str) -> tuple[Relation, Relation]:
    """Nearly every order has line items: selectivity close to one."""
    s, t = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    return Relation(s.select(F.col("o_orderkey").alias("k"), "o_custkey"), 1), Relation(t.select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_partkey", "l_suppkey"), 2)


NEAR_S = "select o_orderkey k, o_custkey from orders"
NEAR_T = "select l_orderkey k, l_linenumber, l_partkey, l_suppkey from lineitem"


def labelled_documents(spark: SparkSession, sf_dir: str) -> tuple[Relation, Relation]:
    """Labels against wide documents."""
    s = load(spark, sf_dir, "labels").select(F.col("doc_id").alias("k"), "quality", "toxic")
    t = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("k"), "source", F.length("text").alias("chars"))
    return Relation(s, 1), Relation(t, 2, ("k",), 2480)


LABEL_S = "select doc_id k, quality, toxic from labels"
LABEL_T = "select doc_id k, source, length(text) chars from documents"


def active_customers(spark: SparkSession, sf_dir: str) -> tuple[Relation, Relation]:
    """Events (outer) against customers, a tenth of whom have any."""
    s = load(spark, sf_dir, "events").select(F.col("user_id").alias("k"), "event_id")
    t = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), "c_name", "c_mktsegment")
    return Relation(s, 1), Relation(t, 2)


ACTIVE_S = "select user_id k, event_id from events"
ACTIVE_T = "select c_custkey k, c_name, c_mktsegment from customer"


def wide_keys(spark: SparkSession, sf_dir: str) -> tuple[Relation, Relation]:
    """An 18-character key of all orders."""
    name = F.concat(F.lit("Customer#"), F.lpad(F.col("o_custkey").cast("string"), 9, "0"))
    s = load(spark, sf_dir, "orders").select(name.alias("k"), "o_orderkey")
    t = load(spark, sf_dir, "customer").select(F.col("c_name").alias("k"), "c_custkey")
    return Relation(s, 1), Relation(t, 2)


WIDE_S = "select 'Customer#' || lpad(o_custkey::varchar, 9, '0') k, o_orderkey from orders"
WIDE_T = "select c_name k, c_custkey from customer"


def grid_counts(spark: SparkSession, sf_dir: str, grid: tuple[int, ...] = GRID, bits: int = 16384) -> DataFrame:
    """Exact counts for A(1000) against each B(c): one row for each c.

    Every B row is laid out once for each slice that holds it, so all slices are counted in one pass.
    """
    a = side_a(spark, sf_dir).df.select("k", jk("k", 2, bits).alias("pos"))
    sizes = F.array(*map(F.lit, grid))
    b = side_b(spark, sf_dir, max(grid)).df.select("b_id", "k", jk("k", 2, bits).alias("pos"))
    b = b.withColumn("c_b", F.explode(F.filter(sizes, lambda c: c > F.col("b_id"))))
    of_a = a.groupBy("k", "pos").agg(F.count("*").alias("m"))
    bits_a = a.select("pos", F.lit(1).alias("hit")).distinct()
    per_b = b.join(of_a.select("k", "m"), "k", "left").join(bits_a, "pos", "left").groupBy("c_b").agg(
        F.count_distinct("k").alias("d_b"), F.count("m").alias("sc_b"), F.count("hit").alias("bc_b"), F.sum(F.coalesce("m", F.lit(0))).alias("j"),
        F.count_distinct("pos").alias("bits_b"),
    )
    keys, spots = b.select("c_b", "k").distinct(), b.select("c_b", "pos").distinct()
    sc_a = keys.join(of_a, "k").groupBy("c_b").agg(F.sum("m").alias("sc_a"))
    at = a.groupBy("pos").agg(F.count("*").alias("m"))
    bc_a = spots.join(at, "pos").groupBy("c_b").agg(F.sum("m").alias("bc_a"))
    ends = a.agg(F.count("*").alias("c_a"), F.count_distinct("k").alias("d_a"), F.count_distinct("pos").alias("bits_a"))
    out = per_b.join(sc_a, "c_b").join(bc_a, "c_b").crossJoin(F.broadcast(ends))  # one row
    return out.select("c_b", "c_a", "d_a", "bits_a", "d_b", "bits_b", "sc_b", "bc_b", "sc_a", "bc_a", "j")


def grid_sql(grid: tuple[int, ...] = GRID, bits: int = 16384) -> str:
    """The same counts by one correlated query for each slice."""
    pos = jk_sql("k", 2, bits)
    values = ", ".join(f"({c})" for c in grid)
    return f"""select c_b::int c_b, (select count(*) from ga) c_a, (select count(distinct k) from ga) d_a, (select count(distinct pos) from ga) bits_a,
      (select count(distinct k) from gb where b_id < c_b) d_b, (select count(distinct pos) from gb where b_id < c_b) bits_b,
      (select count(*) from gb where b_id < c_b and k in (select k from ga)) sc_b,
      (select count(*) from gb where b_id < c_b and pos in (select pos from ga)) bc_b,
      (select count(*) from ga where k in (select k from gb where b_id < c_b)) sc_a,
      (select count(*) from ga where pos in (select pos from gb where b_id < c_b)) bc_a,
      (select count(*) from ga join gb using (k) where b_id < c_b) j
    from (values {values}) v(c_b),
      (select 1) one""".replace("from ga", f"from (select *, {pos} pos from ({a_sql()}))").replace(
        "gb where", f"(select *, {pos} pos from ({b_sql(max(grid))})) where"
    ).replace("join gb", f"join ({b_sql(max(grid))})")


#: Sizes of both tables in the matrix.
MATRIX = (100, 500, 1000, 1500, 2500, 4000, 6000)


def matrix_counts(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = MATRIX, domain: int = DOMAIN) -> DataFrame:
    """Exact counts for each A(n_a) against each B(n_b): rows, distinct keys and joined rows, in one pass over each side.

    Rows are laid out once for each slice that holds them and summed by key before the sides meet.
    """
    def slices(df: DataFrame, key: str, n: str) -> DataFrame:
        return df.select("k", F.explode(F.filter(F.array(*map(F.lit, sizes)), lambda c: c > F.col(key))).alias(n))

    a, b = slices(side_a(spark, sf_dir, max(sizes), domain).df, "a_id", "n_a"), slices(side_b(spark, sf_dir, max(sizes), domain).df, "b_id", "n_b")
    of_a, of_b = a.groupBy("n_a", "k").agg(F.count("*").alias("m_a")), b.groupBy("n_b", "k").agg(F.count("*").alias("m_b"))
    ends_a = of_a.groupBy("n_a").agg(F.sum("m_a").alias("c_a"), F.count("*").alias("d_a"))
    ends_b = of_b.groupBy("n_b").agg(F.sum("m_b").alias("c_b"), F.count("*").alias("d_b"))
    j = of_a.join(of_b, "k").groupBy("n_a", "n_b").agg(F.sum(F.col("m_a") * F.col("m_b")).alias("j"))
    cells = ends_a.crossJoin(F.broadcast(ends_b)).join(j, ["n_a", "n_b"], "left")  # a row for each size
    return cells.select("n_a", "n_b", "c_a", "d_a", "c_b", "d_b", F.coalesce("j", F.lit(0)).alias("j"), F.expr(f"c_a * c_b / cast({domain} as double)").alias("j_est"))


def matrix_sql(sizes: tuple[int, ...] = MATRIX, domain: int = DOMAIN) -> str:
    """The same counts by one correlated query for each cell."""
    values = ", ".join(f"({c})" for c in sizes)
    a, b = f"({a_sql(max(sizes), domain)})", f"({b_sql(max(sizes), domain)})"
    return f"""select n_a::int n_a, n_b::int n_b, c_a, d_a, c_b, d_b, c_a * c_b / {domain}::double j_est,
      (select count(*) from {a} x join {b} y using (k) where a_id < n_a and b_id < n_b) j
    from (select n_a, (select count(*) from {a} x where a_id < n_a) c_a, (select count(distinct k) from {a} x where a_id < n_a) d_a from (values {values}) p(n_a)) e,
      (select n_b, (select count(*) from {b} x where b_id < n_b) c_b, (select count(distinct k) from {b} x where b_id < n_b) d_b from (values {values}) q(n_b)) f"""
