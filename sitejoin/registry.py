"""All queries of the join engine and the DuckDB SQL that checks them, written by counting rather than by strategy."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sitejoin.functions import bitvector
from sitejoin.functions.hashing import jk, jk_sql
from sitejoin.operators import counters as C
from sitejoin.operators import ledger as L
from sitejoin.operators import methods as J
from sitejoin.plans import estimators as E
from sitejoin.plans import model as M
from sitejoin.plans import notation as N
from sitejoin.plans import optimizer as O
from sitejoin.sources import workloads as W
from sitejoin.sources.catalog import Relation, SiteContext, load, statistics
from sitejoin.sources.literals import literal_rows, settled
from sitejoin.streaming import streams as S

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
CTX = SiteContext()
ONE = SiteContext(query_site=1)
A_N, B_N, DOM = 1000, 2000, 3000


def add(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLES[name] = sql


# --- strategies on A(1000) and B(2000): rows and ledgers ---------------------------------------------------------

PAIR = f"with a as ({W.a_sql(A_N)}), b as ({W.b_sql(B_N)})"
#: The same sides with all their rows, for operators that are no experiment of the reference.
WHOLE = f"with a as ({W.a_sql(None)}), b as ({W.b_sql(None)})"
ROWS_SQL = f"{PAIR} select a_id, b_id, k, priority, event_type from a join b using (k)"
POS = lambda k, h=0: jk_sql(k, 2 + h, 16384)


def ship_sql(no: int, name: str, a: int, b: int, n: str, width: str | int) -> str:
    return f"""select {no}::int step_no, '{name}' step_name, {a}::int from_site, {b}::int to_site, n::bigint tuples, (n * {width})::bigint payload_bytes,
      greatest(1, ceil(n * {width} / 4096.0))::bigint msgs, (n * {width} + greatest(1, ceil(n * {width} / 4096.0)) * 156)::bigint bytes from (select {n} n)"""


def vector_sql(no: int, a: int, b: int, n: str) -> str:
    return f"select {no}::int step_no, 'vector' step_name, {a}::int from_site, {b}::int to_site, ({n})::bigint tuples, 2048::bigint payload_bytes, 1::bigint msgs, 2204::bigint bytes"


def steps_sql(*parts: str, pair: str = PAIR) -> str:
    return f"{pair} " + " union all ".join(parts)


COUNT_A, COUNT_B = "(select count(*) from a)", "(select count(*) from b)"
DISTINCT_A, DISTINCT_B = "(select count(distinct k) from a)", "(select count(distinct k) from b)"
PARTNER_B, PARTNER_A = "(select count(*) from b where k in (select k from a))", "(select count(*) from a where k in (select k from b))"
JOINED = "(select count(*) from a join b using (k))"


def hit(df: str, other: str, hashes: int = 1) -> str:
    spots = " union ".join(f"select {POS('k', h)} from {other}" for h in range(hashes))
    tests = " and ".join(f"{POS('k', h)} in ({spots})" for h in range(hashes))
    return f"select * from {df} where {tests}"


BITS_A, BITS_B = f"(select count(distinct {POS('k')}) from a)", f"(select count(distinct {POS('k')}) from b)"
KEPT_B = f"(select count(*) from ({hit('b', 'a')}))"
KEPT_A = f"({hit('a', 'b')})"
EMPTY_STEPS = "select 0::int step_no, '' step_name, 0::int from_site, 0::int to_site, 0::bigint tuples, 0::bigint payload_bytes, 0::bigint msgs, 0::bigint bytes where false"
FETCH_SQL = """select 1::int step_no, 'requests' step_name, 1::int from_site, 2::int to_site, n::bigint tuples, (n * 4)::bigint payload_bytes, n::bigint msgs, (n * 160)::bigint bytes from (select count(*) n from {s})
union all select 2, 'replies', 2, 1, sum(m)::bigint, (sum(m) * {w})::bigint, sum(greatest(1, ceil(m * {w} / 4096.0)))::bigint, (sum(m) * {w} + sum(greatest(1, ceil(m * {w} / 4096.0))) * 156)::bigint
from (select count(t.k) m from (select *, row_number() over () rn from {s}) s left join {t} t using (k) group by s.rn)"""

filter_steps = [vector_sql(1, 1, 2, BITS_A), ship_sql(2, "survivors", 2, 1, KEPT_B, 66)]
STRATEGIES: dict[str, tuple[Callable[[Relation, Relation], J.JoinRun], str]] = {
    "ship_whole_merge": (lambda s, t: J.ship_whole(s, t, CTX, "M"), steps_sql(ship_sql(1, "inner", 2, 1, COUNT_B, 66))),
    "ship_whole_nested": (lambda s, t: J.ship_whole(s, t, CTX, "N"), steps_sql(ship_sql(1, "inner", 2, 1, COUNT_B, 66))),
    "fetch_matches": (lambda s, t: J.fetch_matches(s, t, CTX), f"{PAIR} " + FETCH_SQL.format(s="a", t="b", w=66)),
    "fetch_matches_batched": (
        lambda s, t: J.fetch_matches_batched(s, t, CTX, "a_id"),
        f"""{PAIR}, batched as (select distinct (row_number() over (order by a_id) - 1) // 1024 batch, k from a),
        per as (select batch, count(distinct s.k) n, count(t.k) m from batched s left join b t using (k) group by batch)
        select 1::int step_no, 'requests' step_name, 1::int from_site, 2::int to_site, sum(n)::bigint tuples, (sum(n) * 4)::bigint payload_bytes, sum(greatest(1, ceil(n * 4 / 4096.0)))::bigint msgs, (sum(n) * 4 + sum(greatest(1, ceil(n * 4 / 4096.0))) * 156)::bigint bytes from per
        union all select 2, 'replies', 2, 1, sum(m)::bigint, (sum(m) * 66)::bigint, sum(greatest(1, ceil(m * 66 / 4096.0)))::bigint, (sum(m) * 66 + sum(greatest(1, ceil(m * 66 / 4096.0))) * 156)::bigint from per""",
    ),
    "ship_outer": (lambda s, t: J.ship_outer(s, t, CTX), steps_sql(ship_sql(1, "outer", 1, 2, COUNT_A, 66), ship_sql(2, "result", 2, 1, JOINED, 132))),
    "join_third_site": (
        lambda s, t: J.join_at(3, s, t, CTX),
        steps_sql(ship_sql(1, "outer", 1, 3, COUNT_A, 66), ship_sql(2, "inner", 2, 3, COUNT_B, 66), ship_sql(3, "result", 3, 1, JOINED, 132)),
    ),
    "local_join": (lambda s, t: J.local_join(s, t, CTX), EMPTY_STEPS),
    "local_nested_plain": (lambda s, t: J.nested_local(s, t, CTX), EMPTY_STEPS),
    "temp_index_join": (lambda s, t: J.temp_index_join(s, t, CTX), steps_sql(ship_sql(1, "inner", 2, 1, COUNT_B, 66))),
    "temp_index_reversed": (
        lambda s, t: J.temp_index_join(s, t, CTX, "s_to_t"),
        steps_sql(ship_sql(1, "inner", 1, 2, COUNT_A, 66), ship_sql(2, "result", 2, 1, JOINED, 132)),
    ),
    "semijoin_t": (lambda s, t: J.semijoin_program(s, t, CTX), steps_sql(ship_sql(1, "keys", 1, 2, DISTINCT_A, 4), ship_sql(2, "matches", 2, 1, PARTNER_B, 66))),
    "semijoin_s": (
        lambda s, t: J.semijoin_program(s, t, CTX, reduce="s"),
        steps_sql(ship_sql(1, "keys", 2, 1, DISTINCT_B, 4), ship_sql(2, "matches", 1, 2, PARTNER_A, 66), ship_sql(3, "result", 2, 1, JOINED, 132)),
    ),
    "semijoin_indexed": (lambda s, t: J.semijoin_program(s, t, CTX, indexed=True), steps_sql(ship_sql(1, "keys", 1, 2, DISTINCT_A, 4), ship_sql(2, "matches", 2, 1, PARTNER_B, 66))),
    "semijoin_temp_index": (lambda s, t: J.semijoin_program(s, t, CTX, temp_index=True), steps_sql(ship_sql(1, "keys", 1, 2, DISTINCT_A, 4), ship_sql(2, "matches", 2, 1, PARTNER_B, 66))),
    "filter_join": (lambda s, t: J.filter_join(s, t, CTX), steps_sql(*filter_steps)),
    "filter_join_indexed": (lambda s, t: J.filter_join(s, t, CTX, indexed=True), steps_sql(*filter_steps)),
    "filter_join_bitmap": (lambda s, t: J.filter_join(s, t, CTX, form="bitmap"), steps_sql(*filter_steps)),
    "filter_temp_index": (lambda s, t: J.filter_join(s, t, CTX, temp_index=True), steps_sql(*filter_steps)),
    "filter_join_local": (lambda s, t: J.filter_join(s, t, CTX, local=True), EMPTY_STEPS),
    "filter_join_k3": (
        lambda s, t: J.filter_join(s, t, CTX, hashes=3),
        steps_sql(
            vector_sql(1, 1, 2, "select count(*) from (" + " union ".join(f"select {POS('k', h)} from a" for h in range(3)) + ")"),
            ship_sql(2, "survivors", 2, 1, f"(select count(*) from ({hit('b', 'a', 3)}))", 66),
        ),
    ),
    "filter_two_way_s_first": (
        lambda s, t: J.filter_join(s, t, CTX, two_way="s_first"),
        steps_sql(*filter_steps, vector_sql(3, 2, 1, f"select count(distinct {POS('k')}) from ({hit('b', 'a')})")),
    ),
    "filter_two_way_all_of_t": (
        lambda s, t: J.filter_join(s, t, CTX, two_way="s_first", second_from="all"),
        steps_sql(*filter_steps, vector_sql(3, 2, 1, BITS_B)),
    ),
    "filter_two_way_t_first": (
        lambda s, t: J.filter_join(s, t, CTX, two_way="t_first"),
        steps_sql(
            vector_sql(1, 2, 1, BITS_B), vector_sql(2, 1, 2, f"select count(distinct {POS('k')}) from {KEPT_A}"),
            ship_sql(3, "survivors", 2, 1, f"(select count(*) from ({hit('b', KEPT_A)}))", 66),
        ),
    ),
    "hash_join": (lambda s, t: J.hash_join(s, t, CTX), steps_sql(ship_sql(1, "inner", 2, 1, COUNT_B, 66))),
}
for _name, (_run, _sql) in STRATEGIES.items():
    add(_name, lambda s, d, f=_run: f(W.side_a(s, d, A_N), W.side_b(s, d, B_N)).result.select("a_id", "b_id", "k", "priority", "event_type"), ROWS_SQL)
    add(f"{_name}_ledger", lambda s, d, f=_run: f(W.side_a(s, d, A_N), W.side_b(s, d, B_N)).ledger, _sql)


def _remote(s: SparkSession, d: str) -> J.JoinRun:
    e = load(s, d, "events", {"event_id": "bigint", "user_id": "bigint", "event_type": "string"}).where("event_type = 'purchase'")
    return J.remote_scan(e.select("event_id", "user_id"), 2, 16, CTX)


add("remote_scan_events", lambda s, d: _remote(s, d).result, "select event_id, user_id from events where event_type = 'purchase'")
add("remote_scan_events_ledger", lambda s, d: _remote(s, d).ledger, steps_sql(ship_sql(1, "rows", 2, 1, "(select count(*) from events where event_type = 'purchase')", 16)))

# --- transfer workloads ------------------------------------------------------------------------------------------


def _tagged(steps: DataFrame, **tags: object) -> DataFrame:
    out = L.totals(steps)
    for k, v in tags.items():
        out = out.withColumn(k, F.lit(v))
    return out


def _sums_sql(steps: str, tags: str) -> str:
    return f"select sum(tuples)::bigint tuples, sum(payload_bytes)::bigint payload_bytes, sum(msgs)::bigint msgs, sum(bytes)::bigint bytes, {tags} from ({steps})"


def _transfer(s: SparkSession, d: str, sizes: tuple[int, ...], domains: tuple[int, ...]) -> DataFrame:
    out = []
    for dom in domains:
        for n in sizes:
            a, b = W.side_a(s, d, n, dom, 33), W.side_b(s, d, 500, dom, 33)
            for k, f in (("fetch", J.fetch_matches), ("whole", J.ship_whole), ("outer", J.ship_outer)):
                out.append(_tagged(f(a, b, CTX).ledger, dom=dom, n=n, strategy=k))
    total = out[0]
    for x in out[1:]:
        total = total.unionByName(x)
    return total


def _transfer_sql(sizes: tuple[int, ...], domains: tuple[int, ...]) -> str:
    parts = []
    for dom in domains:
        for n in sizes:
            a, b = f"({W.a_sql(n, dom)})", f"({W.b_sql(500, dom)})"
            parts.append(_sums_sql(FETCH_SQL.format(s=a, t=b, w=33), f"{dom}::int dom, {n}::int n, 'fetch' strategy"))
            parts.append(_sums_sql(ship_sql(1, "inner", 2, 1, f"(select count(*) from {b})", 33), f"{dom}::int dom, {n}::int n, 'whole' strategy"))
            both = ship_sql(1, "o", 1, 2, f"(select count(*) from {a})", 33) + " union all " + ship_sql(2, "r", 2, 1, f"(select count(*) from {a} join {b} using (k))", 66)
            parts.append(_sums_sql(both, f"{dom}::int dom, {n}::int n, 'outer' strategy"))
    return " union all ".join(parts)


def _weigh(df: DataFrame, s: SparkSession) -> DataFrame:
    rows = df.crossJoin(F.broadcast(M.profiles(s))).where("profile <> 'lan_estimated'")
    return rows.select("dom", "n", "strategy", "profile", "msgs", "bytes", F.round(F.expr(M.MESSAGES), 4).alias("msg_ms"))


def _weigh_sql(sql: str) -> str:
    return f"select dom, n, strategy, profile, msgs, bytes, round({M.MESSAGES}, 4) msg_ms from ({sql}), {M.PROFILES_SQL} where profile <> 'lan_estimated'"


add("transfer_w_vs_f", lambda s, d: _weigh(_transfer(s, d, (500,), (100,)), s), _weigh_sql(_transfer_sql((500,), (100,))))
add("transfer_small_outer", lambda s, d: _weigh(_transfer(s, d, (10, 25, 100, 200), (100, 3000)), s), _weigh_sql(_transfer_sql((10, 25, 100, 200), (100, 3000))))
add("transfer_small_outer_rest", lambda s, d: _weigh(_transfer(s, d, (50, 500), (100, 3000)), s), _weigh_sql(_transfer_sql((50, 500), (100, 3000))))


def _region(s: SparkSession) -> DataFrame:
    g = s.range(1).select(F.explode(F.array(*map(F.lit, (10, 25, 50, 100, 500, 1000, 6000)))).alias("c_outer"))
    g = g.withColumn("c_inner", F.explode(F.array(*map(F.lit, (100, 500, 1000, 6000, 100000))))).withColumn("values_", F.explode(F.array(*map(F.lit, (100, 3000, 100000)))))
    ff = "(1.0 / values_)"
    return g.select("c_outer", "c_inner", "values_", F.expr(E.prefer_fetch("c_outer", "c_inner", "66", ff)).alias("by_minimum"), F.expr(E.prefer_fetch("c_outer", "c_inner", "66", ff, "parts")).alias("by_parts"))


add(
    "prefer_fetch_region", lambda s, d: _region(s),
    f"""select c_outer::int c_outer, c_inner::int c_inner, values_::int values_, {E.prefer_fetch('c_outer', 'c_inner', '66', '(1.0::double / values_)')} by_minimum,
    {E.prefer_fetch('c_outer', 'c_inner', '66', '(1.0::double / values_)', 'parts')} by_parts
    from (values (10), (25), (50), (100), (500), (1000), (6000)) o(c_outer), (values (100), (500), (1000), (6000), (100000)) i(c_inner), (values (100), (3000), (100000)) v(values_)""",
)


def _batched_events(s: SparkSession, d: str) -> DataFrame:
    a, b = W.active_customers(s, d)
    a = Relation(b.df.select("k", "c_name"), 1), Relation(a.df, 2)
    return J.fetch_matches_batched(a[0], a[1], CTX, "c_name").ledger


add(
    "fetch_batched_events", _batched_events,
    """with batched as (select distinct (row_number() over (order by c_name) - 1) // 1024 batch, c_custkey k from customer),
    per as (select batch, count(distinct s.k) n, count(t.user_id) m from batched s left join events t on t.user_id = s.k group by batch)
    select 1::int step_no, 'requests' step_name, 1::int from_site, 2::int to_site, sum(n)::bigint tuples, (sum(n) * 4)::bigint payload_bytes, sum(greatest(1, ceil(n * 4 / 4096.0)))::bigint msgs, (sum(n) * 4 + sum(greatest(1, ceil(n * 4 / 4096.0))) * 156)::bigint bytes from per
    union all select 2, 'replies', 2, 1, sum(m)::bigint, (sum(m) * 66)::bigint, sum(greatest(1, ceil(m * 66 / 4096.0)))::bigint, (sum(m) * 66 + sum(greatest(1, ceil(m * 66 / 4096.0))) * 156)::bigint from per""",
)


def _departments(s: SparkSession, d: str) -> J.JoinRun:
    a = Relation(load(s, d, "nation").select(F.col("n_nationkey").cast("bigint").alias("k"), "n_name"), 1)
    b = Relation(load(s, d, "customer").select(F.col("c_nationkey").cast("bigint").alias("k"), "c_custkey"), 2)
    return J.fetch_matches(a, b, CTX)


add(
    "fetch_nation_customer", lambda s, d: _departments(s, d).ledger,
    FETCH_SQL.format(s="(select n_nationkey k from nation)", t="(select c_nationkey k from customer)", w=66),
)


def _calibration(s: SparkSession, d: str) -> DataFrame:
    """Messages and bytes of the calibration join for 0..500 matching outer tuples: always 1000 messages."""
    docs = load(s, d, "documents").where("doc_id < 100").select(F.col("doc_id").alias("k"), F.rpad(F.substring("text", 1, 3500), 3500, " ").alias("payload"))
    out = None
    for m in (0, 100, 200, 300, 400, 500):
        k = F.when(F.col("o_orderkey") < m, F.col("o_orderkey") % 100).otherwise(F.lit(-1))
        a = Relation(load(s, d, "orders").where("o_orderkey < 500").select(k.alias("k"), "o_orderkey"), 1)
        one = _tagged(J.fetch_matches(a, Relation(docs, 2, ("k",), 3500), CTX).ledger, matches=m)
        out = one if out is None else out.unionByName(one)
    return out


CALIBRATION_SQL = " union all ".join(
    _sums_sql(
        FETCH_SQL.format(
            s=f"(select case when o_orderkey < {m} then o_orderkey % 100 else -1 end k from orders where o_orderkey < 500)",
            t="(select doc_id k from documents where doc_id < 100)", w=3500,
        ),
        f"{m}::int matches",
    )
    for m in (0, 100, 200, 300, 400, 500)
)
add("calib_messages", _calibration, CALIBRATION_SQL)


def _fit(s: SparkSession, d: str) -> DataFrame:
    """Weights regressed from times on bytes; messages are constant, so theirs is the intercept's share."""
    runs = _calibration(s, d).withColumn("remote_ms", F.expr("16.5 * msgs + 0.002 * bytes"))
    fit = runs.agg(F.regr_slope("remote_ms", "bytes").alias("b"), F.regr_intercept("remote_ms", "bytes").alias("i"), F.avg("msgs").alias("m"))
    return fit.select(F.round("b", 6).alias("w_byte"), F.round(F.col("i") / F.col("m"), 4).alias("w_msg"))


add("calib_fit", _fit, f"select round(regr_slope(t, bytes), 6) w_byte, round(regr_intercept(t, bytes) / avg(msgs), 4) w_msg from (select *, (16.5 * msgs + 0.002 * bytes)::double t from ({CALIBRATION_SQL}))")

# --- estimators --------------------------------------------------------------------------------------------------

GRID_SQL = W.grid_sql()


def _est(name: str, columns: dict[str, str]) -> None:
    add(name, lambda s, d: W.grid_counts(s, d).select("c_b", *[F.expr(x).alias(k) for k, x in columns.items()]), f"select c_b, {', '.join(f'{x} {k}' for k, x in columns.items())} from ({GRID_SQL})")


d = lambda x: f"cast({x} as double)"
_est("est_join_card", {"estimated": f"round({E.join_card(d('c_a'), 'c_b', '(1.0 / 3000)').replace('(1.0 / 3000)', d('1') + ' / 3000')}, 4)", "actual": "cast(j as bigint)"})
_est("est_set_bits", {"estimated": f"round({E.set_bits('16384.0', d('d_b'))}, 4)", "actual": "cast(bits_b as bigint)"})
_est("est_distinct_draws", {"estimated": f"round({E.distinct_draws(d('c_b'), d('3000'))}, 4)", "actual": "cast(d_b as bigint)"})
for _form in ("printed", "per_tuple"):
    _est(f"est_filter_card_{_form}", {"estimated": f"round({E.filtered(d('16384'), d('bits_a'), d('sc_b'), d('c_b'), d('d_b'), _form)}, 4)", "actual": "cast(bc_b as bigint)"})
_est("semijoin_card", {"sc_b": "cast(sc_b as bigint)", "sc_a": "cast(sc_a as bigint)", "sj_sel": f"round({d('sc_b')} / c_b, 4)"})
_est("filter_card_actual", {"bc_b": "cast(bc_b as bigint)", "bc_a": "cast(bc_a as bigint)", "bits_a": "cast(bits_a as bigint)", "bits_b": "cast(bits_b as bigint)"})
_est("reduction_ratios", {"r_a": f"round({d('bc_a')} / c_a, 4)", "r_b": f"round({d('bc_b')} / c_b, 4)"})
_est("false_positives", {"fp": "cast(bc_b - sc_b as bigint)", "fp_pct": f"round(100 * {d('bc_b - sc_b')} / sc_b, 4)"})


def _sweep(s: SparkSession, dd: str) -> DataFrame:
    """Survivors and set bits of B(2000) for vectors of 2^10 to 2^20 bits; positions of smaller ones nest in larger."""
    a, b = W.side_a(s, dd, A_N).df, W.side_b(s, dd, B_N).df
    sizes = F.array(*[F.lit(1 << p) for p in range(10, 21, 2)])
    wide = lambda df: df.withColumn("bits", F.explode(sizes)).withColumn("pos", jk("k", 2, 1 << 20) % F.col("bits"))
    spots = wide(a).select("bits", "pos").distinct()
    kept = wide(b).join(spots, ["bits", "pos"], "left_semi").groupBy("bits").agg(F.count("*").alias("survivors"))
    return spots.groupBy("bits").agg(F.count("*").alias("bits_set")).join(kept, "bits")


add(
    "filter_size_sweep", _sweep,
    f"""{PAIR}, v(bits) as (values (1024), (4096), (16384), (65536), (262144), (1048576))
    select bits::int bits, (select count(distinct {jk_sql('k', 2, 1 << 20)} % bits) from a) bits_set,
    (select count(*) from b where {jk_sql('k', 2, 1 << 20)} % bits in (select {jk_sql('k', 2, 1 << 20)} % bits from a)) survivors from v""",
)


def _hash_sweep(s: SparkSession, dd: str) -> DataFrame:
    a, b = W.side_a(s, dd, A_N).df, W.side_b(s, dd, B_N).df
    out = None
    for h in (1, 2, 3):
        spots = bitvector.positions(a, "k", 16384, h)
        one = bitvector.probe(b, spots, "k", 16384, h).agg(F.count("*").alias("survivors")).crossJoin(spots.agg(F.count("*").alias("bits_set"))).withColumn("hashes", F.lit(h))
        out = one if out is None else out.unionByName(one)
    return out


add(
    "filter_hash_sweep", _hash_sweep,
    " union all ".join(
        f"select (select count(*) from ({hit(f'({W.b_sql(B_N)})', f'({W.a_sql(A_N)})', h)})) survivors, (select count(distinct pos) from ({' union '.join(f'select {POS(chr(107), q)} pos from ({W.a_sql(A_N)})' for q in range(h))})) bits_set, {h}::int hashes"
        for h in (1, 2, 3)
    ),
)
add("table_statistics", lambda s, dd: statistics(load(s, dd, "orders").select("o_orderkey", "o_custkey"), "o_custkey", True), "select count(*) cardinality, count(distinct o_custkey) distinct_keys, round(avg(length(o_orderkey::varchar) + length(o_custkey::varchar)), 2) text_bytes from orders")

# --- weights and totals ------------------------------------------------------------------------------------------

add("weights_profiles", lambda s, dd: M.profiles(s), f"select * from {M.PROFILES_SQL}")
_hw = M.from_hardware(2.5, 12.0, 8.3, 3.18, 28850, 4e6)
add(
    "weights_from_hardware",
    lambda s, dd: s.createDataFrame([(_hw.cpu, round(_hw.io, 4), round(_hw.msg, 4), _hw.byte)], "w_cpu double, w_io double, w_msg double, w_byte double"),
    "select 1 / 2500.0::double w_cpu, round((12.0 + 8.3 + 3.18)::double, 4) w_io, round((28850 / 2500.0)::double, 4) w_msg, (8000 / 4e6)::double w_byte",
)

PRICED_SQL = f"with {M.price_sql(GRID_SQL)}, {M.BEST_SQL}"
CELL = ["c_b", "profile", "query_site", "index_kind", "projection"]


def _best(s: SparkSession, dd: str, grid: tuple[int, ...] = W.GRID) -> DataFrame:
    return M.best_of_family(M.price(W.grid_counts(s, dd, grid), M.profiles(s)))


def _rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 3) for c in cols})


add(
    "methods_grid", lambda s, dd: _rounded(_best(s, dd).where("profile <> 'lan_estimated'").select(*CELL, "family", "plan", "total_ms", "local_ms", "msg_ms"), "total_ms", "local_ms", "msg_ms"),
    PRICED_SQL + " select c_b, profile, query_site::int query_site, index_kind, projection, family, plan, round(total_ms, 3) total_ms, round(local_ms, 3) local_ms, round(msg_ms, 3) msg_ms from best where profile <> 'lan_estimated'",
)


def _winner(df: DataFrame) -> DataFrame:
    ref = F.max(F.when(F.col("family") == "ref", F.col("total_ms")))
    low = F.min_by(F.struct("family", "total_ms"), F.struct(F.round("total_ms", 6), "family"))
    return df.groupBy(*CELL).agg(low.alias("b"), ref.alias("ref_ms")).select(*CELL, F.col("b.family").alias("winner"), F.round(100 * (1 - F.col("b.total_ms") / F.col("ref_ms")), 3).alias("pct_better_than_ref"))


WINNER_SQL = """winner as (select c_b, profile, query_site::int query_site, index_kind, projection, arg_min(family, (round(total_ms, 6), family)) winner,
  round(100 * (1 - arg_min(total_ms, (round(total_ms, 6), family)) / max(case when family = 'ref' then total_ms end)), 3) pct_better_than_ref from best group by 1, 2, 3, 4, 5)"""
add("winner_grid", lambda s, dd: _winner(_best(s, dd)), f"{PRICED_SQL}, {WINNER_SQL} select * from winner")


def _crossover(s: SparkSession, dd: str) -> DataFrame:
    w = Window.partitionBy("profile", "query_site", "index_kind", "projection").orderBy("c_b")
    g = _winner(_best(s, dd)).withColumn("before", F.lag("winner").over(w)).withColumn("c_before", F.lag("c_b").over(w))
    return g.where("before <> winner").select(*CELL, "c_before", "before", "winner")


add(
    "crossover_grid", _crossover,
    f"""{PRICED_SQL}, {WINNER_SQL} select c_b, profile, query_site, index_kind, projection, c_before, before, winner from (
    select *, lag(winner) over w before, lag(c_b) over w c_before from winner window w as (partition by profile, query_site, index_kind, projection order by c_b)) where before <> winner""",
)


def _shares(s: SparkSession, dd: str) -> DataFrame:
    b = _best(s, dd).where("index_kind = 'unclustered' and projection = 1.0 and profile <> 'lan_estimated' and family <> 'filter_two_way'")
    return b.groupBy("profile", "query_site", "family").agg(F.round(100 * F.sum("local_ms") / F.sum("total_ms"), 2).alias("pct_local"))


add(
    "local_share_table", _shares,
    PRICED_SQL + " select profile, query_site::int query_site, family, round(100 * sum(local_ms) / sum(total_ms), 2) pct_local from best where index_kind = 'unclustered' and projection = 1.0 and profile <> 'lan_estimated' and family <> 'filter_two_way' group by 1, 2, 3",
)
for _name, _where in (("clustered_variant", "index_kind = 'clustered' and projection = 1.0"), ("projection_variant", "projection = 0.5 and index_kind = 'unclustered'"), ("no_index_variant", "projection = 1.0 and index_kind = 'none'")):
    add(
        _name, lambda s, dd, w=_where: _rounded(_best(s, dd).where(w).where("profile = 'lan_measured'").select("c_b", "query_site", "family", "total_ms"), "total_ms"),
        PRICED_SQL + f" select c_b, query_site::int query_site, family, round(total_ms, 3) total_ms from best where {_where} and profile = 'lan_measured'",
    )


def _reweighted(s: SparkSession, dd: str) -> DataFrame:
    led = J.semijoin_program(W.side_a(s, dd, A_N), W.side_b(s, dd, B_N), CTX).ledger
    t = L.totals(led).crossJoin(F.broadcast(M.profiles(s)))
    return t.select("profile", "msgs", "bytes", F.round(F.expr(M.MESSAGES), 4).alias("msg_ms"))


add("cost_reweight_wan", _reweighted, f"select profile, msgs, bytes, round({M.MESSAGES}, 4) msg_ms from (select sum(msgs)::bigint msgs, sum(bytes)::bigint bytes from ({STRATEGIES['semijoin_t'][1]})), {M.PROFILES_SQL}")

# --- plans, optimizer and validation -----------------------------------------------------------------------------

LISTED = ["BIW-M-AI", "AI-M-BIW", "A-M-BW", "BW-M-A", "A-M-BIW", "BIW-M-A", "AI-M-BW", "BW-M-AI", "A-N-BIF", "AI-M-BIF", "BW-N-AI", "AW-N-BI"]


def _counts(s: SparkSession, dd: str, n: int, projection: float = 0.5, domain: int = DOM) -> DataFrame:
    """Counts of A(n) and B(n) as one row, with the cardinality that uniform statistics promise."""
    a, b = W.side_a(s, dd, n, domain).df, W.side_b(s, dd, n, domain).df
    j = a.join(b, "k").agg(F.count("*").alias("j"))
    ends = a.agg(F.count("*").alias("c_a"), F.count_distinct("k").alias("d_a")).crossJoin(b.agg(F.count("*").alias("c_b"), F.count_distinct("k").alias("d_b")))
    return ends.crossJoin(j).select("*", F.expr(f"c_a * c_b / cast({domain} as double)").alias("j_est"), F.lit(projection).cast("double").alias("projection"))


def _counts_sql(n: int, projection: float = 0.5, domain: int = DOM) -> str:
    a, b = f"({W.a_sql(n, domain)})", f"({W.b_sql(n, domain)})"
    return f"select *, c_a * c_b / {domain}::double j_est, {projection}::double projection from (select (select count(*) from {a}) c_a, (select count(distinct k) from {a}) d_a, (select count(*) from {b}) c_b, (select count(distinct k) from {b}) d_b, (select count(*) from {a} join {b} using (k)) j)"


def _plans(s: SparkSession, dd: str, n: int, labels: list[str] = LISTED) -> DataFrame:
    return O.weighted(O.price_plans(_counts(s, dd, n), labels), M.profiles(s))


def _plans_sql(n: int, labels: list[str] = LISTED) -> str:
    return f"with {O.price_plans_sql(_counts_sql(n), labels)}, priced as (select *, {M.TOTAL} total_ms, {M.LOCAL} local_ms, {M.MESSAGES} msg_ms from plans, {M.PROFILES_SQL})"


for _n in (1000, 2500):
    add(
        f"plans_{_n}", lambda s, dd, n=_n: _rounded(_plans(s, dd, n).select("plan_no", "label", "profile", "total_ms", "local_ms", "msg_ms"), "total_ms", "local_ms", "msg_ms"),
        _plans_sql(_n) + " select plan_no, label, profile, round(total_ms, 3) total_ms, round(local_ms, 3) local_ms, round(msg_ms, 3) msg_ms from priced",
    )
    add(
        f"shares_{_n}",
        lambda s, dd, n=_n: _plans(s, dd, n).select("label", "profile", *[F.round(100 * F.expr(x) / F.col("total_ms"), 3).alias(k) for k, x in (("pct_cpu", "w_cpu * instr"), ("pct_io", "w_io * io"), ("pct_per_msg", "w_msg * msgs"), ("pct_per_byte", "w_byte * bytes"))]),
        _plans_sql(_n) + " select label, profile, round(100 * w_cpu * instr / total_ms, 3) pct_cpu, round(100 * w_io * io / total_ms, 3) pct_io, round(100 * w_msg * msgs / total_ms, 3) pct_per_msg, round(100 * w_byte * bytes / total_ms, 3) pct_per_byte from priced",
    )
add(
    "share_1000_6000", lambda s, dd: _best(s, dd, (6000,)).where("family = 'ref' and profile = 'lan_measured' and query_site = 1 and projection = 1.0").select("index_kind", "plan", F.round(100 * F.col("msg_ms") / F.col("total_ms"), 3).alias("pct_msg")),
    PRICED_SQL + " select index_kind, plan, round(100 * msg_ms / total_ms, 3) pct_msg from best where c_b = 6000 and family = 'ref' and profile = 'lan_measured' and query_site = 1 and projection = 1.0",
)
add(
    "cost_total", lambda s, dd: _rounded(_plans(s, dd, 1000).groupBy("profile").agg(F.sum("io").alias("io"), F.sum("msgs").alias("msgs"), F.sum("total_ms").alias("total_ms")), "io", "msgs", "total_ms"),
    _plans_sql(1000) + " select profile, round(sum(io), 3) io, round(sum(msgs), 3) msgs, round(sum(total_ms), 3) total_ms from priced group by 1",
)
add("plan_enumeration", lambda s, dd: N.enumerate_two_table(s), N.ENUMERATE_SQL)
add("plan_enumeration_third_site", lambda s, dd: N.enumerate_two_table(s, True).groupBy("join_at", "transfer").agg(F.count("*").alias("plans")), "select * from (values ('outer', 'W', 16::bigint), ('outer', 'F', 16), ('inner', '', 16), ('third', 'W', 16), ('third', 'F', 16)) t(join_at, transfer, plans)")
add(
    "plan_labels_parsed", lambda s, dd: N.enumerate_two_table(s).select("label", *N.parse_column(F.col("label"))),
    f'select label, outer_table, inner_table, "method", outer_index, outer_shipped, inner_index, transfer from ({N.ENUMERATE_SQL})',
)
ALL_LABELS = [
    str(N.AccessPlan(o, i, m, oi, ow, ii, t))
    for o, i in (("A", "B"), ("B", "A")) for ow, t in ((True, ""), (False, "F"), (False, "W")) for m in "MN" for oi in (False, True) for ii in (False, True)
]
BEST_PLAN_SQL = "select c_b, profile, arg_min(plan_no, (round(total_ms, 6), plan_no)) plan_no, arg_min(label, (round(total_ms, 6), plan_no)) as label, round(arg_min(total_ms, (round(total_ms, 6), plan_no)), 3) total_ms from priced group by 1, 2"
add("best_plan", lambda s, dd: _rounded(O.best(_plans(s, dd, 1000, ALL_LABELS)), "total_ms"), f"{_plans_sql(1000, ALL_LABELS)} {BEST_PLAN_SQL}")


def _forced(s: SparkSession, dd: str) -> DataFrame:
    """The first statement runs the forced plan, the next one the optimizer's own."""
    f, p = O.Force(), _plans(s, dd, 1000, ALL_LABELS).where("profile = 'lan_measured'")
    f.once(7)
    return f.choose(p).select(F.lit(1).alias("statement"), "plan_no", "label").unionByName(f.choose(p).select(F.lit(2).alias("statement"), "plan_no", "label"))


add("forced_plan", _forced, f"{_plans_sql(1000, ALL_LABELS)} select 1::int statement, plan_no, label from priced where plan_no = 7 and profile = 'lan_measured' union all select 2, plan_no, label from ({BEST_PLAN_SQL}) where profile = 'lan_measured'")
add(
    "delegated_plan", lambda s, dd: O.delegate(_plans(s, dd, 1000, ALL_LABELS)),
    _plans_sql(1000, ALL_LABELS) + """, chosen as (select c_b, profile, regexp_replace(replace(label, 'I', ''), '-[MN]-', '-') global_shape, arg_min(label, (round(local_ms, 6), plan_no)) worker_choice,
    arg_min(label, (round(total_ms, 6), plan_no)) coordinator_choice from priced group by 1, 2, 3) select *, case when worker_choice = coordinator_choice then 'coordinator' else 'worker' end decided_by from chosen""",
)


def _gap(s: SparkSession, dd: str) -> DataFrame:
    """The distributed plan made from the best hypothetical local plan against the optimum.

    Local prices share one buffer: an index plan's pages compete, so half the buffer is each table's.
    """
    p = _plans(s, dd, 1000, ALL_LABELS).where("profile = 'lan_measured'")
    local = p.withColumn("local_est", F.col("local_ms") + F.when(F.col("label").rlike("I.*-.*I"), F.col("io") * 17.0).otherwise(0.0))
    pick = local.agg(F.min_by("plan_no", F.struct(F.round("local_est", 6), "plan_no")).alias("plan_no"))
    found = p.join(pick, "plan_no").select(F.col("label").alias("from_local"), F.col("total_ms").alias("local_total"))
    best = O.best(p).select(F.col("label").alias("optimum"), "total_ms")
    return found.crossJoin(best).select("from_local", "optimum", F.round(100 * (F.col("local_total") / F.col("total_ms") - 1), 3).alias("gap_pct"))


add(
    "hypothetical_local_gap", _gap,
    _plans_sql(1000, ALL_LABELS) + """, p as (select * from priced where profile = 'lan_measured'),
    pick as (select arg_min(plan_no, (round(local_ms + case when regexp_matches(label, 'I.*-.*I') then io * 17.0 else 0 end, 6), plan_no)) plan_no from p)
    select (select label from p join pick using (plan_no)) from_local, (select arg_min(label, (round(total_ms, 6), plan_no)) from p) optimum,
    round(100 * ((select total_ms from p join pick using (plan_no)) / (select arg_min(total_ms, (round(total_ms, 6), plan_no)) from p) - 1), 3) gap_pct""",
)


def _feedback(s: SparkSession, dd: str) -> DataFrame:
    empty = s.createDataFrame([], "signature string, card bigint, ts timestamp")
    h = empty
    for n, ts in ((500, "2024-01-01 00:00:00"), (1000, "2024-01-02 00:00:00")):
        h = O.record_card(h, "A.k=B.k", _counts(s, dd, n).select(F.col("j").alias("card")), ts)
    return O.feedback(h)


add("join_card_feedback", _feedback, f"select 'A.k=B.k' signature, j::bigint card from ({_counts_sql(1000)})")


def _est_vs_actual(s: SparkSession, dd: str) -> DataFrame:
    """Estimated against counted messages and bytes of shipping whole and of fetching."""
    rows = None
    for n in (500, 1000):
        a, b = W.side_a(s, dd, n, DOM, 33), W.side_b(s, dd, n, DOM, 33)
        for k, f in (("whole", J.ship_whole), ("fetch", J.fetch_matches)):
            act = L.totals(f(a, b, CTX).ledger).select(F.lit(n).alias("n"), F.lit(k).alias("strategy"), F.col("msgs").alias("act_msgs"), F.col("bytes").alias("act_bytes"))
            rows = act if rows is None else rows.unionByName(act)
    est_msgs = F.when(F.col("strategy") == "whole", F.ceil(F.col("n") * 33 / 4096)).otherwise(2 * F.col("n")).cast("bigint")
    est_bytes = F.when(F.col("strategy") == "whole", F.col("n") * 33).otherwise(F.col("n") * 4 + F.floor(F.col("n") * F.col("n") / 3000) * 33).cast("bigint") + est_msgs * 156
    err = lambda e, a: F.round((e - F.col(a)) / F.col(a), 4)
    return rows.select("n", "strategy", "act_msgs", "act_bytes", est_msgs.alias("est_msgs"), est_bytes.alias("est_bytes"), err(est_msgs, "act_msgs").alias("msgs_err"), err(est_bytes, "act_bytes").alias("bytes_err"))


_acts = " union all ".join(
    f"select {n}::int n, '{k}' strategy, sum(msgs)::bigint act_msgs, sum(bytes)::bigint act_bytes from ({sql})"
    for n in (500, 1000)
    for k, sql in (("whole", ship_sql(1, "i", 2, 1, f"(select count(*) from ({W.b_sql(n)}))", 33)), ("fetch", FETCH_SQL.format(s=f"({W.a_sql(n)})", t=f"({W.b_sql(n)})", w=33)))
)
add(
    "est_vs_actual", _est_vs_actual,
    f"""select *, round((est_msgs - act_msgs) / act_msgs::double, 4) msgs_err, round((est_bytes - act_bytes) / act_bytes::double, 4) bytes_err from (
    select *, (case when strategy = 'whole' then n * 33 else n * 4 + n * n // 3000 * 33 end + est_msgs * 156)::bigint est_bytes from (
    select *, (case when strategy = 'whole' then ceil(n * 33 / 4096.0) else 2 * n end)::bigint est_msgs from ({_acts})))""",
)


def _regret(s: SparkSession, dd: str) -> DataFrame:
    """Choose by estimated join cardinality, pay by the actual one: regret and agreement of the plans' ranks."""
    c = _counts(s, dd, 1000)
    est = O.weighted(O.price_plans(c, ALL_LABELS, j="j_est"), M.profiles(s)).select("profile", "plan_no", F.round("total_ms", 6).alias("est_ms"))
    act = O.weighted(O.price_plans(c, ALL_LABELS), M.profiles(s)).select("profile", "plan_no", F.round("total_ms", 6).alias("act_ms"))
    both = est.join(act, ["profile", "plan_no"])
    rank = lambda x: F.rank().over(Window.partitionBy("profile").orderBy(x))
    both = both.withColumns({"est_rank": rank("est_ms"), "act_rank": rank("act_ms")})
    return both.groupBy("profile").agg(
        F.round(F.min_by("act_ms", F.struct("est_ms", "plan_no")) / F.min("act_ms") - 1, 4).alias("regret"), F.round(F.corr("est_rank", "act_rank"), 4).alias("rank_agreement")
    )


_est_sql, _act_sql = O.price_plans_sql(_counts_sql(1000), ALL_LABELS, j="j_est"), O.price_plans_sql(_counts_sql(1000), ALL_LABELS)
add(
    "plan_regret", _regret,
    f"""with e as (with {_est_sql} select profile, plan_no, round({M.TOTAL}, 6) est_ms from plans, {M.PROFILES_SQL}),
    a as (with {_act_sql} select profile, plan_no, round({M.TOTAL}, 6) act_ms from plans, {M.PROFILES_SQL}),
    r as (select *, rank() over (partition by profile order by est_ms) er, rank() over (partition by profile order by act_ms) ar from e join a using (profile, plan_no))
    select profile, round(arg_min(act_ms, (est_ms, plan_no)) / min(act_ms) - 1, 4) regret, round(corr(er, ar), 4) rank_agreement from r group by 1""",
)


def _sensitivity(s: SparkSession, dd: str) -> DataFrame:
    """Does an error of the join cardinality change the choice? Factors from a half to twice."""
    c, out = _counts(s, dd, 1000), None
    for f in (0.5, 0.75, 1.0, 1.5, 2.0):
        one = O.best(O.weighted(O.price_plans(c.withColumn("j_off", F.col("j") * F.lit(f)), ALL_LABELS, j="j_off"), M.profiles(s))).select("profile", F.lit(f).alias("factor"), "label")
        out = one if out is None else out.unionByName(one)
    return out


add(
    "card_error_sensitivity", _sensitivity,
    " union all ".join(
        f"select profile, {f}::double factor, label from (with {O.price_plans_sql('select *, j * ' + str(f) + '::double j_off from (' + _counts_sql(1000) + ')', ALL_LABELS, j='j_off')}, priced as (select *, {M.TOTAL} total_ms from plans, {M.PROFILES_SQL}) {BEST_PLAN_SQL})"
        for f in (0.5, 0.75, 1.0, 1.5, 2.0)
    ),
)
RESPONSE = {
    "ship_outer": O.response_ms("ship_outer", "(0.8 * local_ms / 2 / blocks)", "(msg_ms / blocks)", "(0.8 * local_ms / 2 / blocks)", "blocks"),
    "ship_inner": O.response_ms("ship_inner", "(0.3 * local_ms / blocks)", "(msg_ms / blocks)", "(0.5 * local_ms / blocks)", "blocks", "(0.2 * local_ms)"),
}
_resp = f"case when label like '%W-%' then {RESPONSE['ship_outer']} + 0.2 * local_ms else {RESPONSE['ship_inner']} end"
_eight = "label in ('BIW-M-AI', 'AI-M-BIW', 'A-M-BW', 'BW-M-A', 'A-M-BIW', 'BIW-M-A', 'AI-M-BW', 'BW-M-AI')"
add(
    "response_1000", lambda s, dd: _plans(s, dd, 1000).where(_eight).withColumn("blocks", F.greatest(F.col("msgs"), F.lit(1.0))).select("label", "profile", F.round("total_ms", 3).alias("resource_ms"), F.round(F.expr(_resp), 3).alias("response_ms")),
    _plans_sql(1000) + f" select label, profile, round(total_ms, 3) resource_ms, round({_resp}, 3) response_ms from (select *, greatest(msgs, 1.0) blocks from priced) where {_eight}",
)


def _orders(s: SparkSession, dd: str) -> DataFrame:
    r = QUERIES["response_1000"](s, dd)
    rank = lambda x: F.rank().over(Window.partitionBy("profile").orderBy(x))
    return r.withColumns({"a": rank("resource_ms"), "b": rank("response_ms")}).groupBy("profile").agg(F.sum((F.col("a") == F.col("b")).cast("int")).alias("same_place"), F.count("*").alias("plans"))


add("order_agreement", _orders, f"select profile, sum((a = b)::int)::bigint same_place, count(*) plans from (select profile, rank() over (partition by profile order by resource_ms) a, rank() over (partition by profile order by response_ms) b from ({ORACLES['response_1000']})) group by 1")
SHARED = " + case when label like '%I%-%I%' then 17.0 * c_pages else 0.0 end"


def _dist_local(s: SparkSession, dd: str) -> DataFrame:
    """Resource time at two sites and at one, where both tables share a buffer and index plans pay for it."""
    p = _plans(s, dd, 1000).where(_eight).where("profile = 'lan_measured'").withColumn("c_pages", F.lit(600.0))
    local = p.withColumn("local_plan_ms", F.expr("local_ms" + SHARED))
    return local.select("label", F.round("total_ms", 3).alias("distributed_ms"), F.round("local_plan_ms", 3).alias("local_ms"), (F.col("total_ms") < F.col("local_plan_ms")).alias("distribution_pays"))


add(
    "dist_vs_local_1000", _dist_local,
    _plans_sql(1000) + f" select label, round(total_ms, 3) distributed_ms, round(local_ms{SHARED}, 3) local_ms, total_ms < local_ms{SHARED} distribution_pays from (select *, 600.0 c_pages from priced) where {_eight} and profile = 'lan_measured'",
)


def _optimizer_grid(s: SparkSession, dd: str) -> DataFrame:
    """Messages and bytes of the cheapest plan over the matrix of sizes: estimated against counted cardinality."""
    g = M.price(W.grid_counts(s, dd).withColumn("j", F.expr("cast(c_a as double) * c_b / 3000")), M.profiles(s))
    act = M.price(W.grid_counts(s, dd), M.profiles(s))
    one = lambda x, n: x.where("family = 'ref' and projection = 0.5 and profile = 'lan_measured'").groupBy("c_b", "query_site", "index_kind").agg(F.min_by("plan", F.struct(F.round("total_ms", 6), "plan")).alias(n))
    return one(g, "estimated_best").join(one(act, "actual_best"), ["c_b", "query_site", "index_kind"])


_grid_est = GRID_SQL.replace("select c_b::int c_b", "select c_b::int c_b", 1)
add(
    "optimizer_grid", _optimizer_grid,
    f"""with act as (with {M.price_sql(GRID_SQL)} select * from priced), est as (with {M.price_sql('select * replace (c_a::double * c_b / 3000 as j) from (' + _grid_est + ')')} select * from priced)
    select c_b, query_site::int query_site, index_kind, estimated_best, actual_best from
    (select c_b, query_site, index_kind, arg_min(plan, (round(total_ms, 6), plan)) estimated_best from est where family = 'ref' and projection = 0.5 and profile = 'lan_measured' group by 1, 2, 3)
    join (select c_b, query_site, index_kind, arg_min(plan, (round(total_ms, 6), plan)) actual_best from act where family = 'ref' and projection = 0.5 and profile = 'lan_measured' group by 1, 2, 3) using (c_b, query_site, index_kind)""",
)


MATRIX_CELL = ("n_a", "n_b", "projection")
INDEXES = [("none", False, False), ("a", True, False), ("b", False, True), ("both", True, True)]


def _matrix(s: SparkSession, dd: str) -> DataFrame:
    """Every size of both tables, projection and choice of indexes: the plan of the estimate, the best one, and the estimate's errors."""
    lan = M.profiles(s).where("profile = 'lan_measured'")
    both = [("a_has", "AI"), ("b_has", "BI")]
    c = settled(W.matrix_counts(s, dd)).withColumn("projection", F.explode(F.array(F.lit(1.0), F.lit(0.5))))
    est = O.weighted(O.price_plans(c, ALL_LABELS, j="j_est", keys=MATRIX_CELL), lan).select(*MATRIX_CELL, "plan_no", "label", F.round("total_ms", 6).alias("est_ms"), F.col("msgs").alias("est_msgs"), F.col("bytes").alias("est_bytes"))
    act = O.weighted(O.price_plans(c, ALL_LABELS, keys=MATRIX_CELL), lan).select(*MATRIX_CELL, "plan_no", F.round("total_ms", 6).alias("act_ms"), F.col("msgs").alias("act_msgs"), F.col("bytes").alias("act_bytes"))
    rows = est.join(act, [*MATRIX_CELL, "plan_no"]).crossJoin(F.broadcast(literal_rows(s, INDEXES, "indexes string, a_has boolean, b_has boolean")))
    for has, used in both:
        rows = rows.where(F.col(has) | ~F.col("label").contains(used))
    pick = lambda x, by: F.min_by(x, F.struct(by, "plan_no"))
    off = lambda x: F.round(100 * (pick(f"est_{x}", "est_ms") / pick(f"act_{x}", "est_ms") - 1), 3)
    return rows.groupBy(*MATRIX_CELL, "indexes").agg(
        pick("label", "est_ms").alias("chosen"), pick("label", "act_ms").alias("optimum"),
        F.round(100 * (pick("act_ms", "est_ms") / F.min("act_ms") - 1), 3).alias("regret_pct"), off("msgs").alias("msgs_err_pct"), off("bytes").alias("bytes_err_pct"),
    )


_matrix_cells = f"select * from ({W.matrix_sql()}), (values (1.0::double), (0.5::double)) r(projection)"
_lan = f"from plans, {M.PROFILES_SQL} where profile = 'lan_measured'"
add(
    "optimizer_matrix", _matrix,
    f"""with e as (with {O.price_plans_sql(_matrix_cells, ALL_LABELS, j='j_est', keys=MATRIX_CELL)} select n_a, n_b, projection, plan_no, label, round({M.TOTAL}, 6) est_ms, msgs est_msgs, bytes est_bytes {_lan}),
    a as (with {O.price_plans_sql(_matrix_cells, ALL_LABELS, keys=MATRIX_CELL)} select n_a, n_b, projection, plan_no, round({M.TOTAL}, 6) act_ms, msgs act_msgs, bytes act_bytes {_lan}),
    x(indexes, a_has, b_has) as (values ('none', false, false), ('a', true, false), ('b', false, true), ('both', true, true)),
    r as (select * from e join a using (n_a, n_b, projection, plan_no) join x on (a_has or label not like '%AI%') and (b_has or label not like '%BI%'))
    select n_a, n_b, projection, indexes, arg_min(label, (est_ms, plan_no)) chosen, arg_min(label, (act_ms, plan_no)) optimum,
    round(100 * (arg_min(act_ms, (est_ms, plan_no)) / min(act_ms) - 1), 3) regret_pct,
    round(100 * (arg_min(est_msgs, (est_ms, plan_no)) / arg_min(act_msgs, (est_ms, plan_no)) - 1), 3) msgs_err_pct,
    round(100 * (arg_min(est_bytes, (est_ms, plan_no)) / arg_min(act_bytes, (est_ms, plan_no)) - 1), 3) bytes_err_pct from r group by 1, 2, 3, 4""",
)
LOCAL_SQL = f"with {M.price_sql(GRID_SQL, M.local_candidates())}, {M.BEST_SQL}"


def _local_best(s: SparkSession, dd: str) -> DataFrame:
    """The cheapest local plan of each family: its price depends on neither network nor query site."""
    return M.best_of_family(M.price(W.grid_counts(s, dd), M.profiles(s), M.local_candidates())).where("profile = 'lan_measured' and query_site = 1")


add(
    "methods_local", lambda s, dd: _rounded(_local_best(s, dd).select("c_b", "index_kind", "projection", "family", "plan", "total_ms"), "total_ms"),
    LOCAL_SQL + " select c_b, index_kind, projection, family, plan, round(total_ms, 3) total_ms from best where profile = 'lan_measured' and query_site = 1",
)


def _filter_local(s: SparkSession, dd: str) -> DataFrame:
    """The distributed filter join on the fast network beside the best local plans, asked at the first site."""
    near = _local_best(s, dd).groupBy("c_b", "index_kind", "projection").pivot("family", ["local", "local_filter"]).agg(F.min("total_ms"))
    far = _best(s, dd).where("profile = 'lan_measured' and query_site = 1 and family = 'filter'").select("c_b", "index_kind", "projection", F.col("total_ms").alias("filter"))
    return _rounded(far.join(near, ["c_b", "index_kind", "projection"]).withColumn("beats_local", F.expr("round(filter, 3) < round(local, 3)")), "filter", "local", "local_filter")


add(
    "filter_against_local", _filter_local,
    f"""with far as ({PRICED_SQL} select * from best where profile = 'lan_measured' and query_site = 1 and family = 'filter'),
    near as ({LOCAL_SQL} select c_b, index_kind, projection, min(case when family = 'local' then total_ms end) l, min(case when family = 'local_filter' then total_ms end) lf from best where profile = 'lan_measured' and query_site = 1 group by 1, 2, 3)
    select c_b, index_kind, projection, round(total_ms, 3) "filter", round(l, 3) "local", round(lf, 3) local_filter, round(total_ms, 3) < round(l, 3) beats_local from far join near using (c_b, index_kind, projection)""",
)
INNER_MOVES = ["AI-M-BIW", "AI-M-BIF"]


def _w_against_f(s: SparkSession, dd: str) -> DataFrame:
    """Moving the inner whole or by matches, with local costs: the messages' share and how many times the cheaper one each costs."""
    p = O.weighted(O.price_plans(_counts(s, dd, 500, 0.5, 100), INNER_MOVES), M.profiles(s)).where("profile <> 'lan_estimated'")
    least = F.min("total_ms").over(Window.partitionBy("profile"))
    return p.select("label", "profile", F.round("total_ms", 3).alias("total_ms"), F.round(100 * F.col("msg_ms") / F.col("total_ms"), 3).alias("pct_msg"), F.round(F.col("total_ms") / least, 3).alias("factor"))


add(
    "transfer_w_vs_f_total", _w_against_f,
    f"""with {O.price_plans_sql(_counts_sql(500, 0.5, 100), INNER_MOVES)}, priced as (select *, {M.TOTAL} total_ms, {M.MESSAGES} msg_ms from plans, {M.PROFILES_SQL} where profile <> 'lan_estimated')
    select label, profile, round(total_ms, 3) total_ms, round(100 * msg_ms / total_ms, 3) pct_msg, round(total_ms / min(total_ms) over (partition by profile), 3) factor from priced""",
)


BUFFERS, _swept = (10, 20, 40, 80, 160, 400), "query_site = 1 and index_kind = 'unclustered' and projection = 1.0 and profile = 'lan_measured'"


def _buffers(s: SparkSession, dd: str) -> DataFrame:
    """The cheapest plan of each family as the buffer of each site grows."""
    counts, out = settled(W.grid_counts(s, dd)), None
    for n in BUFFERS:
        with M.buffer_of(n):
            one = M.best_of_family(M.price(counts, M.profiles(s))).where(_swept).select(F.lit(n).alias("buffer_pages"), "c_b", "family", "plan", "total_ms")
        out = one if out is None else out.unionByName(one)
    return _rounded(out, "total_ms")


def _buffers_sql(n: int) -> str:
    with M.buffer_of(n):
        return f"select * from (with {M.price_sql(GRID_SQL)}, {M.BEST_SQL} select {n}::int buffer_pages, c_b, family, plan, round(total_ms, 3) total_ms from best where {_swept})"


add("buffer_sweep", _buffers, " union all ".join(map(_buffers_sql, BUFFERS)))


def _spread(s: SparkSession, dd: str) -> DataFrame:
    """Mean and spread of the best plans' costs over the grid, for each parameter alone, each pair and so on."""
    rows = _best(s, dd).where("family = 'ref'").cube("profile", "query_site", "index_kind", "projection")
    return _rounded(rows.agg(F.count("*").alias("cells"), F.avg("total_ms").alias("mean_ms"), F.stddev_samp("total_ms").alias("spread_ms")), "mean_ms", "spread_ms")


add(
    "parameter_sensitivity", _spread,
    PRICED_SQL + " select profile, query_site::int query_site, index_kind, projection, count(*) cells, round(avg(total_ms), 3) mean_ms, round(stddev_samp(total_ms), 3) spread_ms from best where family = 'ref' group by cube (profile, query_site, index_kind, projection)",
)
#: A network of unlike links: the way there is fast, the way back slow.
LINKS = [(1, 2, 16.5, 0.002), (2, 1, 50.0, 0.2)]


def _by_link(s: SparkSession, dd: str) -> DataFrame:
    """Message costs where every link has its own weights."""
    links, out = F.broadcast(literal_rows(s, LINKS, "from_site int, to_site int, w_msg double, w_byte double")), None
    for name in LINKED:
        led = QUERIES[f"{name}_ledger"](s, dd).join(links, ["from_site", "to_site"]).groupBy(F.lit(name).alias("strategy"), "from_site", "to_site")
        one = led.agg(F.round(F.sum(F.expr(M.MESSAGES)), 4).alias("msg_ms"))
        out = one if out is None else out.unionByName(one)
    return out


LINKED = ("ship_whole_merge", "semijoin_t", "filter_join", "fetch_matches")
add(
    "cost_by_link", _by_link,
    " union all ".join(
        f"select '{n}' strategy, from_site, to_site, round(sum({M.MESSAGES}), 4) msg_ms from ({ORACLES[n + '_ledger']}) join (values (1, 2, 16.5::double, 0.002::double), (2, 1, 50.0::double, 0.2::double)) w(from_site, to_site, w_msg, w_byte) using (from_site, to_site) group by 1, 2, 3"
        for n in LINKED
    ),
)


def _dump(s: SparkSession, dd: str) -> DataFrame:
    """The distributed plan dump: each site's fragment, gathered into one catalog."""
    p = N.enumerate_two_table(s)
    frag = lambda site, t: p.where(F.col("outer_table") == t).select("plan_no", F.lit(site).alias("site"), F.concat(F.lit("outer "), "outer_table").alias("fragment")).unionByName(p.where(F.col("inner_table") == t).select("plan_no", F.lit(site).alias("site"), F.concat(F.lit("inner "), "inner_table").alias("fragment")))
    return frag(1, "A").unionByName(frag(2, "B"))


add("plan_dump", _dump, f"with e as ({N.ENUMERATE_SQL}) select plan_no, case when outer_table = 'A' then 1 else 2 end::int site, 'outer ' || outer_table fragment from e union all select plan_no, case when inner_table = 'A' then 1 else 2 end::int, 'inner ' || inner_table from e")

# --- counters ----------------------------------------------------------------------------------------------------

_snaps = " union all ".join(C.snapshot_sql(k) for k in range(4))


def _merged(s: SparkSession, dd: str) -> DataFrame:
    raw = C.snapshot(s, dd, 0)
    for k in (1, 2, 3):
        raw = raw.unionByName(C.snapshot(s, dd, k))
    return C.merge(raw)


add("counters_merged", _merged, f"with raw as ({_snaps}), {C.MERGE_SQL} select * from merged")
add(
    "counters_net", lambda s, dd: C.net(_merged(s, dd), 1, 3, (0, 1)),
    f"with raw as ({_snaps}), {C.MERGE_SQL} select component, site, counter, (sum(case seq_no when 3 then value when 0 then value when 1 then -2 * value else 0 end))::bigint net_value from merged group by 1, 2, 3",
)
add("process_tree_walk", lambda s, dd: C.walk(C.session_tree(s)), f"with recursive w as (select process_id, site, 0::int depth from {C.TREE_SQL} where parent_id is null union all select t.process_id, t.site, (depth + 1)::int from w join {C.TREE_SQL} on t.parent_id = w.process_id) select * from w")

# --- natural workloads -------------------------------------------------------------------------------------------


def _natural(name: str, make: Callable, s_sql: str, t_sql: str, w: int = 66, key: int = 4, number: bool = True) -> None:
    pair = f"with a as ({s_sql}), b as ({t_sql})"
    cols = f"{pair} select * from a join b using (k)"
    add(f"{name}_plain", lambda s, dd: J.hash_join(*make(s, dd), CTX).result, cols)
    add(f"{name}_semijoin", lambda s, dd: J.semijoin_program(*make(s, dd), CTX, on_width=key).result, cols)
    add(f"{name}_filter", lambda s, dd: J.filter_join(*make(s, dd), CTX).result, cols)
    add(f"{name}_planned", lambda s, dd: J.planned_join(*make(s, dd), CTX)[1].result, cols)
    add(f"{name}_two_way", lambda s, dd: J.filter_join(*make(s, dd), CTX, two_way="s_first").result, cols)
    add(f"{name}_semijoin_ledger", lambda s, dd: J.semijoin_program(*make(s, dd), CTX, on_width=key).ledger, steps_sql(ship_sql(1, "keys", 1, 2, DISTINCT_A, key), ship_sql(2, "matches", 2, 1, PARTNER_B, w), pair=pair))
    if number:
        add(f"{name}_filter_ledger", lambda s, dd: J.filter_join(*make(s, dd), CTX).ledger, steps_sql(vector_sql(1, 1, 2, BITS_A), ship_sql(2, "survivors", 2, 1, KEPT_B, w), pair=pair))


_natural("urgent_orders", W.urgent_orders, W.URGENT_S, W.URGENT_T)
_natural("labelled_docs", W.labelled_documents, W.LABEL_S, W.LABEL_T, 2480)
_natural("active_customers", W.active_customers, W.ACTIVE_S, W.ACTIVE_T)
_natural("near_one", W.near_one, W.NEAR_S, W.NEAR_T)
_natural("wide_key", W.wide_keys, W.WIDE_S, W.WIDE_T, 66, 18, False)


def _two_columns(s: SparkSession, dd: str) -> tuple[Relation, Relation]:
    a, b = W.side_a(s, dd, A_N), W.side_b(s, dd, B_N)
    on = ("k", "k2")
    return Relation(a.df.withColumn("k2", F.col("a_id") % 5), 1, on), Relation(b.df.withColumn("k2", F.col("b_id") % 5), 2, on)


_two_sql = f"{PAIR} select k, k2, a_id, priority, b_id, event_type from (select *, a_id % 5 k2 from a) join (select *, b_id % 5 k2 from b) using (k, k2)"
add("multi_column_key_semijoin", lambda s, dd: J.semijoin_program(*_two_columns(s, dd), CTX, on_width=8).result, _two_sql)
add("multi_column_key_filter", lambda s, dd: J.filter_join(*_two_columns(s, dd), CTX).result, _two_sql)


def _chain_stats(s: SparkSession, dd: str) -> O.Chain:
    rows = {t: float(load(s, dd, t).count()) for t in ("region", "nation", "customer", "orders", "lineitem")}
    edge = lambda a, b, n: (frozenset((a, b)), 1 / max(n, 1.0))
    edges = dict([edge("region", "nation", rows["region"]), edge("nation", "customer", rows["nation"]), edge("customer", "orders", rows["customer"]), edge("orders", "lineitem", rows["orders"])])
    return O.Chain(rows, {"region": 3, "nation": 3, "customer": 1, "orders": 1, "lineitem": 2}, edges)


def _chain_plans(s: SparkSession, dd: str) -> DataFrame:
    ms, order, sites = _chain_stats(s, dd).plan()
    return s.createDataFrame([(k + 1, t, sites[k - 1] if k else None, ms) for k, t in enumerate(order)], "step int, table_name string, joined_at int, total_ms double")


add("chain_plans", _chain_plans)


def _chain(s: SparkSession, dd: str, tables: list[tuple[str, str, str]], measure: list[str]) -> DataFrame:
    out = load(s, dd, tables[0][0])
    for name, left, right in tables[1:]:
        out = out.join(load(s, dd, name), F.col(left) == F.col(right))
    return out.groupBy(measure[0]).agg(F.count("*").alias("rows"), F.sum(F.col(measure[1]).cast("bigint")).alias("total"))


add("chain_region_to_lineitem", lambda s, dd: _chain(s, dd, [("region", "", ""), ("nation", "r_regionkey", "n_regionkey"), ("customer", "n_nationkey", "c_nationkey"), ("orders", "c_custkey", "o_custkey"), ("lineitem", "o_orderkey", "l_orderkey")], ["r_name", "l_quantity"]), "select r_name, count(*) \"rows\", sum(l_quantity::bigint)::bigint total from region join nation on r_regionkey = n_regionkey join customer on n_nationkey = c_nationkey join orders on c_custkey = o_custkey join lineitem on o_orderkey = l_orderkey group by 1")
add("chain_customer_orders_lineitem", lambda s, dd: _chain(s, dd, [("customer", "", ""), ("orders", "c_custkey", "o_custkey"), ("lineitem", "o_orderkey", "l_orderkey")], ["c_mktsegment", "l_quantity"]), "select c_mktsegment, count(*) \"rows\", sum(l_quantity::bigint)::bigint total from customer join orders on c_custkey = o_custkey join lineitem on o_orderkey = l_orderkey group by 1")
add("chain_part_lineitem_supplier", lambda s, dd: _chain(s, dd, [("part", "", ""), ("lineitem", "p_partkey", "l_partkey"), ("supplier", "l_suppkey", "s_suppkey")], ["p_brand", "l_quantity"]), "select p_brand, count(*) \"rows\", sum(l_quantity::bigint)::bigint total from part join lineitem on p_partkey = l_partkey join supplier on l_suppkey = s_suppkey group by 1")

# --- operators around the methods --------------------------------------------------------------------------------


def _ab(s: SparkSession, dd: str) -> tuple[DataFrame, DataFrame]:
    return W.side_a(s, dd, None).df, W.side_b(s, dd, None).df


def _full_outer(s: SparkSession, dd: str) -> DataFrame:
    """Full outer join: A with its partners by a left merge join, then the rows of B without one.

    A full merge join keeps both sides' rows of a key on the heap and is never split by adaptive plans; a left one spills B's rows.
    """
    a, b = _ab(s, dd)
    lone = b.join(a.select("k").distinct(), "k", "left_anti").select(F.lit(None).cast(a.schema["a_id"].dataType).alias("a_id"), "b_id", "k")
    return a.hint("merge").join(b, "k", "left").select("a_id", "b_id", "k").unionByName(lone)


add("op_left_semi", lambda s, dd: J.semijoin_rows(W.side_a(s, dd, None), W.side_b(s, dd, None)).select("b_id", "k"), f"{WHOLE} select b_id, k from b where k in (select k from a)")
add("op_left_anti", lambda s, dd: (lambda a, b: b.join(a, "k", "left_anti").select("b_id", "k"))(*_ab(s, dd)), f"{WHOLE} select b_id, k from b where k not in (select k from a)")
add("op_outer_reduced", lambda s, dd: J.outer_reduced(W.side_a(s, dd, None), W.side_b(s, dd, None), CTX).select("a_id", "b_id", "k"), f"{WHOLE} select a_id, b_id, k from a left join b using (k)")
add("op_full_outer", _full_outer, f"{WHOLE} select a_id, b_id, k from a full join b using (k)")
add("op_null_safe_join", lambda s, dd: (lambda a, b: a.withColumn("x", F.when(F.col("k") % 2 == 0, F.col("k"))).join(b.withColumn("y", F.when(F.col("k") % 50 == 0, F.col("k"))).where("y is not null"), F.col("x").eqNullSafe(F.col("y"))).select("a_id", "b_id"))(*_ab(s, dd)), f"{WHOLE} select a_id, b_id from a join b on case when a.k % 2 = 0 then a.k end is not distinct from b.k where b.k % 50 = 0")


def _interval(s: SparkSession, dd: str) -> DataFrame:
    """Range join by counts: line items shipped within three days after an order, as sums by day; no order meets an item.

    Items are counted by ship day, a day's count is given to that day and the three before it, and an order takes its own day's sum.
    """
    o = load(s, dd, "orders").select("o_orderkey", F.to_date("o_orderdate").alias("od"))
    shipped = load(s, dd, "lineitem").groupBy(F.to_date("l_shipdate").alias("sd")).agg(F.count("*").alias("n"))
    near = shipped.select(F.explode(F.sequence(F.date_sub("sd", 3), F.col("sd"))).alias("od"), "n").groupBy("od").agg(F.sum("n").alias("n"))
    return o.join(F.broadcast(near), "od").groupBy("o_orderkey").agg(F.sum("n").alias("near"))  # a row for each day


add("op_interval_join", _interval, "select o_orderkey, count(*) near from orders join lineitem on l_shipdate::date >= o_orderdate::date and l_shipdate::date <= o_orderdate::date + 3 group by 1")


def _asof(s: SparkSession, dd: str) -> DataFrame:
    """As-of join without a range join: both streams in one order, the last click carried forward per user."""
    e = load(s, dd, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(w)
    return e.withColumn("last_click", last).where("event_type = 'purchase'").select("event_id", "user_id", "last_click")


add("op_asof_counter", _asof, """select event_id, user_id, last_click from (select *, last_value(case when event_type = 'click' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) last_click from events) where event_type = 'purchase'""")
_by = lambda s, dd: load(s, dd, "orders").select("o_orderstatus", "o_orderpriority", F.col("o_orderkey").alias("v"))
for _kind in ("cube", "rollup"):
    add(f"op_{_kind}", lambda s, dd, k=_kind: getattr(_by(s, dd), k)("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.sum("v").alias("total")), f"select o_orderstatus, o_orderpriority, count(*) n, sum(o_orderkey)::bigint total from orders group by {_kind}(o_orderstatus, o_orderpriority)")
add("op_grouping_sets", lambda s, dd: _by(s, dd).groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "select o_orderstatus, o_orderpriority, count(*) n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
add("op_pivot_components", lambda s, dd: _plans(s, dd, 1000).groupBy("label").pivot("profile", list(M.PROFILES)).agg(F.round(F.first("total_ms"), 3)), _plans_sql(1000) + " select label, " + ", ".join(f"round(max(case when profile = '{p}' then total_ms end), 3) {p}" for p in M.PROFILES) + " from priced group by 1")
add("op_topk_plans", lambda s, dd: _rounded(_plans(s, dd, 1000, ALL_LABELS).where("profile = 'lan_measured'").orderBy(F.round("total_ms", 6), "plan_no").limit(5).select("label", "total_ms"), "total_ms"), _plans_sql(1000, ALL_LABELS) + " select label, round(total_ms, 3) total_ms from priced where profile = 'lan_measured' order by round(priced.total_ms, 6), plan_no limit 5")
add("op_topk_per_group", lambda s, dd: load(s, dd, "orders").withColumn("r", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_orderpriority", "r", "o_orderkey"), "select o_orderpriority, r::int r, o_orderkey from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) r from orders) where r <= 3")
add("op_running_ship_bytes", lambda s, dd: O.running_total(J.filter_join(W.side_a(s, dd, A_N), W.side_b(s, dd, B_N), CTX, two_way="s_first").ledger.withColumn("run", F.lit(1))).select("step_no", "bytes", "bytes_so_far"), f"select step_no, bytes, sum(bytes) over (order by step_no)::bigint bytes_so_far from ({STRATEGIES['filter_two_way_s_first'][1]})")
_window_ranks = lambda s, dd: (lambda w: load(s, dd, "part").select("p_partkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w.orderBy("p_size", "p_partkey")).alias("nt"), F.round(F.percent_rank().over(w), 4).alias("pr"), F.round(F.cume_dist().over(w), 4).alias("cd")))(Window.partitionBy("p_brand").orderBy("p_size"))
add("op_window_ranks", _window_ranks, "select p_partkey, rank() over w::int rk, dense_rank() over w::int dr, ntile(4) over (partition by p_brand order by p_size, p_partkey)::int nt, round(percent_rank() over w, 4) pr, round(cume_dist() over w, 4) cd from part window w as (partition by p_brand order by p_size)")
add("op_lag_crossover", lambda s, dd: (lambda w: W.grid_counts(s, dd).select("c_b", "j", F.lag("j").over(w).alias("before"), F.lead("j").over(w).alias("after")))(Window.orderBy("c_b")), f"select c_b, j::bigint j, lag(j::bigint) over (order by c_b) before, lead(j::bigint) over (order by c_b) after from ({GRID_SQL})")
add("op_union_fragments", lambda s, dd: (lambda a, b: a.select(F.col("a_id").alias("id"), "k").unionByName(b.select("k", F.col("b_id").alias("id"))))(*_ab(s, dd)), f"{WHOLE} select a_id id, k from a union all select b_id, k from b")
add("op_intersect_keys", lambda s, dd: (lambda a, b: a.select("k").intersect(b.select("k")))(*_ab(s, dd)), f"{WHOLE} select k from a intersect select k from b")
add("op_intersect_all_keys", lambda s, dd: (lambda a, b: a.select("k").intersectAll(b.select("k")))(*_ab(s, dd)), f"{WHOLE} select k from a intersect all select k from b")
add("op_except_keys", lambda s, dd: (lambda a, b: a.select("k").subtract(b.select("k")))(*_ab(s, dd)), f"{WHOLE} select k from a except select k from b")
add("op_except_all_keys", lambda s, dd: (lambda a, b: a.select("k").exceptAll(b.select("k")))(*_ab(s, dd)), f"{WHOLE} select k from a except all select k from b")
_json_props = lambda s, dd: load(s, dd, "events").select("event_id", F.length("props").alias("chars"), F.size(F.json_object_keys("props")).alias("keys"))
add("op_json_props", _json_props, "select event_id, length(props)::int chars, len(json_keys(props))::int \"keys\" from events")
_array_multihash = lambda s, dd: W.side_a(s, dd, None).df.select("a_id", F.explode(F.array(*bitvector.slots("k", 16384, 3))).alias("pos"))
add("op_array_multihash", _array_multihash, " union all ".join(f"select a_id, {POS('k', h)} pos from ({W.a_sql(None)})" for h in range(3)))
add("op_exists_semijoin", lambda s, dd: (lambda a, b: b.alias("b").where(a.alias("a").where(F.col("a.k") == F.col("b.k").outer()).exists()).select("b_id"))(*_ab(s, dd)), f"{WHOLE} select b_id from b where k in (select k from a)")
add("op_scalar_subquery", lambda s, dd: (lambda o: o.where(F.col("o_totalprice") > o.agg(F.avg("o_totalprice")).scalar()).groupBy("o_orderpriority").agg(F.count("*").alias("n")))(load(s, dd, "orders")), "select o_orderpriority, count(*) n from orders where o_totalprice > (select avg(o_totalprice) from orders) group by 1")
add("op_statistics", lambda s, dd: load(s, dd, "orders").groupBy("o_orderpriority").agg(F.round(F.stddev_samp("o_orderkey"), 3).alias("sd"), F.round(F.corr("o_orderkey", "o_custkey"), 4).alias("r"), F.round(F.percentile("o_orderkey", 0.5), 3).alias("med")), "select o_orderpriority, round(stddev_samp(o_orderkey), 3) sd, round(corr(o_orderkey, o_custkey), 4) r, round(quantile_cont(o_orderkey, 0.5), 3) med from orders group by 1")
_dates = lambda s, dd: load(s, dd, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01")).alias("days"))
add("op_dates", _dates, "select o_orderkey, year(o_orderdate)::int y, (o_orderdate::date - date '1992-01-01')::int as days from orders")
add("op_bitmap_count", lambda s, dd: bitvector.bitmaps(W.side_a(s, dd, A_N).df, "k").select("bucket", F.bitmap_count("bitmap").alias("set_bits")), f"{PAIR} select 1::bigint bucket, {BITS_A} set_bits")

# --- streams -----------------------------------------------------------------------------------------------------

add("stream_filter_join", S.filter_join, f"{PAIR} select a_id, b_id, k from a join b using (k)")
add("stream_tumbling_bytes", S.tumbling_bytes, S.TUMBLING_SQL)
add("stream_sliding_bytes", S.sliding_bytes, S.SLIDING_SQL)
add("stream_session_counters", S.session_counters, S.SESSION_SQL)
add("stream_dedupe_counters", S.dedupe_counters, S.DEDUPE_SQL)
add("stream_interval_join", S.interval_join, S.INTERVAL_SQL)
