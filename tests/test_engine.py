"""Strategies against brute force on hand-made sides, label grammar, merge rules and a few oracle comparisons."""

import duckdb
import pytest
from pyspark.sql import functions as F

from sitejoin import registry
from sitejoin.functions.hashing import PRIME, SALTS, jk
from sitejoin.operators import methods as J
from sitejoin.plans import notation as N
from sitejoin.plans import optimizer as O
from sitejoin.sources.catalog import Relation, SiteContext

SF = "/root/testdata/sf0.001"
CTX = SiteContext()
SIDES = {
    "empty_s": ([], [(1, 10)]),
    "empty_t": ([(1, 1)], []),
    "no_match": ([(1, 1), (2, 2)], [(3, 3)]),
    "duplicates_and_nulls": ([(1, 1), (1, 2), (None, 3), (-5, 4)], [(1, 5), (1, 6), (None, 7), (-5, 8), (2**62, 9)]),
    "hot_key": ([(7, i) for i in range(5)], [(7, i) for i in range(6)]),
}
RUNS = {
    "whole": lambda s, t: J.ship_whole(s, t, CTX),
    "outer": lambda s, t: J.ship_outer(s, t, CTX),
    "fetch": lambda s, t: J.fetch_matches(s, t, CTX),
    "temp_index": lambda s, t: J.temp_index_join(s, t, CTX, "s_to_t"),
    "semijoin": lambda s, t: J.semijoin_program(s, t, CTX),
    "semijoin_s": lambda s, t: J.semijoin_program(s, t, CTX, reduce="s"),
    "filter": lambda s, t: J.filter_join(s, t, CTX),
    "filter_two_bits": lambda s, t: J.filter_join(s, t, CTX, bits=2),
    "filter_k3": lambda s, t: J.filter_join(s, t, CTX, hashes=3),
    "filter_bitmap": lambda s, t: J.filter_join(s, t, CTX, form="bitmap"),
    "two_way_s": lambda s, t: J.filter_join(s, t, CTX, two_way="s_first"),
    "two_way_t": lambda s, t: J.filter_join(s, t, CTX, two_way="t_first"),
}


@pytest.mark.parametrize("side", SIDES)
def test_all_strategies_give_the_join(spark, side):
    a, b = SIDES[side]
    s = Relation(spark.createDataFrame(a, "k bigint, x int"), 1)
    t = Relation(spark.createDataFrame(b, "k bigint, y int"), 2)
    want = sorted((k, x, y) for k, x in a for q, y in b if k is not None and k == q)
    for name, run in RUNS.items():
        got = run(s, t)
        assert sorted(tuple(r) for r in got.result.select("k", "x", "y").collect()) == want, name
        assert all(r["msgs"] >= 1 or r["tuples"] == 0 for r in got.ledger.collect())


def test_string_keys_and_pairs_of_columns(spark):
    s = Relation(spark.createDataFrame([("a", 1, 1), (None, 1, 2)], "k string, k2 int, x int"), 1, ("k", "k2"))
    t = Relation(spark.createDataFrame([("a", 1, 3), ("a", 2, 4), (None, 1, 5)], "k string, k2 int, y int"), 2, ("k", "k2"))
    assert J.filter_join(s, t, CTX).result.select("x", "y").collect() == [(1, 3)]
    assert J.semijoin_program(s, t, CTX).result.select("x", "y").collect() == [(1, 3)]


def test_hash_stays_in_range_for_any_integer(spark):
    xs = [0, -1, 2**62, -(2**62), PRIME]
    got = [r[0] for r in spark.createDataFrame([(x,) for x in xs], "x bigint").select(jk("x", 2, 100)).collect()]
    a, b, c = SALTS[2]
    assert got == [((a * (x % PRIME) % PRIME + b) % PRIME * (x % PRIME) % PRIME + c) % PRIME % 100 for x in xs]


def test_labels(spark):
    p = N.parse("AIW-M-B")
    assert p.join_site == "B" and p.implied == {"sort B"} and str(p) == "AIW-M-B"
    assert N.parse("CI-M-DIW").implied == {"store D", "lose index of D"}
    assert N.enumerate_two_table(spark).count() == 48 and N.enumerate_two_table(spark, True).count() == 80
    with pytest.raises(ValueError):
        N.parse("A-X-B")


def test_force_is_for_one_statement(spark):
    f = O.Force()
    f.once(3)
    priced = spark.createDataFrame([(100, "lan", n, str(n), float(n)) for n in (1, 2, 3)], "c_b int, profile string, plan_no int, label string, total_ms double")
    assert [f.choose(priced).first()["plan_no"] for _ in range(2)] == [3, 1]


def test_useless_filters_are_skipped():
    from sitejoin.functions.bitvector import plan_form

    assert plan_form(1 << 14) == "positions" and plan_form(1 << 33) == "partitioned" and plan_form(1 << 14, 0.95) == "skip"
    assert J.choose_first(None, None, 5, 9) == "s" and J.choose_first(9, 5, 1, 9) == "t"


NAMES = ["filter_join", "filter_two_way_t_first_ledger", "fetch_matches_ledger", "semijoin_t_ledger", "counters_net", "plan_enumeration", "op_except_all_keys"]


@pytest.mark.parametrize("name", NAMES)
def test_oracles(spark, name):
    con = duckdb.connect()
    for t in ("orders", "events", "lineitem", "customer"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = registry.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = con.execute(registry.ORACLES[name])
    names = [d[0] for d in cur.description]
    want = sorted(tuple(str(r[names.index(c)]) for c in cols) for r in cur.fetchall())
    assert sorted(tuple(str(r[c]) for c in cols) for r in df.collect()) == want


def test_filter_beats_whole_shipping_in_bytes(spark):
    total = lambda n: registry.QUERIES[f"{n}_ledger"](spark, SF).agg(F.sum("bytes")).first()[0]
    assert total("filter_join") < total("ship_whole_merge") < total("fetch_matches")
