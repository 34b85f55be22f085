"""Queries over whole tables against brute force on the small tables."""

from datetime import date

import pytest

from sitejoin.registry import QUERIES
from sitejoin.sources.catalog import load

SF = "/root/testdata/sf0.001"


def day(v) -> date:
    return date.fromisoformat(str(v)[:10])


@pytest.fixture(scope="module")
def orders(spark):
    return load(spark, SF, "orders").collect()


def test_every_row_is_there(spark, orders):
    assert max(r["o_orderkey"] for r in orders) >= 1000
    got = {r["o_orderkey"]: (r["y"], r["days"]) for r in QUERIES["op_dates"](spark, SF).collect()}
    assert got == {r["o_orderkey"]: (day(r["o_orderdate"]).year, (day(r["o_orderdate"]) - date(1992, 1, 1)).days) for r in orders}
    for name, table, times in (("window_ranks", "part", 1), ("json_props", "events", 1), ("array_multihash", "orders", 3)):
        assert QUERIES[f"op_{name}"](spark, SF).count() == times * load(spark, SF, table).count()


def test_interval_join(spark, orders):
    shipped = {}
    for r in load(spark, SF, "lineitem").collect():
        d = day(r["l_shipdate"]).toordinal()
        shipped[d] = shipped.get(d, 0) + 1
    want = {r["o_orderkey"]: sum(shipped.get(day(r["o_orderdate"]).toordinal() + k, 0) for k in range(4)) for r in orders}
    got = {r["o_orderkey"]: r["near"] for r in QUERIES["op_interval_join"](spark, SF).collect()}
    assert got == {k: n for k, n in want.items() if n}


@pytest.mark.parametrize("way", ["plain", "semijoin", "filter", "two_way"])
def test_wide_keys(spark, orders, way):
    names = {r["c_name"]: r["c_custkey"] for r in load(spark, SF, "customer").collect()}
    of = {r["o_orderkey"]: names.get(f"Customer#{r['o_custkey']:09d}") for r in orders}
    got = [(r["o_orderkey"], r["c_custkey"]) for r in QUERIES[f"wide_key_{way}"](spark, SF).collect()]
    assert sorted(got) == sorted((k, c) for k, c in of.items() if c is not None)
