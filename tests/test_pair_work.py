"""Queries that count or lay out pairs: how many rows their plans handle, on hand-made tables."""

from collections import Counter
from datetime import datetime

import pytest

from sitejoin.functions.hashing import PRIME, SALTS
from sitejoin.registry import QUERIES


def nodes(plan):
    yield plan
    under = plan.children()
    for k in range(under.size()):
        yield from nodes(under.apply(k))


def rows_out(df) -> list[int]:
    """Rows that each operator of a collected frame's plan gave."""
    found = (n.metrics().get("numOutputRows") for n in nodes(df._jdf.queryExecution().executedPlan()))
    return [m.get().value() for m in found if m.isDefined()]


def jks(ids: list, salt: int, m: int = 3000) -> list[tuple]:
    """Ids with their join keys, by plain arithmetic."""
    a, b, c = SALTS[salt]
    return [(i, None if i is None else ((a * (i % PRIME) + b) * (i % PRIME) + c) % PRIME % m) for i in ids]


@pytest.fixture
def static_plans(spark):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    yield
    spark.conf.unset("spark.sql.adaptive.enabled")


def test_interval_join_lays_out_no_pairs(spark, static_plans, tmp_path):
    day = lambda d: None if d is None else datetime(2024, 2, d, 13)
    ordered = [(k, day(27)) for k in range(300)] + [(300, day(24)), (301, day(23)), (302, day(29)), (303, None), (None, day(27)), (7, day(25))]
    shipped = [day(27)] * 400 + [day(29)] * 5 + [day(28), day(26), None]
    spark.createDataFrame(ordered, "o_orderkey bigint, o_orderdate timestamp_ntz").write.parquet(str(tmp_path / "orders.parquet"))
    spark.createDataFrame([(k, 1, k, d) for k, d in enumerate(shipped)], "l_orderkey bigint, l_linenumber int, l_partkey bigint, l_shipdate timestamp_ntz").write.parquet(str(tmp_path / "lineitem.parquet"))
    want = {}
    for k, d in ordered:
        if n := sum(d is not None and x is not None and 0 <= x.day - d.day <= 3 for x in shipped):
            want[k] = want.get(k, 0) + n
    df = QUERIES["op_interval_join"](spark, str(tmp_path))
    assert {r["o_orderkey"]: r["near"] for r in df.collect()} == want
    assert max(rows_out(df)) <= len(ordered) + 4 * len(shipped)  # 120,000 pairs


def test_full_outer_keeps_lone_rows_by_a_left_merge_join(spark, tmp_path):
    at = lambda d: datetime(2024, 2, d)
    orders, events = [*range(-3, 60), *range(9000, 9100), 5, None], [*range(-2, 90), 7, None, None]
    spark.createDataFrame([(k, "1-URGENT", at(1)) for k in orders], "o_orderkey bigint, o_orderpriority string, o_orderdate timestamp_ntz").write.parquet(str(tmp_path / "orders.parquet"))
    spark.createDataFrame([(k, "click", at(1)) for k in events], "event_id bigint, event_type string, ts timestamp_ntz").write.parquet(str(tmp_path / "events.parquet"))
    b, a = jks(events, 1), jks(orders, 0)
    want = [(i, j, k) for i, k in a for j, x in b if k is not None and k == x]
    met = {k for _, _, k in want}
    want += [(i, None, k) for i, k in a if k not in met] + [(None, j, k) for j, k in b if k not in met]
    assert met and any(k not in met for _, k in a) and any(k not in met for _, k in b)
    df = QUERIES["op_full_outer"](spark, str(tmp_path))
    assert Counter((r["a_id"], r["b_id"], r["k"]) for r in df.collect()) == Counter(want)
    assert df.columns == ["a_id", "b_id", "k"]
    # Both sides' rows of a key stay on the heap in a full merge join; hash joins walk a key's chain for every row.
    joins = [n.toString().split("\n")[0] for n in nodes(df._jdf.queryExecution().sparkPlan()) if "Join" in n.nodeName()]
    assert sum("SortMergeJoin" in x and "LeftOuter" in x for x in joins) == 1
    assert not any("FullOuter" in x for x in joins)
