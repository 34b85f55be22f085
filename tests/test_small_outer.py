"""The sizes of the small outers that the survey lists, against counts of tuples by brute force."""

from sitejoin.registry import QUERIES
from sitejoin.sources import workloads as W

SF = "/root/testdata/sf0.001"


def test_small_outer_rest(spark):
    got = QUERIES["transfer_small_outer_rest"](spark, SF).collect()
    assert {(r["dom"], r["n"], r["strategy"]) for r in got} == {(d, n, s) for d in (100, 3000) for n in (50, 500) for s in ("fetch", "whole", "outer")}
    # "outer" ships A as 33-byte tuples and the join's rows of 66 bytes back, 4,096 bytes and 156 of header a message.
    for dom in (100, 3000):
        b = [r["k"] for r in W.side_b(spark, SF, 500, dom).df.collect()]
        for n in (50, 500):
            a = [r["k"] for r in W.side_a(spark, SF, n, dom).df.collect()]
            joined = sum(b.count(k) for k in a)
            want = sum(k + max(1, -(-k // 4096)) * 156 for k in (33 * n, 66 * joined))
            assert {r["bytes"] for r in got if (r["dom"], r["n"], r["strategy"]) == (dom, n, "outer")} == {want}
