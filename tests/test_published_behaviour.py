"""The model's grid beside the published behaviour, counted from the given tables by the queries' SQL."""

import duckdb
import pytest

from sitejoin import registry
from sitejoin.plans import model as M
from sitejoin.sources.literals import literal_rows, settled

SF = "/root/testdata/sf0.01"
FAST = "profile = 'lan_measured' and query_site = 1 and index_kind = 'unclustered' and projection = 1.0"


@pytest.fixture(scope="module")
def rows():
    con = duckdb.connect()
    for t in ("orders", "events"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return lambda name, what, where="true": con.execute(f"select {what} from ({registry.ORACLES[name]}) where {where}").fetchall()


def test_moving_the_inner_whole_or_by_matches(rows):
    """Published: 2.9 % and 80.9 % of messages on the fast network, factors 4.4 there and 11.6 on the slow one."""
    got = {(p, label[-1]): (pct, f) for p, label, pct, f in rows("transfer_w_vs_f_total", "profile, label, pct_msg, factor")}
    assert abs(got["lan_measured", "W"][0] - 2.9) < 5 and abs(got["lan_measured", "F"][0] - 80.9) < 5
    assert 3.5 < got["lan_measured", "F"][1] < 5.5 and 10 < got["wan_simulated", "F"][1] < 14


def test_filter_wins_on_the_fast_network_beyond_the_smallest_table(rows):
    cost = {(c, f): ms for c, f, ms in rows("methods_grid", "c_b, family, total_ms", FAST)}
    for c in {c for c, _ in cost if c > 100}:
        assert cost[c, "filter"] < min(cost[c, f] for f in ("ref", "temp_index", "semijoin"))
    jump = lambda f: (cost[2000, f] - cost[1500, f]) / (cost[1500, f] - cost[1000, f])
    assert jump("ref") > 1.5 and jump("semijoin") > 1.5 and jump("filter") < 1.2


def test_more_buffer_never_costs_more(rows):
    cost = {(n, c, f): ms for n, c, f, ms in rows("buffer_sweep", "buffer_pages, c_b, family, total_ms")}
    sizes = sorted({n for n, _, _ in cost})
    for n, m in zip(sizes, sizes[1:]):
        assert all(cost[m, c, f] <= cost[n, c, f] * 1.001 for k, c, f in cost if k == n)


def test_an_index_never_makes_the_best_plan_dearer(rows):
    got = rows("optimizer_matrix", "n_a, n_b, projection, indexes, optimum, regret_pct")
    assert len(got) == 7 * 7 * 2 * 4 and all(r[5] >= 0 for r in got)
    assert all("I" not in r[4] for r in got if r[3] == "none") and any("AI" in r[4] for r in got if r[3] == "a")


def test_buffer_is_restored():
    wide = M.touched("c", "c")
    with pytest.raises(KeyError):
        with M.buffer_of(80):
            assert M.touched("c", "c") != wide
            raise KeyError
    assert M.touched("c", "c") == wide


def test_settled_counts_keep_types_and_nulls(spark):
    df = literal_rows(spark, [(1, None, 0.1, True), (2, "it's", 1e-7, False)], "a bigint, b string, c double, d boolean")
    assert settled(df).schema.simpleString() == df.schema.simpleString() and settled(df).collect() == df.collect()
    assert settled(df.where("a = 3")).count() == 0
