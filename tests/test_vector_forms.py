"""Every form of the bit vector keeps the same rows, and statistics choose among the forms."""

import numpy as np

from sitejoin.functions import bitvector
from sitejoin.operators import methods as J
from sitejoin.sources import workloads as W
from sitejoin.sources.catalog import SiteContext

SF = "/root/testdata/sf0.001"


def test_forms_agree(spark, monkeypatch):
    s, t = W.side_a(spark, SF, 200).df, W.side_b(spark, SF, None).df
    spots = bitvector.positions(s, "k")
    want = sorted(map(tuple, bitvector.probe(t, spots, "k").collect()))
    bits = np.zeros(bitvector.BITS, bool)
    bits[[r["pos"] for r in spots.collect()]] = True
    assert sorted(map(tuple, bitvector.probe_array(t, "k", np.packbits(bits, bitorder="little")).collect())) == want
    assert sorted(tuple(r[c] for c in t.columns) for r in bitvector.probe_bitmaps(t, bitvector.bitmaps(s, "k"), "k").collect()) == want
    monkeypatch.setattr(bitvector, "BROADCAST_BYTES", 1024)
    assert bitvector.plan_form(bitvector.BITS) == "partitioned"
    parted = bitvector.probe(t, spots, "k")
    assert "SortMergeJoin" in parted._jdf.queryExecution().simpleString() and sorted(map(tuple, parted.collect())) == want
    assert 0 < len(want) < t.count()


def test_statistics_choose(spark, monkeypatch):
    ctx = SiteContext()
    for make, form in ((W.urgent_orders, "positions"), (W.near_one, "skip")):
        s, t = make(spark, SF)
        chosen, run = J.planned_join(s, t, ctx)
        assert chosen == form
        assert sorted(map(tuple, run.result.collect())) == sorted(map(tuple, J.hash_join(s, t, ctx).result.collect()))
    monkeypatch.setattr(bitvector, "BROADCAST_BYTES", 1024)
    assert J.planned_join(*W.urgent_orders(spark, SF), ctx)[0] == "partitioned"
