"""A sweep over thresholds mines once."""

from patterngrow.config import MinSup
from patterngrow.plans import workloads as w
from patterngrow.plans.mine import mine

SMALL = "/root/testdata/sf0.001"


def test_a_sweep_mines_once(spark, monkeypatch):
    runs = []
    raw = w.ShardedMiner.raw
    monkeypatch.setattr(w.ShardedMiner, "raw", lambda self, long: runs.append(1) or raw(self, long))
    got = {r["min_count"]: (r["patterns"], r["longest"]) for r in w.w_sweep_counts(spark, SMALL, "order_brand", [MinSup.count(n) for n in (40, 20, 10, 10**6)]).collect()}
    assert len(runs) == 1 and got[10**6] == (0, 0)
    for n in (40, 20, 10):
        found = mine(w.encoded(spark, SMALL, "order_brand"), MinSup.count(n), "sequential").select("n_items").collect()
        assert got[n] == (len(found), max((r[0] for r in found), default=0))
