"""Costs are reported for every length that has frequent patterns."""

from seqlattice import experiments, workloads


def test_level_costs_reach_the_last_level(spark, monkeypatch):
    log = spark.createDataFrame([(s, t, x) for s in range(3) for t, x in enumerate("abcde")], "sid long, eid long, item string")
    monkeypatch.setattr(workloads, "user_weeks", lambda s, d: log)
    rows = experiments._level_costs(spark, "").collect()
    want = {1: 5, 2: 10, 3: 10, 4: 5, 5: 1}  # subsequences of five different items
    for prune in ("none", "class", "full"):
        assert {r.k: r.frequent for r in rows if r.prune == prune and r.frequent} == want
