"""The search over parts against brute force and the relational engine, in small parts and chunks too."""

import random

import numpy as np
import pytest

from seqlattice import queries
from seqlattice.plans import interest, parts
from seqlattice.plans.miner import MiningReport, mine_sequences
from seqlattice.sources import synthetic
from test_engine import EXAMPLE, as_dict, brute
from seqlattice import workloads as w


@pytest.mark.parametrize("prune", ["none", "class", "full"])
def test_costs_equal_those_of_the_relational_engine(spark, prune):
    log = w.running_example(spark)
    one, two = MiningReport(), MiningReport()
    assert as_dict(mine_sequences(log, 0.5, engine="parts", prune=prune, report=one)) == EXAMPLE
    mine_sequences(log, 0.5, prune=prune, report=two)
    assert (one.candidates, one.list_rows, one.frequent) == (two.candidates, two.list_rows, two.frequent)


def test_random_logs(spark):
    rng = random.Random(7)
    rows = [(s, rng.randrange(4), rng.choice("abcde")) for s in range(9) for _ in range(rng.randrange(1, 8))]
    odd = [(None, 1, "a"), (1, None, "a"), (1, 1, None)]
    log = spark.createDataFrame(rows * 2 + odd, "sid long, eid long, item string")
    assert as_dict(mine_sequences(log, 3, max_k=4, engine="parts")) == brute(rows, 3, 4)
    assert mine_sequences(log.limit(0), 3, engine="parts").count() == 0
    with pytest.raises(ValueError):
        mine_sequences(log, 3, engine="parts", search="dfs")


def test_signatures_lose_no_pair(spark):
    rng = random.Random(3)
    rows = [(s, rng.randrange(3), f"i{i}") for s in range(60) for i in [*rng.sample(range(4400), 220), *rng.sample(range(4400, 4406), 4)]]
    log = spark.createDataFrame(rows, "sid long, eid long, item string")
    found = as_dict(mine_sequences(log, 2, max_k=2, engine="parts"))
    assert 2 * sum(" " not in x for x in found) ** 2 > parts.TABLE_PAIRS  # few enough would be counted in a table
    assert found == as_dict(mine_sequences(log, 2, max_k=2))


def test_meetings_are_all_pairs_of_each_group(monkeypatch):
    monkeypatch.setattr(parts, "PAIR_CHUNK", 10)
    groups = np.array([0, 0, 0, 0, 0, 1, 2, 2, 3, 3, 3])
    for bounds in (groups, groups // 2):
        got = [(int(a), int(b)) for x, y in parts._meetings(groups, bounds) for a, b in zip(x, y)]
        assert sorted(got) == [(a, b) for a in range(11) for b in range(11) if groups[a] == groups[b]]


def test_labelled_plans(spark):
    log, labels = synthetic.generate_plans(spark, 400, [["fuel_low", "detour"]])
    labels = labels.where("sid <> '7'").unionAll(spark.createDataFrame([("5", True), ("5", False), ("8", None)], "sid string, is_bad boolean"))
    columns = ["pattern", "k", "sup_bad", "sup_good"]
    (one, n), (two, m) = (interest.mine_labelled(log, labels, 0.2, max_k=3, **how) for how in ({"engine": "parts"}, {}))
    assert n == m and sorted(map(tuple, one.select(columns).collect())) == sorted(map(tuple, two.select(columns).collect()))


@pytest.mark.parametrize("name", ["mine_plans", "mine_plans_bad", "mine_large_alphabet"])
def test_queries_keep_their_lists_in_parts(name):
    assert queries.MINING[name][4] == {"engine": "parts"}


def test_level_costs_ends(spark, sf):
    assert {r.prune for r in queries.queries()["level_costs"](spark, sf).collect()} == {"none", "class", "full"}


def test_rows_with_all_their_items_pack_alike(spark):
    rows = [(s, e, [f"i{(s * e + k) % 5}" if k else None for k in range(4)]) for s in range(30) for e in range(3)]
    rows += [(1, 9, []), (2, 9, None), (3, 9, [None]), (None, 1, ["i0"]), (4, None, ["i0"])]
    log = spark.createDataFrame(rows, "sid long, eid long, items array<string>")
    labels = spark.createDataFrame([(str(i), i % 3 == 0) for i in range(30)], "sid string, is_bad boolean")
    flat = log.selectExpr("sid", "eid", "explode(items) AS item")
    for more in ((), (labels,)):
        one, two = (parts.search(parts.pack(x, *more), 5, max_k=3) for x in (log, flat))
        assert one == two and len(one[0]) > 20
