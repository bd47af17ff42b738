"""Low support: many candidates are counted where the lists lie, whichever way a class is joined."""

import os
import random

import numpy as np
import pytest

from seqlattice.plans import parts
from seqlattice.plans.miner import MiningReport, mine_sequences
from seqlattice.queries import MINING


def bought(sequences, seed=5):
    rng = random.Random(seed)
    return [(s, e, f"i{rng.randrange(30):02}") for s in range(sequences) for e in range(8) for _ in range(3)]


def written(folder):
    return sum(os.path.getsize(os.path.join(at, f)) for at, _, files in os.walk(folder) for f in files)


def test_lists_of_infrequent_candidates_are_not_written(spark, tmp_path):
    log = spark.createDataFrame(bought(400), "sid long, eid long, item string").repartition(2)
    before = spark.sparkContext.getCheckpointDir()
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    try:
        report = MiningReport()
        found = mine_sequences(log, 0.02, max_k=3, report=report, **MINING["mine_low_support"][4])
        assert found.count() == sum(report.frequent.values()) > 900
    finally:
        if before:
            spark.sparkContext.setCheckpointDir(os.path.dirname(before))
    assert report.candidates[3] > 20_000 and report.list_rows[3] > 300_000
    assert written(tmp_path) < 1_000_000


def test_many_candidates_are_counted_as_by_the_relational_engine(spark, monkeypatch):
    monkeypatch.setattr(parts, "COUNT_CHUNK", 1000)
    log = spark.createDataFrame(bought(60), "sid long, eid long, item string")
    one, two = MiningReport(), MiningReport()
    found = [mine_sequences(log, 9, max_k=4, engine=engine, report=r) for engine, r in (("parts", one), ("relational", two))]
    a, b = ({tuple(r) for r in f.collect()} for f in found)
    assert a == b and len(a) > 500
    assert (one.candidates, one.list_rows, one.frequent) == (two.candidates, two.list_rows, two.frequent)
    assert one.candidates[3] > 5000


@pytest.fixture
def lists():
    """Lists of seven atoms, one of them empty, over sequences of which some hold nothing."""
    rng = np.random.default_rng(2)
    ev_sid = np.sort(rng.integers(0, 12, 60)).astype(np.int32)
    ev_sid = np.unique(ev_sid, return_inverse=True)[1].astype(np.int32)
    own = [np.flatnonzero(rng.random(len(ev_sid)) < p).astype(np.int32) for p in (0.5, 0.1, 0.0, 0.9, 0.3, 0.02, 0.5)]
    event = np.concatenate(own)
    return ev_sid, own, parts._Lists(np.r_[0, np.cumsum([len(x) for x in own])], event, ev_sid[event])


@pytest.mark.parametrize("way", ["table", "search", "singly"])
@pytest.mark.parametrize("share", [1.0, 0.3])
def test_ways_to_join_a_class_agree(lists, monkeypatch, way, share):
    ev_sid, own, packed = lists
    monkeypatch.setattr(parts, "PAIR_CHUNK", 40)
    if way == "search":
        monkeypatch.setattr(parts, "TABLE_PAIRS", 0)
    part = parts._Part(ev_sid)
    if way != "singly":
        monkeypatch.setattr(part, "singly", lambda lists, asked, event: pytest.fail("not all at once"))
    asked = np.flatnonzero(np.random.default_rng(4).random(49) < share).astype(np.int32)
    counts = part.singly(packed, asked, False) if way == "singly" else part.temporal(packed, asked)
    follows = lambda a, b: len({ev_sid[y] for x in own[a] for y in own[b] if ev_sid[x] == ev_sid[y] and x < y})
    assert counts.tolist() == [follows(*divmod(int(k), 7)) for k in asked]
    assert (part.first == parts._NEVER).all() and not part.there.any()
    if way == "singly":
        meets = lambda a, b: len({ev_sid[x] for x in np.intersect1d(own[a], own[b])})
        assert part.singly(packed, asked, True).tolist() == [meets(*divmod(int(k), 7)) for k in asked]
