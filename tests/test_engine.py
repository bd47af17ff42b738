"""The engine on the running example, on random logs against brute force, and on odd input."""

import random
from collections import Counter
from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from seqlattice import lattice as la
from seqlattice import workloads as w
from seqlattice.functions import joins
from seqlattice.model import key_of, parse_key, resolve_support, validate_events
from seqlattice.operators import counting, layout, pairs
from seqlattice.plans import baselines, classes, closures, interest, repair, rules
from seqlattice.plans.miner import MiningReport, mine_naive, mine_sequences
from seqlattice.sources import io, synthetic
from seqlattice.streaming import monitor

EXAMPLE = {
    "A": 4, "B": 4, "D": 2, "F": 4, "A B": 3, "A F": 3, "B F": 4, "B -> A": 2, "D -> A": 2, "D -> B": 2, "D -> F": 2, "F -> A": 2,
    "A B F": 3, "B F -> A": 2, "D -> B F": 2, "D -> B -> A": 2, "D -> F -> A": 2, "D -> B F -> A": 2,
}


def P(key):
    return parse_key(key)


def as_dict(df):
    return {r["pattern"]: r["support"] for r in df.collect()}


@pytest.fixture(scope="module")
def example(spark):
    return w.running_example(spark).persist()


@pytest.mark.parametrize("how", [{}, {"pairs": "horizontal"}, {"engine": "local"}, {"search": "dfs"}, {"search": "dfs", "depth": 2}, {"search": "dfs", "budget": 100}, {"prune": "class"}, {"prune": "full"}, {"search": "dfs", "prune": "class"}, {"engine": "local", "prune": "class"}, {"engine": "auto"}, {"pair_filter": False}], ids=str)
def test_example(example, how):
    assert as_dict(mine_sequences(example, 0.5, **how)) == EXAMPLE


def test_example_baselines(example, spark, tmp_path):
    assert as_dict(baselines.mine_levelwise(example, 0.5)) == EXAMPLE
    assert as_dict(baselines.mine_bruteforce(example, 0.5, 8)) == EXAMPLE
    assert as_dict(baselines.mine_projection(example, 0.5)) == EXAMPLE
    assert as_dict(mine_naive(example, 0.5, 5)) == EXAMPLE
    store = str(tmp_path / "pairs")
    pairs.build_store(layout.to_vertical(validate_events(example)), 2, store)
    report = MiningReport()
    assert as_dict(mine_sequences(example, 0.5, pairs="store", store=store, report=report)) == EXAMPLE
    assert report.scans == 1 and report.frequent == {1: 4, 2: 8, 3: 5, 4: 1}
    with pytest.raises(ValueError):
        mine_sequences(example, 1, pairs="store", store=store)


def test_scans(example):
    one, many = MiningReport(), MiningReport()
    mine_sequences(example, 0.5, report=one)
    baselines.mine_levelwise(example, 0.5, report=many).collect()
    assert one.scans == 3 and many.scans >= 4


def test_lists_of_example(example):
    lists = layout.to_vertical(validate_events(example))
    one = {i: lists.where(F.col("item") == i).select("sid", "eids") for i in "ABDF"}
    rows = lambda d: sorted((int(r.sid), e) for r in d.collect() for e in r.eids)
    assert rows(one["A"]) == [(1, 15), (1, 20), (1, 25), (2, 15), (3, 10), (4, 25)]
    assert rows(one["D"]) == [(1, 10), (1, 25), (4, 10)]
    db = joins.temporal_join(one["D"], one["B"])
    df = joins.temporal_join(one["D"], one["F"])
    dbf = joins.equality_join(db, df)
    assert rows(db) == [(1, 15), (1, 20), (4, 20)] and rows(df) == [(1, 20), (1, 25), (4, 20)] and rows(dbf) == [(1, 20), (4, 20)]
    assert rows(joins.temporal_join(dbf, joins.temporal_join(one["D"], one["A"]))) == [(1, 25), (4, 25)]
    flat = lambda d: d.select("sid", F.explode("eids").alias("eid"))
    full = joins.naive_temporal_join(flat(one["D"]).select("sid", F.array("eid").alias("eids")), flat(one["B"]))
    full = joins.naive_event_join(full, flat(one["F"]))
    assert sorted((int(r.sid), *r.eids) for r in full.collect()) == [(1, 10, 20, 20), (4, 10, 20, 20)]
    fused = joins.fused_join(one["B"], one["F"]).collect()
    assert {r.outcome for r in fused} == {"XY", "X->Y"}


def test_lattice_facts():
    assert la.is_subsequence(P("B -> A C"), P("A B -> E -> A C D"))
    assert not la.is_subsequence(P("A B -> E"), P("A B E")) and not la.is_subsequence(P("A B E"), P("A B -> E"))
    assert la.lattice_join(P("A"), P("B")) == {P("A -> B"), P("A B"), P("B -> A")}
    assert la.lattice_meet(P("B -> A B"), P("A B -> A")) == {P("A B"), P("B -> A")}
    assert len(list(la.compositions(4))) == 8
    assert la.generators(P("D -> B F -> A")) == (P("D -> B F"), P("D -> B -> A"))
    assert la.immediate_subsequences(P("A -> A -> A")) == {P("A -> A")}
    assert la.prefix(P("D -> B F -> A"), 2) == P("D -> B") and la.class_id(P("D -> B")) == P("D")
    assert la.count_sequences(2, 2) == 5 and la.count_sequences(3, 2) <= la.bound_sequences(3, 2)
    assert la.maximal(map(P, EXAMPLE)) == {P("A B F"), P("D -> B F -> A")}
    closed = la.downward_closure([P("A B F"), P("D -> B F -> A")])
    assert closed == set(map(P, EXAMPLE)) and la.atoms(closed) == {P(x) for x in "ABDF"} and la.covers(P("A"), P("A B"))


@pytest.mark.parametrize("n,k", [(2, 3), (3, 3), (2, 4)])
def test_number_of_sequences(n, k):
    items = [str(i) for i in range(n)]
    from itertools import combinations, product

    count = sum(1 for c in la.compositions(k) for _ in product(*[list(combinations(items, s)) for s in c]))
    assert count == la.count_sequences(n, k)


def test_derived_sets(example):
    p = mine_sequences(example, 0.5).cache()
    assert set(as_dict(closures.maximal_only(p))) == {"A B F", "D -> B F -> A"}
    assert closures.check_monotone(p).isEmpty()
    broken = p.withColumn("support", F.when(F.col("pattern") == "A B", 9).otherwise(F.col("support")))
    assert not closures.check_monotone(broken).isEmpty()
    found = {(r.lhs, r.rhs): r.confidence for r in rules.sequence_rules(p, 0.0).collect()}
    assert found["B F", "A B F"] == 0.75 and found["D -> B F", "D -> B F -> A"] == 1.0
    want = {(a, b) for a in EXAMPLE for b in EXAMPLE if a != b and la.is_subsequence(P(a), P(b))}
    assert set(found) == want
    prefix = {(r.lhs, r.rhs) for r in rules.sequence_rules(p, 0.0, "prefix").collect()}
    assert prefix == {(a, b) for a, b in want if la.prefix(P(b), la.length(P(a))) == P(a)}
    assert layout.length_bound(validate_events(example)).first()[0] == 16


def test_lists_of_whole_patterns(example):
    lists = layout.to_vertical(validate_events(example)).persist()
    own = {x: lists.where(F.col("item") == x) for x in "ABDF"}
    for key, support in EXAMPLE.items():
        for build in (joins.idlist_of, joins.idlist_from_generators):
            rows = build(P(key), own).collect()
            assert len(rows) == len({r.sid for r in rows}) == support
    assert {r.sid: r.eids for r in joins.idlist_of(P("D -> B F -> A"), own).collect()} == {"1": [25], "4": [25]}  # D at 10, B F at 20, A at 25


def test_induced_lattice_and_covers(spark, example):
    found = mine_sequences(example, 0.5)
    top = closures.maximal_only(found)
    assert {r.pattern for r in closures.downward_closure(top).collect()} == set(EXAMPLE)
    pairs_above = {(r.lower, r.upper) for r in closures.covers(found).collect()}
    assert pairs_above == {(a, b) for a in EXAMPLE for b in EXAMPLE if la.covers(P(a), P(b))}
    assert closures.downward_closure(top.limit(0)).isEmpty()


def test_candidates_of_each_level(example):
    report = MiningReport()
    mine_sequences(example, 0.5, report=report)
    for k in (3, 4):
        level = [P(p) for p in EXAMPLE if la.length(P(p)) == k - 1]
        wanted = set()
        for a in level:  # grow by one item; both generators and the last pair must be frequent
            for x in "ABDF":
                for new in ((*a[:-1], (*a[-1], x)) if x > a[-1][-1] else None, (*a, (x,))):
                    if new and la.generators(new)[1] in level and key_of((new[-1][-2:],) if len(new[-1]) > 1 else ((new[-2][-1],), new[-1])) in EXAMPLE:
                        wanted.add(new)
        assert report.candidates[k] == len(wanted)
        assert report.list_rows[k] >= sum(EXAMPLE[key_of(p)] for p in wanted if key_of(p) in EXAMPLE)


def test_decomposition():
    items = {"A": 0, "B": 1, "D": 2, "F": 3}
    two = [(items[P(k)[0][0]], items[P(k)[-1][-1]], "SEQ" if len(P(k)) == 2 else "SET", s) for k, s in EXAMPLE.items() if la.length(P(k)) == 2]
    plans, settled = classes.decompose(two, {0: 6, 1: 5, 2: 3, 3: 5})
    assert [p.prefix for p in plans] == ["0", "1", "2", "3"] and not settled
    deep, settled = classes.decompose(two, {0: 6, 1: 5, 2: 3, 3: 5}, budget=270)
    assert {"2>0", "2>1", "2>3"} <= {p.prefix for p in deep} and ("2>1", 2) in settled
    assert sum(map(len, classes.batch_classes(plans, 2))) == 4
    assert classes.choose_engine(plans, {0: 6, 1: 5, 2: 3, 3: 5}, 1 << 20) == "local"
    assert classes.choose_engine(plans, {0: 6, 1: 5, 2: 3, 3: 5}, 10) == "relational"


def brute(rows, min_sup, max_k):
    db = {}
    for s, e, i in rows:
        db.setdefault(s, {}).setdefault(e, set()).add(i)
    counts = Counter()
    for events in db.values():
        whole = tuple(tuple(sorted(events[e])) for e in sorted(events))
        counts.update(p for p in la.downward_closure([whole]) if la.length(p) <= max_k)
    return {key_of(p): n for p, n in counts.items() if n >= min_sup}


@pytest.mark.parametrize("seed", range(4))
def test_random_logs(spark, seed):
    rng = random.Random(seed)
    rows = [(s, rng.randrange(4), rng.choice("abcde")) for s in range(9) for _ in range(rng.randrange(1, 8))]
    log = spark.createDataFrame(rows, "sid long, eid long, item string")
    want = brute(rows, 3, 4)
    for how in ({}, {"search": "dfs"}, {"engine": "local", "prune": "class"}, {"search": "dfs", "prune": "class", "depth": 2}, {"prune": "full"}, {"pairs": "horizontal"}):
        assert as_dict(mine_sequences(log, 3, max_k=4, **how)) == want, how
    assert as_dict(baselines.mine_levelwise(log, 3, 4)) == want
    db = layout.to_horizontal(validate_events(log))
    every = spark.createDataFrame([(k,) for k in [*want, "a -> e -> a", "zz"]], "pattern string")
    exact = brute(rows, 1, 4)
    assert as_dict(counting.count_support(db, every)) == {k: exact.get(k, 0) for k in [*want, "a -> e -> a", "zz"]}


def test_odd_input(spark):
    rows = [(1, 1, "a b"), (1, 1, "a b"), (1, 2, "x -> y"), (2, 1, "a b"), (2, 5, "x -> y"), (None, 1, "q"), (3, None, "q"), (3, 1, None), (2, 5, "back\\slash"), (1, 2, "back\\slash")]
    log = spark.createDataFrame(rows, "sid long, eid long, item string").withColumn("code", F.lit("clash")).withColumn("support", F.lit(1))
    found = as_dict(mine_sequences(log, 2))
    assert found == as_dict(mine_sequences(log, 2, search="dfs")) == as_dict(baselines.mine_levelwise(log, 2))
    assert found[key_of((("a b",), ("back\\slash", "x -> y")))] == 2 and len(found) == 7
    assert all(key_of(parse_key(k)) == k for k in found)
    assert mine_sequences(log.limit(0), 0.5).collect() == []
    assert mine_sequences(log.limit(0), 1, search="dfs").collect() == []
    with pytest.raises(Exception):
        validate_events(log, "error").collect()
    with pytest.raises(ValueError):
        mine_sequences(log, 2.0)


def test_threshold_is_exact():
    assert resolve_support(0.5, 4) == 2 and resolve_support(0.07, 100) == 7 and resolve_support(0.071, 100) == 8 and resolve_support(3, 10) == 3


def test_replication_and_renumbering(example):
    twice = synthetic.replicate(example.withColumn("sid", F.col("sid").cast("string")), 3)
    assert as_dict(mine_sequences(twice, 0.5)) == {k: 3 * v for k, v in EXAMPLE.items()}
    moved = example.select((F.col("sid") * -7).alias("sid"), (F.col("eid") * 1000).alias("eid"), "item").repartition(7)
    assert as_dict(mine_sequences(moved, 0.5)) == EXAMPLE


def test_selection(spark):
    log, labels = synthetic.generate_plans(spark, 1500, [["fuel_low", "detour"], ["rain", "slip"]])
    found, n_good = interest.mine_labelled(log, labels, 0.2, max_k=3)
    rows = {r.pattern: r for r in found.cache().collect()}
    three, counts = interest.select_predictive(found, n_good)
    left = {r.pattern for r in three.collect()}

    def select(against):
        one = {k for k, r in rows.items() if r.sup_good <= 0.25 * n_good}
        pool = rows if against == "all" else one
        two = {k for k in one if not any(a != k and la.is_subsequence(P(a), P(k)) and rows[a].sup_bad == rows[k].sup_bad for a in pool)}
        pool = rows if against == "all" else two
        return {k for k in two if not any(a != k and la.is_subsequence(P(a), P(k)) and rows[a].confidence > rows[k].confidence for a in pool)}

    assert left == select("surviving")
    assert {r.pattern for r in interest.select_predictive(found, n_good, against="all")[0].collect()} == select("all")
    assert any("fuel_low" in k or "detour" in k for k in left) and [r.patterns for r in counts.orderBy("step").collect()][-1] == len(left)


def test_repair_beats_the_simple_choice(spark):
    simulate = lambda mended: synthetic.generate_plans(spark, 600, [["fuel_low", "detour"], ["rain", "slip"]], items=3, mended=mended)
    mined, simple = repair.repair_loop(simulate, max_iter=3), repair.repair_loop(simulate, "frequent_event", max_iter=3)
    assert mined[-1].success > mined[0].success and mined[-1].success > simple[-1].success


def test_generator_ignores_partitions(spark):
    a = synthetic.generate_sequences(spark, 200, 10, 2.5, 4, 1.25, n_items=100, n_seq_pool=50, n_event_pool=200)
    assert Counter(a.collect()) == Counter(a.repartition(3).collect())
    shape = layout.describe_sequences(validate_events(a)).first()
    assert shape.sequences == 200 and 7 < shape.mean_events < 13 and 1.5 < shape.mean_items < 4


@pytest.mark.parametrize("order", ["in time", "mixed", "backwards"])
def test_stream_equals_batch(spark, tmp_path, order):
    """One file a batch; rows out of order within the watermark, and one time split over batches."""
    start = datetime(2024, 1, 1)
    rng = random.Random(3)
    rows = [(str(s), start + timedelta(minutes=7 * i + s), [rng.choice("abc")]) for s in range(5) for i in range(12)]
    rows += [(s, t, [rng.choice("abc")]) for s, t, _ in rows[::3]]
    schema = "sid string, ts timestamp, items array<string>"
    rows.sort(key=lambda r: r[1], reverse=order == "backwards")
    if order == "mixed":
        rng.shuffle(rows)
    wanted = ["a -> b", "a -> a -> c", "b", "a b -> c"]
    closing = [("", start + timedelta(days=30), [])]
    for part in (rows[:25], rows[25:50], rows[50:], closing):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        flow = monitor.monitor_stream(io.read_stream(spark, str(tmp_path / "in"), schema), wanted)
        q = flow.writeStream.format("parquet").outputMode("append").trigger(availableNow=True)
        q.option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "check")).start().awaitTermination()
    log = spark.createDataFrame(rows, schema).select("sid", F.unix_micros("ts").alias("eid"), F.explode("items").alias("item"))
    batch = monitor.monitor_batch(log, spark.createDataFrame([(p,) for p in wanted], "pattern string"))
    assert Counter(map(tuple, spark.read.parquet(str(tmp_path / "out")).collect())) == Counter(map(tuple, batch.collect()))


def test_many_sequences_make_few_calls(spark, tmp_path):
    schema = "sid string, ts timestamp, items array<string>"
    start = datetime(2024, 1, 1)
    rows = [(str(i), start + timedelta(seconds=i % 7 + 10 * k), [x]) for i in range(3000) for k, x in enumerate("ab")]
    for part in (rows[::2], rows[1::2], [("", start + timedelta(days=30), [])]):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        q = monitor.monitor_stream(io.read_stream(spark, str(tmp_path / "in"), schema), ["a -> b"], buckets=8).writeStream.format("parquet").outputMode("append").trigger(availableNow=True)
        q = q.option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "check")).start()
        q.awaitTermination()
        # a state a bucket, not one a sequence
        assert max(s["numRowsTotal"] for p in q.recentProgress for s in p["stateOperators"]) <= 8
    got = spark.read.parquet(str(tmp_path / "out")).collect()
    assert {tuple(r) for r in got} == {(str(i), "a -> b", 1704067200_000_000 + (i % 7 + 10) * 1_000_000) for i in range(3000)} and len(got) == 3000


def test_late_rows_are_dropped(spark, tmp_path):
    schema = "sid string, ts timestamp, items array<string>"
    for part in ([("1", datetime(2024, 1, 10), ["b"])], [("1", datetime(2024, 1, 1), ["a"]), ("1", datetime(2024, 1, 10, 1), ["c"])], [("", datetime(2024, 3, 1), [])]):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        q = monitor.monitor_stream(io.read_stream(spark, str(tmp_path / "in"), schema), ["a -> b", "b -> c"]).writeStream.format("parquet").outputMode("append").trigger(availableNow=True)
        q.option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "check")).start().awaitTermination()
    assert [r.pattern for r in spark.read.parquet(str(tmp_path / "out")).collect()] == ["b -> c"]


def test_options_of_one_engine_are_refused_by_the_other(example):
    for how in ({"search": "dfs", "prune": "full"}, {"engine": "local", "pair_filter": False}):
        with pytest.raises(ValueError, match="relational"):
            mine_sequences(example, 0.5, **how)


@pytest.mark.parametrize("fmt", io.FORMATS)
def test_sources(spark, example, tmp_path, fmt):
    io.write_log(validate_events(example), str(tmp_path / fmt), fmt)
    assert Counter(io.read_log(spark, str(tmp_path / fmt), fmt).collect()) == Counter(validate_events(example).collect())


def test_plan_of_a_level_has_no_nested_loop(example, spark):
    from seqlattice.plans import levels

    level = spark.createDataFrame([("", "S", 0, 3), ("", "S", 1, 3)], "class string, kind string, item int, support long")
    lists = spark.createDataFrame([("", "S", 0, "1", [1, 2]), ("", "S", 1, "1", [2, 3])], "class string, kind string, item int, sid string, eids array<long>")
    wanted = levels.candidates(level, None, "none")
    step = levels.step(lists, wanted, 4)
    assert {(r["class"], r.kind, r.item): r.eids for r in step.collect()} == {("0", "E", 1): [2], ("0", "S", 1): [2, 3], ("0", "S", 0): [2], ("1", "S", 1): [3]}
    plan = step._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan and "Python" not in plan
