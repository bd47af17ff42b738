"""The mix that is drawn, not only the raked weights, has the targets' marginals."""

from collections import Counter

import pytest

from seqlattice.llm import mixing


def drawn_shares(mix):
    total = sum(mix["tokens"][c] * p for c, p in mix["chance"].items())
    sums = Counter()
    for c, p in mix["chance"].items():
        assert 0 <= p <= 1
        for axis, v in zip(mixing.AXES, c):
            sums[axis, v] += mix["tokens"][c] * p / total
    return sums


def fit(spark, counts, targets, keep):
    rows = [(*cell, n) for cell, n in counts.items()]
    d = spark.createDataFrame(rows, "source string, lang string, topic string, n long")
    return mixing.fit_cells(d, targets, 0.7, keep)


def test_full_cells_do_not_shift_marginals(spark):
    counts = {("a", "en", "p"): 60, ("a", "de", "p"): 600, ("b", "en", "p"): 700, ("b", "de", "p"): 80}
    targets = {"source": {"a": 0.5, "b": 0.5}, "lang": {"en": 0.55, "de": 0.45}, "topic": {"p": 1.0}}
    mix = fit(spark, counts, targets, 840 / 1440)
    assert max(mix["chance"].values()) == pytest.approx(1.0)  # the bound is reached
    got = drawn_shares(mix)
    for axis, target in targets.items():
        for v, x in target.items():
            assert got[axis, v] == pytest.approx(x, abs=1e-6)
    assert not mix["missed"]
    assert sum(n * mix["chance"][c] for c, n in counts.items()) == pytest.approx(840)


def test_unreachable_targets_are_reported(spark):
    counts = {("a", "en", "p"): 900, ("a", "de", "p"): 100}
    targets = {"source": {"a": 1.0}, "lang": {"en": 0.5, "de": 0.5}, "topic": {"p": 1.0}}
    mix = fit(spark, counts, targets, 0.5)
    assert mix["missed"] == {"lang": {"en": (0.5, pytest.approx(0.8)), "de": (0.5, pytest.approx(0.2))}}
    assert mix["chance"]["a", "de", "p"] == pytest.approx(1.0)


def test_every_reported_share_is_what_is_drawn(spark, sf):
    mix = mixing.fit_mix(spark.read.parquet(f"{sf}/documents.parquet"))
    got = drawn_shares(mix)
    for axis in mixing.AXES:
        for v, (_, x) in mix["missed"].get(axis, {}).items():
            assert got[axis, v] == pytest.approx(x, abs=1e-9)


def test_table_of_cells_gives_the_same_draw(spark):
    counts = {(None if i == 3 else f"s{i}", f"l{j}", "p" if k else None): 10 + 97 * i + 31 * j * j + 57 * k for i in range(4) for j in range(2) for k in range(2)}
    targets = {"lang": {"l0": 0.6, "l1": 0.4}}
    rows = spark.createDataFrame([(*c, float(n)) for c, n in counts.items()], "source string, lang string, topic string, n double")
    small, large = mixing.fit_cells(rows, targets, 0.7, 0.5), mixing.fit_cells(rows, targets, 0.7, 0.5, driver_cells=3)
    got = {tuple(r)[:3]: r.chance for r in large["table"].collect()}
    assert set(got) == set(small["chance"]) and large["missed"] < 1e-3
    assert all(got[c] == pytest.approx(p, abs=1e-3) for c, p in small["chance"].items())


def test_targets_that_exclude_each_other(spark):
    cells = {("a", "x", "p"): 3.0, ("b", "y", "p"): 7.0}
    targets = [{"a": 0.7, "b": 0.3}, {"x": 0.3, "y": 0.7}, {"p": 1.0}]
    with pytest.raises(ValueError, match="exclude"):
        mixing.rake(cells, targets)


def test_values_that_look_like_marks_stay_apart(spark):
    words = " ".join(["word"] * 50)
    rows = [(i, words, lang, source) for i, (lang, source) in enumerate([(None, "(other)"), ("(other)", None), ("a\x1fb", "c"), ("a", "b\x1fc")] * 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    mix = mixing.fit_mix(docs)
    assert len(mix["tokens"]) == 4 and all(n == 250 for n in mix["tokens"].values())


def test_own_topics_are_used_for_the_draw(spark, sf):
    from pyspark.sql import functions as F

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    topic = F.when(F.col("n_chars") > 800, "long").otherwise("short")
    for targets in ({"topic": {"long": 0.5, "short": 0.5}}, {"source": {"src0": 0.6, "src1": 0.4}}, None):
        want = {r.doc_id for r in mixing.sample_probabilities(docs, topic=topic, targets=targets).where("kept").collect()}
        assert {r.doc_id for r in mixing.sample_mix(docs, topic=topic, targets=targets).collect()} == want
    assert {r.topic for r in mixing.sample_probabilities(docs, topic=topic).collect()} == {"long", "short"}
