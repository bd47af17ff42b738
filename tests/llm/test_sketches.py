"""Sketches that rule candidate pairs of near copies out."""

import numpy as np

from seqlattice.llm import near_copies


def test_sketches_rule_out_only_unlike_texts():
    rng = np.random.default_rng(6)
    kept = dropped = 0
    for _ in range(400):
        n, m = rng.integers(1, 700, 2) if rng.random() < 0.3 else [rng.integers(1, 700)] * 2
        a = rng.integers(0, 1 << 62, n)
        b = np.concatenate([rng.choice(a, min(n, m, int(rng.uniform(0.6, 1) * n)), replace=False), rng.integers(0, 1 << 62, m)])[:m]
        like = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        may = near_copies.may_be_near(n, near_copies.sketch(a), m, near_copies.sketch(b), 0.8)
        assert may or like < 0.8
        kept, dropped = kept + may, dropped + (not may)
    assert kept > 50 and dropped > 50


def test_unlike_texts_that_share_a_shingle_are_not_read_whole(spark, monkeypatch):
    common = "one two three four five six"
    texts = [f"{common} " + " ".join(f"w{i}x{j}" for j in range(60)) for i in range(12)]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate([*texts, texts[0] + " more"])], "doc_id long, text string")
    read = []
    cut = near_copies._sketched
    monkeypatch.setattr(near_copies, "_sketched", lambda *a: (lambda out: (read.append(out.count()), out)[1])(near_copies.checkpoint(cut(*a))))
    assert near_copies.near_copies(docs).count() == 1 and sum(read) <= 4
