"""The pipeline's near-copy stage against brute force over all pairs."""

import itertools
import random

import corpus_pipeline
from seqlattice.llm import near_copies

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], SCHEMA).repartition(3)


def brute(texts):
    """Groups of texts linked by pairs with five-word Jaccard of 0.8 or more."""
    cut = [near_copies.shingles(t) for t in texts]
    root = list(range(len(texts)))
    for i, j in itertools.combinations(range(len(texts)), 2):
        if near_copies.jaccard(cut[i], cut[j]) >= 0.8 and root[i] != root[j]:
            root = [root[i] if r == root[j] else r for r in root]
    return root


def kept(spark, rows):
    return corpus_pipeline.drop_near_duplicates(spark, table(spark, rows), "")


def test_all_near_copies_are_linked(spark):
    rng = random.Random(6)
    vocabulary = [f"w{i}" for i in range(300)]
    footer = " ".join(rng.choices(vocabulary, k=25))
    texts = []
    for n in (3, 5, 6, 12, 40, 90, 200, 400):
        base = rng.choices(vocabulary, k=n)
        for edits in (0, 0, 1, 1, 2, 3, 4, 6, 9):
            copy = list(base)
            for _ in range(edits):
                copy[rng.randrange(n)] = rng.choice(vocabulary)
            texts += [" ".join(copy), " ".join(copy[: n - edits]) + "  ", " ".join(copy) + " " + footer]
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    root = brute(texts)
    want = {min(i for i in range(len(texts)) if root[i] == r) for r in set(root)}
    assert sorted(r.doc_id for r in kept(spark, rows).collect()) == sorted(want)


def test_similarity_is_checked_on_both_sides(spark):
    words = [f"w{i}" for i in range(104)]  # 100 shingles
    near, far = list(words), list(words)
    for i in (20, 50):  # 10 of 100 change: 90 / 110
        near[i] = "x"
    for i in (20, 50, 80):  # 15 of 100 change: 85 / 115
        far[i] = "y"
    rows = [(1, " ".join(words)), (2, " ".join(near)), (3, " ".join(far))]
    assert sorted(r.doc_id for r in kept(spark, rows).collect()) == [1, 3]


def test_repeated_and_null_ids_are_decided_by_row(spark):
    copy, other = " ".join(f"w{i}" for i in range(60)), " ".join(f"v{i}" for i in range(60))
    rows = [(4, copy), (4, copy), (7, copy), (None, copy), (None, copy + " end"), (7, other), (None, "alone"), (None, "alone")]
    got = [(r.doc_id, r.text) for r in kept(spark, rows).collect()]
    assert sorted(got, key=str) == sorted([(4, copy), (7, other), (None, "alone")], key=str)
