"""Fingerprints joined by blocks of bits."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from seqlattice.llm import simhash


def clustered(n: int, seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    one = np.uint64(1)
    base = rng.integers(0, 1 << 63, n, dtype=np.uint64)
    near = np.repeat(base[: n // 8], 8)
    for _ in range(4):
        near = near ^ (one << rng.integers(0, 64, len(near)).astype(np.uint64))
    return np.unique(np.concatenate([base, near, base[0] ^ (one << rng.integers(0, 32, (900, 3)).astype(np.uint64)).sum(axis=1).astype(np.uint64)]))


def test_rows_dealt_grow_with_the_points(spark):
    points = spark.range(7000).select(F.xxhash64("id").alias("fp"))
    for n in (700, 7000):
        assert simhash.deal(points.limit(n), simhash.masks(5), 50).count() == 5 * n
    assert len(simhash.masks(6)) == 15 and not np.bitwise_and.reduce(np.array(simhash.masks(6), np.uint64)) and np.bitwise_or.reduce(np.array(simhash.masks(5), np.uint64)) == (1 << 64) - 1


@pytest.mark.parametrize("blocks, direct", [(5, 256), (6, 256), (5, 20)])
def test_blocks_lose_no_link(spark, monkeypatch, blocks, direct):
    points = clustered(1500, 4)
    monkeypatch.setattr(simhash, "_DIRECT", direct)
    rows = spark.createDataFrame([(x,) for x in points.view(np.int64).tolist()], "fp long")
    edges = simhash.linked_pairs(rows, blocks=blocks, shard_rows=700).collect()
    place = {x: i for i, x in enumerate(points.view(np.int64).tolist())}
    left, right = (np.array([place[r[c]] for r in edges]) for c in "uv")
    got = simhash.join_groups(np.arange(len(points)), left, right)
    near = np.bitwise_count(points[:, None] ^ points[None, :]) <= 4
    want = simhash.join_groups(np.arange(len(points)), *np.nonzero(near))
    assert (got == want).all() and len(np.unique(want)) < len(points) - 900


def test_large_groups_are_split():
    points = clustered(1500, 5)
    met = np.zeros(len(points), np.uint64)
    root = np.arange(len(points))
    for left, right in simhash.close_pairs(points, met):
        root = simhash.join_groups(root, left, right)
    near = np.bitwise_count(points[:, None] ^ points[None, :]) <= 4
    assert (root == simhash.join_groups(np.arange(len(points)), *np.nonzero(near))).all()
