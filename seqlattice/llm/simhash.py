"""Near-duplicates by 64-bit shingle fingerprints, joined exactly by shared blocks of bits.

The 64 bits are dealt to blocks. Two fingerprints that differ in at most r bits differ in at most
r blocks, so of b blocks they agree on b - r whole ones: for every choice of so many blocks, distinct
fingerprints meet by their bits there. A fingerprint is dealt once for each choice, a fixed number of
times however many there are. What meets is compared; groups too large for that are split in memory
by vantage points, with what lies near a boundary on both sides. Each shard returns a star for
each of its groups; the stars are joined by large-star and small-star rounds.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpoint, join_hot, lean, shuffle_parts, tokens_lower

RADIUS = 4
_SMALL = 1024
#: Points that meet and are all compared; more of them are split first.
_DIRECT = 256


def fingerprint(words: list[bytes], width: int = 4) -> int:
    """Bits set in over half the shingles' XXH64 values (seed 42); zero without words."""
    if not words:
        return 0
    width = min(width, len(words))
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - width + 1].tolist()
    one = xxhash.xxh64_intdigest
    h = np.array([one(joined[i:j], 42) for i, j in zip(starts, ends[width - 1 :].tolist())], np.uint64)
    counts = np.zeros(64, np.int64)
    for i in range(0, len(h), 1 << 16):
        counts += np.unpackbits(h[i : i + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(counts * 2 > len(h)).tobytes(), "big")


def fingerprints(docs: DataFrame, width: int = 4) -> DataFrame:
    """doc_id, fp (the 64 bits as a signed long); null and empty texts have fingerprint zero."""

    def run(batches):
        for pdf in batches:
            fp = np.array([fingerprint(tokens_lower(t), width) for t in pdf["text"]], np.uint64).view(np.int64)
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "fp": fp})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInPandas(lean("copies", run), "doc_id long, fp long")


# ---------------------------------------------------------------- blocks of bits
#: Fingerprints beyond which a choice of radius + 2 blocks leaves out two of them less, so that fewer meet.
FINER_ROWS = 1 << 25


def masks(blocks: int, radius: int = RADIUS) -> list[int]:
    """Each choice of blocks - radius blocks, as the bits in it; block i holds the bits i, i + blocks, ..."""
    bits = [sum(1 << j for j in range(i, 64, blocks)) for i in range(blocks)]
    return [sum(chosen) for chosen in combinations(bits, blocks - radius)]


def deal(points: DataFrame, chosen: list[int], shards: int) -> DataFrame:
    """shard, choice, fp: every point once for each choice, those that agree on its bits in one shard."""
    signed = [m - (1 << 64) if m >= 1 << 63 else m for m in chosen]
    shard = lambda i, m: F.pmod(F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(m))), F.lit(shards)).cast("int")
    rows = F.array(*[F.struct(shard(i, m).alias("shard"), F.lit(i).cast("short").alias("choice")) for i, m in enumerate(signed)])
    return points.select("fp", F.explode(rows).alias("x")).select("x.shard", "x.choice", "fp")


# ---------------------------------------------------------------- one shard
def _link_all(points: np.ndarray, at: np.ndarray, root: np.ndarray, radius: int) -> None:
    """Compare all of points[at], in tiles of bounded size; root gets each one's group."""
    mine = points[at]
    step = max(1, (1 << 22) // len(at))
    for i in range(0, len(at), step):
        near = np.bitwise_count(mine[i : i + step, None] ^ mine[None, i:]) <= radius
        rows, cols = np.nonzero(near.sum(axis=1) > 1)[0], None
        for r in rows:
            cols = np.flatnonzero(near[r]) + i
            groups = np.unique(root[at[cols]])
            if len(groups) > 1:
                _merge(root, groups)


def _merge(root: np.ndarray, groups: np.ndarray) -> None:
    root[np.isin(root, groups)] = groups[0]


def local_groups(points: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """For each of the distinct, sorted points the index of its group's first point."""
    root = np.arange(len(points))
    todo = [np.arange(len(points))]
    while todo:
        at = todo.pop()
        if len(at) <= _SMALL:
            if len(at) > 1:
                _link_all(points, at, root, radius)
            continue
        d = np.bitwise_count(points[at] ^ points[at[len(at) // 2]])
        m = int(np.median(d))
        inside, outside = at[d <= m + radius], at[d > m]
        if len(inside) > 0.95 * len(at):
            _link_all(points, at, root, radius)
        else:
            todo += [inside, outside]
    return root


def close_pairs(x: np.ndarray, met: np.ndarray, radius: int = RADIUS):
    """(left, right) places of points of x within radius, enough of them to join all such points of equal met, sorted."""
    ends = np.searchsorted(met, met, "right")
    sizes = ends - np.searchsorted(met, met, "left")
    at, step = np.flatnonzero((sizes > 1) & (sizes <= _DIRECT)), 0
    while len(at):
        step += 1
        at = at[at + step < ends[at]]
        near = at[np.bitwise_count(x[at] ^ x[at + step]) <= radius]
        yield near, near + step
    i, large = 0, np.flatnonzero(sizes > _DIRECT)
    while i < len(large):
        at = large[i : i + sizes[large[i]]]
        i += len(at)
        at = at[np.argsort(x[at])]
        yield at, at[local_groups(x[at], radius)]


def join_groups(root: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """The groups joined along the links: root gives every point its group's first one."""
    while True:
        a, b = root[left], root[right]
        apart = a != b
        if not apart.any():
            return root
        left, right, a, b = left[apart], right[apart], a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while (root[root] != root).any():
            root = root[root]


# ---------------------------------------------------------------- components
def components(edges: DataFrame) -> DataFrame:
    """(node, root): root is the smallest node of each component; edges are (u, v) longs.

    Large-star and small-star rounds until nothing changes; a star needs no further round.
    """
    e = checkpoint(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    before = None
    while True:
        both = e.unionAll(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("u").alias("a"), F.col("m").alias("b")), F.struct(F.col("v").alias("a"), F.col("m").alias("b")))).alias("x")).select(F.col("x.a").alias("u"), F.col("x.b").alias("v"))
        e = checkpoint(small.where("u <> v").distinct())
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    return e.select(F.col("u").alias("node"), F.col("v").alias("root"))


def near_duplicates(docs: DataFrame, width: int = 4, radius: int = RADIUS, shard_rows: int = 32_768) -> DataFrame:
    """doc_id, fingerprint, component_id; a row per row of docs.

    Fingerprints that differ in at most radius bits are linked, all of them (no band or bucket
    is capped). component_id is the smallest doc_id reachable, null only if all ids of the
    component are null. Null, empty and blank texts share fingerprint zero and are linked like
    any other. shard_rows only shapes the shards.
    """
    fps = checkpoint(fingerprints(docs, width))
    classes = checkpoint(fps.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("docs")))
    roots = components(linked_pairs(classes.select("fp"), radius, shard_rows))
    least = classes.join(roots, classes.fp == roots.node, "left").select("fp", "least", "docs", F.coalesce("root", "fp").alias("root"))
    groups = checkpoint(least.groupBy("root").agg(F.min("least").alias("smallest"), F.count("*").alias("members")).where("members > 1").drop("members"))
    shared = join_hot(least, groups, "root", "left").where("docs > 1 or smallest is not null").select("fp", F.coalesce("smallest", "least").alias("component_id"))
    every = join_hot(fps, checkpoint(shared), "fp", "left")
    return every.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.coalesce("component_id", "doc_id").alias("component_id"))


def linked_pairs(points: DataFrame, radius: int = RADIUS, shard_rows: int = 32_768, blocks: int | None = None) -> DataFrame:
    """(u, v) of the distinct longs fp: stars over each shard's groups of points within radius."""
    n = points.count()
    chosen = masks(blocks or radius + 1 + (n > FINER_ROWS), radius)
    bits = np.array(chosen, np.uint64)
    shards = max(shuffle_parts(points.sparkSession), n * len(chosen) // shard_rows)

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        here, place = np.unique(pdf["fp"].to_numpy(np.int64).view(np.uint64), return_inverse=True)
        choice, root = pdf["choice"].to_numpy(), np.arange(len(here))
        for i in np.unique(choice).tolist():
            own = place[choice == i]
            met = here[own] & bits[i]
            order = np.argsort(met, kind="stable")
            own = own[order]
            for left, right in close_pairs(here[own], met[order], radius):
                root = join_groups(root, own[left], own[right])
        linked = np.flatnonzero(root != np.arange(len(here)))
        return pd.DataFrame({"u": here[linked].view(np.int64), "v": here[root[linked]].view(np.int64)})

    return deal(points.select("fp"), chosen, shards).repartition(shards, "shard").groupBy("shard").applyInPandas(link, "u long, v long")
