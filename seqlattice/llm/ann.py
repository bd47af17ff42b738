"""Nearest neighbours by inner product from randomly rotated one-bit codes.

Every vector is coded as the signs of its rotated offset from a centre, packed to bits, with
two scalars: the offset's length and its inner product with the code. These estimate inner
products with a known error bound. Vectors whose upper bound reaches the k-th best lower bound
are reranked with the original vectors, in double precision; none is dropped by number.
Queries and vectors meet in blocks of bounded size.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import shuffle_parts


class OneBitCodes:
    """Packed sign bits and correction scalars of the rows of x."""

    def __init__(self, x: np.ndarray, seed: int = 17):
        self.dim = x.shape[1]
        self.rotation = np.linalg.qr(np.random.default_rng(seed).standard_normal((self.dim, self.dim)))[0]
        self.centre = x.mean(0)
        off = (x - self.centre) @ self.rotation
        self.length = np.sqrt((off * off).sum(1))
        self.bits = np.packbits(off > 0, axis=1)
        unit = off / np.maximum(self.length, 1e-300)[:, None]
        self.fit = np.maximum(np.abs(unit).sum(1) / np.sqrt(self.dim), 1e-9)  # inner product of code and offset

    def estimate(self, q: np.ndarray, confidence: float) -> tuple[np.ndarray, np.ndarray]:
        """Estimated inner products with each query (rows: vectors), and their error bounds."""
        signs = np.unpackbits(self.bits, axis=1, count=self.dim).astype(np.float32) * 2 - 1
        turned = (q @ self.rotation).astype(np.float32)
        scale = self.length / (self.fit * np.sqrt(self.dim))
        est = (signs @ turned.T) * scale[:, None].astype(np.float32) + (q @ self.centre)[None, :].astype(np.float32)
        spread = self.length * np.sqrt(np.maximum(1 / self.fit**2 - 1, 0)) * confidence / np.sqrt(max(1, self.dim - 1))
        return est, spread[:, None] * np.sqrt((q * q).sum(1))[None, :] + 1e-5 * np.abs(est)


def exact_products(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products in double precision, summed from the first component to the last."""
    total = np.zeros(len(x))
    for j in range(x.shape[1]):
        total += x[:, j] * q[j]
    return total


def usable(c: Column) -> Column:
    """Not null, not empty, not zero, without null or non-finite components."""
    bad = F.exists(c, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == F.lit(float("inf"))))
    return c.isNotNull() & (F.size(c) > 0) & ~bad & F.exists(c, lambda v: v != 0)


def search(vectors: DataFrame, queries: Column, k: int = 20, confidence: float = 3.0, block_rows: int = 32768) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k nearest rows other than itself.

    vectors has vec_id and embedding; queries selects query rows. Ties go to the smaller
    vec_id; rows of equal vec_id are candidates each but never of a query of that id. A query
    that is repeated with the same vector is asked once; different vectors of one query id are
    queries of their own, each with its own ranks. Unusable vectors and null vec_ids take no
    part; a query meets only vectors of its own dimension.
    """
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"), queries.alias("is_query"))
    v = v.where(F.col("vec_id").isNotNull() & usable(F.col("embedding"))).withColumn("dim", F.size("embedding"))
    n, nq = (x or 0 for x in v.agg(F.count("*"), F.sum(F.col("is_query").cast("long"))).first())
    blocks = max(1, -(-n // block_rows), min(shuffle_parts(v.sparkSession), -(-n // 1024)))
    q_blocks = max(1, -(-nq // 8192))
    hashed = F.xxhash64("vec_id", "embedding")
    data = v.select("dim", F.pmod(hashed, F.lit(blocks)).alias("block"), F.explode(F.sequence(F.lit(0), F.lit(q_blocks - 1)).cast("array<long>")).alias("q_block"), "vec_id", "embedding")
    asked = v.where("is_query").select("dim", "vec_id", "embedding").distinct().withColumn("q_key", hashed)
    asked = asked.select("dim", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)).cast("array<long>")).alias("block"), F.pmod("q_key", F.lit(q_blocks)).alias("q_block"), "vec_id", "embedding", "q_key")

    def nearest(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        columns = ("query_id", "q_key", "vec_id", "score")
        empty = pd.DataFrame({c: np.zeros(0, np.float64 if c == "score" else np.int64) for c in columns})
        if left.empty or right.empty:
            return empty
        ids = left["vec_id"].to_numpy(np.int64)
        order = np.argsort(ids, kind="stable")
        ids, x = ids[order], np.stack(left["embedding"].to_numpy())[order]
        distinct, first, group = np.unique(x, axis=0, return_index=True, return_inverse=True)
        group = group.ravel()
        members = np.argsort(group, kind="stable")  # by smaller id within each vector's copies
        sizes = np.bincount(group)
        begin = np.cumsum(sizes) - sizes
        codes, q_ids, q = OneBitCodes(distinct), right["vec_id"].to_numpy(np.int64), np.stack(right["embedding"].to_numpy())
        q_keys, kept = right["q_key"].to_numpy(np.int64), np.minimum(sizes, k)  # copies tie, so the first k decide
        own_from, own_to = np.searchsorted(ids, q_ids, "left"), np.searchsorted(ids, q_ids, "right")
        out, found = [], 0
        for i in range(0, len(q), 256):
            est, err = codes.estimate(q[i : i + 256], confidence)
            high = est + err
            for j in range(est.shape[1]):
                ask, near, me = q[i + j], np.arange(len(distinct)), q_ids[i + j]
                mixed = set(group[own_from[i + j] : own_to[i + j]].tolist())  # vectors that the query's own id has, too
                need = k + len(mixed)  # so many distinct vectors hold k that are not the query's
                if len(distinct) > 2 * need:
                    best = np.argpartition(est[:, j], -2 * need)[-2 * need :]
                    reached = np.partition(distinct[best] @ ask, -need)[-need]
                    near = np.flatnonzero(high[:, j] >= reached)
                    rough = distinct[near] @ ask
                    if len(near) > need:
                        least = np.partition(rough, -need)[-need]
                        near = near[rough >= least - 1e-9 * (1 + np.abs(rough).max())]
                rows = [members[begin[g] : begin[g] + (sizes if g in mixed else kept)[g]] for g in near]
                rows = [r[ids[r] != me][:k] if g in mixed else r for g, r in zip(near.tolist(), rows)]
                score = np.repeat(exact_products(distinct[near], ask), list(map(len, rows)))
                mine = ids[np.concatenate(rows)]
                top = np.lexsort((mine, -score))[:k]
                found += len(top)
                out.append((np.full(len(top), me), np.full(len(top), q_keys[i + j]), mine[top], score[top]))
        if not found:
            return empty
        return pd.DataFrame(dict(zip(columns, map(np.concatenate, zip(*out)))))

    keys = ("dim", "block", "q_block")
    near = data.groupBy(*keys).cogroup(asked.groupBy(*keys)).applyInPandas(nearest, "query_id long, q_key long, vec_id long, score double")
    place = F.row_number().over(Window.partitionBy("query_id", "q_key").orderBy(F.desc("score"), "vec_id"))
    return near.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
