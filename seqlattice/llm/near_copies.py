"""Near copies by exact Jaccard similarity of word shingles, found without loss.

Candidates come from two searches, and every candidate pair is verified on whole texts, but for
those whose sketches prove that too many of their shingles differ. The first
one is the SimHash operator: fingerprints of the same shingles, linked where they share blocks of
bits; it finds close copies cheaply, and misses those with more differing bits. The second
finds all the rest. Shingles are put in one order for the whole corpus: those seen least in a
bounded sample first, then by hash. Of n shingles only the first n - ceil(least * n) + 1 are
looked up, since two texts of similarity least or more must share one of them. The order changes
the work, never the result. Texts that share one are compared in two rounds: first each with a
few of its shingle's group, then all pairs that the first round's links leave in different
groups. So a large group of copies costs a few stars instead of all its pairs.
"""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpoint, join_hot, lean, tokens_lower
from .simhash import RADIUS, components, fingerprints, linked_pairs

WIDTH = 5
LEAST = 0.8
#: Texts of a shingle's group that all others are compared with in the first round.
_CENTRES = 4


def text_key(text: Column) -> Column:
    """64 bits that stand for a text; null counts as empty."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def shingles(text, width: int = WIDTH) -> set[bytes]:
    """Runs of width lower-cased words; a shorter text is one shingle, none without words."""
    words = tokens_lower(text)
    width = min(width, len(words))
    return {b" ".join(words[i : i + width]) for i in range(len(words) - width + 1)} if words else set()


def jaccard(a: set, b: set) -> float:
    """Shared part of all shingles; texts without any are alike."""
    both = len(a & b)
    return both / (len(a) + len(b) - both) if a or b else 1.0


def _hashes(text, width: int) -> np.ndarray:
    words = tokens_lower(text)
    if not words:
        return np.array([0], np.int64)  # texts without words are copies of each other
    width = min(width, len(words))
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - width + 1].tolist()
    one = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((one(joined[i:j]) for i, j in zip(starts, ends[width - 1 :].tolist())), np.uint64, len(starts)).view(np.int64))


def _common(docs: DataFrame, width: int, sample_rows: int, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes (sorted) and sampled counts of shingles that several sampled texts hold."""
    n = docs.count()
    one_in = max(1, -(-n // sample_rows))
    sample = docs.where(F.pmod(F.xxhash64(F.lit(5), "text"), F.lit(one_in)) == 0).select("text")

    def run(batches):
        for pdf in batches:
            parts = [_hashes(t, width) for t in pdf["text"]]
            if parts:
                yield pd.DataFrame({"h": np.concatenate(parts)})

    rows = sample.mapInPandas(lean("copies", run), "h long").groupBy("h").agg(F.count("*").alias("n")).where("n > 2").orderBy(F.desc("n"), "h").limit(most).toPandas().sort_values("h")
    return rows["h"].to_numpy(np.int64), rows["n"].to_numpy(np.int64)


def _prefixes(docs: DataFrame, width: int, least: float, common) -> DataFrame:
    """key, n (its shingles), at (rank in the order) and h of each shingle looked up."""
    known, seen = common

    def run(batches):
        for pdf in batches:
            heads, sizes = [], []
            for t in pdf["text"]:
                h = _hashes(t, width)
                count = np.zeros(len(h), np.int64)
                if len(known):
                    i = np.minimum(np.searchsorted(known, h), len(known) - 1)
                    count = np.where(known[i] == h, seen[i], 0)
                heads.append(h[np.lexsort((h, count))][: len(h) - math.ceil(least * len(h) - 1e-9) + 1])
                sizes.append(len(h))
            yield pd.DataFrame({"key": pdf["key"], "n": sizes, "hs": heads})

    rows = docs.select(text_key(F.col("text")).alias("key"), "text").mapInPandas(lean("copies", run), "key long, n int, hs array<long>")
    return rows.select("key", "n", F.posexplode("hs").alias("at", "h"))


def _possible(least: float, a: Column, b: Column) -> Column:
    """Whether the texts can be similar if this is the first shingle in order that they share.

    Then they share at most this one and what comes after it in the shorter rest. A similar pair
    passes at its first shared shingle, and need not at any other.
    """
    shared = 1 + F.least(a["n"] - 1 - a["at"], b["n"] - 1 - b["at"])
    return shared >= (least / (1 + least)) * (a["n"] + b["n"]) - 1e-6


def sketch(h: np.ndarray) -> bytes:
    """Parities of how many shingle hashes fall on each of as many bits as there are hashes, or up to twice that."""
    size = max(64, 1 << (len(h) - 1).bit_length())
    return np.packbits(np.bincount(h.view(np.uint64) & np.uint64(size - 1), minlength=size).astype(np.uint8) & 1, bitorder="little").tobytes()


def may_be_near(n: int, a: bytes, m: int, b: bytes, least: float) -> bool:
    """False only if texts of n and m shingles surely are less similar than least.

    A shingle that one text lacks turns one parity, so at least as many differ as parities do. The
    longer sketch is folded: taking the hashes by fewer bits adds parities up.
    """
    x, y = sorted((np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)), key=len)
    y = np.bitwise_xor.reduce(y.reshape(-1, len(x)), axis=0)
    return int(np.bitwise_count(x ^ y).sum()) <= (1 - least) / (1 + least) * (n + m) + 1e-6


def _sketched(pairs: DataFrame, keyed: DataFrame, width: int, least: float) -> DataFrame:
    """The pairs whose sketches, of a bit or two a shingle, leave them possible."""

    def draw(batches):
        for pdf in batches:
            hs = [_hashes(t, width) for t in pdf["text"]]
            yield pd.DataFrame({"key": pdf["key"], "n": [len(h) for h in hs], "bits": [sketch(h) for h in hs]})

    drawn = keyed.mapInPandas(lean("copies", draw), "key long, n int, bits binary").groupBy("key").agg(F.first("n").alias("n"), F.first("bits").alias("bits"))
    both = pairs.join(drawn.toDF("u", "n", "a"), "u").join(drawn.toDF("v", "m", "b"), "v")

    def sift(batches):
        for pdf in batches:
            kept = [may_be_near(*x, least) for x in zip(pdf["n"], pdf["a"], pdf["m"], pdf["b"])]
            yield pdf.loc[kept, ["u", "v"]]

    return both.mapInPandas(lean("copies", sift), "u long, v long")


def _verified(pairs: DataFrame, docs: DataFrame, width: int, least: float) -> DataFrame:
    """(u, v) of the pairs whose whole texts reach the similarity."""

    def texts_of(pairs):
        wanted = checkpoint(pairs.select(F.col("u").alias("key")).unionAll(pairs.select("v")).distinct())
        # a single number each: up to 2 million of them are sent to the texts, beyond that texts are exchanged
        return join_hot(docs.select(text_key(F.col("text")).alias("key"), "text"), wanted, "key", most=2_000_000)

    pairs = checkpoint(_sketched(pairs, texts_of(pairs), width, least))
    texts = texts_of(pairs).groupBy("key").agg(F.first("text").alias("text"))
    both = pairs.join(texts.toDF("u", "a"), "u").join(texts.toDF("v", "b"), "v")

    def run(batches):
        cut = lru_cache(16)(lambda t: shingles(t, width))
        for pdf in batches:
            near = [jaccard(cut(a), cut(b)) >= least for a, b in zip(pdf["a"], pdf["b"])]
            yield pdf.loc[near, ["u", "v"]]

    # pairs carry two whole texts, so a worker gets few of them at a time
    conf, rows = docs.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = conf.get(rows)
    conf.set(rows, "500")
    try:
        return checkpoint(both.mapInPandas(lean("copies", run), "u long, v long"))
    finally:
        conf.set(rows, before)


def _simhash_stars(docs: DataFrame, width: int) -> DataFrame:
    """(key, other): each text with a text of its fingerprint, and of the one its fingerprint is linked to."""
    keyed = checkpoint(fingerprints(docs.select(text_key(F.col("text")).alias("doc_id"), "text"), width).toDF("key", "fp").distinct())
    classes = checkpoint(keyed.groupBy("fp").agg(F.min("key").alias("first"), F.count("*").alias("texts")))
    same = keyed.join(classes.where("texts > 1"), "fp").select("key", F.col("first").alias("other"))
    links = linked_pairs(classes.select("fp"), RADIUS)
    first = classes.select("fp", "first")
    near = links.join(first.toDF("u", "key"), "u").join(first.toDF("v", "other"), "v").select("key", "other")
    return same.unionAll(near).where("key <> other")


def near_copies(docs: DataFrame, width: int = WIDTH, least: float = LEAST, sample_rows: int = 8_000, most_common: int = 200_000) -> DataFrame:
    """(node, root): text keys of texts linked to others; root is the smallest key of its group.

    Every two texts with Jaccard similarity of at least least are linked; equal texts share a key.
    Texts that are linked to no other are not listed.
    """
    heads = _prefixes(docs, width, least, _common(docs, width, sample_rows, most_common))
    # one exchange by shingle tells which of them several texts hold, and finds the centres of those
    group = Window.partitionBy("h")
    heads = heads.withColumn("low", F.min("key").over(group)).withColumn("high", F.max("key").over(group)).where("low < high")
    heads = heads.drop("low", "high").dropDuplicates(["h", "key"])
    # a text that others were made from has few shingles of its own, so the shared ones rank low in it
    places = [F.struct((F.col("at") if i % 2 == 0 else F.lit(0)).alias("rank"), F.xxhash64("key", F.lit(i)).alias("place"), "key", "n", "at") for i in range(_CENTRES)]
    heads = heads.withColumn("centres", F.array(*[F.min(p).over(group) for p in places])).withColumn("b", F.struct("n", "at"))
    fits = F.filter("centres", lambda c: (c["key"] != F.col("key")) & _possible(least, c, F.col("b")))
    heads = checkpoint(heads.select("h", "key", "n", "at", F.array_distinct(F.transform(fits, lambda c: c["key"])).alias("others")))
    star = heads.select("key", F.explode("others").alias("other")).distinct().unionAll(_simhash_stars(docs, width))
    star = checkpoint(star.select(F.least("key", "other").alias("u"), F.greatest("key", "other").alias("v")).distinct())
    links = _verified(star, docs, width, least)
    roots = components(links)

    left = join_hot(heads.drop("others"), roots.withColumnRenamed("node", "key"), "key", "left").withColumn("root", F.coalesce("root", "key"))
    mixed = left.groupBy("h").agg(F.min("root").alias("r"), F.max("root").alias("s")).where("r < s").select("h")
    left = checkpoint(left.join(mixed, "h", "left_semi"))
    rest = left.alias("a").join(left.alias("b"), "h").where((F.col("a.key") < F.col("b.key")) & (F.col("a.root") != F.col("b.root"))).where(_possible(least, F.struct("a.n", "a.at"), F.struct("b.n", "b.at")))
    rest = rest.select(F.col("a.key").alias("u"), F.col("b.key").alias("v")).distinct().join(star, ["u", "v"], "left_anti")
    return components(links.unionAll(_verified(checkpoint(rest), docs, width, least)))


def keep_one_of_each(docs: DataFrame, **how) -> DataFrame:
    """One row of each group of near copies, the one of smallest doc_id; null ids come last.

    Rows are told apart by id and text, so repeated and null ids are decided row by row.
    """
    roots = near_copies(docs, **how)
    rows = docs.select(text_key(F.col("text")).alias("key"), F.col("doc_id").alias("id")).groupBy("key", "id").agg(F.count("*").alias("n"))
    first = F.min(F.struct(F.col("id").isNull().alias("no_id"), F.col("id"), F.col("n")))
    texts = rows.groupBy("key").agg(first.alias("x"), F.sum("n").alias("n"))
    texts = texts.join(roots, texts.key == roots.node, "left").select("key", "x", "n", F.coalesce("root", "key").alias("root"))
    best = texts.groupBy("root").agg(F.min(F.struct("x.no_id", "x.id", "key", F.col("x.n").alias("n"))).alias("best"), F.sum("n").alias("rows")).where("rows > 1")
    told = checkpoint(texts.join(best, "root").select(F.col("key").alias("__key"), F.col("best.key").alias("__one"), F.col("best.id").alias("__id"), F.col("best.n").alias("__n")))

    d = docs.withColumn("__key", text_key(F.col("text")))
    is_best = (F.col("__key") == F.col("__one")) & F.col("doc_id").eqNullSafe(F.col("__id"))
    alone = join_hot(d, told, "__key", "left").where(F.col("__one").isNull() | (is_best & (F.col("__n") == 1)))
    # rows alike in id and text: any one of them
    again = join_hot(d, told.where("__n > 1 and __key = __one"), "__key").where(is_best).dropDuplicates(["__key"])
    return alone.select(*docs.columns).unionAll(again.select(*docs.columns))
