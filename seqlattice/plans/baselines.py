"""Baselines: level-wise horizontal counting, brute force, projection growth, item sets."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Pattern, checkpoint, escaped, key_of, parse_key, resolve_support, validate_events
from ..operators import counting, layout, pairs as pair_ops

#: Candidates counted in one scan, at most; a level with more takes several.
MOST_CANDIDATES = 2_000_000


def _escaped_horizontal(log: DataFrame) -> DataFrame:
    return layout.to_horizontal(log.withColumn("item", escaped(F.col("item"))))


def generate_candidates(level: set[Pattern]) -> set[Pattern]:
    """Joins of patterns that agree but for the first item of one and the last of the other, pruned."""
    from ..lattice import immediate_subsequences

    by_tail: dict = {}
    for p in level:
        by_tail.setdefault(((p[0][1:],) if p[0][1:] else ()) + p[1:], []).append(p)
    out = set()
    for q in level:
        core = q[:-1] + ((q[-1][:-1],) if q[-1][:-1] else ())
        for p in by_tail.get(core, ()):
            item = q[-1][-1]
            new = p[:-1] + ((*p[-1], item),) if len(q[-1]) > 1 else (*p, (item,))
            if immediate_subsequences(new) <= level:
                out.add(new)
    return out


def mine_levelwise(log: DataFrame, min_sup: float | int, max_k: int | None = None, pairs: str = "scan", store: str | None = None, report=None) -> DataFrame:
    """PATTERNS by one full scan a level: candidates from the last level, counted in all sequences.

    pairs: 'scan' counts items and pairs in the first two scans, pairs from the horizontal rows;
    'store' reads both from the pair store at that path, built of the same log beforehand.
    Candidates meet only sequences that hold their rarest item.
    """
    log = validate_events(log)
    spark = log.sparkSession
    db = checkpoint(_escaped_horizontal(log))
    n = pair_ops.stored_sequences(spark, store) if pairs == "store" else db.count()
    threshold = resolve_support(min_sup, n)
    if pairs == "store":
        items, two, scans = pair_ops.items_from_store(spark, store, threshold), pair_ops.from_store(spark, store, threshold), 0
    elif pairs == "scan":
        lists = layout.to_vertical(log)
        items = checkpoint(layout.frequent_items(lists, threshold))
        two, scans = pair_ops.by_horizontal(layout.recover_horizontal(lists.join(F.broadcast(items), "item", "left_semi")), threshold), 1
    else:
        raise ValueError("pairs is 'scan' or 'store'")
    found: dict[Pattern, int] = {((r["item"],),): r["support"] for r in items.collect()}
    level, k = set(found), 1
    while level and (max_k is None or k < max_k):
        k += 1
        if k == 2:
            counts = {((r["first"],), (r["second"],)) if r["relation"] == "SEQ" else ((r["first"], r["second"]),): r["support"] for r in two.collect()}
            scans += pairs == "scan"
        else:
            wanted = generate_candidates(level)
            if not wanted:
                break
            counts = {}
            every = sorted(wanted)
            for i in range(0, len(every), MOST_CANDIDATES):  # a scan counts so many candidates
                frame = spark.createDataFrame([(key_of(p),) for p in every[i : i + MOST_CANDIDATES]], "pattern string")
                counts |= {parse_key(r["pattern"]): r["support"] for r in counting.count_support(db, frame).where(F.col("support") >= threshold).collect()}
                scans += 1
        level = set(counts)
        found |= counts
        if report is not None:
            report.frequent[k], report.scans = len(level), scans
    rows = [(key_of(p), sum(map(len, p)), len(p), s, s / max(1, n)) for p, s in found.items()]
    return spark.createDataFrame(rows, "pattern string, k int, n_events int, support long, rel_support double")


def mine_bruteforce(log: DataFrame, min_sup: float | int, max_k: int) -> DataFrame:
    """Every subsequence of every sequence, counted; for small tables only."""
    log = validate_events(log)
    db = layout.to_horizontal(log)
    n = db.count()
    threshold = resolve_support(min_sup, n)

    def each(batches):
        import pandas as pd

        for pdf in batches:
            rows = []
            for events in pdf["events"]:
                seen: set[Pattern] = {()}
                for e in events:
                    items = sorted(e["items"])
                    parts = [c for size in range(1, min(len(items), max_k) + 1) for c in combinations(items, size)]
                    seen |= {(*p, c) for p in seen for c in parts if sum(map(len, p)) + len(c) <= max_k}
                rows += [(key_of(p), sum(map(len, p)), len(p)) for p in seen if p]
            yield pd.DataFrame(rows, columns=["pattern", "k", "n_events"])

    counts = db.select("events").mapInPandas(each, "pattern string, k int, n_events int").groupBy("pattern", "k", "n_events").agg(F.count("*").alias("support"))
    return counts.where(F.col("support") >= threshold).withColumn("rel_support", F.col("support") / F.lit(max(1, n)))


def mine_projection(log: DataFrame, min_sup: float | int, max_k: int = 10) -> DataFrame:
    """Spark's own projection-growth miner, for cross-checks."""
    from pyspark.ml.fpm import PrefixSpan

    db = checkpoint(_escaped_horizontal(validate_events(log)).select(F.transform("events", lambda e: e["items"]).alias("sequence")))
    n = max(1, db.count())
    share = (resolve_support(min_sup, n) - 0.5) / n
    found = PrefixSpan(minSupport=share, maxPatternLength=max_k).findFrequentSequentialPatterns(db)
    key = F.array_join(F.transform("sequence", lambda e: F.array_join(F.array_sort(e), " ")), " -> ")
    return found.select(key.alias("pattern"), F.aggregate("sequence", F.lit(0), lambda a, e: a + F.size(e)).alias("k"), F.size("sequence").alias("n_events"), F.col("freq").alias("support"), (F.col("freq") / n).alias("rel_support"))


def mine_itemsets(log: DataFrame, min_sup: float | int) -> DataFrame:
    """Frequent item sets of sequences taken as one event each, by Spark's pattern-growth miner."""
    from pyspark.ml.fpm import FPGrowth

    bags = checkpoint(validate_events(log).groupBy("sid").agg(F.array_sort(F.collect_set(escaped(F.col("item")))).alias("items")))
    n = max(1, bags.count())
    found = FPGrowth(minSupport=(resolve_support(min_sup, n) - 0.5) / n).fit(bags).freqItemsets
    return found.select(F.array_join(F.array_sort("items"), " ").alias("pattern"), F.size("items").alias("k"), F.lit(1).alias("n_events"), F.col("freq").alias("support"), (F.col("freq") / n).alias("rel_support"))
