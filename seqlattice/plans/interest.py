"""Patterns that tell bad sequences from good ones: mining, counting, three-step selection."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import checkpoint, escaped, validate_events
from ..operators import counting, layout
from .closures import immediate
from . import parts
from .miner import mine_sequences


def failure_confidence() -> Column:
    return F.col("sup_bad") / (F.col("sup_bad") + F.col("sup_good"))


def mine_labelled(log: DataFrame, labels: DataFrame, min_sup_bad: float | int, **how) -> tuple[DataFrame, int]:
    """LABELLED (pattern, k, sup_bad, sup_good, confidence), and the number of good sequences.

    labels: sid, is_bad. Patterns are mined in the bad sequences and counted exactly in the
    good ones, those that no pattern reaches included.
    """
    if how.get("engine") == "parts":
        return _labelled_parts(log, labels, min_sup_bad, **{k: v for k, v in how.items() if k != "engine"})
    log = validate_events(log)
    labels = labels.select(F.col("sid").cast("string").alias("sid"), "is_bad")
    bad = log.join(labels.where("is_bad"), "sid", "left_semi")
    good = log.join(labels.where(~F.col("is_bad")), "sid", "left_semi")
    found = checkpoint(mine_sequences(bad, min_sup_bad, **how))
    db = layout.to_horizontal(good.withColumn("item", escaped(F.col("item"))))
    counts = counting.count_support(db, found.select("pattern"))
    out = found.join(counts.withColumnRenamed("support", "sup_good"), "pattern").withColumnRenamed("support", "sup_bad")
    return out.select("pattern", "k", "sup_bad", "sup_good").withColumn("confidence", failure_confidence()), good.select("sid").distinct().count()


def _labelled_parts(log: DataFrame, labels: DataFrame, min_sup_bad: float | int, **how) -> tuple[DataFrame, int]:
    """mine_labelled over parts: the log is read once, bad and good sequences are packed apart."""
    packed = parts.pack(log, labels)
    good = packed.where("not bad")
    found, names, sequences = parts.search(packed.where("bad"), min_sup_bad, **how)
    counts = parts.count_patterns(good, names, list(found), list(found)) if found else []
    spark = log.sparkSession
    out = parts.as_patterns(spark, found, names, sequences).select("pattern", "k", F.col("support").alias("sup_bad"))
    known = [(parts.spell(p, names), n) for p, n in zip(found, counts)]
    out = out.join(F.broadcast(spark.createDataFrame(known, "pattern string, sup_good long")), "pattern")
    return checkpoint(out.withColumn("confidence", failure_confidence())), good.agg(F.sum("n")).first()[0] or 0


def prune_normative(p: DataFrame, n_good: int, max_good: float = 0.25) -> DataFrame:
    """Drop patterns that more than max_good of the good sequences hold."""
    return p.where(F.col("sup_good") <= max_good * n_good)


def prune_redundant(p: DataFrame, against: DataFrame | None = None) -> DataFrame:
    """Drop patterns with a proper subsequence of equal support among the bad.

    against: the patterns tested against, by default p itself. Supports between two nested
    patterns are squeezed, so single deletions decide as long as those are there; others are
    reached level by level.
    """
    against = p if against is None else against
    return _drop(p, against, lambda best: F.col("sup_bad") == F.col(best), F.col("sup_bad"), F.min)


def prune_dominated(p: DataFrame, against: DataFrame | None = None) -> DataFrame:
    """Drop patterns with a proper subsequence of higher confidence."""
    against = p if against is None else against
    return _drop(p, against, lambda best: F.col("confidence") < F.col(best), F.col("confidence"), F.max)


def _drop(p: DataFrame, against: DataFrame, bad, value: Column, fold) -> DataFrame:
    """Carry the best value of all proper subsequences down, one deletion a round."""
    known = against.select(F.col("pattern").alias("less"), value.alias("value"))
    rows, best = p.select("pattern", F.explode(immediate(F.col("pattern"))).alias("less")), None
    while True:
        rows = checkpoint(rows.distinct())
        if rows.isEmpty():
            break
        part = rows.join(known, "less").groupBy("pattern").agg(fold("value").alias("value"))
        best = part if best is None else best.unionAll(part)
        rows = rows.select("pattern", F.explode(immediate(F.col("less"))).alias("less"))
    if best is None:
        return p
    best = best.groupBy("pattern").agg(fold("value").alias("best"))
    return p.join(best, "pattern", "left").where(F.col("best").isNull() | ~bad("best")).drop("best")


def select_predictive(p: DataFrame, n_good: int, max_good: float = 0.25, against: str = "surviving") -> tuple[DataFrame, DataFrame]:
    """Normative, redundant and dominated patterns dropped in turn; and the counts after each step."""
    one = checkpoint(prune_normative(p, n_good, max_good))
    two = checkpoint(prune_redundant(one, None if against == "surviving" else p))
    three = checkpoint(prune_dominated(two, None if against == "surviving" else p))
    steps = ((0, "mined", p), (1, "normative", one), (2, "redundant", two), (3, "dominated", three))
    counts = None
    for i, name, d in steps:
        row = d.agg(F.lit(i).alias("step"), F.lit(name).alias("name"), F.count("*").alias("patterns"))
        counts = row if counts is None else counts.unionAll(row)
    return three, counts
