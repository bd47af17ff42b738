"""Exact counts of given patterns, one per sequence that holds them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.joins import contains_pattern
from ..model import checkpoint


def split_key(c):
    """A canonical key as an array of arrays of escaped items."""
    return F.transform(F.split(c, " -> "), lambda e: F.split(e, r"(?<!\\) "))


#: Patterns that are sent to all sequences, at most; more meet them by shuffle.
BROADCAST_PATTERNS = 200_000
_SALTS = 16


def meet(horizontal: DataFrame, patterns: DataFrame) -> DataFrame:
    """(sid, events, pattern, wanted): each pattern with the sequences that hold all its items.

    They are found by its rarest item. Patterns are counted and broadcast up to BROADCAST_PATTERNS, so sequences stay where they are;
    beyond that both sides are dealt by item and salt, which parts even the most common item.
    """
    wanted = patterns.select("pattern").distinct().select("pattern", split_key("pattern").alias("wanted"))
    items = F.array_distinct(F.flatten(F.transform("events", lambda e: e["items"])))
    counts = horizontal.select(F.explode(items).alias("anchor")).groupBy("anchor").agg(F.count("*").alias("n"))
    asked = wanted.select("pattern", "wanted", F.explode(F.array_distinct(F.flatten("wanted"))).alias("anchor")).join(counts, "anchor", "left")
    rarest = F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "anchor", "wanted"))
    anchored = checkpoint(asked.groupBy("pattern").agg(rarest.alias("x")).select("pattern", "x.anchor", "x.wanted"))
    held = horizontal.select("sid", "events", items.alias("have")).select("sid", "events", "have", F.explode("have").alias("anchor"))
    has_all = F.forall(F.flatten("wanted"), lambda x: F.array_contains("have", x))
    if anchored.count() <= BROADCAST_PATTERNS:
        return held.join(F.broadcast(anchored), "anchor").where(has_all).drop("anchor", "have")
    held = held.withColumn("salt", F.pmod(F.xxhash64("sid"), F.lit(_SALTS)))
    copies = anchored.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(_SALTS - 1)).cast("array<long>")))
    return held.join(copies, ["anchor", "salt"]).where(has_all).drop("anchor", "salt", "have")


def count_support(horizontal: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern, support) for every pattern key, zero included; horizontal holds escaped items."""
    hits = meet(horizontal, patterns).where(contains_pattern(F.col("events"), F.col("wanted")))
    counts = hits.groupBy("pattern").agg(F.count("*").alias("support"))
    wanted = patterns.select("pattern").distinct()
    return wanted.join(counts, "pattern", "left").select("pattern", F.coalesce("support", F.lit(0)).cast("long").alias("support"))
