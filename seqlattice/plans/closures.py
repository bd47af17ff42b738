"""Sets derived from mined patterns: maximal ones, and checks that supports never rise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import checkpoint


def events_of(pattern: Column) -> Column:
    return F.transform(F.split(pattern, " -> "), lambda e: F.split(e, r"(?<!\\) "))


def immediate(pattern: Column) -> Column:
    """Keys of the distinct patterns with one item less; none for single items."""
    events = events_of(pattern)
    places = F.flatten(F.transform(events, lambda e, i: F.transform(F.sequence(F.lit(0), F.size(e) - 1), lambda j: F.struct(i.alias("i"), j.alias("j")))))

    def without(p: Column) -> Column:
        rest = F.transform(events, lambda e, i: F.when(i == p["i"], F.filter(e, lambda _, j: j != p["j"])).otherwise(e))
        return F.array_join(F.transform(F.filter(rest, lambda e: F.size(e) > 0), lambda e: F.array_join(e, " ")), " -> ")

    return F.array_distinct(F.filter(F.transform(places, without), lambda s: s != ""))


def maximal_only(patterns: DataFrame) -> DataFrame:
    """Patterns with no frequent supersequence; one item more decides, as all between are frequent."""
    below = patterns.select(F.explode(immediate(F.col("pattern"))).alias("pattern"))
    return patterns.join(below, "pattern", "left_anti")


def check_monotone(patterns: DataFrame) -> DataFrame:
    """Violations: a pattern with more support than one of its subsequences, or lacking one."""
    less = patterns.select(F.col("pattern").alias("longer"), F.col("support").alias("longer_support"), F.explode(immediate(F.col("pattern"))).alias("pattern"))
    both = less.join(patterns.select("pattern", "support"), "pattern", "left")
    return both.where(F.col("support").isNull() | (F.col("support") < F.col("longer_support")))


def downward_closure(patterns: DataFrame) -> DataFrame:
    """(pattern): the lattice that the patterns induce, all their subsequences and themselves.

    One round drops one item from every pattern of the last round, each kept once.
    """
    level = checkpoint(patterns.select("pattern").distinct())
    found = level
    while not level.isEmpty():
        level = checkpoint(level.select(F.explode(immediate(F.col("pattern"))).alias("pattern")).distinct())
        found = found.unionAll(level)
    return found.distinct()


def covers(patterns: DataFrame) -> DataFrame:
    """(lower, upper): pairs of the patterns where upper has one item more than its subsequence lower."""
    above = patterns.select(F.col("pattern").alias("upper"), F.explode(immediate(F.col("pattern"))).alias("lower"))
    return above.join(patterns.select(F.col("pattern").alias("lower")).distinct(), "lower", "left_semi").select("lower", "upper").distinct()
