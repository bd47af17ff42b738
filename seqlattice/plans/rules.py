"""Sequence rules: a pattern follows from one of its proper subsequences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import checkpoint
from .closures import events_of, immediate


def sequence_rules(patterns: DataFrame, min_conf: float, lhs: str = "any") -> DataFrame:
    """RULES (lhs, rhs, lhs_support, rhs_support, confidence) of at least min_conf.

    lhs: 'any' proper subsequence, or 'prefix' only.
    """
    p = patterns.select("pattern", "support")
    if lhs == "prefix":
        events = events_of(F.col("pattern"))

        def cut(i, j):
            head = F.transform(F.slice(events, 1, i), lambda e: F.array_join(e, " "))
            last = F.array_join(F.slice(F.get(events, i), 1, j), " ")
            return F.array_join(F.array_append(head, last), " -> ")

        cuts = F.flatten(F.transform(events, lambda e, i: F.transform(F.sequence(F.lit(1), F.size(e)), lambda j: cut(i, j))))
        both = p.select(F.col("pattern").alias("rhs"), F.col("support").alias("rhs_support"), F.explode(cuts).alias("lhs"))
    elif lhs == "any":
        rows = p.select(F.col("pattern").alias("rhs"), F.col("support").alias("rhs_support"), F.explode(immediate(F.col("pattern"))).alias("lhs"))
        done = rows
        while True:
            rows = checkpoint(rows.select("rhs", "rhs_support", F.explode(immediate(F.col("lhs"))).alias("lhs")).distinct())
            if rows.isEmpty():
                break
            done = done.unionAll(rows)
        both = done
    else:
        raise ValueError("lhs is 'any' or 'prefix'")
    both = both.where("lhs <> rhs").join(p.select(F.col("pattern").alias("lhs"), F.col("support").alias("lhs_support")), "lhs")
    return both.select("lhs", "rhs", "lhs_support", "rhs_support", (F.col("rhs_support") / F.col("lhs_support")).alias("confidence")).where(F.col("confidence") >= min_conf)
