"""Column expressions of id-list joins and of containment; all of them stay in the JVM.

An id-list row holds one sequence's sorted, distinct times of the pattern's last item.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..lattice import generators
from ..model import Pattern


def equality_eids(left: Column, right: Column) -> Column:
    """Times that both lists hold: the right item joins the left pattern's last event."""
    return F.array_sort(F.array_intersect(left, right))


def temporal_eids(left: Column, right: Column) -> Column:
    """Right times after the earliest left one; only that one matters."""
    return F.filter(right, lambda e: e > F.get(left, 0))


def bounded_eids(left: Column, right: Column, low: int, high: int) -> Column:
    """Right times that follow some left time by at least low and at most high."""
    return F.filter(right, lambda e: F.exists(left, lambda a: (e - a).between(low, high)))


def fused_outcomes(left: Column, right: Column, event_ok: Column, sequence_ok: Column) -> Column:
    """Both extensions of one pair of lists, as (kind, eids), empty ones left out."""
    none = F.lit(None).cast("array<long>")
    both = F.array(
        F.struct(F.lit("E").alias("kind"), F.when(event_ok, equality_eids(left, right)).otherwise(none).alias("eids")),
        F.struct(F.lit("S").alias("kind"), F.when(sequence_ok, temporal_eids(left, right)).otherwise(none).alias("eids")),
    )
    return F.filter(both, lambda x: F.coalesce(F.size(x["eids"]), F.lit(0)) > 0)


def contains_pattern(events: Column, pattern: Column) -> Column:
    """Does events (sorted array of struct(eid, items)) hold the pattern (array of item arrays)?

    Greedy earliest match; null stands for a match that has failed.
    """

    def step(at: Column, wanted: Column) -> Column:
        fits = F.filter(events, lambda e: (e["eid"] > at) & (F.size(F.array_except(wanted, e["items"])) == 0))
        return F.when(at.isNotNull(), F.array_min(F.transform(fits, lambda e: e["eid"])))

    return F.aggregate(pattern, F.lit(-(1 << 62)).cast("long"), step).isNotNull()


# ---------------------------------------------------------------- joins of whole lists
def _join(left: DataFrame, right: DataFrame, eids: Column) -> DataFrame:
    out = left.select("sid", F.col("eids").alias("l")).join(right.select("sid", F.col("eids").alias("r")), "sid").select("sid", eids.alias("eids"))
    return out.where(F.size("eids") > 0)


def equality_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """(sid, eids) of the event extension of two id-lists (sid, eids)."""
    return _join(left, right, equality_eids(F.col("l"), F.col("r")))


def temporal_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """(sid, eids) of the sequence extension."""
    return _join(left, right, temporal_eids(F.col("l"), F.col("r")))


def gap_join(left: DataFrame, right: DataFrame, low: int, high: int) -> DataFrame:
    """Sequence extension whose gap is bounded."""
    return _join(left, right, bounded_eids(F.col("l"), F.col("r"), low, high))


def fused_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """(outcome, sid, eids) of P x and P y, both sequence atoms: 'XY', 'X->Y' and 'Y->X' in one join."""
    both = left.select("sid", F.col("eids").alias("l")).join(right.select("sid", F.col("eids").alias("r")), "sid")
    l, r = F.col("l"), F.col("r")
    three = F.array(*[F.struct(F.lit(name).alias("outcome"), e.alias("eids")) for name, e in (("XY", equality_eids(l, r)), ("X->Y", temporal_eids(l, r)), ("Y->X", temporal_eids(r, l)))])
    return both.select("sid", F.explode(F.filter(three, lambda x: F.size(x["eids"]) > 0)).alias("x")).select("x.outcome", "sid", "x.eids")


def naive_temporal_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """Full-width lists: every pair of times, (sid, eids per item); rows multiply with occurrences."""
    both = left.select("sid", F.col("eids").alias("l")).join(right.select(F.col("sid").alias("s"), F.col("eid").alias("r")), (F.col("sid") == F.col("s")) & (F.element_at("l", -1) < F.col("r")))
    return both.select("sid", F.array_append("l", F.col("r")).alias("eids"))


def naive_event_join(left: DataFrame, right: DataFrame) -> DataFrame:
    both = left.select("sid", F.col("eids").alias("l")).join(right.select(F.col("sid").alias("s"), F.col("eid").alias("r")), (F.col("sid") == F.col("s")) & (F.element_at("l", -1) == F.col("r")))
    return both.select("sid", F.array_append("l", F.col("r")).alias("eids"))


def idlist_of(pattern: Pattern, lists: dict[str, DataFrame]) -> DataFrame:
    """(sid, eids) of a pattern from its items' lists alone, joined from left to right.

    lists: item -> (sid, eids). An item is first placed after the events before it, then met with
    the other items of its own event.
    """
    found = None
    for event in pattern:
        before = found
        for i, item in enumerate(event):
            own = lists[item].select("sid", "eids")
            found = own if before is None and i == 0 else equality_join(found, own) if i else temporal_join(before, own)
    return found


def idlist_from_generators(pattern: Pattern, lists: dict[str, DataFrame], known: dict | None = None) -> DataFrame:
    """(sid, eids) of a pattern from those of its two generators; shared ones are built once.

    The generators lack the last and the last but one item; their lists hold the times of the
    two last items, so one equality or temporal join is all that is left.
    """
    known = {} if known is None else known
    if pattern not in known:
        if sum(map(len, pattern)) == 1:
            known[pattern] = lists[pattern[0][0]].select("sid", "eids")
        else:
            left, right = (idlist_from_generators(g, lists, known) for g in generators(pattern))
            known[pattern] = equality_join(left, right) if len(pattern[-1]) > 1 else temporal_join(left, right)
    return known[pattern]
