"""Level-wise search over prefix classes, relational: one join of id-lists per level.

Lists carry (class, kind, item, sid, eids); class is the pattern without its last item and kind
tells whether that item extends the last event (E) or opens a new one (S). One equi-join of a
level with itself on (class, sid) yields all outcomes of all atom pairs. Outcomes are limited
beforehand to candidates found among patterns, not rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.joins import fused_outcomes
from ..model import checkpoint

#: Candidates up to this many are sent to all tasks; more are joined by shuffle.
BROADCAST_CANDIDATES = 200_000


def pid_of(cls: Column, kind: Column, item: Column) -> Column:
    return F.when(cls == "", item.cast("string")).otherwise(F.concat(cls, F.when(kind == "E", ",").otherwise(">"), item.cast("string")))


def deletions(pid: Column) -> Column:
    """Distinct patterns with one item less."""
    events = F.split(pid, ">")
    sizes = F.transform(events, lambda e: F.size(F.split(e, ",")))
    places = F.flatten(F.transform(sizes, lambda n, i: F.transform(F.sequence(F.lit(0), n - 1), lambda j: F.struct(i.alias("i"), j.alias("j")))))

    def without(p: Column) -> Column:
        rest = F.transform(events, lambda e, i: F.when(i == p["i"], F.array_join(F.filter(F.split(e, ","), lambda _, j: j != p["j"]), ",")).otherwise(e))
        return F.array_join(F.filter(rest, lambda e: e != ""), ">")

    return F.array_distinct(F.transform(places, without))


def candidates(level: DataFrame, pairs: DataFrame | None, prune: str) -> DataFrame:
    """(class, left_item, left_kind, right_item, right_kind, kind, pid) of outcomes worth a join.

    level: frequent patterns (class, kind, item). pairs: frequent pairs of codes; an outcome
    whose last two items are no frequent pair of its kind is left out. prune: 'class' asks for
    all immediate subsequences with the same first item, 'full' for all of them.
    """
    l = level.select("class", F.col("kind").alias("left_kind"), F.col("item").alias("left_item"))
    r = level.select("class", F.col("kind").alias("right_kind"), F.col("item").alias("right_item"))
    both = l.join(r, "class")
    event = F.when((F.col("left_kind") == F.col("right_kind")) & (F.col("left_item") < F.col("right_item")), "E")
    sequence = F.when(F.col("right_kind") == "S", "S")
    both = both.select("*", F.explode(F.array_compact(F.array(event, sequence))).alias("new_kind"))
    if pairs is not None:
        known = pairs.select(F.col("first").alias("left_item"), F.col("second").alias("right_item"), F.when(F.col("relation") == "SEQ", "S").otherwise("E").alias("new_kind"))
        both = both.join(known, ["left_item", "right_item", "new_kind"], "left_semi")
    left = pid_of(F.col("class"), F.col("left_kind"), F.col("left_item"))
    both = both.withColumn("new_class", left).withColumn("pid", pid_of(left, F.col("new_kind"), F.col("right_item")))
    if prune == "none":
        return both
    if prune not in ("class", "full"):
        raise ValueError("prune is 'none', 'class' or 'full'")
    done = level.select(pid_of(F.col("class"), F.col("kind"), F.col("item")).alias("less"))
    less = both.select("pid", F.explode(deletions(F.col("pid"))).alias("less"))
    if prune == "class":
        first = lambda c: F.regexp_extract(c, r"^(\d+)", 1)
        less = less.where(first("pid") == first("less"))
    bad = less.join(done, "less", "left_anti").select("pid")
    return both.join(bad, "pid", "left_anti")


def step(lists: DataFrame, wanted: DataFrame, n_wanted: int) -> DataFrame:
    """Lists of the next level's candidates."""
    l = lists.select("class", "sid", F.col("kind").alias("left_kind"), F.col("item").alias("left_item"), F.col("eids").alias("l"))
    r = lists.select("class", "sid", F.col("kind").alias("right_kind"), F.col("item").alias("right_item"), F.col("eids").alias("r"))
    keys = ["class", "left_kind", "left_item", "right_kind", "right_item"]
    asked = wanted.groupBy(*keys).agg(F.first("new_class").alias("new_class"), F.bool_or(F.col("new_kind") == "E").alias("event_ok"), F.bool_or(F.col("new_kind") == "S").alias("sequence_ok"))
    # candidates go to the left rows first, so only pairs of lists that are worth a join meet
    asked = l.join(F.broadcast(asked) if n_wanted <= BROADCAST_CANDIDATES else asked, ["class", "left_kind", "left_item"])
    both = asked.join(r, ["class", "right_kind", "right_item", "sid"])
    outcome = F.explode(fused_outcomes(F.col("l"), F.col("r"), F.col("event_ok"), F.col("sequence_ok"))).alias("x")
    return both.select(F.col("new_class").alias("class"), F.col("right_item").alias("item"), "sid", outcome).select("class", F.col("x.kind").alias("kind"), "item", "sid", F.col("x.eids").alias("eids"))


def search(lists: DataFrame, frequent: DataFrame, pairs: DataFrame | None, min_sup: int, prune: str = "none", max_k: int | None = None, report=None) -> list[DataFrame]:
    """[(pid, support)] of each level from 1 on; lists and frequent hold single items' codes."""
    lists = lists.select(F.lit("").alias("class"), F.lit("S").alias("kind"), F.col("code").alias("item"), "sid", "eids")
    level = frequent.select(F.lit("").alias("class"), F.lit("S").alias("kind"), F.col("code").alias("item"), "support")
    found, k = [level], 1
    while max_k is None or k < max_k:
        wanted = checkpoint(candidates(level, pairs, prune if k > 1 else "none"))
        n = wanted.count()
        if report is not None:
            report.candidates[k + 1] = n
        if not n:
            break
        longer = checkpoint(step(lists, wanted, n))
        level = checkpoint(longer.groupBy("class", "kind", "item").agg(F.count("*").alias("support")).where(F.col("support") >= min_sup))
        survivors = level.count()
        if report is not None:
            report.list_rows[k + 1] = longer.count()
            report.frequent[k + 1] = survivors
        if not survivors:
            break
        found.append(level)
        keys = level.select("class", "kind", "item")
        lists = longer.join(F.broadcast(keys) if survivors <= BROADCAST_CANDIDATES else keys, ["class", "kind", "item"], "left_semi")
        k += 1
    return [f.select(pid_of(F.col("class"), F.col("kind"), F.col("item")).alias("pid"), "support") for f in found]
