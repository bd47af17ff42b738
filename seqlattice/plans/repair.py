"""Iterative repair: simulate, mine the failures, mend what the patterns point at, repeat."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import parse_key
from .interest import mine_labelled, select_predictive


@dataclass
class Round:
    success: float
    mended: frozenset[str]


def causes_by_mining(log: DataFrame, labels: DataFrame, min_sup: float = 0.1, **how) -> set[str]:
    """Items of the selected pattern that most failing sequences hold."""
    found, n_good = mine_labelled(log, labels, min_sup, max_k=3, **how)
    best, _ = select_predictive(found, n_good)
    top = best.orderBy(F.desc("confidence"), F.desc("sup_bad"), "pattern").limit(1).collect()
    return {x for r in top for e in parse_key(r["pattern"]) for x in e}


def causes_by_frequency(log: DataFrame, labels: DataFrame) -> set[str]:
    """The simple choice: the item that most failing sequences hold."""
    bad = log.join(labels.where("is_bad").select("sid"), "sid", "left_semi")
    top = bad.groupBy("item").agg(F.count_distinct("sid").alias("n")).orderBy(F.desc("n"), "item").limit(1).collect()
    return {r["item"] for r in top}


def repair_loop(simulator: Callable[[frozenset[str]], tuple[DataFrame, DataFrame]], fix: str = "mined", max_iter: int = 5, **how) -> list[Round]:
    """simulator(mended items) gives (log, labels); rounds go on while the success rate rises.

    how: options of the miner.
    """
    choose = {"mined": partial(causes_by_mining, **how), "frequent_event": causes_by_frequency}[fix]
    mended: frozenset[str] = frozenset()
    trace: list[Round] = []
    for _ in range(max_iter):
        log, labels = simulator(mended)
        rate = labels.agg(F.avg(F.when(F.col("is_bad"), 0.0).otherwise(1.0))).first()[0] or 0.0
        if trace and rate <= trace[-1].success:
            break
        trace.append(Round(rate, mended))
        if rate == 1.0:
            break
        mended = mended | frozenset(choose(log, labels))
    return trace
