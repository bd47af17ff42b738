"""Generated data: sequences grown from pools of potential patterns, and labelled plans."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Published settings (C, T, S, I, D); sizes of the pools and of the alphabet are defaults below.
NAMED = {
    "C10-T2.5-S4-I1.25-D100K": (10, 2.5, 4, 1.25, 100_000),
    "C10-T2.5-S4-I1.25-D200K": (10, 2.5, 4, 1.25, 200_000),
    "C10-T2.5-S4-I1.25-D500K": (10, 2.5, 4, 1.25, 500_000),
    "C10-T2.5-S4-I1.25-D1000K": (10, 2.5, 4, 1.25, 1_000_000),
    "C10-T5-S4-I1.25-D200K": (10, 5, 4, 1.25, 200_000),
    "C10-T5-S4-I2.5-D200K": (10, 5, 4, 2.5, 200_000),
    "C20-T2.5-S4-I1.25-D200K": (20, 2.5, 4, 1.25, 200_000),
    "C20-T2.5-S4-I2.5-D200K": (20, 2.5, 4, 2.5, 200_000),
    "C20-T2.5-S8-I1.25-D200K": (20, 2.5, 8, 1.25, 200_000),
}


def _pools(n_items: int, n_seq: int, n_event: int, S: float, I: float, seed: int):
    rng = np.random.default_rng(seed)
    events = [np.unique(rng.integers(0, n_items, max(1, rng.poisson(I)))) for _ in range(n_event)]
    sequences = [rng.integers(0, n_event, max(1, rng.poisson(S))) for _ in range(n_seq)]
    weights = rng.exponential(size=n_seq)
    return events, sequences, np.cumsum(weights / weights.sum()), np.clip(rng.normal(0.5, 0.1, n_seq), 0, 0.95)


def generate_sequences(spark: SparkSession, D: int, C: float, T: float, S: float, I: float, n_items: int = 10_000, n_seq_pool: int = 5_000, n_event_pool: int = 25_000, seed: int = 42) -> DataFrame:
    """EVENT_LOG of D sequences with about C events of T items each.

    Potential patterns have about S events of I items and exponential weights; a sequence is
    filled with drawn patterns, parts of which are left out, and with noise items. Each sid has
    a generator of its own, so partitions don't change the rows. Pools are of fixed size.
    """
    pools = spark.sparkContext.broadcast(_pools(n_items, n_seq_pool, n_event_pool, S, I, seed))

    def grow(batches):
        events, sequences, weights, corruption = pools.value
        for pdf in batches:
            rows = []
            for sid in pdf["id"].tolist():
                rng = np.random.default_rng((seed, sid))
                n = max(1, rng.poisson(C))
                sizes = np.maximum(1, rng.poisson(T, n))
                bags: list[set] = [set() for _ in range(n)]
                for _ in range(8 * n):
                    if sum(map(len, bags)) >= sizes.sum():
                        break
                    p = min(int(np.searchsorted(weights, rng.random())), len(sequences) - 1)
                    kept = [e for e in sequences[p] if rng.random() >= corruption[p]]
                    places = np.sort(rng.choice(n, min(n, len(kept)), replace=False))
                    for at, e in zip(places, kept):
                        if len(bags[at]) < 2 * sizes[at]:
                            bags[at].update(events[e].tolist())
                for i, bag in enumerate(bags):
                    if not bag:
                        bag.add(int(rng.integers(n_items)))
                    rows += [(str(sid), i + 1, f"i{x:05d}") for x in sorted(bag)]
            yield pd.DataFrame(rows, columns=["sid", "eid", "item"])

    return spark.range(D).mapInPandas(grow, "sid string, eid long, item string")


def generate_named(spark: SparkSession, name: str, scale: float = 1.0, seed: int = 42) -> DataFrame:
    C, T, S, I, D = NAMED[name]
    return generate_sequences(spark, max(1, int(D * scale)), C, T, S, I, seed=seed)


def generate_plans(spark: SparkSession, D: int, planted: list[list[str]], precision: float = 0.95, noise: float = 0.02, items: int = 20, events: int = 4, seed: int = 42, mended: frozenset[str] = frozenset()) -> tuple[DataFrame, DataFrame]:
    """(log, labels): plans of common items; a planted cause, a sequence of items, makes a plan fail.

    A fifth of the plans get a cause, which fails with the given precision; others fail with
    probability noise. Causes that hold a mended item are gone. Native expressions only.
    """
    u = lambda *c: F.pmod(F.xxhash64(F.lit(seed), F.col("sid"), *map(F.lit, c)), F.lit(1 << 30)) / float(1 << 30)
    causes = F.array(*[F.array(*map(F.lit, c)) for c in planted])
    base = spark.range(D).select(F.col("id").cast("string").alias("sid"))
    has = (u("has") < 0.2).alias("has")
    base = base.select("sid", has, F.get(causes, (u("which") * len(planted)).cast("int")).alias("cause"))
    live = F.col("has") & ~F.exists("cause", lambda x: x.isin(list(mended)) if mended else F.lit(False))
    base = base.withColumn("live", live).withColumn("is_bad", F.when(F.col("live"), u("fails") < precision).otherwise(u("noise") < noise))
    common = F.transform(F.sequence(F.lit(1), F.lit(events)), lambda i: F.struct(i.cast("long").alias("eid"), F.concat(F.lit("step"), (F.pmod(F.xxhash64(F.lit(seed), F.col("sid"), i), F.lit(items))).cast("string")).alias("item")))
    extra = F.when(F.col("live"), F.transform("cause", lambda x, i: F.struct((i + 1).cast("long").alias("eid"), x.alias("item")))).otherwise(F.array().cast("array<struct<eid:bigint,item:string>>"))
    log = base.select("sid", F.explode(F.concat(common, extra)).alias("x")).select("sid", "x.eid", "x.item")
    return log, base.select("sid", "is_bad")


def replicate(log: DataFrame, times: int) -> DataFrame:
    """The log with every sequence times over, under new sids: relative supports stay equal."""
    return log.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(times)))).withColumn("sid", F.concat_ws("#", "sid", "copy")).drop("copy")
