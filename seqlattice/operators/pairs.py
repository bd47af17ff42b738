"""Frequent pairs: x -> y in either order, x -> x, and x with y in one event."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: first, second: items or codes; relation SEQ or SET; support: sequences.
SCHEMA = "first, second, relation, support"


def _counted(rows: DataFrame, min_sup: int) -> DataFrame:
    return rows.groupBy("first", "second", "relation").agg(F.count("*").alias("support")).where(F.col("support") >= min_sup)


def by_extent(idlists: DataFrame, min_sup: int, item: str = "item") -> DataFrame:
    """From each list's first and last time: x -> y holds iff x begins before y ends."""
    a = idlists.select("sid", F.col(item).alias("first"), F.col("eids").alias("l"))
    b = idlists.select("sid", F.col(item).alias("second"), F.col("eids").alias("r"))
    both = a.join(b, "sid")
    seq = F.get("l", 0) < F.element_at("r", -1)
    together = (F.col("first") < F.col("second")) & F.arrays_overlap("l", "r")
    counts = both.groupBy("first", "second").agg(F.count_if(seq).alias("SEQ"), F.count_if(together).alias("SET"))
    return counts.unpivot(["first", "second"], ["SEQ", "SET"], "relation", "support").where(F.col("support") >= F.lit(max(1, min_sup)))


def by_horizontal(horizontal: DataFrame, min_sup: int) -> DataFrame:
    """From the recovered rows: list the distinct pairs of each sequence and add them up."""
    x, y = F.col("x"), F.col("y")
    one = horizontal.select("sid", F.explode("pairs").alias("x"), "pairs")
    two = one.select("sid", "x", F.explode("pairs").alias("y"))
    relation = F.when(x["eid"] < y["eid"], "SEQ").when((x["eid"] == y["eid"]) & (x["item"] < y["item"]), "SET")
    rows = two.select("sid", x["item"].alias("first"), y["item"].alias("second"), relation.alias("relation")).where("relation is not null").distinct()
    return _counted(rows, min_sup)


def by_pairwise_lists(idlists: DataFrame, items: list[str], min_sup: int) -> DataFrame:
    """The naive way: one join for every two items' lists; for small alphabets only."""
    if not items:
        return by_extent(idlists.limit(0), min_sup)
    if len(items) > 30:
        raise ValueError("pairwise list joins are for at most 30 items")
    lists = {i: idlists.where(F.col("item") == i).select("sid", "eids") for i in items}
    out = None
    for a in items:
        for b in items:
            both = lists[a].select("sid", F.col("eids").alias("l")).join(lists[b].select("sid", F.col("eids").alias("r")), "sid")
            kinds = F.array(F.when(F.get("l", 0) < F.element_at("r", -1), "SEQ"), F.when(F.arrays_overlap("l", "r") & F.lit(a < b), "SET"))
            part = both.select(F.lit(a).alias("first"), F.lit(b).alias("second"), F.explode(F.array_compact(kinds)).alias("relation"))
            out = part if out is None else out.unionAll(part)
    return _counted(out, min_sup)


def build_store(idlists: DataFrame, lower_bound: int, path: str) -> None:
    """Write the items and pairs of at least lower_bound sequences once, for later runs.

    Relation ONE holds items; one row of relation META counts all sequences and keeps the bound.
    """
    name = F.col("item")
    ones = idlists.groupBy(name).agg(F.count("*").alias("support")).where(F.col("support") >= lower_bound)
    meta = idlists.agg(F.lit(None).cast("string").alias("first"), F.lit(None).cast("string").alias("second"), F.lit("META").alias("relation"), F.count_distinct("sid").alias("support"))
    rows = by_extent(idlists, lower_bound).unionByName(ones.select(name.alias("first"), name.alias("second"), F.lit("ONE").alias("relation"), "support")).unionByName(meta)
    rows.withColumn("lower_bound", F.lit(lower_bound)).write.mode("overwrite").partitionBy("relation").parquet(path)


def _read_store(spark, path: str, item_type: str = "string") -> DataFrame:
    return spark.read.schema(f"first {item_type}, second {item_type}, support long, lower_bound int, relation string").parquet(path)


def stored_sequences(spark, path: str) -> int:
    """Number of sequences of the log that the store was built of."""
    return _read_store(spark, path).where("relation = 'META'").first()["support"]


def items_from_store(spark, path: str, min_sup: int) -> DataFrame:
    """(item, support) of stored items of at least min_sup sequences."""
    _check_bound(_read_store(spark, path), min_sup)
    return _read_store(spark, path).where((F.col("relation") == "ONE") & (F.col("support") >= min_sup)).select(F.col("first").alias("item"), "support")


def _check_bound(store: DataFrame, min_sup: int) -> None:
    bound = store.where("relation = 'META'").first()["lower_bound"]
    if min_sup < bound:
        raise ValueError(f"the store holds pairs of at least {bound} sequences, {min_sup} were asked for")


def from_store(spark, path: str, min_sup: int, item_type: str = "string") -> DataFrame:
    """Stored pairs of at least min_sup; a run below the store's bound is refused."""
    store = _read_store(spark, path, item_type)
    _check_bound(store, min_sup)
    return store.where(F.col("relation").isin("SEQ", "SET") & (F.col("support") >= min_sup)).select("first", "second", "relation", "support")
