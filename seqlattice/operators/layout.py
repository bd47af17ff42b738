"""Vertical and horizontal layouts, frequent single items, and what a data set looks like."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def to_vertical(log: DataFrame) -> DataFrame:
    """(item, sid, eids): one packed list per item and sequence."""
    return log.groupBy("item", "sid").agg(F.array_sort(F.collect_set("eid")).alias("eids"))


def to_horizontal(log: DataFrame) -> DataFrame:
    """(sid, events): events sorted by time, items sorted and distinct."""
    events = log.groupBy("sid", "eid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    return events.groupBy("sid").agg(F.array_sort(F.collect_list(F.struct("eid", "items"))).alias("events"))


def recover_horizontal(idlists: DataFrame) -> DataFrame:
    """(sid, pairs): the sorted (item, eid) pairs of each sequence, from the vertical lists."""
    rows = idlists.select("sid", "item", F.explode("eids").alias("eid"))
    return rows.groupBy("sid").agg(F.array_sort(F.collect_list(F.struct("item", "eid"))).alias("pairs"))


def frequent_items(idlists: DataFrame, min_sup: int) -> DataFrame:
    """(item, support): an item's lists count its sequences."""
    return idlists.groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= min_sup)


def dictionary(frequent: DataFrame) -> DataFrame:
    """(code, item, support) in item order; made of the few frequent items only."""
    return frequent.select((F.row_number().over(Window.orderBy("item")) - 1).alias("code"), "item", "support")


def describe_sequences(log: DataFrame) -> DataFrame:
    """One row: sequences D, events, distinct items, mean events C and mean items T."""
    events = log.groupBy("sid", "eid").agg(F.count_distinct("item").alias("n"))
    sequences = events.groupBy("sid").agg(F.count("*").alias("events"), F.sum("n").alias("items"))
    shape = sequences.agg(F.count("*").alias("sequences"), F.sum("events").alias("events"), F.sum("items").alias("occurrences"))
    alphabet = log.agg(F.count_distinct("item").alias("alphabet"))
    return shape.join(alphabet).select("sequences", "events", "occurrences", "alphabet", F.round(F.col("events") / F.col("sequences"), 6).alias("mean_events"), F.round(F.col("occurrences") / F.col("events"), 6).alias("mean_items"))


def length_bound(log: DataFrame) -> DataFrame:
    """One row: the longest pattern possible, most events times most items of an event."""
    events = log.groupBy("sid", "eid").agg(F.count_distinct("item").alias("n"))
    return events.groupBy("sid").agg(F.count("*").alias("events"), F.max("n").alias("most")).agg((F.max("events") * F.max("most")).alias("length_bound"))
