"""The class miner end to end, and its variants."""

from __future__ import annotations

from dataclasses import dataclass, field
from time import perf_counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import checkpoint, decode, resolve_support, validate_events
from ..operators import layout, pairs as pair_ops
from . import classes, levels, local, parts


@dataclass
class MiningReport:
    """Cost measures of a run; seconds by phase, counts by pattern length."""

    sequences: int = 0
    min_sup: int = 0
    scans: int = 0
    seconds: dict[str, float] = field(default_factory=dict)
    frequent: dict[int, int] = field(default_factory=dict)
    candidates: dict[int, int] = field(default_factory=dict)
    list_rows: dict[int, int] = field(default_factory=dict)
    engine: str = ""


def mine_sequences(
    log: DataFrame,
    min_sup: float | int,
    *,
    pairs: str = "extent",
    store: str | None = None,
    engine: str = "relational",
    search: str = "bfs",
    prune: str = "none",
    pair_filter: bool = True,
    depth: int = 1,
    budget: int = 256 << 20,
    max_k: int | None = None,
    max_events: int | None = None,
    report: MiningReport | None = None,
) -> DataFrame:
    """PATTERNS: every sequence of item sets that at least min_sup input-sequences hold.

    log: sid, eid, item. pairs: 'extent', 'horizontal' or 'store' (with the path of a store built
    of the same log, so that items and pairs need no scan) for the frequent pairs. engine: 'relational', 'local', 'auto' or 'parts'; search 'dfs' means local.
    prune: 'none', 'class' or 'full'; 'full' and pair_filter=False are an error with the local
    engine. 'parts' searches breadth first with the pair filter and takes pairs from the lists' extent. Rows with a null are left out; ties on
    (sid, eid) are one event; an empty log gives no patterns.
    """
    if search == "dfs" or engine == "local":
        if prune == "full" or not pair_filter:
            raise ValueError("prune='full' and pair_filter=False are for the relational engine")
    elif engine == "auto" and (prune == "full" or not pair_filter):
        engine = "relational"
    report = report or MiningReport()
    began = perf_counter()
    if engine == "parts":
        if search != "bfs" or pairs != "extent" or not pair_filter:
            raise ValueError("engine 'parts' has search 'bfs', pairs 'extent' and the pair filter only")
        out = parts.as_patterns(log.sparkSession, *parts.search(parts.pack(log), min_sup, prune, max_k, report))
        report.seconds["total"] = perf_counter() - began
        return out if max_events is None else out.where(F.col("n_events") <= max_events)
    lists = checkpoint(layout.to_vertical(validate_events(log)))
    if pairs == "store":
        report.sequences = pair_ops.stored_sequences(lists.sparkSession, store)
    else:
        report.sequences = lists.select("sid").distinct().count()
    report.min_sup = threshold = resolve_support(min_sup, report.sequences)
    if pairs == "store":
        frequent = pair_ops.items_from_store(lists.sparkSession, store, threshold)
    else:
        frequent, report.scans = layout.frequent_items(lists, threshold), 1
    items = checkpoint(layout.dictionary(frequent))
    report.frequent[1] = items.count()
    coded = checkpoint(lists.join(F.broadcast(items.select("code", "item")), "item").select("code", "sid", "eids"))
    report.list_rows[1] = coded.count()
    report.seconds["items"] = perf_counter() - began

    if pairs == "store":
        known = pair_ops.from_store(coded.sparkSession, store, threshold)
        for side in ("first", "second"):
            known = known.join(F.broadcast(items.select(F.col("item").alias(side), F.col("code").alias(f"{side}_code"))), side)
        known = known.select(F.col("first_code").alias("first"), F.col("second_code").alias("second"), "relation", "support")
    elif pairs == "horizontal":
        known = pair_ops.by_horizontal(layout.recover_horizontal(coded.withColumnRenamed("code", "item")), threshold)
        report.scans += 1
    elif pairs == "extent":
        known = pair_ops.by_extent(coded, threshold, "code")
        report.scans += 1
    else:
        raise ValueError("pairs is 'extent', 'horizontal' or 'store'")
    known = checkpoint(known)
    report.seconds["pairs"] = perf_counter() - began - report.seconds["items"]

    singles = items.select(F.col("code").cast("string").alias("pid"), "support")
    if search == "dfs" or engine in ("local", "auto"):
        rows = {r["code"]: r["n"] for r in coded.groupBy("code").agg(F.sum(F.size("eids")).alias("n")).collect()}
        two = [tuple(r) for r in known.collect()]
        plans, settled = classes.decompose(two, rows, depth, budget)
        if engine == "auto" and search != "dfs":
            engine = classes.choose_engine(plans, rows, budget)
        else:
            engine = "local"
    report.engine = engine
    if engine == "local":
        spark = coded.sparkSession
        found = singles
        if max_k is None or max_k > 1:
            if plans:
                wanted = spark.createDataFrame([(p.prefix, i) for p in plans for i in sorted(p.items)], "prefix string, item int")
                longer = local.mine_classes(coded, wanted, [t[:3] for t in two], threshold, search, prune, max_k)
                found = found.unionAll(longer)
            if settled:
                found = found.unionAll(spark.createDataFrame(settled, "pid string, support long"))
        report.scans += 1
    elif engine == "relational":
        found = None
        for part in levels.search(coded, items, known if pair_filter else None, threshold, prune, max_k, report):
            found = part if found is None else found.unionAll(part)
        report.scans += 1
    else:
        raise ValueError("engine is 'relational', 'local', 'auto' or 'parts'")
    out = decode(found, items, report.sequences)
    report.seconds["total"] = perf_counter() - began
    return out if max_events is None else out.where(F.col("n_events") <= max_events)


def mine_naive(log: DataFrame, min_sup: float | int, max_k: int = 3) -> DataFrame:
    """The miner with full-width id-lists, one time per item; rows multiply with occurrences."""
    lists = checkpoint(layout.to_vertical(validate_events(log)))
    n = lists.select("sid").distinct().count()
    threshold = resolve_support(min_sup, n)
    items = checkpoint(layout.dictionary(layout.frequent_items(lists, threshold)))
    base = checkpoint(lists.join(F.broadcast(items), "item").select("code", "sid", F.explode("eids").alias("eid")))
    wide = base.select(F.col("code").cast("string").alias("pid"), F.col("code").alias("last"), "sid", F.array("eid").alias("eids"))
    found = items.select(F.col("code").cast("string").alias("pid"), "support")
    for _ in range(1, max_k):
        right = base.select(F.col("code").alias("item"), F.col("sid").alias("s"), "eid")
        last = F.element_at("eids", -1)
        both = wide.join(right, (F.col("sid") == F.col("s")) & ((last < F.col("eid")) | ((last == F.col("eid")) & (F.col("last") < F.col("item")))))
        pid = F.concat("pid", F.when(last == F.col("eid"), ",").otherwise(">"), F.col("item").cast("string"))
        longer = checkpoint(both.select(pid.alias("pid"), F.col("item").alias("last"), "sid", F.array_append("eids", F.col("eid")).alias("eids")))
        level = checkpoint(longer.groupBy("pid").agg(F.count_distinct("sid").alias("support")).where(F.col("support") >= threshold))
        if level.isEmpty():
            break
        found = found.unionAll(level)
        wide = longer.join(level.select("pid"), "pid", "left_semi")
    return decode(found, items, n)


def mine_sql(spark, log_view: str, min_sup: int, max_k: int) -> DataFrame:
    """The miner in SQL over a view of (sid, eid, item): one statement per level."""
    checkpoint(spark.sql(f"SELECT DISTINCT CAST(sid AS STRING) AS sid, eid, CAST(item AS STRING) AS item FROM {log_view} WHERE sid IS NOT NULL AND eid IS NOT NULL AND item IS NOT NULL")).createOrReplaceTempView("mine_log")
    first = spark.sql(f"SELECT replace(replace(replace(item, '\\\\', '\\\\\\\\'), ' ', '\\\\ '), '>', '\\\\>') AS pattern, item AS last, 1 AS n_events, sid, eid FROM mine_log JOIN (SELECT item FROM mine_log GROUP BY item HAVING count(DISTINCT sid) >= {min_sup}) USING (item)")
    first = checkpoint(first)
    first.createOrReplaceTempView("mine_items")
    first.createOrReplaceTempView("mine_level")
    found = spark.sql("SELECT pattern, 1 AS k, n_events, count(DISTINCT sid) AS support FROM mine_level GROUP BY pattern, n_events")
    for k in range(2, max_k + 1):
        step = spark.sql("""
            SELECT DISTINCT CASE WHEN i.eid = l.eid THEN concat(l.pattern, ' ', i.pattern) ELSE concat(l.pattern, ' -> ', i.pattern) END AS pattern,
                   i.last, CASE WHEN i.eid = l.eid THEN l.n_events ELSE l.n_events + 1 END AS n_events, l.sid, i.eid
            FROM (SELECT pattern, last, n_events, sid, eid, min(eid) OVER (PARTITION BY pattern, sid) AS low FROM mine_level) AS l
            JOIN mine_items AS i ON i.sid = l.sid AND ((i.eid = l.eid AND i.last > l.last) OR (i.eid > l.eid AND l.eid = l.low))""")
        step = checkpoint(step)
        step.createOrReplaceTempView("mine_step")
        level = checkpoint(spark.sql(f"SELECT pattern, {k} AS k, n_events, count(DISTINCT sid) AS support FROM mine_step GROUP BY pattern, n_events HAVING count(DISTINCT sid) >= {min_sup}"))
        if level.isEmpty():
            break
        found = found.unionAll(level)
        step.join(level.select("pattern"), "pattern", "left_semi").createOrReplaceTempView("mine_level")
    return found
