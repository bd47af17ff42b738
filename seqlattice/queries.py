"""One query for each method, variant, baseline, measure and operator, and its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import oracle
from . import workloads as w
from .functions import joins
from .experiments import EXPERIMENTS, stream_alarms
from .model import checkpoint, checkpoint_home, escaped, validate_events, wall_micros
from .operators import layout
from .operators import pairs as pair_ops
from .operators import counting
from .plans import baselines, closures, interest, rules
from .plans.miner import mine_naive, mine_sequences, mine_sql
from .streaming import monitor

OUT = ["pattern", "k", "n_events", "support"]


def _store(spark, log: DataFrame, bound: int) -> str:
    import uuid

    path = f"{checkpoint_home(spark)}/pairs-{uuid.uuid4().hex}"
    pair_ops.build_store(layout.to_vertical(validate_events(log)), bound, path)
    return path


#: name: (workload, its log, min_sup, max_k, options of the miner)
MINING = {
    "mine_example": ("windows_15", lambda s, d: w.windows(s, d, 15), 0.5, 6, {"engine": "parts"}),
    "mine_bfs_relational": ("purchases", w.purchases, 0.05, 3, {}),
    "mine_bfs_horizontal": ("purchases", w.purchases, 0.05, 3, {"pairs": "horizontal"}),
    "mine_bfs_local": ("purchases", w.purchases, 0.05, 3, {"engine": "local"}),
    "mine_dfs_local": ("purchases", w.purchases, 0.05, 3, {"search": "dfs"}),
    "mine_auto": ("purchases", w.purchases, 0.05, 3, {"engine": "auto"}),
    "mine_deep_decomposition": ("purchases", w.purchases, 0.05, 3, {"search": "dfs", "depth": 2}),
    "mine_unfiltered": ("user_weeks", w.user_weeks, 0.25, 3, {"pair_filter": False}),
    "mine_prune_class": ("user_weeks", w.user_weeks, 0.1, 5, {"prune": "class"}),
    "mine_prune_full": ("user_weeks", w.user_weeks, 0.1, 5, {"prune": "full"}),
    "mine_prune_class_local": ("user_weeks", w.user_weeks, 0.1, 5, {"search": "dfs", "prune": "class"}),
    "mine_low_support": ("purchases", w.purchases, 0.02, 3, {"engine": "parts"}),
    "mine_small_alphabet": ("purchases_type", lambda s, d: w.purchases(s, d, "p_type"), 0.9, 4, {}),
    "mine_large_alphabet": ("purchases_part", lambda s, d: w.purchases(s, d, "l_partkey"), 30, 3, {"engine": "parts"}),
    "mine_segment": ("purchases_building", lambda s, d: w.purchases(s, d, "p_type", "BUILDING"), 0.8, 3, {}),
    "mine_hours": ("user_hours", w.user_hours, 0.8, 3, {}),
    "mine_weeks": ("user_weeks", w.user_weeks, 0.25, 6, {}),
    "mine_days": ("user_days", w.user_days, 0.02, 4, {}),
    "mine_windows": ("windows_10", lambda s, d: w.windows(s, d, 10), 0.3, 4, {}),
    "mine_plans": ("order_plans", w.order_plans, 0.3, 3, {"engine": "parts"}),
    "mine_plans_bad": ("plans_bad", lambda s, d: w.order_plans(s, d, bad=True), 0.3, 3, {"engine": "parts"}),
    "mine_documents": ("document_lines", w.document_lines, 0.4, 3, {}),
    "mine_documents_good": ("documents_good", lambda s, d: w.documents_of(s, d, False), 0.6, 3, {}),
    "mine_conversations": ("conversations", w.conversations, 0.5, 2, {}),
    "mine_page_tags": ("page_tags", w.page_tags, 0.99, 2, {}),
    "mine_embeddings": ("embedding_bins", w.embedding_bins, 0.9, 2, {}),
}


def _mining(spec):
    _, log, min_sup, max_k, how = spec
    return lambda s, d: mine_sequences(log(s, d), min_sup, max_k=max_k, **how).select(OUT)


def _weeks(s, d, min_sup=0.1, max_k=4):
    return checkpoint(mine_sequences(w.user_weeks(s, d), min_sup, max_k=max_k))


def _labelled(s, d):
    return interest.mine_labelled(w.order_plans(s, d, listed=True), w.plan_labels(s, d), 0.3, max_k=3, engine="parts")


def _shown(p):
    return p.select("pattern", "k", "sup_bad", "sup_good", F.round("confidence", 6).alias("confidence"))


def _selection(step):
    def run(s, d):
        found, n = _labelled(s, d)
        one = interest.prune_normative(found, n)
        two = one if step < 2 else interest.prune_redundant(checkpoint(one))
        three = two if step < 3 else interest.prune_dominated(checkpoint(two))
        return _shown(three)

    return run


def _labelled_documents(s, d):
    return interest.mine_labelled(w.document_lines(s, d), w.document_labels(s, d), 0.15, max_k=2)


def _selected_documents(s, d):
    found, n = _labelled_documents(s, d)
    return _shown(interest.select_predictive(found, n)[0])


def _document_counts(s, d):
    found, n = _labelled_documents(s, d)
    return interest.select_predictive(found, n)[1]


def _counts(s, d):
    found, n = _labelled(s, d)
    return interest.select_predictive(found, n)[1]


def _lists(s, d):
    return layout.to_vertical(validate_events(w.user_weeks(s, d)))


def _one(s, d, item):
    return _lists(s, d).where(F.col("item") == item).select("sid", "eids")


def _spread(df, *keys):
    return df.select(*keys, "sid", F.explode("eids").alias("eid"))


def _ev(s, d, name="events"):
    return s.read.parquet(f"{d}/{name}.parquet")


def _stored(s, d):
    return pair_ops.from_store(s, _store(s, w.user_weeks(s, d), 100), 150)


def _by_store(s, d):
    log = w.purchases(s, d)
    return mine_sequences(log, 0.05, max_k=3, pairs="store", store=_store(s, log, 2)).select(OUT)


def _sql_route(s, d):
    w.user_weeks(s, d).createOrReplaceTempView("weeks_log")
    return mine_sql(s, "weeks_log", 150, 3).select("pattern", F.col("k").cast("int").alias("k"), F.col("n_events").cast("int").alias("n_events"), "support")


ALARMS_SQL = f"""WITH l AS ({oracle.clean(w.SQL["user_days"])}), f AS (SELECT sid, item, min(eid) AS a FROM l GROUP BY ALL),
g AS (SELECT f.sid, f.item AS x, l.item AS y, min(l.eid) AS b FROM f JOIN l ON f.sid = l.sid AND l.eid > f.a GROUP BY ALL),
alarms AS (SELECT sid, x || ' -> ' || y AS pattern, b AS eid FROM g WHERE (x, y) IN (('click', 'purchase'), ('error', 'error'))
UNION ALL SELECT g.sid, 'view -> click -> view', min(l.eid) FROM g JOIN l ON g.sid = l.sid AND l.eid > g.b WHERE x = 'view' AND y = 'click' AND l.item = 'view' GROUP BY g.sid)"""
QUALITY_SQL = ALARMS_SQL + """, t AS (SELECT sid, bool_or(item = 'error') AS is_bad, sid IN (SELECT sid FROM alarms) AS alarm FROM l GROUP BY sid),
c AS (SELECT count_if(alarm) AS alarmed, count_if(is_bad) AS failing, count_if(alarm AND is_bad) AS hits FROM t)
SELECT CAST(alarmed AS BIGINT) AS alarmed, CAST(failing AS BIGINT) AS failing, CAST(hits AS BIGINT) AS hits, round(hits / nullif(alarmed, 0), 6) AS precision, round(hits / nullif(failing, 0), 6) AS signalled FROM c"""
ERROR_PATTERNS = ("click -> purchase", "view -> click -> view", "error -> error")


def _alarms(s, d):
    log = w.user_days(s, d).select(F.col("sid"), wall_micros("eid").alias("eid"), "item")
    return monitor.monitor_batch(log, s.createDataFrame([(p,) for p in ERROR_PATTERNS], "pattern string"))


def _quality(s, d):
    log = w.user_days(s, d)
    labels = log.groupBy("sid").agg(F.bool_or(F.col("item") == "error").alias("is_bad"))
    return monitor.monitor_quality(_alarms(s, d), labels)


OPERATORS = {
    # name: (query, SQL over the tables)
    "vertical_idlists": (lambda s, d: _lists(s, d).select("item", "sid", F.array_join(F.transform("eids", lambda e: e.cast("string")), ",").alias("eids")), f"SELECT item, sid, string_agg(CAST(date_diff('day', DATE '1970-01-01', eid) AS VARCHAR), ',' ORDER BY eid) AS eids FROM ({oracle.clean(w.SQL['user_weeks'])}) GROUP BY item, sid"),
    "horizontal_recovered": (lambda s, d: layout.recover_horizontal(_lists(s, d)).select("sid", F.array_join(F.transform("pairs", lambda p: F.concat_ws("@", p["item"], p["eid"].cast("string"))), ",").alias("pairs")), f"SELECT sid, string_agg(item || '@' || CAST(date_diff('day', DATE '1970-01-01', eid) AS VARCHAR), ',' ORDER BY item, eid) AS pairs FROM ({oracle.clean(w.SQL['user_weeks'])}) GROUP BY sid"),
    "describe_sequences": (lambda s, d: layout.describe_sequences(validate_events(w.purchases(s, d))), f"WITH l AS ({oracle.clean(w.SQL['purchases'])}), e AS (SELECT sid, eid, count(*) AS n FROM l GROUP BY ALL) SELECT count(DISTINCT sid) AS sequences, count(*) AS events, CAST(sum(n) AS BIGINT) AS occurrences, (SELECT count(DISTINCT item) FROM l) AS alphabet, round(count(*) / count(DISTINCT sid), 6) AS mean_events, round(sum(n) / count(*), 6) AS mean_items FROM e"),
    "length_bound": (lambda s, d: layout.length_bound(validate_events(w.purchases(s, d))), f"WITH e AS (SELECT sid, eid, count(*) AS n FROM ({oracle.clean(w.SQL['purchases'])}) GROUP BY ALL), q AS (SELECT count(*) AS c, max(n) AS m FROM e GROUP BY sid) SELECT max(c) * max(m) AS length_bound FROM q"),
    "frequent_items": (lambda s, d: layout.frequent_items(_lists(s, d), 100), f"SELECT item, count(DISTINCT sid) AS support FROM ({oracle.clean(w.SQL['user_weeks'])}) GROUP BY item HAVING count(DISTINCT sid) >= 100"),
    "pairs_extent": (lambda s, d: pair_ops.by_extent(_lists(s, d), 100), oracle.pairs("user_weeks", 100)),
    "pairs_horizontal": (lambda s, d: pair_ops.by_horizontal(layout.recover_horizontal(_lists(s, d)), 100), oracle.pairs("user_weeks", 100)),
    "pairs_pairwise": (lambda s, d: (lambda lists: pair_ops.by_pairwise_lists(lists, [r[0] for r in layout.frequent_items(lists, 100).collect()], 100))(checkpoint(_lists(s, d))), oracle.pairs("user_weeks", 100)),
    "pairs_store_filter": (_stored, oracle.pairs("user_weeks", 150)),
    "mine_with_store": (_by_store, oracle.mine("purchases", 0.05, 3)),
    "mine_naive_lists": (lambda s, d: mine_naive(w.user_days(s, d), 0.02, 3).select(OUT), oracle.mine("user_days", 0.02, 3)),
    "mine_sql_route": (_sql_route, oracle.mine("user_weeks", 150, 3)),
    "mine_levelwise": (lambda s, d: baselines.mine_levelwise(w.purchases(s, d), 0.05, 3).select(OUT), oracle.mine("purchases", 0.05, 3)),
    "mine_levelwise_store": (lambda s, d: baselines.mine_levelwise(w.user_weeks(s, d), 0.25, 6, "store", _store(s, w.user_weeks(s, d), 2)).select(OUT), oracle.mine("user_weeks", 0.25, 6)),
    "mine_projection": (lambda s, d: baselines.mine_projection(w.purchases(s, d), 0.05, 3).select(OUT), oracle.mine("purchases", 0.05, 3)),
    "mine_bruteforce": (lambda s, d: baselines.mine_bruteforce(w.user_days(s, d), 0.02, 3).select(OUT), oracle.mine("user_days", 0.02, 3)),
    "mine_itemsets": (lambda s, d: baselines.mine_itemsets(w.purchases(s, d, "p_type").withColumn("eid", F.lit(1)), 0.9).select(OUT), oracle.mined_cte(w.SQL["purchases_type"].replace("o_orderdate AS eid", "1 AS eid"), 0.9, 7) + f" SELECT {oracle.COLUMNS} FROM mined"),
    "maximal_patterns": (lambda s, d: closures.maximal_only(_weeks(s, d)).select(OUT), oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4) + f", p AS MATERIALIZED (SELECT *, {oracle.events_of('pattern')} AS ev FROM mined) SELECT {oracle.COLUMNS} FROM p a WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.k = a.k + 1 AND {oracle.embeds('a.ev', 'b.ev')})"),
    "patterns_by_length": (lambda s, d: _weeks(s, d).groupBy("k").agg(F.count("*").alias("patterns")), oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4) + " SELECT CAST(k AS INTEGER) AS k, count(*) AS patterns FROM mined GROUP BY k"),
    "monotone_violations": (lambda s, d: closures.check_monotone(_weeks(s, d)).agg(F.count("*").alias("violations")), "SELECT CAST(0 AS BIGINT) AS violations"),
    "count_support": (lambda s, d: counting.count_support(layout.to_horizontal(validate_events(w.user_weeks(s, d)).withColumn("item", escaped(F.col("item")))), _weeks(s, d, 0.25).select("pattern")), oracle.mined_cte(w.SQL["user_weeks"], 0.25, 4) + " SELECT pattern, CAST(support AS BIGINT) AS support FROM mined"),
    "sequence_rules_any": (lambda s, d: rules.sequence_rules(_weeks(s, d, 0.1, 3), 0.6).withColumn("confidence", F.round("confidence", 6)), oracle.rules("user_weeks", 0.1, 3, 0.6, "any")),
    "sequence_rules_prefix": (lambda s, d: rules.sequence_rules(_weeks(s, d, 0.1, 3), 0.5, "prefix").withColumn("confidence", F.round("confidence", 6)), oracle.rules("user_weeks", 0.1, 3, 0.5, "prefix")),
    "equality_join_idlist": (lambda s, d: _spread(joins.equality_join(_one(s, d, "click"), _one(s, d, "view")).select("sid", F.transform("eids", lambda e: e).alias("eids"))).distinct(), f"WITH l AS ({oracle.clean(w.SQL['user_weeks'])}) SELECT DISTINCT a.sid, CAST(date_diff('day', DATE '1970-01-01', a.eid) AS BIGINT) AS eid FROM l a JOIN l b ON a.sid = b.sid AND a.eid = b.eid WHERE a.item = 'click' AND b.item = 'view'"),
    "temporal_join_idlist": (lambda s, d: _spread(joins.temporal_join(_one(s, d, "click"), _one(s, d, "view"))), f"WITH l AS ({oracle.clean(w.SQL['user_weeks'])}) SELECT DISTINCT b.sid, CAST(date_diff('day', DATE '1970-01-01', b.eid) AS BIGINT) AS eid FROM l a JOIN l b ON a.sid = b.sid AND a.eid < b.eid WHERE a.item = 'click' AND b.item = 'view'"),
    "fused_join_idlist": (lambda s, d: _spread(joins.fused_join(_one(s, d, "click"), _one(s, d, "view")), "outcome"), f"WITH l AS ({oracle.clean(w.SQL['user_weeks'])}), j AS (SELECT a.sid, a.eid AS x, b.eid AS y FROM l a JOIN l b ON a.sid = b.sid WHERE a.item = 'click' AND b.item = 'view') SELECT outcome, sid, CAST(date_diff('day', DATE '1970-01-01', eid) AS BIGINT) AS eid FROM (SELECT DISTINCT 'XY' AS outcome, sid, x AS eid FROM j WHERE x = y UNION ALL SELECT DISTINCT 'X->Y', sid, y FROM j WHERE x < y UNION ALL SELECT DISTINCT 'Y->X', sid, x FROM j WHERE y < x)"),
    "naive_temporal_join": (lambda s, d: joins.naive_temporal_join(_one(s, d, "click").select("sid", F.explode("eids").alias("e")).select("sid", F.array("e").alias("eids")), _one(s, d, "view").select("sid", F.explode("eids").alias("eid"))).select("sid", F.get("eids", 0).alias("first_eid"), F.get("eids", 1).alias("second_eid")), f"WITH l AS ({oracle.clean(w.SQL['user_weeks'])}) SELECT a.sid, CAST(date_diff('day', DATE '1970-01-01', a.eid) AS BIGINT) AS first_eid, CAST(date_diff('day', DATE '1970-01-01', b.eid) AS BIGINT) AS second_eid FROM l a JOIN l b ON a.sid = b.sid AND a.eid < b.eid WHERE a.item = 'click' AND b.item = 'view'"),
    "gap_join": (lambda s, d: _spread(joins.gap_join(_one(s, d, "click"), _one(s, d, "view"), 1, 2)), f"WITH l AS ({oracle.clean(w.SQL['user_weeks'])}) SELECT DISTINCT b.sid, CAST(date_diff('day', DATE '1970-01-01', b.eid) AS BIGINT) AS eid FROM l a JOIN l b ON a.sid = b.sid AND date_diff('day', a.eid, b.eid) BETWEEN 1 AND 2 WHERE a.item = 'click' AND b.item = 'view'"),
    "labelled_patterns": (lambda s, d: _shown(_labelled(s, d)[0]), "LAB lab"),
    "prune_normative": (_selection(1), "LAB s1"),
    "prune_redundant": (_selection(2), "LAB s2"),
    "prune_dominated": (_selection(3), "LAB s3"),
    "selection_counts": (_counts, "LAB counts"),
    "labelled_documents": (lambda s, d: _shown(_labelled_documents(s, d)[0]), "DOC lab"),
    "selected_documents": (_selected_documents, "DOC s3"),
    "selection_counts_documents": (_document_counts, "DOC counts"),
    "monitor_alarms": (_alarms, ALARMS_SQL + " SELECT sid, pattern, epoch_us(eid) AS eid FROM alarms"),
    "monitor_quality": (_quality, QUALITY_SQL),
    "monitor_stream_alarms": (lambda s, d: stream_alarms(s, d, ERROR_PATTERNS), ALARMS_SQL + " SELECT sid, pattern, epoch_us(eid) AS eid FROM alarms"),
    # what a user of the miner needs around it
    "asof_previous": (lambda s, d: _ev(s, d).select("event_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)).alias("last_click")), "SELECT event_id, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_click FROM events"),
    "window_gaps": (lambda s, d: _ev(s, d).withColumn("gap", wall_micros("ts") - F.lag(wall_micros("ts")).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).groupBy("user_id").agg(F.min("gap").alias("least_gap"), F.max("gap").alias("most_gap")), "SELECT user_id, min(g) AS least_gap, max(g) AS most_gap FROM (SELECT user_id, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM events) GROUP BY user_id"),
    "session_counts": (lambda s, d: monitor.session_counts(_ev(s, d)).select("user_id", wall_micros("start").alias("start_us"), "n"), "WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 8 * 3600000000 THEN 0 ELSE 1 END AS new FROM events), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS part FROM g) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM n GROUP BY user_id, part"),
    "tumbling_counts": (lambda s, d: monitor.windowed_counts(_ev(s, d)).select(wall_micros("start").alias("start_us"), "event_type", "n"), "SELECT epoch_us(date_trunc('day', ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "sliding_counts": (lambda s, d: monitor.windowed_counts(_ev(s, d), "2 days", "1 day").select(wall_micros("start").alias("start_us"), "event_type", "n"), "SELECT start_us, event_type, count(*) AS n FROM (SELECT epoch_us(date_trunc('day', ts)) - 86400000000 * unnest([0, 1]) AS start_us, event_type FROM events) GROUP BY ALL"),
    "running_count": (lambda s, d: _ev(s, d).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS n FROM events"),
    "within_month": (lambda s, d: _ev(s, d, "orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy(F.floor(wall_micros("o_orderdate") / 1_000_000)).rangeBetween(0, 30 * 86400)).alias("n")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN CURRENT ROW AND INTERVAL 30 DAYS FOLLOWING) AS n FROM orders"),
    "event_ordinals": (lambda s, d: _ev(s, d, "orders").select("o_orderkey", F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderdate")).alias("ordinal")), "SELECT o_orderkey, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS INTEGER) AS ordinal FROM orders"),
    "discretise_value": (lambda s, d: _ev(s, d).groupBy(F.width_bucket("value", F.lit(0.0), F.lit(500.0), F.lit(10)).alias("bin")).agg(F.count("*").alias("n")), "SELECT CASE WHEN value < 0 THEN 0 WHEN value >= 500 THEN 11 ELSE CAST(floor(value / 50) AS BIGINT) + 1 END AS bin, count(*) AS n FROM events GROUP BY 1"),
    "discretise_quantile": (lambda s, d: _ev(s, d).groupBy("event_type").agg(*[F.round(F.percentile("value", F.lit(p)), 6).alias(f"q{int(p * 100)}") for p in (0.25, 0.5, 0.75)]), "SELECT event_type, round(quantile_cont(value, 0.25), 6) AS q25, round(quantile_cont(value, 0.5), 6) AS q50, round(quantile_cont(value, 0.75), 6) AS q75 FROM events GROUP BY 1"),
    "json_items": (lambda s, d: _ev(s, d).groupBy("event_type", F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n")), "SELECT event_type, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY ALL"),
    "rollup_support": (lambda s, d: _ev(s, d, "customer").join(_ev(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(_ev(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "c_mktsegment").agg(F.count("*").alias("sequences")), "SELECT r_name, c_mktsegment, count(*) AS sequences FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, c_mktsegment)"),
    "cube_patterns": (lambda s, d: _weeks(s, d).cube("k", "n_events").agg(F.count("*").alias("patterns"), F.max("support").alias("best")), oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4) + " SELECT CAST(k AS INTEGER) AS k, CAST(n_events AS INTEGER) AS n_events, count(*) AS patterns, max(support) AS best FROM mined GROUP BY CUBE (k, n_events)"),
    "topk_per_length": (lambda s, d: _weeks(s, d).withColumn("r", F.row_number().over(Window.partitionBy("k").orderBy(F.desc("support"), "pattern"))).where("r <= 3").select("k", "r", "pattern", "support"), oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4) + " SELECT CAST(k AS INTEGER) AS k, CAST(r AS INTEGER) AS r, pattern, support FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY support DESC, pattern) AS r FROM mined) WHERE r <= 3"),
    "top_patterns": (lambda s, d: _weeks(s, d).where("k > 1").orderBy(F.desc("support"), "pattern").limit(10).select(OUT), oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4) + f" SELECT {oracle.COLUMNS} FROM mined WHERE k > 1 ORDER BY support DESC, pattern LIMIT 10"),
    "pattern_predicates": (lambda s, d: _weeks(s, d).where(F.array_contains(F.flatten(closures.events_of(F.col("pattern"))), "click") & F.col("pattern").startswith("click") & F.col("k").between(2, 3)).select(OUT), oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4) + f" SELECT {oracle.COLUMNS} FROM mined WHERE pattern LIKE 'click%' AND k BETWEEN 2 AND 3"),
    "set_difference": (lambda s, d: _weeks(s, d, 0.1).select("pattern").exceptAll(_weeks(s, d, 0.25).select("pattern")), f"{oracle.mined_cte(w.SQL['user_weeks'], 0.1, 4)} SELECT pattern FROM mined WHERE support < (SELECT CAST(ceil(0.25 * count(DISTINCT sid)) AS BIGINT) FROM log)"),
    "semi_anti": (lambda s, d: _ev(s, d, "orders").join(_ev(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)"),
    "sequence_sample": (lambda s, d: _ev(s, d).where(F.pmod(F.crc32(F.col("user_id").cast("string").cast("binary")), F.lit(3)) == 0).groupBy("user_id").agg(F.count("*").alias("n")), None),
} | EXPERIMENTS


def queries() -> dict:
    return {name: _mining(spec) for name, spec in MINING.items()} | {name: q for name, (q, _) in OPERATORS.items()}


def oracle_sql() -> dict:
    found = {name: oracle.mine(spec[0], spec[2], spec[3]) for name, spec in MINING.items()}
    lab = oracle.labelled_cte("plans_bad", f"SELECT p.* FROM ({w.SQL['order_plans']}) p JOIN orders ON sid = o_orderkey WHERE o_orderstatus <> 'F'", 0.3, 3)
    doc = oracle.labelled_cte("documents_bad", w.SQL["documents_good"], 0.15, 2)
    for name, (_, sql) in OPERATORS.items():
        if sql is None:
            continue
        if sql.endswith(" counts") and sql[:4] in ("LAB ", "DOC "):
            sql = (lab if sql.startswith("LAB") else doc) + " SELECT 0 AS step, 'mined' AS name, count(*) AS patterns FROM lab UNION ALL SELECT 1, 'normative', count(*) FROM s1 UNION ALL SELECT 2, 'redundant', count(*) FROM s2 UNION ALL SELECT 3, 'dominated', count(*) FROM s3"
        elif sql.startswith(("LAB ", "DOC ")):
            sql = f"{lab if sql.startswith('LAB') else doc} SELECT pattern, k, sup_bad, sup_good, round(confidence, 6) AS confidence FROM {sql[4:]}"
        found[name] = sql
    return found
