"""Experiments, cost and accuracy measures as queries, with SQL where it can state the result."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import lattice, oracle
from . import workloads as w
from .functions import joins
from .model import checkpoint, checkpoint_home, parse_key, validate_events, wall_micros
from .operators import layout
from .operators import pairs as pair_ops
from .plans import baselines, closures, interest, repair
from .plans.miner import MiningReport, mine_sequences
from .sources import io, synthetic
from .streaming import monitor

OUT = ["pattern", "k", "n_events", "support"]
SWEEP = (0.5, 0.25, 0.1)
WINDOW_DAYS = (1, 5, 10, 15, 30)
SLOT_DAYS = (10, 15, 30)
#: A pattern whose list is built from its items' lists, and from its generators'.
SPELLED = "click -> purchase view"


def _union(parts):
    out = None
    for p in parts:
        out = p if out is None else out.unionByName(p)
    return out


def _unions(parts) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


def _lists(s, d) -> DataFrame:
    return layout.to_vertical(validate_events(w.user_weeks(s, d)))


def _weeks(s, d) -> DataFrame:
    return checkpoint(mine_sequences(w.user_weeks(s, d), 0.1, max_k=4))


# ---------------------------------------------------------------- lattice and lists
def _spelled(build):
    def run(s, d):
        lists = checkpoint(_lists(s, d))
        pattern = parse_key(SPELLED)
        own = {x: lists.where(F.col("item") == x) for e in pattern for x in e}
        return build(pattern, own).select("sid", F.explode("eids").alias("eid"))

    return run


SPELLED_SQL = f"""WITH l AS ({oracle.clean(w.SQL["user_weeks"])}), a AS (SELECT sid, min(eid) AS low FROM l WHERE item = 'click' GROUP BY sid)
SELECT DISTINCT p.sid, CAST(date_diff('day', DATE '1970-01-01', p.eid) AS BIGINT) AS eid FROM l p JOIN l v ON p.sid = v.sid AND p.eid = v.eid
JOIN a ON a.sid = p.sid AND p.eid > a.low WHERE p.item = 'purchase' AND v.item = 'view'"""


def _possible(s, d):
    """How many sequences of k items there can be over the alphabet, and the bound on it."""
    n = w.user_weeks(s, d).select(F.count_distinct("item")).first()[0]
    return s.createDataFrame([(n, k, lattice.count_sequences(n, k), lattice.bound_sequences(n, k)) for k in range(1, 6)], "items long, k int, sequences long, bound long")


_CHOOSE = "coalesce(list_product([(({0}) - j) / (j + 1) FOR j IN range(0, {1})]), 1)"
POSSIBLE_SQL = f"""WITH n AS (SELECT count(DISTINCT event_type) AS n FROM events), k AS (SELECT unnest(range(1, 6)) AS k),
m AS (SELECT n, k, unnest(range(1, k + 1)) AS m FROM n, k), i AS (SELECT n, k, m, unnest(range(0, m + 1)) AS i FROM m),
t AS (SELECT n, k, CASE WHEN (m - i) % 2 = 0 THEN 1 ELSE -1 END * {_CHOOSE.format("m", "i")} * {_CHOOSE.format("n * i", "k")} AS x FROM i)
SELECT n AS items, CAST(k AS INTEGER) AS k, CAST(round(sum(x)) AS BIGINT) AS sequences, CAST(pow(2, k - 1) * pow(n, k) AS BIGINT) AS bound FROM t GROUP BY n, k"""


# ---------------------------------------------------------------- cost measures
def _sweep(s, d):
    log = checkpoint(validate_events(w.user_weeks(s, d)))
    return _union(mine_sequences(log, x, max_k=4).groupBy("k").agg(F.count("*").alias("patterns"), F.sum("support").alias("list_rows")).withColumn("min_sup", F.lit(x)) for x in SWEEP)


def _scans(s, d):
    """Full reads of the data: the class miner, the same with a pair store, level-wise counting."""
    log = checkpoint(validate_events(w.user_weeks(s, d)))
    store = f"{checkpoint_home(s)}/pairs-{uuid.uuid4().hex}"
    pair_ops.build_store(layout.to_vertical(log), 2, store)
    runs = {"class miner": MiningReport(), "class miner, stored pairs": MiningReport(), "level-wise": MiningReport()}
    mine_sequences(log, 0.25, max_k=3, report=runs["class miner"])
    mine_sequences(log, 0.25, max_k=3, pairs="store", store=store, report=runs["class miner, stored pairs"])
    runs["level-wise, stored pairs"] = MiningReport()
    baselines.mine_levelwise(log, 0.25, 3, report=runs["level-wise"])
    baselines.mine_levelwise(log, 0.25, 3, pairs="store", store=store, report=runs["level-wise, stored pairs"])
    return s.createDataFrame([(name, r.scans) for name, r in runs.items()], "method string, scans int")


def _level_costs(s, d):
    """Candidates, list rows and frequent patterns of each length, by pruning."""
    log = checkpoint(validate_events(w.user_weeks(s, d)))
    rows = []
    for prune in ("none", "class", "full"):
        r = MiningReport()
        mine_sequences(log, 0.1, max_k=None, prune=prune, engine="parts", report=r)
        rows += [(prune, k, r.candidates.get(k, 0), r.list_rows[k], r.frequent[k]) for k in sorted(r.frequent)]
    return s.createDataFrame(rows, "prune string, k int, candidates long, list_rows long, frequent long")


def _read_cost(s, d):
    """What joining each two of the frequent items' lists would read, against one scan of them."""
    sizes = _lists(s, d).groupBy("item").agg(F.count("*").alias("support"), (8 * F.sum(F.size("eids"))).alias("bytes")).where("support >= 100")
    n, total = F.count("*"), F.coalesce(F.sum("bytes"), F.lit(0))
    return sizes.agg(n.alias("items"), total.alias("scan_bytes"), (total * (n - 1) / 2).alias("pairwise_bytes"), ((n - 1) / 2).alias("pairwise_scans"))


# ---------------------------------------------------------------- workloads
def _shapes(days, slots):
    def run(s, d):
        return _union(layout.describe_sequences(validate_events(w.windows(s, d, n, slots))).withColumn("days", F.lit(n)) for n in days)

    return run


def _shapes_sql(days, key) -> str:
    one = """SELECT count(DISTINCT sid) AS sequences, count(*) AS events, CAST(sum(n) AS BIGINT) AS occurrences, (SELECT count(DISTINCT item) FROM ({0})) AS alphabet,
    round(count(*) / count(DISTINCT sid), 6) AS mean_events, round(sum(n) / count(*), 6) AS mean_items, {1} AS days FROM (SELECT sid, eid, count(*) AS n FROM ({0}) GROUP BY ALL)"""
    return _unions(one.format(oracle.clean(w.SQL[f"{key}_{n}"]), n) for n in days)


def _segments(s, d):
    return _union(mine_sequences(w.purchases(s, d, "p_type", x), 0.8, max_k=2).select(OUT).withColumn("segment", F.lit(x)) for x in w.SEGMENTS)


def _toxic(s, d):
    found, n = interest.mine_labelled(w.document_lines(s, d), w.document_labels(s, d, "toxic"), 0.3, max_k=2)
    return interest.select_predictive(found, n)[0].select("pattern", "k", "sup_bad", "sup_good", F.round("confidence", 6).alias("confidence"))


def _split(s, d):
    """Patterns selected on user-days of even users, alarms on those of odd ones, both before the first error."""
    train, test = (w.before_first_error(s, d, odd) for odd in (False, True))
    found, n = interest.mine_labelled(train, w.failing_days(s, d, False), 0.05, max_k=2)
    alarms = monitor.monitor_batch(validate_events(test), interest.select_predictive(found, n)[0])
    return monitor.monitor_quality(alarms, w.failing_days(s, d, True))


SPLIT_SQL = oracle.labelled_cte("failing_even", w.SQL["sound_even"], 0.05, 2) + f""",
test_events AS (SELECT sid, eid, list(item) AS items FROM ({oracle.clean(f"{w.SQL['failing_odd']} UNION ALL {w.SQL['sound_odd']}")}) GROUP BY ALL),
test AS MATERIALIZED (SELECT sid, list(items ORDER BY eid) AS ev FROM test_events GROUP BY sid),
alarms AS (SELECT DISTINCT sid FROM test JOIN s3 ON {oracle.embeds("s3.ev", "test.ev")}),
t AS (SELECT user_id || '#' || CAST(CAST(ts AS DATE) AS VARCHAR) AS sid, bool_or(event_type = 'error') AS is_bad FROM events WHERE user_id % 2 = 1 GROUP BY 1),
c AS (SELECT count_if(sid IN (SELECT sid FROM alarms)) AS alarmed, count_if(is_bad) AS failing, count_if(is_bad AND sid IN (SELECT sid FROM alarms)) AS hits FROM t)
SELECT CAST(alarmed AS BIGINT) AS alarmed, CAST(failing AS BIGINT) AS failing, CAST(hits AS BIGINT) AS hits, round(hits / nullif(alarmed, 0), 6) AS precision, round(hits / nullif(failing, 0), 6) AS signalled FROM c"""


#: Events of a bucket of the monitor's sequences, about.
BUCKET_EVENTS = 50_000


def stream_alarms(s, d, patterns) -> DataFrame:
    """The monitor as a stream over the events table, its alarms read back from the written table.

    The query runs twice: over the table, and over one closing row that moves the watermark past
    all events, so that those that still wait are judged.
    """
    table = s.read.parquet(f"{d}/events.parquet")
    home = f"{checkpoint_home(s)}/alarms-{uuid.uuid4().hex}"
    schema = "sid string, ts timestamp, items array<string>"
    closing = s.createDataFrame([], schema)
    closing.write.parquet(f"{home}/closing")

    buckets = max(32, table.count() // BUCKET_EVENTS)

    def run():
        flow = io.read_stream(s, f"{d}/events.parque[t]", table.schema)  # a glob may name one file, too
        sid = F.concat_ws("#", "user_id", F.to_date("ts").cast("string"))
        flow = flow.select(sid.alias("sid"), F.col("ts").cast("timestamp").alias("ts"), F.array("event_type").alias("items"))
        both = flow.unionByName(io.read_stream(s, f"{home}/closing", schema))
        writer = monitor.monitor_stream(both, list(patterns), buckets=buckets).writeStream.format("parquet").outputMode("append").trigger(availableNow=True)
        writer.option("path", f"{home}/rows").option("checkpointLocation", f"{home}/state").start().awaitTermination()

    run()
    last = table.agg((F.max("ts").cast("timestamp") + F.expr("interval 30 days")).alias("ts"))
    last.select(F.lit("").alias("sid"), "ts", F.array().cast("array<string>").alias("items")).write.mode("append").parquet(f"{home}/closing")
    run()
    return s.read.schema("sid string, pattern string, eid long").parquet(f"{home}/rows")


# ---------------------------------------------------------------- settings and repair
GROWN = ((2, 1.25), (4, 1.25), (8, 1.25), (4, 2.5))


def _named_shapes(s, d):
    """The nine published settings, the events cut to each one's sizes: planned and found means."""
    wanted = {}
    for name, (c, t, *_) in synthetic.NAMED.items():
        wanted.setdefault((c, t), []).append(name)
    parts = []
    for (c, t), names in wanted.items():
        shape = layout.describe_sequences(validate_events(w.cut_events(s, d, c, t)))
        setting = F.explode(F.array(*map(F.lit, names))).alias("setting")
        parts.append(shape.select(setting, F.lit(float(c)).alias("wanted_events"), F.lit(float(t)).alias("wanted_items"), "sequences", "mean_events", "mean_items"))
    return _union(parts)


NAMED_SQL = _unions(
    f"SELECT '{name}' AS setting, CAST({c} AS DOUBLE) AS wanted_events, CAST({t} AS DOUBLE) AS wanted_items, count(DISTINCT sid) AS sequences, round(count(*) / count(DISTINCT sid), 6) AS mean_events, round(sum(n) / count(*), 6) AS mean_items FROM (SELECT sid, eid, count(*) AS n FROM ({oracle.clean(w.SQL[f'cut_{c}_{t}'])}) GROUP BY ALL)"
    for name, (c, t, *_) in synthetic.NAMED.items()
)


def _generated(s, d):
    """Frequent patterns by length as sequences cut from the events get longer (S) and wider (I)."""
    parts = []
    for S, I in GROWN:
        found = mine_sequences(w.cut_events(s, d, S, I), 0.1, max_k=3, engine="parts")
        parts.append(found.groupBy("k").agg(F.count("*").alias("patterns")).select(F.lit(float(S)).alias("S"), F.lit(I).alias("I"), "k", "patterns"))
    return _union(parts)


GENERATED_SQL = _unions(f"{oracle.mined_cte(w.SQL[f'cut_{S}_{I}'], 0.1, 3)} SELECT CAST({S} AS DOUBLE) AS S, CAST({I} AS DOUBLE) AS I, CAST(k AS INTEGER) AS k, count(*) AS patterns FROM mined GROUP BY k" for S, I in GROWN)


def _mended_days(s, d):
    """Simulator of repair over user-days: (log before the first error, labels), mended items' failures gone.

    A day with an error fails, unless a mended item came before it.
    """
    log = checkpoint(validate_events(_union(w.before_first_error(s, d, odd) for odd in (False, True))))
    days = checkpoint(_union(w.failing_days(s, d, odd) for odd in (False, True)))

    def simulate(mended):
        held = log.where(F.col("item").isin(list(mended))).select("sid").distinct().withColumn("held", F.lit(True))
        return log, days.join(held, "sid", "left").select("sid", (F.col("is_bad") & F.col("held").isNull()).alias("is_bad"))

    return simulate


def _repair(s, d):
    """Success rate by round, mending what mined patterns or the most frequent event point at."""
    rows, simulate = [], _mended_days(s, d)
    for fix in ("mined", "frequent_event"):
        trace = repair.repair_loop(simulate, fix, 3, engine="parts")
        rows += [(fix, i, r.success, " ".join(sorted(r.mended))) for i, r in enumerate(trace)]
    return s.createDataFrame(rows, "fix string, round int, success double, mended string")


_MINED = oracle.mined_cte(w.SQL["user_weeks"], 0.1, 4)
_SWEEP_SQL = "{0} SELECT {1} AS min_sup, CAST(k AS INTEGER) AS k, count(*) AS patterns, CAST(sum(support) AS BIGINT) AS list_rows FROM mined GROUP BY k"
_TOXIC_SQL = oracle.labelled_cte("documents_toxic", w.SQL["documents_harmless"], 0.3, 2) + " SELECT pattern, k, sup_bad, sup_good, round(confidence, 6) AS confidence FROM s3"

EXPERIMENTS = {
    # name: (query, SQL over the tables)
    "idlist_from_atoms": (_spelled(joins.idlist_of), SPELLED_SQL),
    "idlist_from_generators": (_spelled(joins.idlist_from_generators), SPELLED_SQL),
    "induced_lattice": (lambda s, d: closures.downward_closure(closures.maximal_only(_weeks(s, d))), _MINED + " SELECT pattern FROM mined"),
    "cover_pairs": (lambda s, d: closures.covers(_weeks(s, d)), _MINED + f", p AS MATERIALIZED (SELECT *, {oracle.events_of('pattern')} AS ev FROM mined) SELECT a.pattern AS lower, b.pattern AS upper FROM p a JOIN p b ON b.k = a.k + 1 AND {oracle.embeds('a.ev', 'b.ev')}"),
    "possible_sequences": (_possible, POSSIBLE_SQL),
    "support_sweep": (_sweep, _unions(_SWEEP_SQL.format(oracle.mined_cte(w.SQL["user_weeks"], x, 4), f"CAST({x} AS DOUBLE)") for x in SWEEP)),
    "scans_by_method": (_scans, oracle.mined_cte(w.SQL["user_weeks"], 0.25, 3) + " SELECT 'class miner' AS method, 3 AS scans UNION ALL SELECT 'class miner, stored pairs', 1 UNION ALL SELECT 'level-wise', CAST(max(k) AS INTEGER) FROM mined UNION ALL SELECT 'level-wise, stored pairs', CAST(max(k) - 2 AS INTEGER) FROM mined"),
    "level_costs": (_level_costs, None),
    "pair_read_cost": (_read_cost, f"WITH i AS (SELECT item, 8 * count(*) AS bytes FROM ({oracle.clean(w.SQL['user_weeks'])}) GROUP BY item HAVING count(DISTINCT sid) >= 100) SELECT count(*) AS items, CAST(coalesce(sum(bytes), 0) AS BIGINT) AS scan_bytes, coalesce(sum(bytes), 0) * (count(*) - 1) / 2 AS pairwise_bytes, (count(*) - 1) / 2 AS pairwise_scans FROM i"),
    "windows_shape": (_shapes(WINDOW_DAYS, None), _shapes_sql(WINDOW_DAYS, "windows")),
    "slots_shape": (_shapes(SLOT_DAYS, 10), _shapes_sql(SLOT_DAYS, "slots")),
    "mine_slots": (lambda s, d: mine_sequences(w.windows(s, d, 30, 10), 0.1, max_k=3).select(OUT), oracle.mine("slots_30", 0.1, 3)),
    "mine_replicated": (lambda s, d: mine_sequences(synthetic.replicate(validate_events(w.user_weeks(s, d)), 3), 0.25, max_k=3).select(OUT), oracle.mined_cte(w.SQL["user_weeks"], 0.25, 3) + " SELECT pattern, CAST(k AS INTEGER) AS k, CAST(n_events AS INTEGER) AS n_events, CAST(3 * support AS BIGINT) AS support FROM mined"),
    "mine_by_segment": (_segments, _unions(f"{oracle.mined_cte(w.SQL[f'purchases_{x.lower()}'], 0.8, 2)} SELECT {oracle.COLUMNS}, '{x}' AS segment FROM mined" for x in w.SEGMENTS)),
    "toxic_documents": (_toxic, _TOXIC_SQL),
    "monitor_split": (_split, SPLIT_SQL),
    "generated_shapes": (_named_shapes, NAMED_SQL),
    "generated_patterns": (_generated, GENERATED_SQL),
    "repair_trace": (_repair, None),
}
