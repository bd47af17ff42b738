"""Event logs of the experiments, made from the given tables; each also as SQL for the oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .model import wall_micros

BLANKS = r"[\x20\x09-\x0D]+"


def _table(spark, d, name):
    return spark.read.parquet(f"{d}/{name}.parquet")


def purchases(spark, d, item: str = "p_brand/p_type", segment: str | None = None) -> DataFrame:
    o, l = _table(spark, d, "orders"), _table(spark, d, "lineitem")
    rows = o.join(l, o.o_orderkey == l.l_orderkey)
    if segment is not None:
        rows = rows.join(_table(spark, d, "customer").where(F.col("c_mktsegment") == segment), F.col("o_custkey") == F.col("c_custkey"))
    if item == "l_partkey":
        name = F.col("l_partkey").cast("string")
    else:
        rows = rows.join(_table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
        name = F.concat_ws("/", *item.split("/"))
    return rows.select(F.col("o_custkey").alias("sid"), F.col("o_orderdate").alias("eid"), name.alias("item"))


def user_hours(spark, d) -> DataFrame:
    return _table(spark, d, "events").select(F.col("user_id").alias("sid"), F.date_trunc("hour", "ts").alias("eid"), F.concat_ws("#", "event_type", F.floor(F.col("value") / 50).cast("string")).alias("item"))


def user_weeks(spark, d) -> DataFrame:
    week = F.to_date(F.date_trunc("week", "ts")).cast("string")
    return _table(spark, d, "events").select(F.concat_ws("#", "user_id", week).alias("sid"), F.to_date("ts").alias("eid"), F.col("event_type").alias("item"))


def user_days(spark, d) -> DataFrame:
    return _table(spark, d, "events").select(F.concat_ws("#", "user_id", F.to_date("ts").cast("string")).alias("sid"), F.col("ts").alias("eid"), F.col("event_type").alias("item"))


def windows(spark, d, days: int, slots: int | None = None) -> DataFrame:
    """User windows of so many days: events are days, or slots with the JSON property in the item."""
    day = F.unix_date(F.to_date("ts"))
    e = _table(spark, d, "events")
    sid = F.concat_ws("#", "user_id", F.floor(day / days).cast("string"))
    if slots is None:
        return e.select(sid.alias("sid"), day.cast("long").alias("eid"), F.col("event_type").alias("item"))
    slot = F.floor(wall_micros("ts") / F.lit(days * 86_400_000_000 // slots))
    return e.select(sid.alias("sid"), slot.alias("eid"), F.concat("event_type", F.get_json_object("props", "$.k")).alias("item"))


def cut_events(spark, d, events: float, items: float) -> DataFrame:
    """Each user's rows in time order, cut to sequences of so many events of so many rows; items are 20 kinds of rows."""
    n = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")) - 1
    at = F.floor(n * 100 / F.lit(round(100 * items)))
    kind = F.concat_ws("#", "event_type", F.floor(F.get_json_object("props", "$.k").cast("int") / 25).cast("string"))
    rows = _table(spark, d, "events").select("user_id", at.alias("eid"), kind.alias("item"))
    return rows.select(F.concat_ws("#", "user_id", F.floor(F.col("eid") / events).cast("string")).alias("sid"), "eid", "item")


PLAN_ITEMS = {"flag": "l_returnflag", "status": "l_linestatus", "brand": "p_brand", "type": "p_type", "discount": "l_discount", "quantity": "l_quantity", "size": "p_size", "region": "r_name"}


def order_plans(spark, d, bad: bool = False, listed: bool = False) -> DataFrame:
    """Attribute=value items of each order's lines; nulls give no item. bad: of failing orders only.

    listed: a row a line with all its items in an array, null where there is none, for parts.pack.
    """
    t = lambda n: _table(spark, d, n)
    lines = t("lineitem")
    if bad:  # lines are fewer than their items
        lines = lines.join(t("orders").where("o_orderstatus = 'F'"), F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    rows = lines.join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    value = {**{k: F.col(c) for k, c in PLAN_ITEMS.items()}, "discount": F.round(F.col("l_discount") * 100).cast("int").cast("string"), "quantity": F.floor(F.col("l_quantity") / 10).cast("string"), "size": F.floor(F.col("p_size") / 10).cast("string")}
    items = F.array(*[F.concat(F.lit(f"{k}="), c) for k, c in value.items()])
    items = items.alias("items") if listed else F.explode(F.array_compact(items)).alias("item")
    return rows.select(F.col("l_orderkey").alias("sid"), F.col("l_shipdate").alias("eid"), items)


def before_first_error(spark, d, odd_users: bool) -> DataFrame:
    """user_days of users of one parity: what happened before a day's first error; failing days and others."""
    e = _table(spark, d, "events").where(F.pmod("user_id", F.lit(2)) == int(odd_users))
    log = e.select(F.concat_ws("#", "user_id", F.to_date("ts").cast("string")).alias("sid"), F.col("ts").alias("eid"), F.col("event_type").alias("item"))
    first = F.min(F.when(F.col("item") == "error", F.col("eid"))).over(Window.partitionBy("sid"))
    return log.withColumn("first", first).where(F.col("first").isNull() | (F.col("eid") < F.col("first"))).withColumn("is_bad", F.col("first").isNotNull()).drop("first")


def failing_days(spark, d, odd_users: bool) -> DataFrame:
    """(sid, is_bad) of all user-days of users of one parity; is_bad: the day has an error."""
    e = _table(spark, d, "events").where(F.pmod("user_id", F.lit(2)) == int(odd_users))
    return e.groupBy(F.concat_ws("#", "user_id", F.to_date("ts").cast("string")).alias("sid")).agg(F.bool_or(F.col("event_type") == "error").alias("is_bad"))


def plan_labels(spark, d) -> DataFrame:
    return _table(spark, d, "orders").select(F.col("o_orderkey").cast("string").alias("sid"), (F.col("o_orderstatus") == "F").alias("is_bad"))


def document_lines(spark, d) -> DataFrame:
    """Whole texts: lines are events, their distinct lower-cased words items."""
    lines = _table(spark, d, "documents").select(F.col("doc_id").alias("sid"), F.posexplode(F.split(F.lower("text"), "\n")))
    words = lines.select("sid", F.col("pos").cast("long").alias("eid"), F.explode(F.array_distinct(F.split("col", BLANKS))).alias("item"))
    return words.where("item <> ''")


def document_labels(spark, d, label: str = "quality") -> DataFrame:
    t = _table(spark, d, "labels")
    return t.select(F.col("doc_id").cast("string").alias("sid"), (F.col("quality") == 0 if label == "quality" else F.col("toxic") == 1).alias("is_bad"))


def documents_of(spark, d, bad: bool) -> DataFrame:
    chosen = document_labels(spark, d).where(F.col("is_bad") == bad).select(F.col("sid").cast("long").alias("sid"))
    return document_lines(spark, d).join(chosen, "sid", "left_semi")


def conversations(spark, d) -> DataFrame:
    return _table(spark, d, "conversations").select(F.col("conv_id").alias("sid"), F.col("turn").alias("eid"), F.explode(F.array_distinct(F.split(F.lower("text"), BLANKS))).alias("item")).where("item <> ''")


def page_tags(spark, d) -> DataFrame:
    tags = F.regexp_extract_all("html", F.lit(r"<([a-z][a-z0-9]*)"), 1)
    return _table(spark, d, "pages").select(F.col("page_id").alias("sid"), F.posexplode(tags)).select("sid", F.col("pos").cast("long").alias("eid"), F.col("col").alias("item"))


def embedding_bins(spark, d) -> DataFrame:
    return _table(spark, d, "embeddings").select(F.col("vec_id").alias("sid"), F.posexplode("embedding")).select("sid", F.col("pos").cast("long").alias("eid"), F.floor(F.col("col").cast("double") * 4).cast("string").alias("item"))


RUNNING_EXAMPLE = [(1, 10, "CD"), (1, 15, "ABC"), (1, 20, "ABF"), (1, 25, "ACDF"), (2, 15, "ABF"), (2, 20, "E"), (3, 10, "ABF"), (4, 10, "DGH"), (4, 20, "BF"), (4, 25, "AGH")]


def running_example(spark: SparkSession, d: str | None = None) -> DataFrame:
    return spark.createDataFrame([(s, e, i) for s, e, items in RUNNING_EXAMPLE for i in items], "sid long, eid long, item string")


#: The same logs for DuckDB.
SQL = {
    "running_example": "SELECT * FROM (VALUES " + ", ".join(f"({s}, {e}, '{i}')" for s, e, items in RUNNING_EXAMPLE for i in items) + ") t(sid, eid, item)",
    "purchases": "SELECT o_custkey AS sid, o_orderdate AS eid, p_brand || '/' || p_type AS item FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey",
    "purchases_type": "SELECT o_custkey AS sid, o_orderdate AS eid, p_type AS item FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey",
    "purchases_part": "SELECT o_custkey AS sid, o_orderdate AS eid, CAST(l_partkey AS VARCHAR) AS item FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "user_hours": "SELECT user_id AS sid, date_trunc('hour', ts) AS eid, event_type || '#' || CAST(CAST(floor(value / 50) AS BIGINT) AS VARCHAR) AS item FROM events",
    "user_weeks": "SELECT user_id || '#' || CAST(CAST(date_trunc('week', ts) AS DATE) AS VARCHAR) AS sid, CAST(ts AS DATE) AS eid, event_type AS item FROM events",
    "user_days": "SELECT user_id || '#' || CAST(CAST(ts AS DATE) AS VARCHAR) AS sid, ts AS eid, event_type AS item FROM events",
    "windows_10": "SELECT user_id || '#' || CAST(floor(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) / 10) AS VARCHAR) AS sid, date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS eid, event_type AS item FROM events",
    "order_plans": "SELECT l_orderkey AS sid, l_shipdate AS eid, unnest(['flag=' || l_returnflag, 'status=' || l_linestatus, 'brand=' || p_brand, 'type=' || p_type, 'discount=' || CAST(CAST(round(l_discount * 100) AS INT) AS VARCHAR), 'quantity=' || CAST(CAST(floor(l_quantity / 10) AS BIGINT) AS VARCHAR), 'size=' || CAST(CAST(floor(p_size / 10) AS BIGINT) AS VARCHAR), 'region=' || r_name]) AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
    "document_lines": "SELECT sid, eid, item FROM (SELECT sid, eid, unnest(list_distinct(regexp_split_to_array(line, '[\\x20\\x09-\\x0D]+'))) AS item FROM (SELECT doc_id AS sid, generate_subscripts(lines, 1) AS eid, unnest(lines) AS line FROM (SELECT doc_id, string_split(lower(text), chr(10)) AS lines FROM documents))) WHERE item <> ''",
    "conversations": "SELECT * FROM (SELECT conv_id AS sid, turn AS eid, unnest(list_distinct(regexp_split_to_array(lower(text), '[\\x20\\x09-\\x0D]+'))) AS item FROM conversations) WHERE item <> ''",
    "page_tags": "SELECT page_id AS sid, generate_subscripts(t, 1) AS eid, unnest(t) AS item FROM (SELECT page_id, regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1) AS t FROM pages)",
    "embedding_bins": "SELECT vec_id AS sid, generate_subscripts(embedding, 1) AS eid, CAST(CAST(floor(CAST(unnest(embedding) AS DOUBLE) * 4) AS BIGINT) AS VARCHAR) AS item FROM embeddings",
}
SQL["plans_bad"] = f"SELECT p.* FROM ({SQL['order_plans']}) p JOIN orders ON sid = o_orderkey WHERE o_orderstatus = 'F'"
SQL["documents_good"] = f"SELECT p.* FROM ({SQL['document_lines']}) p JOIN labels ON sid = doc_id WHERE quality = 1"
SQL["documents_bad"] = f"SELECT p.* FROM ({SQL['document_lines']}) p JOIN labels ON sid = doc_id WHERE quality = 0"
SQL["purchases_building"] = SQL["purchases_type"] + " JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING'"
SQL["documents_toxic"] = f"SELECT p.* FROM ({SQL['document_lines']}) p JOIN labels ON sid = doc_id WHERE toxic = 1"
SQL["documents_harmless"] = f"SELECT p.* FROM ({SQL['document_lines']}) p JOIN labels ON sid = doc_id WHERE toxic = 0"
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
for _segment in SEGMENTS:
    SQL[f"purchases_{_segment.lower()}"] = SQL["purchases_type"] + f" JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = '{_segment}'"
for _days in (1, 5, 10, 15, 30):
    SQL[f"windows_{_days}"] = SQL["windows_10"].replace("/ 10)", f"/ {_days})")
    SQL[f"slots_{_days}"] = f"SELECT user_id || '#' || CAST(floor(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) / {_days}) AS VARCHAR) AS sid, CAST(floor(epoch_us(ts) / {_days * 86_400_000_000 // 10}) AS BIGINT) AS eid, event_type || json_extract_string(props, '$.k') AS item FROM events"
#: Events a sequence and items an event of the cuts that the experiments take.
CUTS = ((10, 2.5), (10, 5), (20, 2.5), (2, 1.25), (4, 1.25), (8, 1.25), (4, 2.5))
for _events, _items in CUTS:
    SQL[f"cut_{_events}_{_items}"] = f"SELECT user_id || '#' || CAST(eid // {_events} AS VARCHAR) AS sid, eid, item FROM (SELECT user_id, (row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1) * 100 // {round(100 * _items)} AS eid, event_type || '#' || CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) // 25 AS VARCHAR) AS item FROM events)"
_DAYS = SQL["user_days"].replace("AS item FROM events", "AS item, min(CASE WHEN event_type = 'error' THEN ts END) OVER (PARTITION BY user_id, CAST(ts AS DATE)) AS first FROM events WHERE user_id % 2 = {0}")
for _odd, _name in ((0, "even"), (1, "odd")):
    SQL[f"failing_{_name}"] = f"SELECT sid, eid, item FROM ({_DAYS.format(_odd)}) WHERE eid < first"
    SQL[f"sound_{_name}"] = f"SELECT sid, eid, item FROM ({_DAYS.format(_odd)}) WHERE first IS NULL"
