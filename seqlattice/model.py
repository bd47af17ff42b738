"""Declared schemas, thresholds, canonical keys and item coding.

A pattern is a tuple of events, an event a sorted tuple of items. Inside the relational engine
a pattern is a string of item codes, items of an event joined by a comma and events by '>';
codes follow the items' order, so sorted codes are sorted items.
"""

from __future__ import annotations

import tempfile
from decimal import ROUND_CEILING, Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EVENT_LOG = "sid string, eid long, item string"
IDLIST = "pid string, sid long, eids array<long>"
PATTERNS = "pattern string, k int, n_events int, support long, rel_support double"

Pattern = tuple[tuple[str, ...], ...]


def resolve_support(min_sup: float | int, sequences: int) -> int:
    """Absolute threshold: an int counts sequences, a float in (0, 1] is a share, rounded up exactly."""
    if isinstance(min_sup, bool) or (isinstance(min_sup, float) and not 0 < min_sup <= 1) or min_sup <= 0:
        raise ValueError("min_sup is an int of at least 1 or a float in (0, 1]")
    if isinstance(min_sup, int):
        return min_sup
    return max(1, int((Decimal(repr(min_sup)) * sequences).to_integral_value(ROUND_CEILING)))


def _escape(item: str) -> str:
    return item.replace("\\", "\\\\").replace(" ", "\\ ").replace(">", "\\>")


def key_of(pattern: Pattern) -> str:
    return " -> ".join(" ".join(map(_escape, event)) for event in pattern)


def parse_key(key: str) -> Pattern:
    events, item, event, i = [], "", [], 0
    while i < len(key):
        if key[i] == "\\":
            item, i = item + key[i + 1], i + 2
        elif key.startswith(" -> ", i):
            events.append((*event, item))
            event, item, i = [], "", i + 4
        elif key[i] == " ":
            event, item, i = [*event, item], "", i + 1
        else:
            item, i = item + key[i], i + 1
    return (*events, (*event, item)) if key else ()


def escaped(item: Column) -> Column:
    return F.replace(F.replace(F.replace(item, F.lit("\\"), F.lit("\\\\")), F.lit(" "), F.lit("\\ ")), F.lit(">"), F.lit("\\>"))


def wall_micros(c) -> Column:
    """Microseconds of the wall clock since 1970, whatever the session's time zone."""
    c = F.col(c) if isinstance(c, str) else c
    whole = F.datediff(F.to_date(c), F.lit("1970-01-01")).cast("long") * 86_400 + F.hour(c) * 3600 + F.minute(c) * 60
    return whole * 1_000_000 + (F.date_part(F.lit("SECOND"), c) * 1_000_000).cast("long")


def as_eid(log: DataFrame, c: str = "eid") -> Column:
    kind = log.schema[c].dataType
    if isinstance(kind, T.TimestampNTZType):
        return wall_micros(c)
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(c)
    return F.unix_date(c).cast("long") if isinstance(kind, T.DateType) else F.col(c).cast("long")


def validate_events(log: DataFrame, on_null: str = "drop") -> DataFrame:
    """EVENT_LOG rows of any table with sid, eid and item: one event per (sid, eid), items once.

    on_null: 'drop' leaves out rows where one of the three is null, 'error' raises at run time.
    """
    missing = {"sid", "eid", "item"} - set(log.columns)
    if missing:
        raise ValueError(f"the event log lacks {sorted(missing)}")
    out = log.select(F.col("sid").cast("string").alias("sid"), as_eid(log).alias("eid"), F.col("item").cast("string").alias("item"))
    if on_null == "error":
        return out.select(*[F.coalesce(c, F.raise_error(F.lit(f"null {c}")).cast(t)).alias(c) for c, t in out.dtypes])
    if on_null != "drop":
        raise ValueError("on_null is 'drop' or 'error'")
    return out.na.drop()


def checkpoint_home(spark) -> str:
    """The folder that all workers share; a temporary one serves only where they are this machine."""
    home = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not home and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return home or tempfile.mkdtemp(prefix="store-")


def checkpoint(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(checkpoint_home(df.sparkSession))
    return df.checkpoint()


def decode(found: DataFrame, items: DataFrame, sequences: int) -> DataFrame:
    """PATTERNS rows of (pid, support); items is the dictionary (code, item) of frequent items."""
    names = items.agg(F.transform(F.array_sort(F.collect_list(F.struct("code", "item"))), lambda x: escaped(x["item"])).alias("names"))
    events = F.split("pid", ">")
    spelled = F.array_join(F.transform(events, lambda e: F.array_join(F.transform(F.split(e, ","), lambda c: F.get("names", c.cast("int"))), " ")), " -> ")
    k = F.aggregate(events, F.lit(0), lambda n, e: n + F.size(F.split(e, ",")))
    return found.join(F.broadcast(names)).select(spelled.alias("pattern"), k.alias("k"), F.size(events).alias("n_events"), F.col("support").cast("long").alias("support"), (F.col("support") / F.lit(max(1, sequences))).alias("rel_support"))
