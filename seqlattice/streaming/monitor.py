"""Alarms once a selected pattern has been seen, in batch and as a stream."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import escaped, parse_key, wall_micros
from ..operators import layout
from ..operators.counting import meet
from ..plans.parts import _blob, _unblob


def monitor_batch(log: DataFrame, patterns: DataFrame) -> DataFrame:
    """(sid, pattern, eid): when each sequence first completes each pattern; log: sid, eid, item."""
    db = layout.to_horizontal(log.select("sid", "eid", escaped(F.col("item")).alias("item")))
    def step(at, w):
        fits = F.filter("events", lambda e: (e["eid"] > at) & (F.size(F.array_except(w, e["items"])) == 0))
        return F.when(at.isNotNull(), F.array_min(F.transform(fits, lambda e: e["eid"])))

    done = F.aggregate("wanted", F.lit(-(1 << 62)).cast("long"), step)
    return meet(db, patterns).select("sid", "pattern", done.alias("eid")).where("eid is not null")


def _packed(**columns) -> bytes:
    return _blob(**{name: c if isinstance(c, np.ndarray) else pa.array(c, pa.large_string()) for name, c in columns.items()})


def monitor_stream(events: DataFrame, patterns: list[str], watermark: str = "1 day", idle_ms: int = 7 * 86_400_000, buckets: int = 256) -> DataFrame:
    """(sid, pattern, eid) as a stream from (sid string, ts timestamp, items array<string>); eid: microseconds of the wall clock.

    Rows wait until the watermark has passed them and are then taken in time order, all rows of
    one time as one event, so neither batches nor their order matter to the alarms; rows that
    come later than the watermark are dropped. Sequences are dealt over buckets by hash, and a
    bucket's state is packed: the rows that wait, and for each sequence that has begun a pattern
    the events matched so far and the time of the last one; it goes after idle_ms without rows.
    A batch and a bucket make one call, however many sequences there are. The number of buckets
    must stay while a query's checkpoint is used. What the watermark has not passed when a query
    ends is not judged yet.
    """
    wanted = [(p, [frozenset(e) for e in parse_key(p)]) for p in sorted(set(patterns))]
    n, never = len(wanted), -(1 << 62)

    def advance(key, batches, state):
        waiting, begun = [], {}
        if state.exists:
            rows, progress = state.get
            held = _unblob(rows)
            waiting.append(pd.DataFrame({"sid": held["sid"].to_pylist(), "t": held["t"].to_numpy(), "eid": held["eid"].to_numpy(), "item": held["item"].to_pylist()}, copy=False))
            held = _unblob(progress)
            at, when = (held[c].to_numpy().reshape(-1, n).tolist() for c in ("at", "when"))
            begun = dict(zip(held["sid"].to_pylist(), zip(held["last"].to_pylist(), at, when)))
        if not state.hasTimedOut:
            waiting += [pdf[["sid", "t", "eid", "item"]] for pdf in batches]
        rows = pd.concat(waiting, ignore_index=True)
        passed = state.getCurrentWatermarkMs()
        late = (rows["t"] < passed * 1000).to_numpy()
        due, rows = rows[late], rows[~late]
        codes, sids = pd.factorize(due["sid"], use_na_sentinel=False)
        sids = [None if pd.isna(x) else x for x in sids]
        order = np.lexsort((due["t"].to_numpy(), codes))
        due, codes = due.iloc[order], codes[order]
        t = due["t"].to_numpy()
        cuts = np.flatnonzero(np.r_[True, (np.diff(codes) != 0) | (np.diff(t) != 0)]) if len(t) else np.zeros(0, np.int64)
        items, ends = due["item"].tolist(), [*cuts[1:].tolist(), len(t)]
        out = []
        for i, j, code, now, eid in zip(cuts.tolist(), ends, codes[cuts].tolist(), t[cuts].tolist(), due["eid"].to_numpy()[cuts].tolist()):
            sid, have = sids[code], {*items[i:j]}
            last, at, when = begun.get(sid) or (never, [0] * n, [never] * n)
            for k, (name, steps) in enumerate(wanted):
                if at[k] < len(steps) and now > when[k] and steps[at[k]] <= have:
                    at[k], when[k] = at[k] + 1, now
                    if at[k] == len(steps):
                        out.append((sid, name, eid))
            if any(at):  # a sequence that has begun nothing is like a new one
                begun[sid] = max(last, now), at, when
        idle = {sid for sid, x in begun.items() if x[0] // 1000 + idle_ms < passed}
        if idle:
            idle -= set(rows["sid"].where(rows["sid"].notna(), None))
            begun = {sid: x for sid, x in begun.items() if sid not in idle}
        wakes = [t // 1000 + 1 for t in rows["t"].nsmallest(1).tolist()]
        if begun:
            wakes.append(min(x[0] for x in begun.values()) // 1000 + idle_ms + 1)
        if wakes:
            last, at, when = ([x[i] for x in begun.values()] for i in range(3))
            flat = lambda x: np.array(x, np.int64).ravel()
            progress = _packed(sid=[*begun], last=flat(last), at=flat(at), when=flat(when))
            state.update((_packed(sid=rows["sid"], t=rows["t"].to_numpy(), eid=rows["eid"].to_numpy(), item=rows["item"]), progress))
            state.setTimeoutTimestamp(max(min(wakes), passed + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=["sid", "pattern", "eid"])

    flow = events.withWatermark("ts", watermark).where("ts is not null")
    bucket = F.pmod(F.xxhash64("sid"), F.lit(buckets)).cast("int").alias("bucket")
    # outer, or else rows without items are filtered out before they can move the watermark
    flow = flow.select(bucket, "sid", "ts", F.unix_micros("ts").alias("t"), wall_micros("ts").alias("eid"), F.explode_outer("items").alias("item")).where("item is not null")
    return flow.groupBy("bucket").applyInPandasWithState(advance, "sid string, pattern string, eid long", "rows binary, progress binary", "append", "EventTimeTimeout")


def monitor_quality(alarms: DataFrame, labels: DataFrame) -> DataFrame:
    """One row: alarmed and failing sequences, precision of alarms, share of failures signalled."""
    seen = alarms.select("sid").distinct().withColumn("alarm", F.lit(True))
    both = labels.join(seen, "sid", "left").select("is_bad", F.coalesce("alarm", F.lit(False)).alias("alarm"))
    counts = both.agg(F.count_if("alarm").alias("alarmed"), F.count_if("is_bad").alias("failing"), F.count_if(F.col("alarm") & F.col("is_bad")).alias("hits"))
    return counts.select("alarmed", "failing", "hits", F.round(F.try_divide("hits", "alarmed"), 6).alias("precision"), F.round(F.try_divide("hits", "failing"), 6).alias("signalled"))


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, watermark: str = "2 days") -> DataFrame:
    """Events by type in tumbling or sliding windows, each event_id once; works on streams and tables."""
    if events.isStreaming:
        events = events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
    return events.groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "8 hours") -> DataFrame:
    """Events of each user's sessions."""
    if events.isStreaming:
        events = events.withWatermark("ts", "2 days")
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
