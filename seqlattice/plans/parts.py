"""Level-wise search over parts: whole sequences packed together, whose lists never travel.

A part holds some of the sequences entire, as one compressed row: each event's sequence and, for
every item, the sorted numbers of its events. Id-lists are joined inside a part, a class at a time,
and only packed counts leave it, so what is written is the packed log and a few bytes a candidate.
Event numbers rise with (sid, eid), so a temporal join compares numbers of one sequence.
A level's patterns and candidates are held on the driver and by every worker, candidates as numbers in arrays.
"""

from __future__ import annotations

import uuid
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import _escape, as_eid, checkpoint_home, resolve_support, validate_events

#: Stored bytes of input a part is made of, rows packed at once, and pairs listed at once.
PART_BYTES, PACK_ROWS, PAIR_CHUNK = 4 << 20, 2_000_000, 4_000_000
#: Pairs of up to this many are counted in a table, others by sorting.
TABLE_PAIRS = 1 << 24
#: Counts of candidates that leave a task as one row.
COUNT_CHUNK = 1 << 18
WORDS = 4  # of an item's signature: 64 groups of sequences each
_NEVER = np.iinfo(np.int32).max


# ---------------------------------------------------------------- packing
def _blob(**columns) -> bytes:
    arrays = [c if isinstance(c, pa.Array) else pa.array(c) for c in columns.values()]
    lists = [pa.LargeListArray.from_arrays(pa.array([0, len(a)], pa.int64()), a) for a in arrays]
    batch, sink = pa.RecordBatch.from_arrays(lists, list(columns)), pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _unblob(blob: bytes) -> dict[str, pa.Array]:
    batch = pa.ipc.open_stream(blob).read_next_batch()
    return {name: batch.column(i).values for i, name in enumerate(batch.schema.names)}


def _strings(a: pa.ChunkedArray) -> tuple[pa.Array, np.ndarray]:
    coded = pa.concat_arrays([c.cast(pa.large_string()) for c in a.chunks]).dictionary_encode()
    return coded.dictionary, coded.indices.to_numpy()


def _used(names: pa.Array, codes: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    kept, at = np.unique(codes, return_inverse=True)
    return names.take(pa.array(kept)), at.astype(np.int32)


def _flush(held: list, tag: int):
    table = pa.Table.from_batches(held)
    sids, sid = _strings(table["sid"])
    value = table["eid" if tag == 0 else "is_bad"].to_numpy()
    bucket = table["bucket"].to_numpy()
    if tag == 0:
        flat, row = pc.list_flatten(table["items"]), pc.list_parent_indices(table["items"]).to_numpy()
        there = flat.is_valid().to_numpy()
        items, item = _strings(flat.filter(pa.array(there)))
        row = row[there]
        sid, value, bucket = sid[row], value[row], bucket[row]
    if not len(bucket):
        return
    order = np.argsort(bucket, kind="stable")
    cuts = [0, *(np.flatnonzero(np.diff(bucket[order])) + 1), len(order)]
    rows = []
    for i, j in zip(cuts, cuts[1:]):
        own = order[i:j]
        own_sids, own_sid = _used(sids, sid[own])
        columns = {"sids": own_sids, "sid": own_sid, "value": value[own]}
        if tag == 0:
            columns["items"], columns["item"] = _used(items, item[own])
        rows.append((int(bucket[own[0]]), tag, _blob(**columns)))
    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int32(), pa.binary()))], ["bucket", "tag", "blob"])


def _packer(tag: int):
    def run(batches):
        held, n = [], 0
        for b in batches:
            if b.num_rows:
                held.append(b)
                n += len(b["items"].flatten()) if tag == 0 else b.num_rows
            if n >= PACK_ROWS:
                yield from _flush(held, tag)
                held, n = [], 0
        if held:
            yield from _flush(held, tag)

    return run


def _joined(blobs: list[dict], names: str, codes: str) -> tuple[pa.Array, np.ndarray]:
    """The blobs' strings as one list without repetition, and their rows' places in it."""
    coded = pa.concat_arrays([b[names] for b in blobs]).dictionary_encode()
    place, parts, at = coded.indices.to_numpy(), [], 0
    for b in blobs:
        parts.append(place[at + b[codes].to_numpy()])
        at += len(b[names])
    return coded.dictionary, np.concatenate(parts)


def _part(bucket: int, bad: bool | None, sid: np.ndarray, eid: np.ndarray, item: np.ndarray, names: pa.Array) -> tuple:
    """One part's row; every (sid, eid, item) counts once."""
    moments, moment = np.unique(eid, return_inverse=True)
    seqs, sid = np.unique(sid, return_inverse=True)
    events, event = np.unique(sid * len(moments) + moment, return_inverse=True)
    ev_sid = (events // len(moments)).astype(np.int32)
    keys = np.unique(item.astype(np.int64) * len(events) + event)
    item, event = keys // len(events), (keys % len(events)).astype(np.int32)
    own = ev_sid[event]
    starts = np.flatnonzero(np.r_[True, np.diff(item) != 0])
    new = np.r_[True, (np.diff(item) != 0) | (np.diff(own) != 0)]
    group = (own.astype(np.int64) + 37 * bucket) % (64 * WORDS)
    bit = np.left_shift(np.uint64(1), (group % 64).astype(np.uint64))
    sums = [np.bitwise_or.reduceat(np.where(group // 64 == w, bit, np.uint64(0)), starts).view(np.int64) for w in range(WORDS)]
    blob = _blob(ev_sid=ev_sid, starts=np.r_[starts, len(item)], event=event)
    return (bucket, bad, len(seqs), names.take(pa.array(item[starts])).to_pylist(), np.add.reduceat(new.astype(np.int64), starts), *sums, blob)


_PART = pa.schema([("bucket", pa.int32()), ("bad", pa.bool_()), ("n", pa.int64()), ("items", pa.list_(pa.string())), ("supports", pa.list_(pa.int64())), *[(f"w{w}", pa.list_(pa.int64())) for w in range(WORDS)], ("blob", pa.binary())])
_PART_SQL = "bucket int, bad boolean, n long, items array<string>, supports array<long>, " + "".join(f"w{w} array<long>, " for w in range(WORDS)) + "blob binary"


def _merger(labelled: bool):
    def run(table: pa.Table) -> pa.Table:
        bucket, rows = table["bucket"][0].as_py(), []
        blobs = {0: [], 1: []}
        for tag, blob in zip(table["tag"].to_pylist(), table["blob"]):
            blobs[tag].append(_unblob(blob.as_buffer()))
        if blobs[0]:
            sids, sid = _joined(blobs[0], "sids", "sid")
            names, item = _joined(blobs[0], "items", "item")
            eid = np.concatenate([b["value"].to_numpy() for b in blobs[0]])
            if not labelled:
                rows.append(_part(bucket, None, sid, eid, item, names))
            for bad in (True, False) if labelled and blobs[1] else ():
                named, label = _joined(blobs[1], "sids", "sid")
                flag = np.concatenate([b["value"].to_numpy(zero_copy_only=False) for b in blobs[1]])
                wanted = named.take(pa.array(np.unique(label[flag == bad])))
                kept = pc.is_in(sids, value_set=wanted).to_numpy(zero_copy_only=False)[sid]
                if kept.any():
                    rows.append(_part(bucket, bad, sid[kept], eid[kept], item[kept], names))
        return pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows), _PART)] if rows else [pa.array([], f.type) for f in _PART], schema=_PART)

    return run


def _stored_bytes(log: DataFrame) -> int | None:
    leaves = log._jdf.queryExecution().optimizedPlan().collectLeaves()
    total = sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.length()))
    return total if total < 1 << 50 else None


def _listed(log: DataFrame) -> DataFrame:
    """sid, eid and items of a log that has one item or an array of them a row; without null sid and eid."""
    if "items" not in log.columns:
        return validate_events(log).select("sid", "eid", F.array("item").alias("items"))
    return log.select(F.col("sid").cast("string").alias("sid"), as_eid(log).alias("eid"), "items").na.drop(subset=["sid", "eid"])


def pack(log: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """The log's parts, written to the shared folder; with labels (sid, is_bad), bad and good apart.

    Sequences without a label are left out then. One exchange, of packed rows. log: sid, eid and item, or
    items instead, an array of strings: such rows reach Python whole, and their nulls are no items.
    """
    log, spark = _listed(log), log.sparkSession
    size = _stored_bytes(log)
    n = max(2 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")) if size is None else size // PART_BYTES)
    bucket = F.pmod(F.xxhash64("sid"), F.lit(n)).cast("int").alias("bucket")
    packed = log.select(bucket, "sid", "eid", "items").mapInArrow(_packer(0), "bucket int, tag int, blob binary")
    if labels is not None:
        named = labels.select(F.col("sid").cast("string").alias("sid"), "is_bad").na.drop()
        packed = packed.unionAll(named.select(bucket, "sid", "is_bad").mapInArrow(_packer(1), "bucket int, tag int, blob binary"))
    path = f"{checkpoint_home(spark)}/parts-{uuid.uuid4().hex}"
    # a given number of partitions, so that parts are not drawn together into few tasks and files
    packed.repartition(n, "bucket").groupBy("bucket").applyInArrow(_merger(labels is not None), _PART_SQL).write.parquet(path)
    return spark.read.schema(_PART_SQL).parquet(path)


# ---------------------------------------------------------------- one part
def _lists(row: dict, names: pa.Array):
    """(ev_sid, codes, starts, event): the lists of the part's items that have a code, in code order."""
    held = {k: v.to_numpy() for k, v in _unblob(row["blob"].as_buffer()).items()}
    code = pc.index_in(row["items"].values.cast(pa.large_string()), value_set=names)
    at = np.flatnonzero(code.is_valid().to_numpy(zero_copy_only=False))
    code = code.fill_null(-1).to_numpy()[at]
    order = np.argsort(code)
    at, code = at[order], code[order]
    starts, ends = held["starts"][at], held["starts"][at + 1]
    sizes = ends - starts
    event = held["event"][np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())]
    return held["ev_sid"], code, np.r_[0, np.cumsum(sizes)], event


def _rows(batches):
    for batch in batches:
        for i in range(batch.num_rows):
            yield {name: batch.column(j)[i] for j, name in enumerate(batch.schema.names)}


def _meetings(groups: np.ndarray, bounds: np.ndarray):
    """(left, right) places of all ordered pairs within a group, some groups at a time.

    groups: sorted; bounds: sorted, equal or coarser, and never parted.
    """
    if not len(groups):
        return
    starts = np.flatnonzero(np.r_[True, np.diff(groups) != 0])
    sizes = np.diff(np.r_[starts, len(groups)])
    work = np.cumsum(sizes.astype(np.int64) ** 2)
    last = np.flatnonzero(np.r_[np.diff(bounds[starts]) != 0, True])
    i = 0
    while i < len(starts):
        base = work[i - 1] if i else 0
        fits = last[(np.searchsorted(work[last], base + PAIR_CHUNK, "right") - 1)]
        j = int(fits) + 1 if fits >= i else int(last[np.searchsorted(last, i)]) + 1
        first, size = np.repeat(starts[i:j], sizes[i:j]), np.repeat(sizes[i:j], sizes[i:j])
        left = np.repeat(np.arange(starts[i], starts[i] + len(size)), size)
        ahead = np.arange(len(left)) - np.repeat(np.cumsum(size) - size, size)
        yield left, np.repeat(first, size) + ahead
        i = j


class _Tally:
    """Counts of long keys, in a table or by sorting."""

    def __init__(self, n: int):
        self.table = np.zeros(n, np.int64) if n <= TABLE_PAIRS else None
        self.keys, self.counts, self.held = [], [], 0

    def add(self, keys: np.ndarray) -> None:
        if self.table is not None:
            self.table += np.bincount(keys, minlength=len(self.table))
        elif len(keys):
            k, n = np.unique(keys, return_counts=True)
            self.keys.append(k)
            self.counts.append(n)
            self.held += len(k)

    def take(self):
        if self.table is not None:
            k = np.flatnonzero(self.table)
            n, self.table[:] = self.table[k], 0
        elif self.held:
            all_keys, all_counts = np.concatenate(self.keys), np.concatenate(self.counts)
            k, at = np.unique(all_keys, return_inverse=True)
            n = np.bincount(at, weights=all_counts, minlength=len(k)).astype(np.int64)
            self.keys, self.counts, self.held = [], [], 0
        else:
            return
        for i in range(0, len(k), 1_000_000):
            yield pa.RecordBatch.from_arrays([pa.array(k[i : i + 1_000_000]), pa.array(n[i : i + 1_000_000])], ["key", "n"])


def _pair_counter(shared, min_sup: int):
    """Counts (first, second, relation) of all pairs of items, key (first * n + second) * 2 + SET.

    In a large alphabet a pair is left out at once if the items' signatures tell that too many
    of one item's sequences lack the other; no pair of min_sup sequences is lost.
    """

    def run(batches):
        names, supports, words = shared.value
        n = len(names)
        tally, sparse = _Tally(2 * n * n), 2 * n * n > TABLE_PAIRS
        spare = supports - min_sup

        def possible(code, left, right):
            if not sparse:
                return left, right
            for a, b in ((0, 1), (1, 0)):
                x, y = code[(left, right)[a]], code[(left, right)[b]]
                lacks = sum(np.bitwise_count(w[x] & ~w[y]).astype(np.int64) for w in words)
                kept = lacks <= spare[x]
                left, right = left[kept], right[kept]
            return left, right

        for row in _rows(batches):
            ev_sid, codes, starts, event = _lists(row, names)
            code = np.repeat(codes.astype(np.int64), np.diff(starts))
            # each item's first and last event in each of its sequences
            own = ev_sid[event]
            new = np.flatnonzero(np.r_[True, (np.diff(code) != 0) | (np.diff(own) != 0)]) if len(event) else np.zeros(0, np.int64)
            c, s, first = code[new], own[new], event[new]
            last = event[np.r_[new[1:], len(event)] - 1] if len(event) else event
            order = np.argsort(s, kind="stable")
            c, s, first, last = c[order], s[order], first[order], last[order]
            for left, right in _meetings(s, s):
                left, right = possible(c, left, right)
                held = first[left] < last[right]
                tally.add((c[left[held]] * n + c[right[held]]) * 2)
            order = np.argsort(event, kind="stable")
            c, e = code[order], event[order]
            s = ev_sid[e].astype(np.int64)
            for left, right in _meetings(e, s):
                ordered = c[left] < c[right]
                left, right = possible(c, left[ordered], right[ordered])
                if len(left):
                    low = s[left[0]]
                    once = np.unique((s[left] - low) * (n * n) + c[left] * n + c[right])
                    tally.add(once % (n * n) * 2 + 1)
            if tally.held > 16 * PAIR_CHUNK // 8:
                yield from tally.take()
        yield from tally.take()

    return run


class _Class(NamedTuple):
    """Known patterns alike but for their last item, the atoms, and what is asked of joins of two of them.

    joins: the atom of the class above that gives each one's list, -1 if that is not known. below: (atom, its
    pattern) of classes needed further down. asked_s, asked_e: left * atoms + right, sorted; counted from at on.
    The atoms themselves are counted from alone on, if that is not -1.
    """

    event: np.ndarray  # does the item join the last event?
    item: np.ndarray
    joins: np.ndarray
    below: list
    asked_s: np.ndarray
    asked_e: np.ndarray
    at: int
    alone: int = -1


class _Lists(NamedTuple):
    """Id-lists of a class in one array: list i is event[starts[i] : starts[i + 1]]; sid goes with event."""

    starts: np.ndarray
    event: np.ndarray
    sid: np.ndarray


def _ranges(low: np.ndarray, size: np.ndarray) -> np.ndarray:
    """size[i] numbers from low[i] on, for each i."""
    return np.repeat(low - (np.cumsum(size) - size), size) + np.arange(size.sum())


class _Part:
    """One part's joins of id-lists."""

    def __init__(self, ev_sid: np.ndarray):
        sequences = int(ev_sid[-1]) + 1 if len(ev_sid) else 0
        self.first = np.full(sequences, _NEVER, np.int32)
        self.there = np.zeros(len(ev_sid), bool)
        self.end = np.searchsorted(ev_sid, np.arange(sequences), "right") - 1

    def extended(self, lists: _Lists, left: int, right: np.ndarray, event: np.ndarray) -> _Lists:
        """One list joined with others: equality joins where event holds, temporal ones elsewhere."""
        own = slice(lists.starts[left], lists.starts[left + 1])
        at, in_sid = lists.event[own], lists.sid[own]
        self.first[in_sid[::-1]] = at[::-1]
        self.there[at] = True
        size = np.where(right < 0, 0, lists.starts[right + 1] - lists.starts[right])
        place = _ranges(lists.starts[right], size)
        e = lists.event[place]
        kept = self.there[e] if event.all() else e > self.first[lists.sid[place]]
        if event.any() and not event.all():
            kept = np.where(np.repeat(event, size), self.there[e], kept)
        self.first[in_sid] = _NEVER
        self.there[at] = False
        kept = np.flatnonzero(kept)
        return _Lists(np.searchsorted(kept, np.r_[0, np.cumsum(size)]), e[kept], lists.sid[place[kept]])

    @staticmethod
    def _begins(lists: _Lists) -> np.ndarray:
        """Is the entry its sequence's first one in its list?"""
        new = np.ones(len(lists.event), bool)
        new[1:] = lists.sid[1:] != lists.sid[:-1]
        new[lists.starts[:-1][np.diff(lists.starts) > 0]] = True
        return new

    def supports(self, lists: _Lists) -> np.ndarray:
        return np.diff(np.r_[0, np.cumsum(self._begins(lists))][lists.starts])

    def singly(self, lists: _Lists, asked: np.ndarray, event: bool) -> np.ndarray:
        """Supports of the asked joins, one left list after another."""
        n = len(lists.starts) - 1
        left, right = np.divmod(asked, n)
        cuts = np.searchsorted(left, np.arange(n + 1))
        counts = np.zeros(len(asked), np.int64)
        for i in np.flatnonzero((np.diff(cuts) > 0) & (np.diff(lists.starts) > 0)):
            own = right[cuts[i] : cuts[i + 1]]
            counts[cuts[i] : cuts[i + 1]] = self.supports(self.extended(lists, i, own, np.full(len(own), event)))
        return counts

    def temporal(self, lists: _Lists, asked: np.ndarray) -> np.ndarray:
        """Supports of the asked temporal joins: of lists' first and last times alone, of all at once if that is less work."""
        n = len(lists.starts) - 1
        sizes = np.diff(lists.starts)
        new = np.flatnonzero(self._begins(lists))
        atom, sid, low = np.repeat(np.arange(n), sizes)[new], lists.sid[new], lists.event[new]
        high = lists.event[np.r_[new[1:], len(lists.event)] - 1] if len(new) else low
        used = np.zeros((2, n), bool)
        for side, atoms in zip(used, np.divmod(asked, n)):
            side[atoms] = True
        order = np.flatnonzero(used[1][atom])
        order = order[np.argsort(high[order], kind="stable")]
        right, high = atom[order], high[order]
        order = np.flatnonzero(used[0][atom])
        order = order[np.argsort(low[order], kind="stable")]
        left, low, sid = atom[order], low[order], sid[order]
        # times rise with sequences: what follows within the sequence lies in one run
        begin = np.searchsorted(high, low, "right")
        size = np.searchsorted(high, self.end[sid], "right") - begin
        work = np.cumsum(size)
        if not len(work) or 3 * work[-1] > int(sizes[asked % n].sum()) + 2000 * int(np.count_nonzero(used[0])):
            return self.singly(lists, asked, False)
        counts, table = np.zeros(len(asked), np.int64), n * n <= max(TABLE_PAIRS >> 8, min(TABLE_PAIRS, 4 * int(work[-1])))
        tally = np.zeros(n * n if table else 0, np.int64)
        i = 0
        while i < len(work):
            j = max(i + 1, int(np.searchsorted(work, (work[i - 1] if i else 0) + (PAIR_CHUNK >> 3), "right")))
            keys = np.repeat(left[i:j] * n, size[i:j]) + right[_ranges(begin[i:j], size[i:j])]
            if table:
                tally += np.bincount(keys, minlength=len(tally))
            else:
                place = np.minimum(np.searchsorted(asked, keys), len(asked) - 1)
                place, m = np.unique(place[asked[place] == keys], return_counts=True)
                counts[place] += m
            i = j
        return tally[asked] if table else counts


def _pattern_counter(shared, n: int):
    """Counts of n candidates over each task's parts, by joins of id-lists class by class: (chunk, packed counts)."""

    def run(batches):
        names, classes = shared.value
        counts = np.zeros(n, np.int64)

        def count(part: _Part, name: str, lists: _Lists) -> None:
            own = classes[name]
            if own.alone >= 0:
                counts[own.alone : own.alone + len(own.item)] += part.supports(lists)
            at = own.at
            for asked, joined in ((own.asked_s, part.temporal), (own.asked_e, lambda *x: part.singly(*x, True))):
                if len(asked):
                    counts[at : at + len(asked)] += joined(lists, asked)
                    at += len(asked)
            for atom, child in own.below:
                if lists.starts[atom] < lists.starts[atom + 1]:
                    count(part, child, part.extended(lists, atom, classes[child].joins, classes[child].event))

        for row in _rows(batches):
            ev_sid, codes, starts, event = _lists(row, names)
            # of the root's atoms, which may be fewer than the part's items
            atoms = classes[""].item
            place = np.searchsorted(codes, atoms)
            held = np.r_[codes, -1][place] == atoms
            low, high = np.r_[starts, 0][place], np.r_[starts[1:], 0, 0][place]
            size = np.where(held, high - low, 0)
            event = event[_ranges(low, size)]
            count(_Part(ev_sid), "", _Lists(np.r_[0, np.cumsum(size)], event, ev_sid[event]))
        chunks = [(i // COUNT_CHUNK, _blob(counts=counts[i : i + COUNT_CHUNK])) for i in range(0, n, COUNT_CHUNK) if counts[i : i + COUNT_CHUNK].any()]
        yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in chunks], pa.int32()), pa.array([b for _, b in chunks], pa.binary())], ["chunk", "blob"])

    return run


def _adder(least: int):
    """Sums of a chunk's counts: (key, n) of those of at least that many, and all of them together as key -1."""

    def run(table: pa.Table) -> pa.Table:
        total = sum(_unblob(blob.as_buffer())["counts"].to_numpy() for blob in table["blob"])
        kept = np.flatnonzero(total >= least)
        keys = np.r_[-1, kept + table["chunk"][0].as_py() * COUNT_CHUNK]
        return pa.table({"key": keys.astype(np.int64), "n": np.r_[total.sum(), total[kept]].astype(np.int64)})

    return run


# ---------------------------------------------------------------- the search
def _events(pid: str) -> list[list[str]]:
    return [e.split(",") for e in pid.split(">")]


def _above(pid: str) -> str:
    """The pattern without its last item."""
    return pid[: max(pid.rfind(","), pid.rfind(">"), 0)]


def _atom(pid: str) -> tuple[str, str, int]:
    cut = max(pid.rfind(","), pid.rfind(">"))
    return pid[: max(cut, 0)], "E" if cut >= 0 and pid[cut] == "," else "S", int(pid[cut + 1 :])


def _deletions(pid: str) -> set[str]:
    events = _events(pid)
    return {">".join(",".join(x) for x in (*events[:i], [*e[:j], *e[j + 1 :]], *events[i + 1 :]) if x) for i, e in enumerate(events) for j in range(len(e))}


def _classes(known) -> dict[str, _Class]:
    """The classes of known patterns, with nothing asked of them."""
    atoms: dict[str, list] = {"": []}
    for pid in known:
        cls, kind, item = _atom(pid)
        atoms.setdefault(cls, []).append((kind == "E", item))
    classes, places, none = {}, {}, np.zeros(0, np.int64)
    for name in sorted(atoms, key=lambda c: len(_events(c)) + c.count(",") if c else 0):
        atoms[name].sort()
        places[name] = {atom: i for i, atom in enumerate(atoms[name])}
        joins = np.zeros(0, np.int64)
        if name:
            above, kind, _ = _atom(name)
            joins = np.array([places.get(above, {}).get((kind == "E" and event, item), -1) for event, item in atoms[name]], np.int64)
        classes[name] = _Class(np.array([e for e, _ in atoms[name]], bool), np.array([i for _, i in atoms[name]], np.int64), joins, [], none, none, 0)
    return classes


def _child(name: str, own: _Class, left: int, right: int, event: bool) -> str:
    """The pattern of a join of two atoms."""
    above = f"{name}{',' if own.event[left] else '>'}{own.item[left]}" if name else str(own.item[left])
    return f"{above}{',' if event else '>'}{own.item[right]}"


def _frequent_pair(pairs: np.ndarray, n: int, first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Which pairs of codes are among the sorted keys first * n + second."""
    keys = first * n + second
    place = np.minimum(np.searchsorted(pairs, keys), len(pairs) - 1)
    return pairs[place] == keys if len(pairs) else np.zeros(len(keys), bool)


def candidates(level: dict[str, int], classes: dict[str, _Class], pairs: dict[str, np.ndarray], n: int, prune: str) -> dict[str, _Class]:
    """Outcomes worth a join, as plans.levels.candidates finds them, of the level's patterns, asked of their classes.

    pairs: sorted keys of frequent pairs of the n items.
    """
    if prune not in ("none", "class", "full"):
        raise ValueError("prune is 'none', 'class' or 'full'")
    of = lambda pid: _events(pid)[0][0]
    out, at = {}, 0
    for name in {_above(pid): None for pid in level}:
        own = classes[name]
        m = len(own.item)
        found: dict[bool, list] = {False: [], True: []}
        for i in range(0, m, max(1, PAIR_CHUNK // m)):
            keys = np.arange(i * m, min(i + max(1, PAIR_CHUNK // m), m) * m)
            left, right = np.divmod(keys, m)
            for event, kind in ((False, "SEQ"), (True, "SET")):
                kept = (own.event[left] == own.event[right]) & (own.item[left] < own.item[right]) if event else ~own.event[right]
                kept[kept] = _frequent_pair(pairs[kind], n, own.item[left[kept]], own.item[right[kept]])
                found[event].append(keys[kept])
        asked = {event: np.concatenate(x) for event, x in found.items()}
        if prune != "none":
            for event, keys in asked.items():
                pids = [_child(name, own, *divmod(int(x), m), event) for x in keys]
                kept = [all(less in level for less in _deletions(p) if prune == "full" or of(less) == of(p)) for p in pids]
                asked[event] = keys[np.array(kept, bool)]
        small = np.int32 if m * m <= _NEVER else np.int64
        if len(asked[False]) + len(asked[True]):
            out[name] = own._replace(asked_s=asked[False].astype(small), asked_e=asked[True].astype(small), at=at)
            at += len(asked[False]) + len(asked[True])
    return out


def _totals(found: DataFrame, least: int = 1):
    rows = found.groupBy("key").agg(F.sum("n").alias("n")).where(F.col("n") >= least).toArrow()
    return rows["key"].to_pylist(), rows["n"].to_pylist()


def _count(parts: DataFrame, names: list[str], classes: dict[str, _Class], asked: dict[str, _Class], n: int, least: int):
    """(places, supports) of asked candidates of at least that support, in order, and the sum of all n supports."""
    needed: dict[str, _Class] = {}
    below: dict[str, list] = {name: [] for name in ("", *asked)}
    waiting = list(below)
    for name in waiting:
        needed[name] = asked.get(name, classes[name])
        if name:
            above, kind, item = _atom(name)
            if above not in below:
                below[above] = []
                waiting.append(above)
            atoms = classes[above]
            below[above].append((int(np.flatnonzero((atoms.event == (kind == "E")) & (atoms.item == item))[0]), name))
    needed = {name: own._replace(below=below[name]) for name, own in needed.items()}
    shared = parts.sparkSession.sparkContext.broadcast((pa.array(names, pa.large_string()), needed))
    packed = parts.select("items", "blob").mapInArrow(_pattern_counter(shared, n), "chunk int, blob binary")
    rows = packed.groupBy("chunk").applyInArrow(_adder(least), "key long, n long").toArrow()
    keys, sums = rows["key"].to_numpy(), rows["n"].to_numpy()
    order = np.argsort(keys, kind="stable")
    order = order[keys[order] >= 0]
    return keys[order], sums[order], int(sums[keys < 0].sum())


def count_patterns(parts: DataFrame, names: list[str], known: list[str], wanted: list[str]) -> list[int]:
    """Support in these parts of each wanted pattern of codes; known holds the patterns above them and their class."""
    classes, counts, at = _classes({*known, *wanted}), dict.fromkeys(wanted, 0), 0
    joins: dict[str, dict] = {}
    for pid in counts:
        left, kind, item = _atom(pid)
        if not left:
            continue
        name, left_kind, left_item = _atom(left)
        own = classes[name]
        one = np.flatnonzero((own.event == (left_kind == "E")) & (own.item == left_item))
        two = np.flatnonzero((own.event == (left_kind == "E" and kind == "E")) & (own.item == item))
        if len(one) and len(two):
            joins.setdefault(name, {})[kind == "E", int(one[0]) * len(own.item) + int(two[0])] = pid
    asked, order = {}, []
    if any(not _above(pid) for pid in counts):
        joins.setdefault("", {})
    for name, own in joins.items():
        keys = sorted(own)
        both = [np.array([k for event, k in keys if event == e], np.int64) for e in (False, True)]
        asked[name] = classes[name]._replace(asked_s=both[0], asked_e=both[1], at=at)
        at += len(keys)
        order += [own[k] for k in keys]
    if "" in asked:
        asked[""] = asked[""]._replace(alone=at)
        order += map(str, classes[""].item)
        at = len(order)
    if asked:
        places, sums, _ = _count(parts, names, classes, asked, at, 1)
        for i, n in zip(places.tolist(), sums.tolist()):
            if order[i] in counts:  # a single item may be known only
                counts[order[i]] = n
    return [counts[pid] for pid in wanted]


def frequent_items(parts: DataFrame, min_sup: int):
    """(names in order, supports, signature words) of items that min_sup sequences hold."""
    columns = ["items", "supports", *[f"w{w}" for w in range(WORDS)]]
    rows = parts.select(F.explode(F.arrays_zip(*columns)).alias("x")).groupBy(F.col("x.items").alias("item"))
    table = rows.agg(F.sum("x.supports").alias("support"), *[F.bit_or(f"x.w{w}").alias(f"w{w}") for w in range(WORDS)]).where(F.col("support") >= min_sup).toArrow()
    names = table["item"].to_pylist()
    order = np.array(sorted(range(len(names)), key=names.__getitem__), np.int64)
    column = lambda c: table[c].to_numpy()[order] if len(order) else np.zeros(0, np.int64)
    return [names[i] for i in order], column("support"), [column(f"w{w}").view(np.uint64) for w in range(WORDS)]


def search(parts: DataFrame, min_sup: float | int, prune: str = "none", max_k: int | None = None, report=None) -> tuple[dict[str, int], list[str], int]:
    """({pattern of codes: support}, items by code, sequences) of the parts' frequent patterns."""
    sequences = parts.agg(F.sum("n")).first()[0] or 0
    threshold = resolve_support(min_sup, sequences)
    names, supports, words = frequent_items(parts, threshold)
    found = {str(i): int(n) for i, n in enumerate(supports)}
    if report is not None:
        report.sequences, report.min_sup, report.scans, report.engine = sequences, threshold, 1, "parts"
        report.frequent[1], report.list_rows[1] = len(names), int(supports.sum())
    if not names or max_k == 1:
        return found, names, sequences
    n = len(names)
    shared = parts.sparkSession.sparkContext.broadcast((pa.array(names, pa.large_string()), supports, words))
    keys, counts = _totals(parts.select("items", "blob").mapInArrow(_pair_counter(shared, threshold), "key long, n long"), threshold)
    level, k = {}, 2
    for key, count in zip(keys, counts):
        first, second = divmod(key // 2, n)
        level[f"{first}{',' if key % 2 else '>'}{second}"] = count
    keys = np.sort(np.array(keys, np.int64))
    pairs = {"SEQ": keys[keys % 2 == 0] // 2, "SET": keys[keys % 2 == 1] // 2}
    asked, rows = len(level), sum(level.values())
    while True:
        if report is not None:
            report.scans, report.candidates[k] = report.scans + bool(asked), asked
            if asked:
                report.list_rows[k], report.frequent[k] = rows, len(level)
        found |= level
        if not level or (max_k is not None and k >= max_k):
            return found, names, sequences
        classes, k = _classes(found), k + 1
        wanted = candidates(level, classes, pairs, n, prune)
        asked = sum(len(x.asked_s) + len(x.asked_e) for x in wanted.values())
        places, counts, rows = _count(parts, names, classes, wanted, asked, threshold) if asked else ((), (), 0)
        level, ends = {}, [(name, x, x.at + len(x.asked_s), x.at + len(x.asked_s) + len(x.asked_e)) for name, x in wanted.items()]
        of = np.searchsorted([end for *_, end in ends], places, "right")
        for i, place, count in zip(of, places, counts):
            name, own, middle, _ = ends[i]
            key = int(own.asked_e[place - middle] if place >= middle else own.asked_s[place - own.at])
            level[_child(name, own, *divmod(key, len(own.item)), place >= middle)] = int(count)


def spell(pid: str, names: list[str]) -> str:
    return " -> ".join(" ".join(_escape(names[int(c)]) for c in e) for e in _events(pid))


def as_patterns(spark, found: dict[str, int], names: list[str], sequences: int) -> DataFrame:
    """PATTERNS rows."""
    schema = pa.schema([("pattern", pa.string()), ("k", pa.int32()), ("n_events", pa.int32()), ("support", pa.int64()), ("rel_support", pa.float64())])
    events = [_events(p) for p in found]
    columns = [[spell(p, names) for p in found], [sum(map(len, e)) for e in events], [len(e) for e in events], list(found.values()), [n / max(1, sequences) for n in found.values()]]
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema))
