"""Search inside one class in memory, breadth first or depth first, on sorted NumPy lists.

A list is one int64 array of sid rank times width plus time rank, so an equality join is a
sorted intersection and a temporal join a lookup of each sequence's first left time.
"""

from __future__ import annotations

from collections import deque

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class ClassSearch:
    """All frequent patterns that begin with the given prefix of codes."""

    def __init__(self, lists: dict[int, np.ndarray], width: int, min_sup: int, pairs: set, search: str = "dfs", prune: str = "none", max_k: int | None = None):
        self.lists, self.width, self.min_sup, self.pairs = lists, width, min_sup, pairs
        self.search, self.prune, self.max_k = search, prune, max_k
        self.high_water = self.live = self.joins = self.avoided = 0
        self.known: set[str] = set()
        self.done: set[str] = set()

    def support(self, keys: np.ndarray) -> int:
        sids = keys // self.width
        return int(np.count_nonzero(np.diff(sids))) + 1 if len(sids) else 0

    def temporal(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        sids, at = np.unique(left // self.width, return_index=True)
        first, own = left[at], right // self.width
        place = np.minimum(np.searchsorted(sids, own), len(sids) - 1)
        return right[(sids[place] == own) & (right > first[place])]

    def allowed(self, pid: str, k: int) -> bool:
        """Pruning by subsequences whose class has been worked off; others are not asked."""
        if self.prune == "none" or k < 3:
            return True
        events = [e.split(",") for e in pid.split(">")]
        for i, e in enumerate(events):
            for j in range(len(e)):
                less = [x for x in (*events[:i], e[:j] + e[j + 1 :], *events[i + 1 :]) if x]
                above = ">".join(",".join(x) for x in (*less[:-1], less[-1][:-1]) if x)
                if above in self.done and ">".join(map(",".join, less)) not in self.known:
                    self.avoided += 1
                    return False
        return True

    def outcomes(self, atoms: list, k: int):
        """Children of each atom: (pid, kind, item, list), grouped by the left atom's class.

        Atoms go from the last to the first, so that classes of later atoms can prune.
        """
        for pid, kind, item, left in reversed(atoms):
            children = []
            for _, other_kind, other, right in atoms:
                if kind == other_kind and item < other and (item, other, "SET") in self.pairs:
                    self._try(children, f"{pid},{other}", "E", other, left, right, k)
                if other_kind == "S" and (item, other, "SEQ") in self.pairs:
                    self._try(children, f"{pid}>{other}", "S", other, left, right, k)
            self.done.add(pid)
            yield children

    def _try(self, children: list, pid: str, kind: str, item: int, left, right, k: int) -> None:
        if not self.allowed(pid, k):
            return
        self.joins += 1
        keys = np.intersect1d(left, right, assume_unique=True) if kind == "E" else self.temporal(left, right)
        if self.support(keys) >= self.min_sup:
            self.known.add(pid)
            children.append((pid, kind, item, keys))

    def _weigh(self, atoms: list, sign: int) -> None:
        self.live += sign * sum(a[3].nbytes for a in atoms)
        self.high_water = max(self.high_water, self.live)

    def run(self, prefix: str):
        """(pid, support), the prefix left out; each class is dropped once its children are made."""
        events = [[int(c) for c in e.split(",")] for e in prefix.split(">")]
        at = None
        for e in events:
            for i, item in enumerate(e):
                own = self.lists.get(item, np.zeros(0, np.int64))
                at = own if at is None else np.intersect1d(at, own, assume_unique=True) if i else self.temporal(at, own) if len(at) else at
        last, k = events[-1][-1], sum(map(len, events)) + 1
        if at is None or self.support(at) < self.min_sup or (self.max_k is not None and k > self.max_k):
            return
        atoms: list = []
        for item, own in sorted(self.lists.items()):
            if item > last and (last, item, "SET") in self.pairs:
                self._try(atoms, f"{prefix},{item}", "E", item, at, own, 2)
            if (last, item, "SEQ") in self.pairs:
                self._try(atoms, f"{prefix}>{item}", "S", item, at, own, 2)
        self.done.add(prefix)
        waiting = deque([(atoms, k)] if atoms else [])
        self._weigh(atoms, 1)
        while waiting:
            atoms, k = waiting.pop() if self.search == "dfs" else waiting.popleft()
            for pid, _, _, keys in atoms:
                yield pid, self.support(keys)
            if self.max_k is None or k < self.max_k:
                for children in self.outcomes(atoms, k + 1):
                    if children:
                        self._weigh(children, 1)
                        waiting.append((children, k + 1))
            self._weigh(atoms, -1)


def mine_classes(lists: DataFrame, classes: DataFrame, pairs: list[tuple], min_sup: int, search: str, prune: str, max_k: int | None) -> DataFrame:
    """(pid, support) found in all classes; lists (code, sid, eids), classes (prefix, item).

    classes names every item that a class needs; each class is one group of rows and one
    task's memory, so heavy classes must have been split (plans.classes).
    """
    if search not in ("bfs", "dfs") or prune not in ("none", "class"):
        raise ValueError("local search is 'bfs' or 'dfs', its prune 'none' or 'class'")
    shared = lists.sparkSession.sparkContext.broadcast(pairs)

    def kernel(pdf: pd.DataFrame):
        sizes = pdf["eids"].map(len).to_numpy()
        sids = np.repeat(np.unique(pdf["sid"], return_inverse=True)[1], sizes)
        times = np.concatenate(pdf["eids"].to_numpy())
        moments, at = np.unique(times, return_inverse=True)
        keys, items = sids * len(moments) + at, np.repeat(pdf["code"].to_numpy(), sizes)
        order = np.lexsort((keys, items))
        keys, items = keys[order], items[order]
        cuts = [0, *(np.flatnonzero(np.diff(items)) + 1), len(items)]
        own = {int(items[i]): keys[i:j] for i, j in zip(cuts, cuts[1:])}
        s = ClassSearch(own, len(moments), min_sup, set(map(tuple, shared.value)), search, prune, max_k)
        found = list(s.run(pdf["prefix"].iloc[0]))
        return pd.DataFrame(found, columns=["pid", "support"])

    rows = classes.join(lists, classes["item"] == lists["code"]).select("prefix", "code", "sid", "eids")
    return rows.groupBy("prefix").applyInPandas(kernel, "pid string, support long")
