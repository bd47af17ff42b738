"""The sequence lattice: order, joins, meets, classes and counts, on the driver.

These functions define what the distributed engines compute and serve planning and tests.
"""

from __future__ import annotations

from functools import cache
from itertools import combinations
from math import comb

from .model import Pattern


def length(p: Pattern) -> int:
    return sum(map(len, p))


def is_subsequence(a: Pattern, b: Pattern) -> bool:
    """Every event of a lies within a later and later event of b; taking the earliest is exact."""
    rest = iter(b)
    return all(any(set(event) <= set(other) for other in rest) for event in a)


def immediate_subsequences(p: Pattern) -> set[Pattern]:
    """All patterns with one item less."""
    out = set()
    for i, event in enumerate(p):
        for j in range(len(event)):
            less = event[:j] + event[j + 1 :]
            out.add(p[:i] + ((less,) if less else ()) + p[i + 1 :])
    return out


def generators(p: Pattern) -> tuple[Pattern, Pattern]:
    """The pattern without its last item, and without its last but one."""

    def without(n: int) -> Pattern:
        flat = [(i, x) for i, event in enumerate(p) for x in event]
        del flat[n]
        return tuple(tuple(x for j, x in flat if j == i) for i in sorted({i for i, _ in flat}))

    return without(-1), without(-2)


def downward_closure(patterns) -> set[Pattern]:
    """All non-empty subsequences of the patterns, themselves included."""
    done, todo = set(), set(patterns)
    while todo:
        p = todo.pop()
        if p and p not in done:
            done.add(p)
            todo |= immediate_subsequences(p)
    return done


def maximal(patterns) -> set[Pattern]:
    every = set(patterns)
    return {p for p in every if not any(p != q and is_subsequence(p, q) for q in every)}


def lattice_meet(*ps: Pattern) -> set[Pattern]:
    """Maximal common subsequences."""
    shared = set.intersection(*(downward_closure([p]) for p in ps))
    return maximal(shared)


def lattice_join(*ps: Pattern, most: int = 12) -> set[Pattern]:
    """Minimal common supersequences."""
    if sum(map(length, ps)) > most:
        raise ValueError("too many items for an exhaustive join")
    found: set[Pattern] = {ps[0]}
    for p in ps[1:]:
        found = {m for f in found for m in _merges(f, p)}
    return {p for p in found if not any(q != p and is_subsequence(q, p) for q in found)}


@cache
def _merges(a: Pattern, b: Pattern) -> frozenset[Pattern]:
    if not a or not b:
        return frozenset([a or b])
    out = {(a[0], *rest) for rest in _merges(a[1:], b)} | {(b[0], *rest) for rest in _merges(a, b[1:])}
    both = tuple(sorted(set(a[0]) | set(b[0])))
    return frozenset(out | {(both, *rest) for rest in _merges(a[1:], b[1:])})


def atoms(patterns) -> set[Pattern]:
    return {p for p in patterns if length(p) == 1}


def covers(a: Pattern, b: Pattern) -> bool:
    """b lies directly above a."""
    return a in immediate_subsequences(b)


def prefix(p: Pattern, k: int) -> Pattern:
    """The first k items, event bounds kept."""
    out, left = [], k
    for event in p:
        if left <= 0:
            break
        out.append(event[:left])
        left -= len(event)
    return tuple(out)


def class_id(p: Pattern, k: int = 1) -> Pattern:
    """Patterns of equal class_id are equivalent under the k-item prefix relation."""
    return prefix(p, k)


def compositions(k: int):
    """Ways to split k items into non-empty events."""
    for n in range(k):
        for cut in combinations(range(1, k), n):
            edges = (0, *cut, k)
            yield tuple(b - a for a, b in zip(edges, edges[1:]))


def count_sequences(n: int, k: int) -> int:
    """Number of k-item sequences over n items."""
    ways = [1] + [0] * k
    for size in range(1, k + 1):
        ways[size] = sum(comb(n, last) * ways[size - last] for last in range(1, size + 1))
    return ways[k]


def bound_sequences(n: int, k: int) -> int:
    return 2 ** (k - 1) * n**k
