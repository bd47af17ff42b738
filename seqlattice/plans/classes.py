"""Decomposition of the search space into prefix classes, and the choice of an engine."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass
class ClassPlan:
    """Prefix of codes, the items that its search needs, estimated bytes of their lists."""

    prefix: str
    items: set[int] = field(default_factory=set)
    weight: int = 0


def decompose(pairs: list[tuple], rows: dict[int, int], depth: int = 1, budget: int | None = None) -> tuple[list[ClassPlan], list[tuple[str, int]]]:
    """Classes by first item; those above budget bytes are split once more, by second item.

    pairs: (first, second, relation, support) of frequent pairs; rows: list rows of each item.
    Returns the classes, and the two-item patterns that splitting has already settled.
    """
    follow: dict[int, list] = {}
    for a, b, relation, support in pairs:
        follow.setdefault(a, []).append((b, relation, support))

    def reach(first: int) -> set[int]:
        return {first} | {b for b, _, _ in follow.get(first, ())}

    plans, settled = [], []
    for x in sorted(follow):
        items = reach(x)
        weight = 16 * sum(rows.get(i, 0) for i in items)
        if depth < 2 and (budget is None or weight <= budget):
            plans.append(ClassPlan(str(x), items, weight))
            continue
        for b, relation, support in sorted(follow[x]):
            prefix = f"{x}>{b}" if relation == "SEQ" else f"{x},{b}"
            settled.append((prefix, support))
            inside = {x, b} | (reach(b) & items)
            plans.append(ClassPlan(prefix, inside, 16 * sum(rows.get(i, 0) for i in inside)))
    return plans, settled


def batch_classes(plans: list[ClassPlan], n: int) -> list[list[ClassPlan]]:
    """n batches of similar weight; classes that share items are put together where weights allow."""
    batches: list[list[ClassPlan]] = [[] for _ in range(max(1, n))]
    load, items = [0] * len(batches), [set() for _ in batches]
    for p in sorted(plans, key=lambda p: (-p.weight, p.prefix)):
        least = min(load)
        near = [i for i, w in enumerate(load) if w <= least + p.weight]
        i = max(near, key=lambda i: (len(items[i] & p.items), -load[i], -i))
        batches[i].append(p)
        load[i] += p.weight
        items[i] |= p.items
    return [b for b in batches if b]


def choose_engine(plans: list[ClassPlan], rows: dict[int, int], budget: int, most_copies: float = 8.0) -> str:
    """'local' if every class fits a task's budget and lists are copied few times, else 'relational'."""
    total = 16 * sum(rows.values())
    copies = sum(p.weight for p in plans) / total if total else 1.0
    return "local" if all(p.weight <= budget for p in plans) and copies <= most_copies else "relational"
