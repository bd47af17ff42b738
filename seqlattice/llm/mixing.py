"""Mixing sources to target weights by iterative proportional fitting.

Documents are put in cells by source, language and topic; null is a value of its own. Raking
scales the cells' token weights to the source, language and topic marginals in turn until all
hold. A document is then kept with the probability that its cell's weight asks for. No cell can
give more than it has, so the tokens to draw are raked under that bound; targets out of reach
are reported. Cells are raked on the driver up to a stated number, else as a table.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WS, checkpoint, join_hot, written

AXES = ("source", "lang", "topic")
#: Cells that are raked on the driver, at most.
DRIVER_CELLS = 200_000
_UNIT = 1 << 40


def topic_of(text: Column) -> Column:
    """What kind of text it is, by its marks: licence, markup, contact or prose."""
    t = F.coalesce(text, F.lit(""))
    return (
        F.when(t.rlike(r"(?i)licen[sc]e|copyright"), "legal")
        .when(t.rlike(r"\S \| \S|</?[a-z]+>"), "markup")
        .when(t.rlike(r"[A-Za-z0-9.]@[A-Za-z0-9]|\+\d+ \(\d+\)"), "contact")
        .otherwise("prose")
    )


def rake(cells: dict[tuple, float], targets: list[dict[str, float]], rounds: int = 500, tolerance: float = 1e-10, accept: float | None = 1e-6) -> dict[tuple, float]:
    """Weights of the cells, summing to one, with each axis' marginals as its target has them.

    Target shares of values that no cell has are spread over the others in proportion. The fit
    stops when no marginal is off by more than the tolerance or after the rounds; targets that
    exclude each other leave a marginal off by more than accept and are an error (None: never).
    """
    total = sum(cells.values())
    if not total:
        return dict.fromkeys(cells, 0.0)
    weights = {c: w / total for c, w in cells.items()}
    wanted = []
    for axis, target in enumerate(targets):
        there = {c[axis] for c, w in weights.items() if w}
        mass = sum(target.get(v, 0.0) for v in there)
        if mass <= 0:
            raise ValueError(f"no value of {AXES[axis]} has a target")
        wanted.append({v: target.get(v, 0.0) / mass for v in there})
    for _ in range(rounds):
        off = 0.0
        for axis, want in enumerate(wanted):
            sums: dict[str, float] = {}
            for c, w in weights.items():
                sums[c[axis]] = sums.get(c[axis], 0.0) + w
            off = max(off, *(abs(sums[v] - x) for v, x in want.items()))
            weights = {c: w * want.get(c[axis], 0.0) / sums[c[axis]] if sums[c[axis]] else 0.0 for c, w in weights.items()}
        if off < tolerance:
            break
    gap = marginal_gap(weights, wanted)
    if accept is not None and gap > accept:
        raise ValueError(f"the targets exclude each other: a marginal is off by {gap:.3g}")
    return weights


def marginal_gap(weights: dict[tuple, float], wanted: list[dict]) -> float:
    """How far the worst marginal of the weights is from its target share."""
    worst = 0.0
    for axis, want in enumerate(wanted):
        sums: dict = dict.fromkeys(want, 0.0)
        for c, w in weights.items():
            sums[c[axis]] = sums.get(c[axis], 0.0) + w
        worst = max(worst, *(abs(x - want.get(v, 0.0)) for v, x in sums.items()))
    return worst


def _fill(base: np.ndarray, most: np.ndarray, want: float) -> np.ndarray:
    """base times the factor at which the sum of min(most, base) is want; most where that is too little."""
    at = np.flatnonzero((base > 0) & (most > 0))
    out = np.zeros_like(base)
    if not len(at) or want <= 0:
        return out
    b, m = base[at], most[at]
    if want >= m.sum():
        out[at] = b * (m / b).max()
        return out
    order = np.argsort(m / b)
    full = np.concatenate(([0.0], np.cumsum(m[order])[:-1]))  # taken up by the cells that fill up first
    factor = (want - full) / np.cumsum(b[order][::-1])[::-1]
    i = np.argmax(factor * b[order] <= m[order] * (1 + 1e-12))
    out[at] = b * factor[i]
    return out


def _reachable(want: dict[str, float], most: dict[str, float], total: float) -> dict[str, float]:
    """Tokens wanted of each value, total in all: values short of their share give all, the others fill in."""
    got, free, left = {}, {v for v in want if want[v] > 0 and most.get(v)}, total
    while free:
        scale = left / sum(want[v] for v in free)
        full = {v for v in free if want[v] * scale >= most[v]}
        if not full:
            return got | {v: want[v] * scale for v in free}
        got |= {v: most[v] for v in full}
        left -= sum(most[v] for v in full)
        free -= full
    return got


def rake_bounded(cells: dict[tuple, float], targets: list[dict[str, float]], total: float, rounds: int = 2000, tolerance: float = 1e-9) -> dict[tuple, float]:
    """Tokens to draw of each cell: no more than it has, total in all, marginals as the targets have them.

    Each step scales the cells of one value by the factor at which their bounded sum is the
    wanted one, so what full cells cannot give comes from the free cells of the same value. A
    value whose target is above all its tokens gives all, and the others of its axis share the rest.
    """
    names = [c for c, n in cells.items() if n > 0]
    if not names or total <= 0:
        return dict.fromkeys(cells, 0.0)
    most = np.array([cells[c] for c in names])
    total = min(total, most.sum())
    steps = []
    for i, target in enumerate(targets):
        at: dict[str, list[int]] = {}
        for j, c in enumerate(names):
            at.setdefault(c[i], []).append(j)
        want = _reachable({v: target.get(v, 0.0) for v in at}, {v: float(most[j].sum()) for v, j in at.items()}, total)
        steps += [(np.array(j), want.get(v, 0.0)) for v, j in at.items()]
    base, before = most.copy(), np.zeros_like(most)
    for _ in range(rounds):
        if np.abs(np.minimum(most, base) - before).max() <= 1e-13 * total:
            break  # targets that exclude each other settle without being met
        before = np.minimum(most, base)
        off = max(abs(np.minimum(most[j], base[j]).sum() - want) for j, want in steps)
        if off <= tolerance * total:
            break
        for j, want in steps:
            base[j] = np.clip(_fill(base[j], most[j], want), 0.0, 1e200)
    drawn = np.minimum(most, base)
    drawn = np.minimum(most, _fill(drawn, most, total))
    return dict.fromkeys(cells, 0.0) | dict(zip(names, drawn.tolist()))


def tempered(tokens: dict[str, float], power: float) -> dict[str, float]:
    """Target shares that flatten (power < 1) the observed ones."""
    raised = {v: t**power for v, t in tokens.items() if t}
    total = sum(raised.values()) or 1.0
    return {v: x / total for v, x in raised.items()}


def _labels(docs: DataFrame, topic: Column | None) -> DataFrame:
    words = F.size(F.array_remove(F.split(F.coalesce(F.col("text"), F.lit("")), WS), "")).cast("long")
    name = {"source": F.col("source"), "lang": F.col("lang"), "topic": topic_of(F.col("text")) if topic is None else topic}
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", words.alias("n_words"), *[c.cast("string").alias(a) for a, c in name.items()])


def fit_mix(docs: DataFrame, targets: dict[str, dict] | None = None, power: float = 0.7, keep: float = 0.7, topic: Column | None = None, driver_cells: int = DRIVER_CELLS) -> dict:
    """table: the keep probability (chance) of each cell; and what it was fitted to.

    targets: axis -> value -> share, None for null; an axis without one is tempered by power,
    values that a target lacks get nothing. keep: share of tokens wanted. The probabilities are
    raked under the bound that no cell gives more than it has; shares that cannot be met at this
    keep are listed in missed with what is drawn instead. All values of all axes are raked: on
    the driver up to driver_cells cells, beyond that with the cells as a table.
    """
    cells = checkpoint(_labels(docs, topic).groupBy(*AXES).agg(F.sum("n_words").cast("double").alias("n")))
    return fit_cells(cells, targets or {}, power, keep, driver_cells)


def fit_cells(cells: DataFrame, targets: dict, power: float, keep: float, driver_cells: int = DRIVER_CELLS) -> dict:
    """fit_mix of cells(source, lang, topic, n)."""
    if cells.limit(driver_cells + 1).count() > driver_cells:
        return rake_table(cells, targets, power, keep)
    counts = {tuple(r[a] for a in AXES): float(r["n"]) for r in cells.collect()}
    wanted = []
    for i, axis in enumerate(AXES):
        sums: dict = {}
        for c, n in counts.items():
            sums[c[i]] = sums.get(c[i], 0.0) + n
        wanted.append({**targets[axis]} if axis in targets else tempered(sums, power))
    weights = rake(counts, wanted, accept=None)
    drawn = rake_bounded(counts, wanted, keep * sum(counts.values()))
    chance = {c: min(1.0, drawn[c] / n) if n else 0.0 for c, n in counts.items()}
    schema = ", ".join(f"{a} string" for a in AXES) + ", chance double"
    table = cells.sparkSession.createDataFrame([(*c, p) for c, p in chance.items()], schema)
    return {"table": table, "chance": chance, "weights": weights, "tokens": counts, "missed": _missed(counts, drawn, wanted)}


def _missed(cells: dict, drawn: dict, wanted: list[dict], tolerance: float = 1e-6) -> dict:
    """axis -> value -> (target share, share to be drawn), where the bounds keep them apart."""
    total, missed = sum(drawn.values()), {}
    for i, (axis, target) in enumerate(zip(AXES, wanted)):
        sums: dict = {}
        for c, n in drawn.items():
            sums[c[i]] = sums.get(c[i], 0.0) + n / (total or 1.0)
        mass = sum(target.get(v, 0.0) for v in sums) or 1.0
        off = {v: (target.get(v, 0.0) / mass, x) for v, x in sums.items() if abs(target.get(v, 0.0) / mass - x) > tolerance}
        missed |= {axis: off} if off else {}
    return missed


# ---------------------------------------------------------------- cells as a table
def _reachable_table(cells: DataFrame, axis: str, target: dict | None, power: float, total: float) -> DataFrame:
    """(value, want): tokens wanted of each value of an axis, as _reachable has them."""
    values = cells.groupBy(F.col(axis).alias("value")).agg(F.sum("n").alias("most")).where("most > 0")
    if target is None:
        values = values.withColumn("share", F.pow("most", F.lit(power)))
    else:
        rows = cells.sparkSession.createDataFrame([(v, float(x)) for v, x in target.items()], "named string, share double")
        values = values.join(F.broadcast(rows), values.value.eqNullSafe(F.col("named"))).where("share > 0").drop("named")
    values, scale, full = checkpoint(values), 0.0, -1
    while True:
        short = F.col("share") * F.lit(scale) >= F.col("most")
        r = values.agg(F.count_if(short).alias("full"), F.sum(F.when(short, F.col("most"))).alias("given"), F.sum(F.when(~short, F.col("share"))).alias("free")).first()
        if r["full"] == full or not r["free"]:
            return values.select("value", F.least("most", F.col("share") * F.lit(scale)).alias("want"))
        full, scale = r["full"], (total - (r["given"] or 0.0)) / r["free"]


def rake_table(cells: DataFrame, targets: dict, power: float, keep: float, rounds: int = 100, tolerance: float = 1e-4) -> dict:
    """fit_cells by grouped sums and joins: no cell is collected, whatever their number.

    A round scales each axis' values by wanted over drawn tokens, a cell's draw being the least
    of its scaled weight and what it has; missed is the worst gap of a marginal as a share.
    """
    total = min(keep, 1.0) * (cells.agg(F.sum("n")).first()[0] or 0.0)
    wanted = {a: checkpoint(_reachable_table(cells, a, targets.get(a), power, total)) for a in AXES} if total else {}
    d, gap = cells.withColumn("w", F.col("n")), None
    for _ in range(rounds if total else 0):
        gap = 0.0
        for axis, want in wanted.items():
            sums = d.groupBy(F.col(axis).alias("value")).agg(F.sum(F.least("n", "w")).alias("got"))
            both = written(sums.join(want.toDF("v", "want"), F.col("value").eqNullSafe(F.col("v")), "left").select("value", "got", F.coalesce("want", F.lit(0.0)).alias("want")))
            gap = max(gap, both.agg(F.max(F.abs(F.col("got") - F.col("want")))).first()[0] / total)
            factor = both.select(F.struct("value").alias("__v"), F.coalesce(F.try_divide("want", "got"), F.lit(0.0)).alias("__f"))
            d = join_hot(d.withColumn("__v", F.struct(F.col(axis).alias("value"))), factor, "__v").withColumn("w", F.least(F.col("w") * F.col("__f"), F.lit(1e200)))
            d = written(d.select(*AXES, "n", "w"))
        if gap <= tolerance:
            break
    return {"table": checkpoint(d.select(*AXES, F.coalesce(F.try_divide(F.least("n", "w"), F.col("n")), F.lit(0.0)).alias("chance"))), "missed": gap}


# ---------------------------------------------------------------- drawing
def _with_chance(labelled: DataFrame, table: DataFrame, prefix: str, name: str) -> DataFrame:
    """The rows with their cell's probability; cells meet as structs, so null is a value, too."""
    cell = F.struct(*[F.col(prefix + a).alias(a) for a in AXES])
    right = table.select(F.struct(*AXES).alias("__cell"), F.col("chance").alias(name))
    return join_hot(labelled.withColumn("__cell", cell), right, "__cell", "left").drop("__cell").withColumn(name, F.coalesce(name, F.lit(0.0)))


def _drawn(chance: Column, seed: int) -> Column:
    """The same documents for the same seed, whatever the partitions."""
    u = F.pmod(F.xxhash64(F.lit(seed), F.col("doc_id").cast("long"), F.coalesce(F.col("text"), F.lit(""))), F.lit(_UNIT)) / F.lit(float(_UNIT))
    return u < chance


def sample_probabilities(docs: DataFrame, seed: int = 97, **how) -> DataFrame:
    """doc_id, n_words, source, lang, topic, keep_probability, kept; a row per row of docs.

    Null sources, languages and topics are values of their own. Documents without words have no
    token weight and share their cell's probability (0 if the cell has no words). Repeated rows
    are drawn alike. Other columns are ignored.
    """
    d = _with_chance(_labels(docs, how.get("topic")), fit_mix(docs, **how)["table"], "", "keep_probability")
    return d.withColumn("kept", _drawn(F.col("keep_probability"), seed)).select("doc_id", "n_words", *AXES, "keep_probability", "kept")


def sample_mix(docs: DataFrame, seed: int = 97, **how) -> DataFrame:
    """The documents that sample_probabilities keeps, with their own columns."""
    topic = how.get("topic")
    value = {"source": F.col("source"), "lang": F.col("lang"), "topic": topic_of(F.col("text")) if topic is None else topic}
    d = docs.withColumns({f"__axis_{a}": c.cast("string") for a, c in value.items()})
    d = _with_chance(d, fit_mix(docs, **how)["table"], "__axis_", "__chance")
    return d.where(_drawn(F.col("__chance"), seed)).select(*docs.columns)
