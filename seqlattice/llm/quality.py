"""Quality by weak supervision, in DataFrame functions alone.

Each rule looks at one feature and votes good (1) in a range that is usual for prose, bad (0)
beyond a wider one, and abstains (null) in between. Documents are counted by their pattern of
votes, of which there are at most three to the power of the rules; expectation-maximisation
over these counts estimates how each rule votes for good and for bad documents, abstentions
included, and each document gets the posterior probability of being good. A rule whose bad votes
don't go along with the others' is found to say little, and can't reject a document alone.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WS, checkpoint

WINDOW = 8


def let(value: Column, use) -> Column:
    """use(value), with value computed once a row though use names it many times."""
    return F.transform(F.array(value), use)[0]


def _repeated_words(words: Column, n: Column) -> Column:
    """Words covered by windows of WINDOW words that occur twice in the list."""

    def covered(h: Column) -> Column:
        windows = F.transform(F.sequence(F.lit(0), n - WINDOW), lambda i: F.xxhash64(*[F.get(h, i + j) for j in range(WINDOW)]))

        def gaps(at: Column) -> Column:
            each = F.transform(at, lambda p, j: F.least(F.lit(WINDOW), F.coalesce(F.get(at, j + 1) - p, F.lit(WINDOW))))
            return F.aggregate(each, F.lit(0).cast("long"), lambda a, x: a + x)

        def twice(s: Column) -> Column:
            same = F.filter(s, lambda x, j: (F.get(s, j - 1)["h"] == x["h"]) | (F.get(s, j + 1)["h"] == x["h"]))
            return let(F.array_sort(F.transform(same, lambda x: x["i"])), gaps)

        def look(w: Column) -> Column:
            ordered = F.array_sort(F.transform(w, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
            return F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0).cast("long")).otherwise(let(ordered, twice))

        return let(windows, look)

    return F.when(n < WINDOW + 1, F.lit(0).cast("long")).otherwise(let(F.transform(words, lambda w: F.xxhash64(w)), covered))


def features(docs: DataFrame) -> DataFrame:
    """doc_id and counts over the whole text; null texts count as empty."""
    text = F.coalesce(F.col("text"), F.lit(""))
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.array_remove(F.split(text, WS), "").alias("words"))
    d = d.select("*", F.size("words").alias("n"), F.filter(F.split("text", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("lines"))
    t, letters = F.col("text"), F.regexp_replace("text", r"[^\p{L}\p{N}]+", "")
    return d.select(
        "doc_id",
        F.col("n").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        (F.length(t) - F.length(F.translate(t, "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        _repeated_words(F.col("words"), F.col("n")).alias("n_repeat_words"),
        F.size("lines").cast("long").alias("n_lines"),
        F.length(letters).cast("long").alias("n_letters"),
        F.length(F.regexp_replace("text", r"[^\p{Lu}]+", "")).cast("long").alias("n_upper"),
        (F.length(t) - F.length(F.translate(t, "!", ""))).cast("long").alias("n_shouts"),
        (F.length(t) - F.length(F.translate(t, ".?", ""))).cast("long").alias("n_stops"),
    )


def rules() -> dict[str, tuple[Column, Column]]:
    """(bad, good) condition of each rule; neither: it abstains. Thresholds are fixed values."""
    n, chars, symbols, letters, upper, shouts, stops = (F.col(c) for c in ("n_words", "word_chars", "n_symbols", "n_letters", "n_upper", "n_shouts", "n_stops"))
    again, lines, same = F.col("n_repeat_words"), F.col("n_lines"), F.col("n_dup_lines")
    return {
        "length": (n < 60, n >= 120),
        "word_length": ((chars > 7 * n) | (chars < 4 * n), (chars <= 6 * n) & (2 * chars >= 9 * n)),
        "symbols": (10 * symbols > n, 50 * symbols <= n),
        "repeated_lines": (10 * same > 3 * lines, same == 0),
        "repeated_words": (5 * again > n, again == 0),
        "letters": (10 * letters < 9 * chars, 20 * letters >= 19 * chars),
        "capitals": (2 * upper > letters, 10 * upper < letters),
        "shouting": (5 * shouts > n, shouts == 0),
        "sentences": (200 * stops < n, (50 * stops >= n) & (5 * stops <= n)),
    }


#: Where estimation starts, fixed values: shares of a rule's votes for good and for bad documents.
_BELIEF = {True: {1: 0.75, 0: 0.02, None: 0.23}, False: {1: 0.55, 0: 0.2, None: 0.25}}


def fit_votes(patterns: list[tuple[tuple, int]], prior: float = 0.85, strength: float = 20.0, rounds: int = 500, tolerance: float = 1e-9):
    """(log prior odds, weight of each rule's vote) from (votes, documents) of each pattern.

    Expectation-maximisation from the beliefs that bad votes are rarer for good documents. The
    beliefs count as much as strength documents, however many there are, so they name the
    classes, keep weights finite and wash out as documents come in.
    """
    k = len(patterns[0][0]) if patterns else 0
    p_good, says = prior, [_BELIEF] * k
    for _ in range(rounds):
        mass = {True: strength * prior, False: strength * (1 - prior)}
        votes = [{g: {v: mass[g] * _BELIEF[g][v] for v in (1, 0, None)} for g in (True, False)} for _ in range(k)]
        odds, weights = _weights(p_good, says)
        for pattern, n in patterns:
            z = odds + sum(w[v] for w, v in zip(weights, pattern))
            good = 1 / (1 + math.exp(-max(-700.0, min(700.0, z))))
            for g, share in ((True, n * good), (False, n * (1 - good))):
                mass[g] += share
                for j, v in enumerate(pattern):
                    votes[j][g][v] += share
        says = [{g: {v: x[g][v] / mass[g] for v in x[g]} for g in x} for x in votes]
        before, p_good = p_good, mass[True] / (mass[True] + mass[False])
        if abs(before - p_good) < tolerance:
            break
    return _weights(p_good, says)


def _weights(p_good: float, says: list) -> tuple[float, list[dict]]:
    return math.log(p_good / (1 - p_good)), [{v: math.log(x[True][v] / x[False][v]) for v in (1, 0, None)} for x in says]


def score_quality(docs: DataFrame, least: float = 0.5) -> DataFrame:
    """doc_id, n_words, the four base counts, base_failed, kept, then posterior and the votes.

    base_failed: fewer than 20 words, or over 30 % of them in 8-word windows found twice. kept:
    not base_failed and a posterior of at least least. Null and empty texts have no words and
    fail. Votes and counts cover all documents, repeated rows each. Null doc_id returns as null.
    An empty table gives no rows.
    """
    f = checkpoint(features(docs))
    named = rules()
    votes = [F.when(bad, 0).when(good, 1).alias(f"vote_{name}") for name, (bad, good) in named.items()]
    f = f.select("*", *votes)
    counted = f.groupBy(*[f"vote_{name}" for name in named]).count().collect()  # at most 3^9 rows
    odds, weights = fit_votes([(tuple(r)[:-1], r["count"]) for r in sorted(counted, key=str)])
    z = F.lit(odds)
    for name, w in zip(named, weights):
        v = F.col(f"vote_{name}")
        z = z + F.when(v == 1, w[1]).when(v == 0, w[0]).otherwise(w[None])
    posterior = 1 / (1 + F.exp(-z))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return f.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"),
        (~failed & (posterior >= least)).alias("kept"), posterior.alias("posterior"), *[f"vote_{name}" for name in named],
    )
