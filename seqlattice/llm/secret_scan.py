"""Secret scans: fixed patterns, and character Markov models of secrets and of identifiers.

Everything runs in DataFrame functions. A pattern's matches are placed by the lengths of what
lies between them. Candidates of the models are runs of token characters, ordinary long words
among them; two first-order Markov models, of random strings and of ordinary identifiers, are
trained on labelled samples and a candidate is a secret if its log-likelihood ratio per
character pair reaches a threshold.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpoint
from .quality import let

#: (kind, pattern, group whose length counts, least length); fixed values.
BASE = (
    ("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    ("access", r"AKIA[A-Z0-9]+", 0, 18),
    ("hex", r"[0-9a-f]{16,}", 0, 16),
)
CANDIDATE = r"[A-Za-z0-9+/_-]{12,}"
SPANS = "array<struct<start:int,end:int,kind:int,value:string>>"
#: Characters of the models: ASCII without controls; anything else is the last one.
_FIRST, _SIZE = 32, 96
#: Parts of ordinary identifiers, fixed values.
_PARTS = "user name file path data list key type time date count size table column row page line text string code test item node state config option param result request response error message status group order price total source target left right first last next image buffer thread client server event module class field property element component container manager service factory builder wrapper context session window object array vector matrix length width height offset position".split()
#: Pairs' worth of belief in the single characters' shares, after each character.
_PRIOR = 4.0


def running(x: Column, join=lambda a, b: a + b) -> Column:
    """Running sums of an array of integers, or what join makes of them.

    Blocks of about the root of its size are worked off one by one, so that growing an array by
    appending copies short ones only.
    """

    def grow(part: Column) -> Column:
        last = lambda a: F.try_element_at(a, F.lit(-1))
        return F.aggregate(part, F.array().cast("array<int>"), lambda a, v: F.array_append(a, F.when(F.size(a) > 0, join(last(a), v)).otherwise(v)))

    def run(x: Column) -> Column:
        n = F.size(x)
        step = F.ceil(F.sqrt(n)).cast("int")
        blocks = F.transform(F.sequence(F.lit(0), F.floor((n - 1) / step).cast("int")), lambda i: grow(F.slice(x, i * step + 1, step)))
        return F.when(n == 0, F.array().cast("array<int>")).otherwise(let(blocks, joined))

    def joined(b: Column) -> Column:
        ends = grow(F.transform(b, lambda p: F.element_at(p, -1)))
        return let(ends, lambda e: F.flatten(F.transform(b, lambda p, i: F.when(i == 0, p).otherwise(F.transform(p, lambda v: join(F.get(e, i - 1), v))))))

    return let(x, run)


def matches(text: Column, pattern: str, group: int, least: int, kind: int) -> Column:
    """Spans of the pattern, leftmost and not overlapping, whose group is long enough."""

    def place(found: Column) -> Column:
        return let(F.split(text, pattern, -1), lambda gaps: let(F.regexp_extract_all(text, F.lit(pattern), group), lambda groups: spans(found, gaps, groups)))

    def spans(found: Column, gaps: Column, groups: Column) -> Column:
        sizes = F.transform(found, lambda hit, i: F.length(F.get(gaps, i)) + F.length(hit))

        def span(ends: Column) -> Column:
            each = F.transform(found, lambda hit, i: F.struct((F.get(ends, i) - F.length(hit)).alias("start"), F.get(ends, i).alias("end"), F.lit(kind).alias("kind"), F.get(groups, i).alias("value")))
            return F.filter(each, lambda s: F.length(s["value"]) >= least)

        return let(running(sizes), span).cast(SPANS)

    none = F.array().cast(SPANS)
    return F.when(text.rlike(pattern), let(F.regexp_extract_all(text, F.lit(pattern), 0), place)).otherwise(none)


def _pairs(value: Column) -> Column:
    """Index of each pair of neighbouring characters in the models' tables."""

    def code(i: Column) -> Column:
        a = F.ascii(F.substring(value, i, F.lit(1)))
        return F.when((a >= _FIRST) & (a < _FIRST + _SIZE - 1), a - _FIRST).otherwise(_SIZE - 1)

    n = F.length(value)
    return F.when(n < 2, F.array().cast("array<int>")).otherwise(F.transform(F.sequence(F.lit(1), n - 1), lambda i: code(i) * _SIZE + code(i + 1)))


def train(samples: DataFrame) -> list[float]:
    """Log-likelihood ratios of character pairs from samples(text, is_secret).

    Transitions are smoothed by the shares of single characters, these by half a count. The counts
    are at most two times 96 squared, whatever the size of the samples.
    """
    counts = samples.select("is_secret", F.explode(_pairs(F.col("text"))).alias("pair")).groupBy("is_secret", "pair").count().collect()
    logs = {}
    for label in (True, False):
        pairs, single = [0] * _SIZE**2, [0.5] * _SIZE
        for r in counts:
            if r["is_secret"] == label:
                pairs[r["pair"]] = r["count"]
                single[r["pair"] % _SIZE] += r["count"]
        total = sum(single)
        logs[label] = []
        for a in range(_SIZE):
            row = pairs[a * _SIZE : (a + 1) * _SIZE]
            size = sum(row) + _PRIOR
            logs[label] += [math.log((n + _PRIOR * s / total) / size) for n, s in zip(row, single)]
    return [a - b for a, b in zip(logs[True], logs[False])]


def log_ratio(value: Column, table: list[float]) -> Column:
    """Mean log-likelihood ratio of the value's character pairs."""
    weights = F.lit(table)
    total = F.aggregate(_pairs(value), F.lit(0.0), lambda a, i: a + F.get(weights, i))
    return total / F.greatest(F.length(value) - 1, F.lit(1))


def random_strings(spark, n: int = 3000) -> DataFrame:
    """(text): strings of evenly drawn characters in four alphabets, made from hashes of numbers."""
    digest = F.unhex(F.sha2(F.concat(F.lit("random"), F.col("id").cast("string")), 256))
    wide = F.translate(F.base64(digest), "=", "")
    alphabet = F.pmod("id", F.lit(4))
    text = F.when(alphabet == 0, wide).when(alphabet == 1, F.translate(wide, "+/", "")).when(alphabet == 2, F.translate(wide, "+/", "-_")).otherwise(F.lower(F.translate(wide, "+/", "")))
    return spark.range(n).select(text.alias("text"))


def identifiers(spark) -> DataFrame:
    """(text): ordinary identifiers, two or three parts joined in four styles."""
    n = len(_PARTS)
    parts = F.array(*[F.lit(p) for p in _PARTS])
    pick = lambda by: F.get(parts, F.pmod(F.col("id") * by + F.floor(F.col("id") / n), F.lit(n)).cast("int"))
    three = spark.range(n * 30).select("id", F.array(pick(1), pick(3), pick(7)).alias("p"))
    style = F.pmod("id", F.lit(4))
    camel = F.array_join(F.transform("p", F.initcap), "")
    text = F.when(style == 0, F.array_join("p", "_")).when(style == 1, F.array_join("p", "-")).when(style == 2, camel).otherwise(F.concat(F.array_join(F.slice("p", 1, 2), "_"), F.pmod("id", F.lit(10)).cast("string")))
    return three.select(text.alias("text"))


def samples_of(found: DataFrame, docs: DataFrame, sample_docs: int = 2000) -> DataFrame:
    """Labelled samples: random strings and values of base spans; ordinary identifiers and long words.

    The words, which have no digits, come from about sample_docs documents, drawn by hash, so
    that partitions and retries don't change the models.
    """
    secrets = found.select(F.explode("base").alias("s")).select(F.col("s.value").alias("text")).unionAll(random_strings(docs.sparkSession))
    n = docs.count()
    drawn = F.pmod(F.xxhash64("doc_id", F.octet_length("text"), F.lit(23)), F.lit(1 << 20)) < min(1.0, sample_docs / max(1, n)) * (1 << 20)
    some = docs.where(drawn).select("text")
    words = some.select(F.explode(F.regexp_extract_all("text", F.lit(r"(?<![A-Za-z0-9+/_=-])[A-Za-z][A-Za-z_-]{7,}(?![A-Za-z0-9+/_=-])"), 0)).alias("text"))
    words = words.unionAll(identifiers(docs.sparkSession))
    return secrets.withColumn("is_secret", F.lit(True)).unionByName(words.withColumn("is_secret", F.lit(False)))


def _columns() -> tuple[Column, Column]:
    """Base spans, and the models' candidates: runs of token characters."""
    text = F.coalesce(F.col("text"), F.lit(""))
    base = F.concat(*[matches(text, p, g, m, k) for k, (_, p, g, m) in enumerate(BASE)])
    return F.array_sort(base), matches(text, CANDIDATE, 0, 12, len(BASE))


def _chosen(base: Column, own: Column, table: list[float], threshold: float) -> Column:
    """Base spans and the candidates that the models take for secrets and no base span overlaps.

    In order of starts, a candidate is free if no base span before it ends, and none after it
    starts, inside it.
    """
    is_base, far = lambda s: s["kind"] < len(BASE), F.lit((1 << 31) - 1)

    def free(every: Column) -> Column:
        ends = running(F.transform(every, lambda s: F.when(is_base(s), s["end"]).otherwise(0)), F.greatest)
        starts = F.reverse(running(F.reverse(F.transform(every, lambda s: F.when(is_base(s), s["start"]).otherwise(far))), F.least))

        def fits(e: Column, f: Column) -> Column:
            clear = lambda s, i: (F.coalesce(F.get(e, i - 1), F.lit(0)) <= s["start"]) & (F.coalesce(F.get(f, i + 1), far) >= s["end"])
            return F.filter(every, lambda s, i: is_base(s) | (clear(s, i) & (log_ratio(s["value"], table) >= threshold)))

        return let(ends, lambda e: let(starts, lambda f: fits(e, f)))

    return F.when(F.size(own) > 0, let(F.array_sort(F.concat(base, own)), free)).otherwise(base)


def find_spans(docs: DataFrame, threshold: float = 2.0, samples: DataFrame | None = None) -> DataFrame:
    """doc_id, base and spans (start, end, kind, value); a row per row of docs.

    kinds 0 to 2 are BASE's, 3 is the models'. Model spans never overlap base ones. samples:
    labelled rows (text, is_secret); else base spans and long words of the documents serve.
    """
    base, own = _columns()
    found = checkpoint(docs.select(F.col("doc_id").cast("long").alias("doc_id"), base.alias("base"), own.alias("own")))
    table = train(samples_of(found, docs) if samples is None else samples)
    return found.select("doc_id", "base", _chosen(F.col("base"), F.col("own"), table, threshold).alias("spans"))


def rendered(spans: Column) -> Column:
    """kind:start:end of every span, by start and then kind, joined by commas."""
    names = F.array(*[F.lit(k) for k, *_ in BASE], F.lit("model"))
    ordered = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end"))))
    return F.array_join(F.transform(ordered, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan_secrets(docs: DataFrame, threshold: float = 2.0) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans; a row per row of docs.

    Offsets are code points, ends exclusive. Null texts count as empty and have no spans. Null
    doc_id returns as null; repeated rows are scanned each; other columns are ignored.
    """
    found = find_spans(docs, threshold)

    def count(k: int) -> Column:
        return F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long")

    return found.select("doc_id", *[count(k).alias(f"n_{name}") for k, (name, *_) in enumerate(BASE)], F.sha2(rendered(F.col("base")), 256).alias("base_sha256"), rendered(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, mark: str = "[SECRET]", threshold: float = 2.0) -> DataFrame:
    """docs with every span's text replaced by the mark and n_chars brought up to date.

    Overlapping spans become one mark. No document is dropped and no text is shuffled: a first
    pass trains the models, a second one finds and replaces.
    """
    base, own = _columns()
    table = train(samples_of(docs.select(base.alias("base")), docs))
    text = F.coalesce(F.col("text"), F.lit(""))
    names = {c: f"__{i}_{c}" for i, c in enumerate(("base", "own", "spans", "clean"))}
    d = docs.withColumns({names["base"]: base, names["own"]: own})
    d = d.withColumn(names["spans"], _chosen(F.col(names["base"]), F.col(names["own"]), table, threshold))

    def cut(spans: Column) -> Column:
        def parts(ends: Column) -> Column:
            before = lambda i: F.coalesce(F.get(ends, i - 1), F.lit(0))
            each = F.transform(spans, lambda s, i: F.when((s["start"] >= before(i)), F.concat(F.substring(text, before(i) + 1, s["start"] - before(i)), F.lit(mark))).otherwise(""))
            return F.concat(F.array_join(each, ""), F.substring(text, F.element_at(ends, -1) + 1, F.length(text)))

        return let(running(F.transform(spans, lambda s: s["end"]), F.greatest), parts)

    hit = F.size(names["spans"]) > 0
    clean = cut(F.col(names["spans"]))
    d = d.withColumn(names["clean"], F.when(hit, clean).otherwise(F.col("text")))
    changed = {"text": F.col(names["clean"]), "n_chars": F.when(hit, F.length(names["clean"])).otherwise(F.col("n_chars")) if "n_chars" in docs.columns else None}
    return d.select(*[changed[c].cast(docs.schema[c].dataType).alias(c) if c in changed else F.col(c) for c in docs.columns])
