"""Languages of mixed texts: scripts narrow the candidates, Viterbi labels the words.

A word's script is that of its first letter; only languages learned with that script compete
for it (all, if none was). Their scores are log-likelihoods of the word's character trigrams.
The best path over the words pays a penalty for each change of language, so its runs are
spans of one language; a text's language is the one with most letters.
"""

from __future__ import annotations

import re
import unicodedata
import zlib
from array import array
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpoint, crc_mod, give_back, join_hot, worker_cache



def _class(*categories: str) -> str:
    """Ranges of a character class for the Unicode categories."""
    points = [c for c in range(128, 0x110000) if unicodedata.category(chr(c)) in categories]
    cuts = [0, *(i for i in range(1, len(points)) if points[i] != points[i - 1] + 1), len(points)]
    return "".join(f"{chr(points[i])}-{chr(points[j - 1])}" for i, j in zip(cuts, cuts[1:]))


_LETTER = rf"[^\W\d_{_class('No', 'Nl')}]"
#: A letter, then letters and marks.
WORD = re.compile(f"{_LETTER}+(?:[{_class('Mn', 'Mc', 'Me')}]+{_LETTER}*)*")
#: What WORD finds in texts without the marks and numbers that it treats apart, and in plain ones.
_PLAIN, _ASCII = re.compile(r"[^\W\d_]+"), re.compile("[A-Za-z]+")
_APART = frozenset(chr(c) for c in range(128, 0x110000) if unicodedata.category(chr(c)) in ("No", "Nl", "Mn", "Mc", "Me"))
#: First code points of script ranges, and their names; fixed values.
_RANGES = ((0x0, "Latin"), (0x370, "Greek"), (0x400, "Cyrillic"), (0x530, "Armenian"), (0x590, "Hebrew"), (0x600, "Arabic"), (0x780, "Other"), (0x900, "Devanagari"), (0x980, "Indic"), (0xE00, "Thai"), (0xE80, "Other"), (0x10A0, "Georgian"), (0x1100, "Hangul"), (0x1200, "Other"), (0x1E00, "Latin"), (0x1F00, "Greek"), (0x2000, "Other"), (0x3040, "Kana"), (0x3100, "Other"), (0x3400, "Han"), (0xA000, "Other"), (0xAC00, "Hangul"), (0xD7B0, "Other"), (0xF900, "Han"), (0xFB00, "Latin"), (0xFB13, "Other"), (0xFF21, "Latin"), (0xFF66, "Kana"), (0xFFA0, "Other"), (0x20000, "Han"))
_STARTS = [a for a, _ in _RANGES]
SCRIPTS = sorted({s for _, s in _RANGES})
_SCRIPT_AT = [SCRIPTS.index(s) for _, s in _RANGES]
_BITS = 15


def words_in(text: str) -> list[str]:
    """WORD.findall(text), by a cheaper expression where that finds the same."""
    if text.isascii():
        return _ASCII.findall(text)
    return (_PLAIN if _APART.isdisjoint(set(text)) else WORD).findall(text)


def script_of(word: str) -> int:
    return _SCRIPT_AT[bisect_right(_STARTS, ord(word[0])) - 1]


def grams(word: str) -> list[int]:
    w = f"^{word.lower()}$".encode("utf-32-le")
    return [zlib.crc32(w[i : i + 12]) & ((1 << _BITS) - 1) for i in range(0, len(w) - 8, 4)]


class LanguageModel:
    """langs, log-probabilities of trigram bins by language, and which scripts each one uses."""

    def __init__(self, langs: list[str], counts: np.ndarray):
        self.langs = langs
        gram, script = counts[:, : 1 << _BITS].astype(float), counts[:, 1 << _BITS :].astype(float)
        self.logp = np.log((gram + 0.5) / (gram.sum(1, keepdims=True) + 0.5 * gram.shape[1])) if len(langs) else gram
        self.by_gram = np.ascontiguousarray(self.logp.T)
        self.uses = script >= 0.01 * np.maximum(script.sum(1, keepdims=True), 1)

    def word(self, word: str) -> np.ndarray:
        score = self.by_gram[grams(word)].sum(0)
        allowed = self.uses[:, script_of(word)]
        if allowed.all():
            return score
        return np.where(allowed, score, score.min() - 100.0) if allowed.any() else np.zeros(len(self.langs))


class _Scores(dict):
    """Rows of a growing matrix by word."""

    def __init__(self, model: LanguageModel):
        self.model, self.rows = model, np.zeros((4096, len(model.langs)))

    def __missing__(self, word):
        at = len(self)
        if at >= len(self.rows):
            self.rows = np.concatenate([self.rows, np.zeros_like(self.rows)])
        self.rows[at] = self.model.word(word)
        self[word] = at
        return at


def best_path(s: np.ndarray, penalty: float) -> np.ndarray:
    """Language of each word on the best path; ties go to the earlier language, then to staying."""
    n, k = s.shape
    total = s.sum(0)
    top = int(np.argmax(total))
    for lang in range(k):  # a column at a time, as long texts have millions of rows
        if lang != top:
            rise = np.cumsum(s[:, lang] - s[:, top])
            low = np.minimum.accumulate(np.minimum(np.concatenate(([0.0], rise[:-1])), 0))
            if (rise - low).max() > penalty / 2:
                break
    else:  # no span of another language can pay for its changes
        return np.full(n, top)
    back, rows, d = [], s.tolist(), None
    for row in rows:
        if d is None:
            d = row
            continue
        j = max(range(k), key=d.__getitem__)
        switch = d[j] - penalty
        back.append([i if d[i] >= switch else j for i in range(k)])
        d = [max(d[i], switch) + row[i] for i in range(k)]
    path = [max(range(k), key=d.__getitem__)]
    for b in reversed(back):
        path.append(b[path[-1]])
    return np.array(path[::-1])


def _held_out(folds: int, fold: int):
    return crc_mod(F.col("doc_id"), folds) == fold


def fit(docs: DataFrame, folds: int = 4, fold: int = 2, docs_per_lang: int = 1500) -> LanguageModel:
    """Learned from about docs_per_lang labelled documents of each language outside the fold.

    Every language with a label is learned; the model holds one row of trigram bins for each.
    """
    labelled = docs.select("doc_id", "text", "lang").where(~_held_out(folds, fold) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = checkpoint(labelled.groupBy("lang").agg(F.count("*").alias("n")))
    place = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1 << 20))
    chosen = join_hot(labelled, sizes, "lang").where(place < docs_per_lang / F.col("n") * (1 << 20))

    def count(batches):
        sums = {}
        for pdf in batches:
            for lang, text in zip(pdf["lang"], pdf["text"]):
                into = sums.setdefault(lang, np.zeros((1 << _BITS) + len(SCRIPTS), np.int64))
                words = words_in(text)
                np.add.at(into, np.fromiter((g for w in words for g in grams(w)), np.int64), 1)
                np.add.at(into, np.fromiter(((1 << _BITS) + script_of(w) for w in words), np.int64), 1)
        if sums:
            yield pd.DataFrame({"lang": list(sums), "counts": [c.tobytes() for c in sums.values()]}, columns=["lang", "counts"])

    def merge(pdf):
        return pd.DataFrame({"lang": [pdf["lang"].iloc[0]], "counts": [sum(np.frombuffer(c, np.int64) for c in pdf["counts"]).tobytes()]})

    merged = chosen.select("lang", "text").mapInPandas(count, "lang string, counts binary").groupBy("lang").applyInPandas(merge, "lang string, counts binary")
    got = {r["lang"]: np.frombuffer(r["counts"], np.int64) for r in merged.collect()}
    langs = sorted(got)
    return LanguageModel(langs, np.array([got[x] for x in langs]).reshape(len(langs), (1 << _BITS) + len(SCRIPTS)))


def spans_of(text: str, model: LanguageModel, penalty: float = 12.0) -> list[tuple[int, int, str]]:
    """Spans (start, end, language) of code points, from the first to the last letter."""
    found = [(m.start(), m.end(), m[0]) for m in WORD.finditer(text or "")]
    if not found or not model.langs:
        return []
    path = best_path(np.array([model.word(w) for _, _, w in found]), penalty)
    out: list[tuple[int, int, str]] = []
    for (a, b, _), k in zip(found, path):
        lang = model.langs[int(k)]
        if out and out[-1][2] == lang:
            out[-1] = (out[-1][0], b, lang)
        else:
            out.append((a, b, lang))
    return out


def labeller(docs: DataFrame, model: LanguageModel, penalty: float = 12.0, cache_words: int = 400_000):
    """A column function: text to struct(lang_pred, score)."""
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.logp, model.uses))

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        langs, logp, uses = shared.value

        def make():
            m = LanguageModel.__new__(LanguageModel)
            m.langs, m.by_gram, m.uses = langs, np.ascontiguousarray(logp.T), uses
            return _Scores(m)

        scores = worker_cache(("languages", zlib.crc32(logp.tobytes()), repr(langs)), make)

        def label(text) -> tuple[str, float]:
            text = text if isinstance(text, str) and langs else ""
            if len(scores) > cache_words:
                scores.clear()
                scores.rows = scores.rows[:4096]
            if len(text) < 1 << 20:
                words = words_in(text)
                at, sizes = list(map(scores.__getitem__, words)), list(map(len, words))
            else:  # without a list of all words
                at, sizes = array("i"), array("i")
                for m in WORD.finditer(text):
                    at.append(scores[m[0]])
                    sizes.append(m.end() - m.start())
            if not at:
                return "und", 0.0
            letters = np.bincount(best_path(scores.rows[np.asarray(at)], penalty), np.asarray(sizes), len(langs))
            best = int(np.argmax(letters))
            return langs[best], float(letters[best] / letters.sum())

        for batch in batches:
            yield pd.DataFrame([label(t) for t in batch], columns=["lang_pred", "score"])
        give_back()

    return F.pandas_udf(run, "lang_pred string, score double")


def identify(docs: DataFrame, folds: int = 4, fold: int = 2, penalty: float = 12.0, model: LanguageModel | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score; a row per row of docs, whole texts.

    lang_pred is und, with score 0, for null texts, texts without letters, and where nothing
    could be learned; else score is the share of letters in spans of lang_pred. A null doc_id
    falls in the empty id's fold. Equal shares go to the alphabetically first language.
    """
    label = labeller(docs, fit(docs, folds, fold) if model is None else model, penalty)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), _held_out(folds, fold).alias("held_out"), label("text").alias("l"))
    return d.select("doc_id", "held_out", "l.lang_pred", "l.score")


def keep_identified(docs: DataFrame, least: float = 0.5, cache_words: int = 400_000, **how) -> DataFrame:
    """The documents, with their own columns, whose language holds at least that share of letters."""
    label = labeller(docs, fit(docs, **how), cache_words=cache_words)
    name = "__language"
    return docs.withColumn(name, label("text")).where((F.col(name)["lang_pred"] != "und") & (F.col(name)["score"] >= least)).select(*docs.columns)
