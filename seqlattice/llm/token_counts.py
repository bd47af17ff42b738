"""Token counts by a two-tier lookup of pre-token lengths, without any shuffle of pre-tokens.

A table of frequent pre-tokens and their token counts is fitted on a bounded sample and sent
to all workers; it only saves time. Pre-tokens that it lacks are encoded by the tokenizer
library in each worker, in batches, and kept in a bounded cache there.
"""

from __future__ import annotations

import os
from collections import Counter
from collections.abc import Iterator

import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import worker_cache

#: White space as Unicode defines it; Python's own class also holds four control characters.
_SPACE = r"\t-\r\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: The pre-token pattern of the byte-level vocabulary; fixed values.
PRETOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^S\p{L}\p{N}]+|[S]+(?![^S])|[S]+".replace("S", _SPACE)


def _library(model: str):
    def make():
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        return Tokenizer.from_str(model)

    return worker_cache(("tokens", "tokenizer", hash(model)), make)


class _Lengths(dict):
    """Second tier: token counts of pre-tokens met by this worker."""

    def __init__(self, model: str, most: int):
        self.tokenizer, self.most = _library(model), most

    def learn(self, missing: list[str]) -> None:
        if len(self) + len(missing) > self.most:
            self.clear()
        for i in range(0, len(missing), 4096):
            part = missing[i : i + 4096]
            for word, e in zip(part, self.tokenizer.encode_batch(part, add_special_tokens=False)):
                self[word] = len(e.ids)


def frequent_pretokens(docs: DataFrame, fit_docs: int = 2000, table_size: int = 50_000) -> list[str]:
    """At most table_size pre-tokens, the most frequent of about fit_docs documents."""
    n = docs.count()

    def count(batches: Iterator[pd.DataFrame]):
        find, seen = regex.compile(PRETOKEN).findall, Counter()
        for pdf in batches:
            for text in pdf["text"]:
                seen.update(find(text or ""))
        top = seen.most_common(table_size)
        if top:
            yield pd.DataFrame({"word": [w for w, _ in top], "n": [c for _, c in top]})

    part = docs.select("text").where(F.rand(11) < min(1.0, fit_docs / max(1, n)))
    counted = part.mapInPandas(count, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return [r["word"] for r in counted.orderBy(F.desc("n"), "word").limit(table_size).collect()]


def count_tokens(docs: DataFrame, tokenizer_json: str, limit: int = 1024, table: list[str] | None = None, cache_size: int = 400_000) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit; a row per row of docs.

    Counts equal those of the tokenizers library for a byte-level BPE file, without added
    tokens; added special strings inside a text count one token each, as the library has it.
    Null and empty texts have no bytes and no tokens. Ids, repeated rows and other columns
    don't matter; a null doc_id returns as null.
    """
    import json

    with open(tokenizer_json) as f:
        model = f.read()
    special = sorted((t["content"] for t in json.loads(model)["added_tokens"]), key=len, reverse=True)
    if table is None:
        table = frequent_pretokens(docs)
    shared = docs.sparkSession.sparkContext.broadcast((model, table))

    def run(batches):
        model, words = shared.value
        find = regex.compile(PRETOKEN).findall
        cut = regex.compile("|".join(map(regex.escape, special))) if special else None

        def first_tier():
            lengths = _Lengths(model, 1 << 60)
            lengths.learn(words)
            return dict(lengths)

        frequent = worker_cache(("tokens", "frequent", hash(tuple(words))), first_tier)
        rare = worker_cache(("tokens", "rare", hash(model)), lambda: _Lengths(model, cache_size))

        def length(text: str) -> int:
            pre = find(text)
            got = list(map(frequent.get, pre))
            if None not in got:
                return sum(got)
            left = [w for w, n in zip(pre, got) if n is None]
            missing = [w for w in dict.fromkeys(left) if w not in rare]
            if missing:
                rare.learn(missing)
                if any(w not in rare for w in left):
                    rare.learn(list(dict.fromkeys(left)))
            return sum(n for n in got if n is not None) + sum(map(rare.__getitem__, left))

        for pdf in batches:
            if pdf.empty:
                continue
            sizes, tokens = [], []
            for text in pdf["text"]:
                text = text if isinstance(text, str) else ""
                sizes.append(len(text.encode()))
                parts = cut.split(text) if cut and any(s in text for s in special) else [text]
                tokens.append(sum(map(length, parts)) + len(parts) - 1)
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "n_bytes": sizes, "n_tokens": tokens, "over_limit": [n > limit for n in tokens]})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInPandas(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
