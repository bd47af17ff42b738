import tracemalloc
from unittest.mock import MagicMock

import numpy as np
import pandas as pd

from seqlattice.llm import lm


class _Steps:
    """Takes the place of all tables and keeps the functions given to applyInPandas."""

    sparkSession = None

    def __init__(self):
        self.found, self.keys = [], []

    def __getattr__(self, name):
        return lambda *a, **k: self

    def __getitem__(self, name):
        return self

    def __eq__(self, other):
        return self

    def groupBy(self, *keys):
        self.keys.append(keys)
        return self

    def applyInPandas(self, run, schema):
        self.found.append(run)
        return self


def steps(monkeypatch, size: int, n_buckets: int):
    held = _Steps()
    monkeypatch.setattr(lm, "F", MagicMock())
    monkeypatch.setattr(lm, "crc_mod", lambda *a: held)
    monkeypatch.setattr(lm, "text_bytes", lambda docs: size)
    monkeypatch.setattr(lm, "plan_blocks", lambda *a, **k: (1, n_buckets))
    monkeypatch.setattr(lm, "blocked", lambda *a: held)
    lm.score_documents(held)
    return held


def peak(run, *args):
    tracemalloc.start()
    try:
        out = run(*args)
        return out, tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()


def block(n_texts: int, words: int) -> pd.DataFrame:
    rng = np.random.default_rng(3)
    texts = [" ".join(f"word{x}" for x in rng.zipf(1.2, words) % 50_000) for _ in range(n_texts)]
    return pd.DataFrame({"block": 0, "doc_id": np.arange(n_texts), "text": texts, "held_out": np.arange(n_texts) % 7 == 2})


def test_a_block_takes_few_bytes_a_token(monkeypatch):
    held = steps(monkeypatch, 1 << 29, 8)
    send, answer, score = held.found
    docs = block(400, 1000)
    n = 400 * 1001
    sent, most_send = peak(send, docs)
    replies = pd.concat([answer(part) for _, part in sent.groupby([*held.keys[1]])])
    assert replies["total"].sum() == 1001 * int((~docs["held_out"]).sum()) == 1001 * 343
    for c in ("total", "vocabulary", "starts"):
        replies[f"all_{c}"] = replies[c].sum()
    scored, most_score = peak(score, docs, replies)
    assert len(scored) == 400 and (scored["score"] < 0).all() and (scored["n_tokens"] == 1001).all()
    # once 74 and 160 bytes a token
    assert most_send < 60 * n and most_score < 90 * n, (most_send / n, most_score / n)


def test_kinds_of_a_bucket_are_answered_apart(monkeypatch):
    held = steps(monkeypatch, 1 << 29, 8)
    assert held.keys[1] == ("bucket", "kind")
