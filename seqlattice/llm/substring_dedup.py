"""Removal of word windows that occur earlier in the corpus, by difference-cover anchors.

A difference cover C modulo P holds, for every pair of residues, an offset that moves both
into C. So two equal windows of n words share an aligned pair of cover positions among their
first P words, and the P - 1 words less that follow such a position are equal too. Only those
shorter windows at cover positions (4 of 13) are exchanged over the whole corpus. Windows of
n words are hashed, to 64 and 32 bits from differently seeded word hashes, only where one of their anchors occurs twice; their first
occurrence is found by a second exchange.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U, blocked, bucket_slices, pack, pack_sorted, plan_blocks, unpack, unpack_sorted, window_hashes, word_hashes, words_of

#: Perfect difference sets, fixed values: period -> cover.
COVERS = {7: (1, 2, 4), 13: (0, 1, 3, 9), 21: (3, 6, 7, 12, 14)}
_LAST = np.iinfo(np.int64).max


def _anchors(h: np.ndarray, period: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(positions, hashes) of the anchor windows of one document."""
    every = window_hashes(h, width)
    at = np.flatnonzero(np.isin(np.arange(period), COVERS[period])[np.arange(len(every)) % period])
    return at, every[at]


def _docs_of(pdf: pd.DataFrame):
    """doc id (null last of all), words and word hashes of each document of the block."""
    ids = np.array([_LAST if pd.isna(d) else int(d) for d in pdf["doc_id"]], np.int64)
    for i, text in zip(ids, pdf["text"]):
        words = words_of(text)
        yield i, words, word_hashes(words)


def _block_anchors(docs: list, period: int, width: int):
    parts = [_anchors(h, period, width) for _, _, h in docs]
    flat = np.concatenate([a for _, a in parts]) if parts else np.zeros(0, np.uint64)
    keys, inverse, counts = np.unique(flat, return_inverse=True, return_counts=True)
    return parts, keys, inverse, counts


def _candidates(docs: list, period: int, n: int, n_buckets: int, said: dict):
    """Windows with an anchor that occurs twice: document index, start, 64- and 32-bit hash."""
    width = n - period + 1
    parts, keys, inverse, counts = _block_anchors(docs, period, width)
    repeated = counts > 1
    for b, s in bucket_slices(keys, n_buckets):
        if b in said:
            repeated[s] |= np.unpackbits(np.frombuffer(said[b], np.uint8), count=s.stop - s.start).astype(bool)
    hit = repeated[inverse]
    out, offset = [], 0
    for k, ((at, _), (_, words, h)) in enumerate(zip(parts, docs)):
        mine = at[hit[offset : offset + len(at)]]
        offset += len(at)
        if not len(mine) or len(h) < n:
            continue
        # a window that starts at i has its anchors in i .. i + period - 1
        edge = np.zeros(len(h) + period + 1, np.int32)
        np.add.at(edge, np.maximum(mine - period + 1, 0), 1)
        np.add.at(edge, mine + 1, -1)
        starts = np.flatnonzero(np.cumsum(edge)[: len(h) - n + 1] > 0)
        if len(starts):
            out.append((np.full(len(starts), k, np.int64), starts, window_hashes(h, n)[starts], (window_hashes(word_hashes(words, 77), n)[starts] >> U(32)).astype(np.uint32)))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.uint32)
    return tuple(np.concatenate(x) for x in zip(*out))


def _said(replies: pd.DataFrame, step: int) -> dict[int, bytes]:
    mine = replies[replies["step"] == step]
    return dict(zip(mine["bucket"], mine["bits"]))


def _first_in_block(ids: np.ndarray, found):
    """The block's windows by hash, each group's first occurrence in front."""
    k, starts, h, check = found
    order = np.lexsort((starts, ids[k], check, h))
    k, starts, h, check = k[order], starts[order], h[order], check[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (check[1:] != check[:-1])
    return k, starts, h, check, new


def remove_repeated_windows(docs: DataFrame, n: int = 20, period: int = 13, with_text: bool = False) -> DataFrame:
    """One row per row of docs: doc_id, n_words, n_removed, kept_sha256 (and kept_text).

    A word goes if a window of n words covers it whose words also start earlier: in a smaller
    doc_id, or earlier in the same document. Windows are judged on the input. Null and empty
    texts have no words. A null doc_id comes after all others and returns as null. Rows with
    equal doc_id are equally early: neither makes the other go. Other columns are ignored.
    """
    width = n - period + 1
    if period not in COVERS or width < 1:
        raise ValueError(f"period must be one of {sorted(COVERS)} and at most n")
    docs = docs.select("doc_id", "text")
    n_blocks, n_buckets = plan_blocks(docs)
    d = blocked(docs, n_blocks)

    def send_anchors(pdf: pd.DataFrame) -> pd.DataFrame:
        block = int(pdf["block"].iloc[0])
        _, keys, _, _ = _block_anchors(list(_docs_of(pdf)), period, width)
        rows = [(b, block, pack_sorted(keys[s])) for b, s in bucket_slices(keys, n_buckets)]
        return pd.DataFrame(rows, columns=["bucket", "block", "keys"])

    def answer_anchors(pdf: pd.DataFrame) -> pd.DataFrame:
        lists = [unpack_sorted(x) for x in pdf["keys"]]
        flat = np.concatenate(lists)
        _, inverse, counts = np.unique(flat, return_inverse=True, return_counts=True)
        twice, out, at = counts[inverse] > 1, [], 0
        for block, bucket, x in zip(pdf["block"], pdf["bucket"], lists):
            mine = twice[at : at + len(x)]
            at += len(x)
            if mine.any():
                out.append((block, bucket, 0, np.packbits(mine).tobytes()))
        return pd.DataFrame(out, columns=["block", "bucket", "step", "bits"])

    def send_windows(pdf: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        columns = ["bucket", "block", "keys", "check", "doc", "start"]
        if pdf.empty:
            return pd.DataFrame([], columns=columns)
        block, here = int(pdf["block"].iloc[0]), list(_docs_of(pdf))
        ids = np.array([i for i, _, _ in here], np.int64)
        k, starts, h, check, new = _first_in_block(ids, _candidates(here, period, n, n_buckets, _said(replies, 0)))
        doc, starts, h, check = ids[k[new]], starts[new].astype(np.uint32), h[new], check[new]
        return pd.DataFrame([(b, block, pack_sorted(h[s]), pack(check[s]), pack(doc[s]), pack(starts[s])) for b, s in bucket_slices(h, n_buckets)], columns=columns)

    def answer_windows(pdf: pd.DataFrame) -> pd.DataFrame:
        sizes = []
        keys, checks, ids, starts = [], [], [], []
        for a, b, c, e in zip(pdf["keys"], pdf["check"], pdf["doc"], pdf["start"]):
            keys.append(unpack_sorted(a))
            checks.append(unpack(b, np.uint32))
            ids.append(unpack(c, np.int64))
            starts.append(unpack(e, np.uint32))
            sizes.append(len(keys[-1]))
        h, check, doc, start = map(np.concatenate, (keys, checks, ids, starts))
        order = np.lexsort((start, doc, check, h))
        h, check, doc, start = h[order], check[order], doc[order], start[order]
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (check[1:] != check[:-1])
        head = np.flatnonzero(new)[np.cumsum(new) - 1]
        later = np.empty(len(h), bool)
        later[order] = (doc != doc[head]) | (start != start[head])
        out, at = [], 0
        for block, bucket, size in zip(pdf["block"], pdf["bucket"], sizes):
            mine = later[at : at + size]
            at += size
            if mine.any():
                out.append((block, bucket, 1, np.packbits(mine).tobytes()))
        return pd.DataFrame(out, columns=["block", "bucket", "step", "bits"])

    def finish(pdf: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        columns = ["doc_id", "n_words", "n_removed", "kept_sha256"] + ["kept_text"] * with_text
        if pdf.empty:
            return pd.DataFrame([], columns=columns)
        here = list(_docs_of(pdf))
        ids = np.array([i for i, _, _ in here], np.int64)
        k, starts, h, check, new = _first_in_block(ids, _candidates(here, period, n, n_buckets, _said(replies, 0)))
        sent, group = h[new], np.cumsum(new) - 1
        elsewhere = np.zeros(len(sent), bool)
        said = _said(replies, 1)
        for b, s in bucket_slices(sent, n_buckets):
            if b in said:
                elsewhere[s] = np.unpackbits(np.frombuffer(said[b], np.uint8), count=s.stop - s.start).astype(bool)
        head = np.flatnonzero(new)[group]
        gone = elsewhere[group] | (ids[k] != ids[k[head]]) | (starts != starts[head])
        by_doc: dict[int, list] = {}
        k, starts = k[gone], starts[gone]
        order = np.argsort(k, kind="stable")
        k, starts = k[order], starts[order]
        cuts = np.flatnonzero(np.diff(k, prepend=-1)) if len(k) else np.zeros(0, int)
        for i, j in zip(cuts, [*cuts[1:], len(k)]):
            by_doc[int(k[i])] = starts[i:j]
        rows = []
        for i, (doc_id, (_, words, _)) in enumerate(zip(pdf["doc_id"], here)):
            total = len(words)
            if i in by_doc:
                edge = np.zeros(total + 1, np.int32)
                np.add.at(edge, by_doc[i], 1)
                np.add.at(edge, by_doc[i] + n, -1)
                keep = np.cumsum(edge)[:total] == 0
                words = [w for w, ok in zip(words, keep.tolist()) if ok]
            kept = b" ".join(words)
            rows.append((None if pd.isna(doc_id) else int(doc_id), total, total - len(words), hashlib.sha256(kept).hexdigest(), *[kept.decode()] * with_text))
        out = pd.DataFrame(rows, columns=columns)
        return out.astype({"doc_id": "Int64"})

    reply = "block int, bucket int, step int, bits binary"
    r1 = d.groupBy("block").applyInPandas(send_anchors, "bucket int, block int, keys binary").groupBy("bucket").applyInPandas(answer_anchors, reply)
    sent = d.groupBy("block").cogroup(r1.groupBy("block")).applyInPandas(send_windows, "bucket int, block int, keys binary, check binary, doc binary, start binary")
    r2 = sent.groupBy("bucket").applyInPandas(answer_windows, reply)
    final = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text
    return d.groupBy("block").cogroup(r1.unionByName(r2).groupBy("block")).applyInPandas(finish, final)
