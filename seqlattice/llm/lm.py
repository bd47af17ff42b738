"""Language-model scores from a weighted backoff automaton.

Counts of words, pairs and triples come from all training documents through the block exchange,
so no vocabulary meets in one place. Each block compiles the part of the automaton that its own
texts can reach. A state is a context: none (the root), one word or the start of a text, or two
words; contexts that training lacks are no states. An arc reads a word seen after the context
and leads to the longest context that ends there. Where a word has no arc, the failure arc pays
the state's backoff weight and leads to the context without its first word, without reading. The
root reads any word. A text's score is the sum of weights along its one path from the start.

Smoothing is hierarchical: with m prior tokens spread as the next lower order has them,
    P(w)       = (c(w) + 1) / (N + V + 1)            unknown words share the last unit
    P(w | v)   = (c(v w) + m P(w)) / (c(v) + m)      so its failure arc weighs m / (c(v) + m)
    P(w | u v) = (c(u v w) + m P(w | v)) / (c(u v) + m)
and every state's probabilities sum to one.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U, blocked, bucket_slices, crc_mod, give_back, mix, pack, pack_sorted, plan_blocks, text_bytes, tokens_lower, unpack, unpack_sorted, word_hashes

#: Hashes that stand for the end and the start of a document; fixed values outside any word's role.
END, START = U(0x243F6A8885A308D3), U(0x13198A2E03707344)
_PAIR, _TRIPLE = 0x5851F42D, 0x2545F491
#: Pairs and triples are known by so many bits of their hash beyond the logarithm of the corpus' bytes:
#: fewer than two in a million then share their key with another one, at any size.
_SPARE_BITS = 17
#: Weight that marks a missing arc; weights of arcs are never above zero.
_NO_ARC = 1.0


def _spread(counts, lower: np.ndarray, context: np.ndarray, prior: float) -> np.ndarray:
    """(counts + prior * lower) / (context + prior), in the two arrays given; lower may be longer."""
    head = lower[: len(counts)]
    context += prior
    head *= prior
    head += counts
    head /= context
    return lower


def _arcs(p: np.ndarray, counts) -> np.ndarray:
    """log10 of p in place, and the mark of a missing arc where nothing was counted or p is longer."""
    np.log10(p, out=p)
    p[: len(counts)][np.asarray(counts) <= 0] = _NO_ARC
    p[len(counts) :] = _NO_ARC
    return p


def _ranks(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct keys in order, and each key's place among them in four bytes."""
    order = np.argsort(keys)
    own = keys[order]
    new = np.ones(len(own), bool)
    np.not_equal(own[1:], own[:-1], out=new[1:])
    u = own[new]
    del own
    at = np.empty(len(order), np.int32)
    at[order] = np.cumsum(new, dtype=np.int32) - np.int32(1)
    return u, at


def _mix_into(a: np.ndarray, b: np.ndarray, salt: int, step: int = 1 << 18) -> np.ndarray:
    """mix(a, b, salt) in the place of a."""
    for i in range(0, len(a), step):
        a[i : i + step] = mix(a[i : i + step], b[i : i + step], salt)
    return a


class BackoffAutomaton:
    """Compiled states and arcs over the words, pairs and triples of some texts.

    words, pairs and triples are numbered; counts are those of training. pair_words gives each
    pair's first and second word, triple_pairs each triple's first and second pair. The start of
    a text is the word numbered len(word_counts), seen starts times.

    States: 0 is the root, 1 + i the context of word i, base + j that of pair j.
    """

    def __init__(self, word_counts, pair_counts, triple_counts, pair_words, triple_pairs, total: int, vocabulary: int, starts: int, prior: float):
        n = len(word_counts)
        context = np.append(np.asarray(word_counts, float), starts)
        self.start, self.base = 1 + n, 2 + n
        self.p_word = (np.asarray(word_counts, float) + 1.0) / (total + vocabulary + 1.0)
        first, second = pair_words
        p_pair = _spread(pair_counts, self.p_word[second], context[first], prior)
        left, right = triple_pairs
        p_triple = _spread(triple_counts, np.append(p_pair[right], 1.0), np.asarray(pair_counts, float)[left], prior)
        # arcs by word, pair and triple: weight, and the state each leads to
        self.weights = (np.log10(self.p_word), _arcs(p_pair, pair_counts), _arcs(p_triple, triple_counts))
        self.word_state = np.where(np.asarray(word_counts) > 0, 1 + np.arange(n), 0)
        self.pair_state = self.base + np.arange(len(pair_counts))
        # failure arcs by state: weight and target
        seen = np.concatenate(([0.0], context, pair_counts))
        self.fail = np.log10(prior / (seen + prior))
        self.back = np.concatenate((np.zeros(self.base, np.int64), 1 + second))

    def labels(self, word_at, pair_at, triple_at):
        """What the arcs of a text's tokens weigh and lead to; triple_at is -1 where there is none."""
        w1, w2, w3 = self.weights
        return w3[triple_at], w2[pair_at], w1[word_at], self.pair_state[pair_at], self.word_state[word_at]

    def traverse(self, labels, state: int) -> tuple[float, int]:
        """(log10 weight, state) after reading the tokens from left to right."""
        total, base, fail, back = 0.0, self.base, self.fail.data, self.back.data  # plain numbers, not NumPy ones
        for third, second, first, pair, word in zip(*labels):
            if state >= base:
                if third <= 0.0:
                    total += third
                    state = pair
                    continue
                total += fail[state]
                state = back[state]
            if state:
                if second <= 0.0:
                    total += second
                    state = pair
                    continue
                total += fail[state]
            total += first
            state = word
        return total, state

    def score(self, word_at, pair_at, triple_at, piece: int = 1 << 16) -> float:
        """One text's log10 probability; long texts are read in pieces, the state goes on."""
        total, state = 0.0, self.start
        for i in range(0, len(word_at), piece):
            labels = self.labels(word_at[i : i + piece], pair_at[i : i + piece], triple_at[i : i + piece])
            more, state = self.traverse([x.tolist() for x in labels], state)
            total += more
        return total


def score_documents(docs: DataFrame, prior: float = 100.0, held_out: int = 2, folds: int = 7) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score; a row per row of docs.

    Learns from the documents whose crc32(doc_id) modulo folds is not held_out. A-Z count as
    a-z; a document's tokens are its words and one end, so null and empty texts have one token.
    base_score: add-one unigram log10 probability. score: the automaton's. Words are known by
    64-bit hashes, pairs and triples by fewer, as _SPARE_BITS says. Null doc_id: text of the empty id's fold,
    returned as null. Repeated rows are counted and scored each. An empty table gives no rows.
    """
    docs = docs.select("doc_id", "text")
    size = text_bytes(docs)
    n_blocks, n_buckets = plan_blocks(docs, block_mb=16, bucket_mb=12, fine=2, size=size)
    bits = min(64, max(1, size).bit_length() + _SPARE_BITS)
    kinds = (64, bits, bits)  # of words, pairs and triples
    d = blocked(docs, n_blocks, (crc_mod(F.col("doc_id"), folds) == held_out).alias("held_out"))

    def load(pdf: pd.DataFrame):
        parts = [np.append(word_hashes(tokens_lower(t)), END) for t in pdf["text"]]
        sizes = np.array([len(p) for p in parts])
        begin = np.cumsum(sizes) - sizes
        later = np.ones(sizes.sum(), bool)  # a text's first token has but the start before it
        later[begin] = False
        return np.concatenate(parts), sizes, begin, later

    def kinds_of(flat, begin, later):
        """Keys of words, pairs and triples, one kind at a time."""
        upper = U((1 << 64) - (1 << (64 - bits)))
        yield flat
        pairs = np.empty_like(flat)
        pairs[1:] = flat[:-1]
        pairs[begin] = START
        _mix_into(pairs, flat, _PAIR)
        triples = pairs[:-1][later[1:]]
        pairs &= upper
        yield pairs
        second = flat[later]
        del pairs, flat
        _mix_into(triples, second, _TRIPLE)
        del second
        triples &= upper
        yield triples

    def table(keys, train):
        u, counts = np.unique(keys, return_counts=True)
        held, less = np.unique(keys[~train], return_counts=True)
        counts[np.searchsorted(u, held)] -= less
        return u, counts.astype(np.uint32)

    def send(pdf: pd.DataFrame) -> pd.DataFrame:
        block = int(pdf["block"].iloc[0])
        flat, sizes, begin, later = load(pdf)
        train = np.repeat(~pdf["held_out"].to_numpy(bool), sizes)
        starts = int((~pdf["held_out"].to_numpy(bool)).sum())
        rows = []
        for kind, keys in enumerate(kinds_of(flat, begin, later)):
            if kind == 2:
                del flat
            u, counts = table(keys, train[later] if kind == 2 else train)
            rows += [(b, block, kind, starts if not kind and not i else 0, pack_sorted(u[s], kinds[kind]), pack(counts[s])) for i, (b, s) in enumerate(bucket_slices(u, n_buckets))]
            del u, counts, keys
        give_back()
        return pd.DataFrame(rows, columns=["bucket", "block", "kind", "starts", "keys", "counts"])

    def answer(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for kind, part in pdf.groupby("kind"):
            lists = [unpack_sorted(x, kinds[kind]) for x in part["keys"]]
            counts = np.concatenate([unpack(x, np.uint32) for x in part["counts"]]).astype(np.float64)
            u, at = np.unique(np.concatenate(lists), return_inverse=True)
            lists = [len(x) for x in lists]
            sums = np.bincount(at, counts, len(u)).astype(np.int64)
            total, vocabulary = (int(sums.sum()), int((sums > 0).sum())) if kind == 0 else (0, 0)
            del u, counts
            i = 0
            for k, (block, bucket, n) in enumerate(zip(part["block"], part["bucket"], lists)):
                mine = sums[at[i : i + n]]
                i += n
                wide = mine.max(initial=0) >= 1 << 32
                out.append((block, bucket, kind, total * (k == 0), vocabulary * (k == 0), int(part["starts"].sum()) * (k == 0), wide, pack(mine if wide else mine.astype(np.uint32))))
            del at, sums
            give_back()
        return pd.DataFrame(out, columns=["block", "bucket", "kind", "total", "vocabulary", "starts", "wide", "counts"])

    def score(pdf: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        columns = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]
        if pdf.empty:
            return pd.DataFrame([], columns=columns)
        flat, sizes, begin, later = load(pdf)
        total, vocabulary, starts = (int(replies[c].iloc[0]) for c in ("all_total", "all_vocabulary", "all_starts"))
        found = []
        for kind, keys in enumerate(kinds_of(flat, begin, later)):
            if kind == 2:
                del flat
            u, at = _ranks(keys)
            counts = np.zeros(len(u), np.float64)
            said = {b: unpack(x, np.int64 if wide else np.uint32) for k, b, wide, x in zip(replies["kind"], replies["bucket"], replies["wide"], replies["counts"]) if k == kind}
            for b, s in bucket_slices(u, n_buckets):
                counts[s] = said[b]
            found.append((at, counts))
            del u, at, counts, said, keys
        (word_at, word_counts), (pair_at, pair_counts), (later_at, triple_counts) = found
        triple_at = np.full(len(word_at), -1, np.int32)
        triple_at[later] = later_at
        before = np.empty_like(word_at)
        before[1:] = word_at[:-1]
        before[begin] = len(word_counts)
        pair_words, triple_pairs = np.zeros((2, len(pair_counts)), np.int32), np.zeros((2, len(triple_counts)), np.int32)
        pair_words[0][pair_at], pair_words[1][pair_at] = before, word_at
        triple_pairs[0][later_at], triple_pairs[1][later_at] = pair_at[:-1][later[1:]], pair_at[later]
        del before, later_at, found
        automaton = BackoffAutomaton(word_counts, pair_counts, triple_counts, pair_words, triple_pairs, total, vocabulary, starts, prior)
        del pair_words, triple_pairs, pair_counts, triple_counts
        base = automaton.weights[0][word_at]
        model = [automaton.score(*(x[i : i + n] for x in (word_at, pair_at, triple_at))) for i, n in zip(begin.tolist(), sizes.tolist())]
        n_known = np.add.reduceat((word_counts[word_at] > 0).astype(np.int64), begin)
        base = np.add.reduceat(base, begin)
        del automaton, word_at, pair_at, triple_at
        give_back()
        ids = pd.array([None if pd.isna(x) else int(x) for x in pdf["doc_id"]], dtype="Int64")
        return pd.DataFrame({"doc_id": ids, "held_out": pdf["held_out"].to_numpy(bool), "n_tokens": sizes, "n_known": n_known, "train_tokens": total, "base_score": base, "score": model})

    sent = d.groupBy("block").applyInPandas(send, "bucket int, block int, kind int, starts long, keys binary, counts binary")
    replies = sent.groupBy("bucket", "kind").applyInPandas(answer, "block int, bucket int, kind int, total long, vocabulary long, starts long, wide boolean, counts binary")
    totals = replies.agg(F.struct(F.sum("total").alias("total"), F.sum("vocabulary").alias("vocabulary"), F.sum("starts").alias("starts")).alias("all"))
    whole = totals.scalar()
    replies = replies.select("block", "bucket", "kind", "wide", "counts", *[whole[c].alias(f"all_{c}") for c in ("total", "vocabulary", "starts")])
    return d.groupBy("block").cogroup(replies.groupBy("block")).applyInPandas(
        score, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    )
