"""SentencePiece encoding as a shortest path through composed weighted transducers.

Four machines are compiled from the model file. The normaliser rewrites blanks to the piece mark
and puts one mark in front of a text. The pieces are an automaton with failure arcs: its state is
the longest end of what was read that some piece begins with, and names the pieces that end
there; each of them is an arc of the composition, weighted by the model. Byte
fallback has an arc for any character that no piece covers and spells it in UTF-8 bytes. Their
composition with an input is a graph over its places. For a unigram model an arc weighs minus
its piece's score. A BPE model merges the best-scored neighbours first, which no sum of piece
scores reproduces; its fourth machine, whose state is the last piece, gives an arc infinite
weight if merging would have reached across the border between the last piece and the new one,
and none otherwise. One path of finite weight is left to each place: the model's segmentation of
the text so far. The result is the path of least weight to the end, in the tropical semiring,
by relaxing the arcs in the order of places.

Texts fall apart between characters that no piece holds side by side, marks always, so each
chunk is composed once per worker and kept in a bounded cache. The path to a place depends on
nothing behind it: new chunks are composed in sorted order, and each goes on from the places
that it shares with the one before.
"""

from __future__ import annotations

import hashlib
import math
import re
import struct
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back, worker_cache

MARK = "▁"
#: Piece types and fields of the model format; fixed values.
_NORMAL, _UNKNOWN, _CONTROL, _USER, _UNUSED, _BYTE = 1, 2, 3, 4, 5, 6
_PIECES, _TRAINER, _NORMALISER = 1, 2, 3
#: Tropical weight of a character that no piece covers.
_NO_PIECE = 1e6
#: Characters of text whose chunks are gathered before the new ones are composed.
_GATHERED = 1 << 20
#: Places of a chunk that the next one may go on from, at most.
_KEPT_PLACES = 64


def _fields(data: bytes):
    """(number, value) of a protocol-buffer message's fields."""
    at = 0

    def varint():
        nonlocal at
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        elif kind == 2:
            size = varint()
            yield key >> 3, data[at : at + size]
            at += size
        else:
            size = {5: 4, 1: 8}[kind]
            yield key >> 3, data[at : at + size]
            at += size


class _Paths(dict):
    """Packed ids by chunk, in two generations: what is still asked for outlives the turn."""

    def __init__(self, transducer, most: int):
        self.transducer, self.most, self.old = transducer, most, {}

    def __missing__(self, chunk: str) -> bytes:
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        got = self.old.get(chunk)
        if got is None:
            parts = self.transducer.parts(chunk)
            got = self.transducer.compose(chunk) if len(parts) == 1 else b"".join(map(self.__getitem__, parts))
        self[chunk] = got
        return got


class Normaliser:
    """Blanks become marks, one mark goes in front; squeeze drops outer blanks and joins runs.

    Arcs by state and kind of character (blank or not): output before the character, whether the
    character itself is copied, and the next state. 0: at the start or copying; 1: has read
    blanks that wait for a character; 2: blanks at the start.
    """

    def __init__(self, prefix_mark: bool, squeeze: bool):
        self.prefix, self.squeeze = MARK if prefix_mark else "", squeeze
        self.arcs = {(2, True): ("", False, 2), (2, False): ("", True, 0), (0, True): ("", False, 1), (0, False): ("", True, 0), (1, True): ("", False, 1), (1, False): (MARK, True, 0)}

    def __call__(self, text: str) -> str:
        if not self.squeeze:  # one state, so an arc depends on nothing but the character
            return self.prefix + text.replace(" ", MARK) if text else text
        state, out = 2, []
        for c in text:
            before, copied, state = self.arcs[state, c == " "]
            out.append(before)
            if copied:
                out.append(c)
        done = "".join(out)
        return (self.prefix + done).rstrip(MARK) if done else done


class PieceTransducer:
    """Normaliser, pieces, byte fallback and merge order of a model file, and paths through them."""

    def __init__(self, model: bytes, cache_size: int = 400_000):
        self.ids: dict[str, int] = {}
        self.scores: dict[str, float] = {}
        self.byte_ids, self.spelled = [-1] * 256, []
        self.prefix_mark, squeeze, self.unigram, self.unknown = True, True, True, 0
        for number, value in _fields(model):
            if number == _PIECES:
                part = dict(_fields(value))
                piece, kind, n = part[1].decode(), part.get(3, _NORMAL), len(self.spelled)
                if kind == _BYTE:
                    self.byte_ids[int(piece[3:5], 16)] = n
                if kind == _UNKNOWN:
                    self.unknown = n
                if kind in (_NORMAL, _USER):
                    self.ids[piece], self.scores[piece] = n, struct.unpack("<f", part[2])[0] if 2 in part else 0.0
                self.spelled.append(bytes([int(piece[3:5], 16)]) if kind == _BYTE else b"" if kind in (_CONTROL, _UNKNOWN) else piece.replace(MARK, " ").encode())
            elif number == _TRAINER:
                self.unigram = dict(_fields(value)).get(3, 1) == 1
            elif number == _NORMALISER:
                part = dict(_fields(value))
                if part.get(2):
                    raise ValueError("models with a character map in the normaliser are not supported")
                self.prefix_mark, squeeze = bool(part.get(3, 1)), bool(part.get(4, 1))
        if any(MARK in p.lstrip(MARK) for p in self.ids):
            raise ValueError("a piece holds the mark after another character")
        self.normalise = Normaliser(self.prefix_mark, squeeze)
        self.next, self.failure, self.ending = self._automaton()
        self.trail = "", [0], [0.0], [""]
        self.joined = {p[i : i + 2] for p in self.ids for i in range(len(p) - 1)}
        self.chunks = self._chunks()
        runs = [len(p) for p in self.ids if p == MARK * len(p) and len(p) > 1]
        level = {self.scores[MARK * n] for n in runs}
        #: Lengths of runs of marks that are pieces, if merging them is due last and all at once.
        self.runs = sorted({1, *runs}) if not self.unigram and len(level) == 1 and min(self.scores.values()) in level else []
        if self.runs and any(p.startswith(2 * MARK) and p.strip(MARK) for p in self.ids):
            raise ValueError("a piece holds several marks and other characters")
        self.halves: dict[str, tuple[str, str]] = {}
        self.order: dict[str, dict[str, bool]] = {}
        self.n_order = 0
        self.paths = _Paths(self, cache_size)

    def _automaton(self):
        """By state: next states by character, failure arc, and the pieces that end there, longest first."""
        nexts, ending, none = [{}], [()], {}
        for p in self.ids:
            state = 0
            for c in p:
                into = nexts[state].get(c)
                if into is None:
                    into = nexts[state][c] = len(nexts)
                    nexts.append({})
                    ending.append(())
                state = into
            ending[state] = (p,)
        failure, todo = [0] * len(nexts), list(nexts[0].values())
        for state in todo:  # by depth, so shorter ends are ready
            for c, into in nexts[state].items():
                at = failure[state]
                while at and c not in nexts[at]:
                    at = failure[at]
                failure[into] = nexts[at].get(c, 0)
                todo.append(into)
            ending[state] += ending[failure[state]]
            nexts[state] = nexts[state] or none
        return nexts, failure, ending

    def _chunks(self):
        """Cuts a text before marks, and between kinds of characters that no piece joins."""
        kind: dict[str, str] = {}

        def of(c):
            while kind.setdefault(c, c) != c:
                c = kind[c]
            return c

        for a, b in self.joined:
            if a != MARK != b:
                kind[of(a)] = of(b)
        kinds: dict[str, str] = {}
        for c in list(kind):
            kinds[of(c)] = kinds.get(of(c), "") + c
        sets = [re.escape(k) for k in sorted(kinds.values(), key=len, reverse=True)[:4]]
        runs = "|".join([f"[{k}]+" for k in sets] + [f"[^{MARK}{''.join(sets)}]+"])
        return re.compile(f"{MARK}*(?:{runs})|{MARK}+").findall

    def merged(self, chunk: str) -> list[str]:
        """Pieces by repeated merges of the best-scored, then leftmost, neighbours: the definition."""
        parts = list(chunk)
        while True:
            best, at = -math.inf, -1
            for i in range(len(parts) - 1):
                score = self.scores.get(parts[i] + parts[i + 1])
                if score is not None and score > best:
                    best, at = score, i
            if at < 0:
                return parts
            if len(parts) == 2 and chunk not in self.halves:
                self.halves[chunk] = (parts[0], parts[1])
            parts[at : at + 2] = [parts[at] + parts[at + 1]]

    def _split(self, piece: str) -> tuple[str, str]:
        """The two pieces that the last merge joined; ("", "") where there was none."""
        if piece not in self.halves:
            if len(piece) < 2 or self.merged(piece) != [piece]:
                self.halves[piece] = ("", "")
        return self.halves[piece]

    def _borders(self, last: str, piece: str) -> bool:
        """The merge-order machine's arc: does the border between last and piece survive merging?

        The pieces along the border, from the whole ones to single characters, exist in the
        opposite order of their merges. A pair of them that forms a piece crosses the border if
        that merge is due before either of the two is merged into the next larger one.
        """
        scores, a, b = self.scores, last, piece
        until_a = until_b = -math.inf  # the score at which a, b are taken up by a larger piece
        while True:
            crossing = scores.get(a + b)
            # of equally due merges the leftmost is first: one that takes up a, then the crossing one, then b's
            if crossing is not None and crossing > until_a and crossing >= until_b:
                return False
            left, right = self._split(a)[1], self._split(b)[0]
            if left and (not right or scores[a] <= scores[b]):
                until_a, a = scores[a], left
            elif right:
                until_b, b = scores[b], right
            else:
                return True

    def may_follow(self, last: str, piece: str) -> bool:
        row = self.order.get(last)
        if row is None:
            row = self.order[last] = {}
        ok = row.get(piece)
        if ok is None:
            self.n_order += 1
            if self.n_order > 2_000_000:
                self.order.clear()
                self.n_order, row = 0, self.order.setdefault(last, {})
            alone = piece not in self.ids or len(piece) == 1 or self._split(piece)[0] != ""
            ok = row[piece] = alone and (not last or last not in self.ids or piece not in self.ids or self._borders(last, piece))
        return ok

    def shortest_path(self, chunk: str) -> list[str]:
        """Pieces on the path of least weight; characters that no piece covers stand alone."""
        n, scores, unigram, order = len(chunk), self.scores, self.unigram, self.order
        nexts, failure, ending = self.next, self.failure, self.ending
        before, states, weight, last = self.trail
        same = 0
        for a, b in zip(before, chunk):
            if a != b:
                break
            same += 1
        del states[same + 1 :], weight[same + 1 :], last[same + 1 :]
        state = states[same]
        for j in range(same, n):
            c = chunk[j]
            into = nexts[state].get(c)
            while into is None and state:
                state = failure[state]
                into = nexts[state].get(c)
            state = into or 0
            best, arc = math.inf, c
            for piece in ending[state]:
                at = j + 1 - len(piece)
                if unigram:
                    total = weight[at] - scores[piece]
                    if total < best:
                        best, arc = total, piece
                    continue
                row = order.get(last[at])
                fits = row.get(piece) if row else None
                if self.may_follow(last[at], piece) if fits is None else fits:
                    best, arc = weight[at], piece
                    break  # no other arc to this place has finite weight
            states.append(state)
            # without an arc: byte fallback, or a character that stands alone
            weight.append(weight[j] + _NO_PIECE if best == math.inf else best)
            last.append(arc)
        out, at = [], n
        while at:
            out.append(last[at])
            at -= len(last[at])
        kept = _KEPT_PLACES + 1
        self.trail = chunk[:_KEPT_PLACES], states[:kept], weight[:kept], last[:kept]
        return out[::-1]

    def parts(self, chunk: str) -> list[str]:
        """The chunk, cut where no piece can reach across."""
        joined = self.joined
        cuts = [i for i in range(1, len(chunk)) if chunk[i - 1 : i + 1] not in joined]
        return [chunk[i:j] for i, j in zip([0, *cuts], [*cuts, len(chunk)])] if cuts else [chunk]

    def _marks(self, n: int) -> list[str]:
        """A run of n marks in the fewest pieces, of which the last is the shortest that will do.

        Runs of equal score have no order of their own; merging the leftmost first lets the first
        piece grow while it can, which is this path.
        """
        weight, last = [0] + [n + 1] * n, [0] * (n + 1)
        for j in range(1, n + 1):
            for size in self.runs:
                if size <= j and weight[j - size] + 1 < weight[j]:
                    weight[j], last[j] = weight[j - size] + 1, size
        out = []
        while n:
            out.append(MARK * last[n])
            n -= last[n]
        return out[::-1]

    def pieces(self, chunk: str) -> list[str]:
        """The chunk's path; of several marks in front the word may take the last one."""
        n = len(chunk) - len(chunk.lstrip(MARK))
        if n < 2 or not self.runs:
            return self.shortest_path(chunk)
        rest = self.shortest_path(chunk[n - 1 :]) if len(chunk) > n else [MARK]
        return self._marks(n) + rest[1:] if rest[0] == MARK else self._marks(n - 1) + rest

    def compose(self, chunk: str) -> bytes:
        """Ids of the chunk's path, byte fallback applied, as packed 32-bit integers."""
        ids = array("i")
        for piece in self.pieces(chunk):
            if piece in self.ids:
                ids.append(self.ids[piece])
            elif min(self.byte_ids) < 0:
                ids.append(self.unknown)
            else:
                ids.extend([self.byte_ids[b] for b in piece.encode()])
        return ids.tobytes()

    def encode(self, text: str) -> bytes:
        """Piece ids as packed 32-bit integers."""
        return self.encode_all([text])[0]

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """Piece ids of each text; new chunks of all texts are composed in sorted order."""
        found, paths = [self.chunks(self.normalise(t)) for t in texts], self.paths
        for chunk in sorted(set().union(*found).difference(paths)):
            paths[chunk]
        return [b"".join(map(paths.__getitem__, chunks)) for chunks in found]

    def decode(self, ids: bytes) -> str:
        """The inverted transducers: pieces to text, bytes to characters, no mark in front."""
        data = b"".join(map(self.spelled.__getitem__, memoryview(ids).cast("i")))
        if self.prefix_mark and data[:1] == b" ":
            data = data[1:]
        return data.decode(errors="replace")


def encode_documents(docs: DataFrame, model_file: str, with_ids: bool = False, cache_size: int = 400_000) -> DataFrame:
    """doc_id, n_pieces, n_byte_pieces, ids_sha256, round_trip (and ids, decoded); a row per row.

    ids_sha256 is over the ids as little-endian 32-bit integers. round_trip: decoding gives the
    normalised text back. Null and empty texts have no pieces. Other columns are ignored.
    """
    with open(model_file, "rb") as f:
        shared = docs.sparkSession.sparkContext.broadcast(f.read())

    def encoded(t, column):
        """(text, ids) of an Arrow column, a bounded number of characters at a time."""
        sizes = pc.fill_null(pc.utf8_length(column), 0).to_pylist()
        at = 0
        while at < len(sizes):
            end, size = at, 0
            while end < len(sizes) and (end == at or size + sizes[end] <= _GATHERED):
                size += sizes[end]
                end += 1
            texts = [x or "" for x in column.slice(at, end - at).to_pylist()]
            yield from zip(texts, t.encode_all(texts))
            at = end

    def run(batches):
        data = shared.value
        t = worker_cache(("pieces", hashlib.md5(data).digest()), lambda: PieceTransducer(data, cache_size))
        is_byte = np.zeros(len(t.spelled), bool)
        is_byte[[b for b in t.byte_ids if b >= 0]] = True
        for batch in batches:
            rows = []
            for text, ids in encoded(t, batch.column("text")):
                back = t.decode(ids)
                whole = t.normalise(text).replace(MARK, " ")
                whole = whole[1:] if t.prefix_mark and whole[:1] == " " else whole
                view = np.frombuffer(ids, np.int32)
                rows.append((len(view), int(is_byte[view].sum()), hashlib.sha256(ids).hexdigest(), back == whole, *[view.tolist(), back] * with_ids))
            columns = list(zip(*rows)) or [()] * (4 + 2 * with_ids)
            yield pa.record_batch([batch.column("doc_id"), *[pa.array(c, kind) for c, kind in zip(columns, kinds)]], names)
        give_back()

    kinds = [pa.int64(), pa.int64(), pa.string(), pa.bool_(), pa.list_(pa.int32()), pa.string()]
    names = ["doc_id", "n_pieces", "n_byte_pieces", "ids_sha256", "round_trip"] + ["ids", "decoded"] * with_ids
    schema = "doc_id long, n_pieces long, n_byte_pieces long, ids_sha256 string, round_trip boolean" + ", ids array<int>, decoded string" * with_ids
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)
