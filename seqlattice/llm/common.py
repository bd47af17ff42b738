"""Words, hashes, checkpoints and the block exchange shared by the corpus operators.

A *block* is a group of documents chosen by hash, a *bucket* a range of 64-bit keys. Operators
that must know something about every n-gram send each block's distinct keys, packed into byte
planes, to the buckets and get answers back in the same order. A key that is very frequent
reaches its bucket once per block, however often the block holds it.
"""

from __future__ import annotations

import ctypes
import sys
import tempfile
import types
import uuid

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WS = r"[\x20\x09-\x0D]+"


def spark_of(df: DataFrame) -> SparkSession:
    return df.sparkSession


def shared_home(spark: SparkSession) -> str:
    """The folder that all workers share; a temporary one serves only where they are this machine."""
    home = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not home and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return home or tempfile.mkdtemp(prefix="shared-")


def checkpoint(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared_home(df.sparkSession))
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder and read again; unlike a checkpoint it has true sizes."""
    path = f"{shared_home(df.sparkSession)}/rows-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Rows of two or three small columns that are sent to all tasks, at most.
BROADCAST_ROWS = 300_000
_SALTS = 16


def join_hot(left: DataFrame, right: DataFrame, key: str, how: str = "inner", most: int = BROADCAST_ROWS) -> DataFrame:
    """left joined to right on key, of which right has each value once and left any number of times.

    right is broadcast once it has been counted and found to have at most so many rows. Else each of its rows is copied
    to 16 salts and left's rows are dealt over them, so that no value of key meets in one task.
    """
    if right.limit(most + 1).count() <= most:
        return left.join(F.broadcast(right), key, how)
    rest = [c for c in left.columns if c != key]
    salted = left.withColumn("__salt", F.pmod(F.xxhash64(*rest), F.lit(_SALTS)).cast("int"))
    copies = right.withColumn("__salt", F.explode(F.array(*[F.lit(i) for i in range(_SALTS)])))
    return salted.join(copies, [key, "__salt"], how).drop("__salt")


def worker_cache(key, make):
    """A value kept in a Python worker, whatever module copy asks for it.

    key begins with the operator's name. Workers outlive stages, so the values of one operator
    are dropped when another one comes: a worker holds one operator's caches at a time.
    """
    home = sys.modules.setdefault("_worker_values", types.ModuleType("_worker_values")).__dict__.setdefault("values", {})
    if key not in home:
        others = [k for k in home if k[0] != key[0]]
        for other in others:
            del home[other]
        if others:
            give_back()
        home[key] = make()
    return home[key]


def give_back() -> None:
    """Memory that a Python worker has freed goes back to the machine; workers wait long between tasks."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def lean(name: str, run):
    """run over batches, without the caches of operators of other names; freed memory is given back at its end."""

    def whole(batches):
        worker_cache((name,), lambda: None)
        yield from run(batches)
        give_back()

    return whole


def shuffle_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def crc_mod(doc_id: Column, m: int) -> Column:
    """crc32 of the id's decimal text, modulo m; a null id counts as empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % m


# ---------------------------------------------------------------- words and hashes
def words_of(text) -> list[bytes]:
    """Maximal runs free of blank, tab, line feed, vertical tab, form feed and carriage return."""
    return text.encode().split() if isinstance(text, str) and text else []


def word_hashes(words: list[bytes], seed: int = 0) -> np.ndarray:
    """64-bit hashes; those of different seeds collide independently."""
    one = xxhash.xxh64_intdigest
    return np.fromiter(map(one, words) if not seed else (one(w, seed) for w in words), np.uint64, len(words))


U = np.uint64


def mix(a, b, salt: int = 0):
    """64-bit hash of ordered pairs of 64-bit hashes."""
    x = a * U(0x9E3779B97F4A7C15) + b * U(0xC2B2AE3D27D4EB4F) + U(salt)
    x ^= x >> U(29)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(32)
    return x


def window_hashes(h: np.ndarray, n: int, salt: int = 0) -> np.ndarray:
    """Hash of every window of n hashes, by doubling; none if there are fewer."""
    if len(h) < n:
        return h[:0]
    done, width, level, out = 0, 1, h, None
    size = len(h) - n + 1
    while True:
        if n & width:
            part = level[done : done + size]
            out = part if out is None else mix(out, part, salt + 1)
            done += width
        if done == n:
            return mix(out, out, salt) if width == 1 else out
        level = mix(level[:-width], level[width:], salt)
        width *= 2


# ---------------------------------------------------------------- packing
def pack(a: np.ndarray) -> bytes:
    """Byte planes: planes that hold few values shrink under the shuffle's compression."""
    a = np.ascontiguousarray(a)
    return a.view(np.uint8).reshape(len(a), a.itemsize).T.tobytes()


def unpack(data: bytes, dtype) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.frombuffer(data, np.uint8).reshape(size, -1).T.copy().view(dtype).ravel()


def pack_sorted(keys: np.ndarray, bits: int = 64) -> bytes:
    """Steps between sorted keys, of which only the upper bits are set."""
    return pack(np.diff(keys >> U(64 - bits), prepend=U(0)))


def unpack_sorted(data: bytes, bits: int = 64) -> np.ndarray:
    return np.cumsum(unpack(data, np.uint64), dtype=np.uint64) << U(64 - bits)


def bucket_slices(keys: np.ndarray, n_buckets: int):
    """(bucket, slice) of sorted keys; buckets are equal ranges of the key space."""
    if not len(keys):
        return
    bucket = ((keys >> U(32)) * U(n_buckets)) >> U(32)
    cuts = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(keys)]
    for i, j in zip(cuts, cuts[1:]):
        yield int(bucket[i]), slice(i, j)


# ---------------------------------------------------------------- blocks
def text_bytes(docs: DataFrame) -> int:
    return docs.agg(F.sum(F.octet_length("text") + 16).alias("b")).first()["b"] or 0


def plan_blocks(docs: DataFrame, block_mb: int = 16, bucket_mb: int = 48, fine: int = 2, size: int | None = None) -> tuple[int, int]:
    """(blocks, buckets): sizes stay fixed as the corpus grows, small corpora still use all cores.

    Blocks of 2 MB and buckets of 4 MB are the least, however many partitions a shuffle has: a
    block sends a message to each bucket.
    """
    size = text_bytes(docs) if size is None else size
    parts = shuffle_parts(docs.sparkSession)

    def of(mb, least, most):
        return max(1, -(-size // (mb << 20)), min(most, -(-size // (least << 20))))

    return of(block_mb, 2, fine * parts), of(bucket_mb, 4, parts)


def blocked(docs: DataFrame, n_blocks: int, *more: Column) -> DataFrame:
    """block, doc_id, text and more columns; the block depends on nothing but the row."""
    return docs.select(
        F.pmod(F.xxhash64("doc_id", "text"), F.lit(n_blocks)).cast("int").alias("block"), F.col("doc_id").cast("long").alias("doc_id"), "text", *more
    )


def tokens_lower(text) -> list[bytes]:
    """Words with A-Z as a-z; other letters stay."""
    return text.encode().lower().split() if isinstance(text, str) and text else []
