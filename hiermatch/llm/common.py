"""Helpers shared by the corpus operators: shared storage, tokens, hashing and packed arrays."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import sys
import time
import types

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import drop_at_end, shared_folder

#: The ASCII white space that separates words, and the letters that are folded.
ASCII_SPACE = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()

def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A new folder under the one that all executors share; a cluster session without one raises."""
    return shared_folder(spark)


def cut(df: DataFrame, free: bool = False) -> DataFrame:
    """Write a frame to the shared folder and read it back: later reads survive lost executors.

    ``free``: also let the shuffle files that it needed go now. Spark deletes them when the driver's
    garbage is collected, which an idle driver may put off for long.
    """
    spark = df.sparkSession
    path = shared_dir(spark)
    df.write.parquet(path)
    drop_at_end(spark, path)
    if free:
        for _ in range(2):
            gc.collect()
            with contextlib.suppress(AttributeError):
                spark.sparkContext._jvm.System.gc()
            time.sleep(0.5)
    return spark.read.schema(df.schema).parquet(path)


def ascii_lower(col):
    """Lower-case A-Z alone; the JVM's quick path is used where a value is all ASCII."""
    return F.when(F.octet_length(col) == F.char_length(col), F.lower(col)).otherwise(F.translate(col, UPPER, LOWER))


def words_of(text: str | None) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+`` as UTF-8; bytes.split() separates at just these six bytes."""
    return text.encode("utf-8", "surrogatepass").split() if text else []


def lower_words_of(text: str | None) -> list[bytes]:
    """As words_of, A-Z lower-cased (bytes.lower() folds nothing else)."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def worker_cache() -> dict:
    """What a worker process keeps from task to task; operators that keep nothing clear it."""
    home = sys.modules.setdefault("_hiermatch_worker", types.ModuleType("_hiermatch_worker"))
    return home.__dict__.setdefault("cache", {})


class Hashes(dict):
    """word -> 64-bit hash, remembered up to a bound so that memory does not follow the vocabulary."""

    def __init__(self, bound: int = 250_000):
        super().__init__()
        self.bound = bound
        worker_cache().clear()

    def __missing__(self, word: bytes) -> int:
        value = xxhash.xxh3_64_intdigest(word)
        if len(self) >= self.bound:
            self.clear()
        self[word] = value
        return value

    def array(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


ROLL = np.uint64(0x9E3779B97F4A7C15)


def ngram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n neighbouring entries."""
    m = len(h) - n + 1
    if m <= 0:
        return h[:0]
    out = h[:m].copy()
    for j in range(1, n):
        out = mix(out) * ROLL + h[j : j + m]
    return mix(out)


def slices(lengths, most: int = 4_000_000):
    """(from, to) ranges of rows whose lengths sum to about ``most`` at the largest."""
    begin, total = 0, 0
    for i, n in enumerate(lengths):
        if total and total + n > most:
            yield begin, i
            begin, total = i, 0
        total += n
    if begin < len(lengths):
        yield begin, len(lengths)


def byte_slices(column: pa.Array, most: int):
    """(from, to, texts as bytes) over a text column, a slice at a time; nulls are empty."""
    raw = column.cast(pa.binary())
    for a, b in slices(pc.fill_null(pc.binary_length(raw), 0).to_pylist(), most):
        yield a, b, [x or b"" for x in raw.slice(a, b - a).to_pylist()]


def give_back() -> None:
    """Return freed memory of this worker to the system; workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def pack_sorted(a: np.ndarray) -> bytes:
    """A sorted uint64 array as byte planes of its differences: small numbers give runs of zero bytes."""
    d = np.empty_like(a)
    if len(a):
        d[0] = a[0]
        np.subtract(a[1:], a[:-1], out=d[1:])
    planes = d.astype("<u8").view(np.uint8).reshape(-1, 8)
    used = 8
    while used > 1 and not planes[:, used - 1].any():
        used -= 1
    return bytes([used]) + np.ascontiguousarray(planes[:, :used].T).tobytes()


def unpack_sorted(blob: bytes) -> np.ndarray:
    used = blob[0]
    raw = np.frombuffer(blob, np.uint8, offset=1).reshape(used, -1)
    planes = np.zeros((raw.shape[1], 8), np.uint8)
    planes[:, :used] = raw.T
    return np.cumsum(planes.view("<u8").ravel(), dtype=np.uint64)


def shard_bounds(sorted_hashes: np.ndarray, shards: int) -> np.ndarray:
    """Positions at which a sorted array of hashes passes from one shard (by leading bits) to the next."""
    edges = (np.arange(1, shards, dtype=object) * (2**64 // shards)).astype(np.uint64)
    return np.concatenate(([0], np.searchsorted(sorted_hashes, edges), [len(sorted_hashes)])).astype(np.int64)


def text_bytes(docs: DataFrame) -> int:
    """Size of all texts: one number, from which shard counts are derived."""
    return int(docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0)
