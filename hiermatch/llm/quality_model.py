"""Quality classifier: random-indexing word vectors pooled per document, and a small network.

Every hashed token has a sparse random index vector; its context vector is the sum of its
neighbours' index vectors over the whole corpus. Hashing bounds the table, so that partial sums
of fixed size travel. Documents are means of their tokens' vectors. A two-layer network is trained
in numpy on a bounded sample of labelled rows and its probabilities are calibrated by a temperature.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_slices, give_back, worker_cache

_PIECES = re.compile(r"[^\W\d_]+|\d+|[^\w\s]+|_+")


@dataclass(frozen=True)
class VectorSpec:
    buckets: int = 8192
    size: int = 32
    nonzero: int = 4
    seed: int = 11
    block: int = 256

    def index_vectors(self) -> tuple[np.ndarray, np.ndarray]:
        """(positions, signs), each buckets x nonzero, from a fixed seed."""
        rng = np.random.default_rng(self.seed)
        at = np.argsort(rng.random((self.buckets, self.size)), 1)[:, : self.nonzero]
        return at, rng.choice([-1.0, 1.0], (self.buckets, self.nonzero))

    def dense_index(self) -> np.ndarray:
        at, sign = self.index_vectors()
        out = np.zeros((self.buckets, self.size))
        np.put_along_axis(out, at, sign, 1)
        return out


class Tokens:
    """Words to bucket numbers of their letter, digit and punctuation runs and of their shape."""

    def __init__(self, spec: VectorSpec, bound: int = 200_000):
        self.spec, self.bound, self.seen = spec, bound, {}
        worker_cache().clear()

    def of(self, word: bytes) -> list[int]:
        out = []
        for piece in _PIECES.findall(word.decode("utf-8", "replace")):
            if piece[0].isalpha():
                out.append(piece.lower())
                if len(piece) > 1 and piece.isupper():
                    out.append("<upper>")
            elif piece[0].isdigit():
                out.append("<digits>")
            else:
                out.append(piece)
                if len(piece) > 2:
                    out.append("<marks>")
        return [xxhash.xxh3_64_intdigest(p) % self.spec.buckets for p in out]

    def encode(self, docs: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
        """(bucket numbers of all documents, number of tokens of each)."""
        seen, flat, sizes = self.seen, [], []
        if len(seen) > self.bound:
            seen.clear()
        for d in docs:
            before = len(flat)
            for w in d:
                got = seen.get(w)
                if got is None:
                    got = seen[w] = self.of(w)
                flat += got
            sizes.append(len(flat) - before)
        return np.array(flat, np.int64), np.array(sizes, np.int64)


def _docs(batch: pa.RecordBatch, column: int):
    for a, b, texts in byte_slices(batch.column(column), 1_500_000):
        yield a, b, [t.split() for t in texts]


def context_vectors(docs: DataFrame, spec: VectorSpec = VectorSpec()) -> np.ndarray:
    """Sums of neighbours' index vectors over all documents: buckets x size, whatever the corpus size."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, sign = spec.index_vectors()
        total = np.zeros(spec.buckets * spec.size)
        tokens = Tokens(spec)
        for batch in batches:
            for _, _, words in _docs(batch, 0):
                t, sizes = tokens.encode(words)
                owner = np.repeat(np.arange(len(sizes)), sizes)
                near = owner[:-1] == owner[1:]
                left, right = t[:-1][near], t[1:][near]
                for here, there in ((left, right), (right, left)):
                    for k in range(spec.nonzero):
                        total += np.bincount(here * spec.size + at[there, k], sign[there, k], len(total))
        blocks = total.astype(np.int64).reshape(-1, spec.block * spec.size)
        yield pa.RecordBatch.from_arrays([pa.array(range(len(blocks)), pa.int32()), pa.array([_small(b) for b in blocks], pa.binary())], ["block", "sums"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                sums[k] = sums[k] + _large(raw) if k in sums else _large(raw)
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([x.tobytes() for x in sums.values()], pa.binary())], ["block", "sums"])

    parts = docs.select("text").mapInArrow(partial, "block int, sums binary")
    whole = parts.repartition(spec.buckets // spec.block, "block").mapInArrow(add, "block int, sums binary")
    out = np.zeros((spec.buckets // spec.block, spec.block * spec.size))
    for row in whole.collect():  # buckets x size numbers, a fixed amount
        out[row.block] = np.frombuffer(row.sums, np.int64)
    return out.reshape(spec.buckets, spec.size)


def _small(a: np.ndarray) -> bytes:
    return a.astype(np.int32).tobytes() if len(a) == 0 or np.abs(a).max() < 2**31 else a.tobytes() + b"w"


def _large(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw[:-1], np.int64) if len(raw) % 4 else np.frombuffer(raw, np.int32).astype(np.int64)


def word_vectors(context: np.ndarray, spec: VectorSpec = VectorSpec()) -> np.ndarray:
    """Index vector plus normed context vector of each bucket, as float32."""
    norm = np.linalg.norm(context, axis=1, keepdims=True)
    return (spec.dense_index() / np.sqrt(spec.nonzero) + context / np.where(norm > 0, norm, 1)).astype(np.float32)


#: Features beside the pooled vector.
EXTRA = 3


def pooled(words: list[list[bytes]], vectors: np.ndarray, tokens: Tokens) -> np.ndarray:
    """Mean vector of each document (zeros without tokens), log of its length, and its shares of distinct words and word pairs."""
    t, sizes = tokens.encode(words)
    width = vectors.shape[1]
    out = np.zeros((len(sizes), width + EXTRA), np.float32)
    full = sizes > 0
    if full.any():
        starts = (np.cumsum(sizes) - sizes)[full]
        out[full, :width] = np.add.reduceat(vectors[t], starts, axis=0) / sizes[full, None]
    out[:, width] = np.log1p(sizes) / 10
    for k, w in enumerate(words):
        n = max(1, len(w))
        out[k, width + 1 :] = len(set(w)) / n, len(set(zip(w, w[1:], strict=False))) / max(1, n - 1)
    return out


@dataclass
class Network:
    """Two layers in numpy; ``temperature`` divides the logit."""

    hidden: int = 24
    epochs: int = 150
    rate: float = 0.01
    l2: float = 1e-4
    seed: int = 5
    temperature: float = 1.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Network:
        """Every fifth row is held back to find the temperature."""
        self.mean, self.std = x.mean(0) if len(x) else 0.0, (x.std(0) if len(x) else 0.0) + 1e-6
        x = (x - self.mean) / self.std
        rng = np.random.default_rng(self.seed)
        d = x.shape[1]
        p = np.clip(y.mean() if len(y) else 0.5, 0.01, 0.99)
        self.w = [rng.normal(0, d**-0.5, (d, self.hidden)), np.zeros(self.hidden), np.zeros(self.hidden), np.array(np.log(p / (1 - p)))]
        if not len(y) or y.min() == y.max():
            return self
        back = np.arange(len(y)) % 5 == 0
        if len(y) < 50 or y[back].min() == y[back].max():
            back = np.zeros(len(y), bool)
        xt, yt = x[~back], y[~back]
        self.w[2] = rng.normal(0, self.hidden**-0.5, self.hidden)
        m, v, step = [np.zeros_like(w) for w in self.w], [np.zeros_like(w) for w in self.w], 0
        for _ in range(self.epochs):
            order = rng.permutation(len(yt))
            for part in np.array_split(order, max(1, len(order) // 256)):
                xb, yb, step = xt[part], yt[part], step + 1
                h = np.tanh(xb @ self.w[0] + self.w[1])
                e = (1 / (1 + np.exp(-(h @ self.w[2] + self.w[3]))) - yb) / len(yb)
                dh = np.outer(e, self.w[2]) * (1 - h**2)
                grads = [xb.T @ dh + self.l2 * self.w[0], dh.sum(0), h.T @ e + self.l2 * self.w[2], e.sum()]
                for k, g in enumerate(grads):
                    m[k] = 0.9 * m[k] + 0.1 * g
                    v[k] = 0.999 * v[k] + 0.001 * g**2
                    self.w[k] = self.w[k] - self.rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        if back.any():
            z = self._logit(x[back])
            loss = lambda t: np.logaddexp(0, -(2 * y[back] - 1) * z / t).mean()
            self.temperature = float(min(np.geomspace(0.25, 8, 60), key=loss))
        return self

    def _logit(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(x @ self.w[0] + self.w[1]) @ self.w[2] + self.w[3]

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self._logit((x - self.mean) / self.std) / self.temperature, -60, 60)))


def held_out(col, modulus: int = 3, remainder: int = 1):
    return F.coalesce(F.crc32(col.cast("string")) % modulus == remainder, F.lit(False))


def train_quality(docs: DataFrame, labels: DataFrame, most: int = 20_000, spec: VectorSpec = VectorSpec()):
    """(word vectors over all documents, network fitted on at most ``most`` labelled rows).

    The rows are those of the smallest hash of doc_id among labels that are not held out; rows
    without a label or doc_id are left out.
    """
    vectors = word_vectors(context_vectors(docs, spec), spec)
    usable = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    picked = usable.groupBy("doc_id").agg(F.min("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    sample = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "quality", "text")

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = Tokens(spec)
        for batch in batches:
            for a, b, words in _docs(batch, 2):
                x = pooled(words, vectors, tokens)
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1).cast(pa.int32()), pa.array([r.tobytes() for r in x], pa.binary())], ["doc_id", "quality", "x"])

    rows = sorted(sample.mapInArrow(features, "doc_id long, quality int, x binary").collect(), key=lambda r: (r.doc_id, bytes(r.x)))
    x = np.array([np.frombuffer(r.x, np.float32) for r in rows], float).reshape(len(rows), spec.size + EXTRA)
    return vectors, Network().fit(x, np.array([r.quality for r in rows], float))


def score_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, spec: VectorSpec = VectorSpec()) -> DataFrame:
    """The rows of ``docs`` with ``score`` (probability of label 1) and ``predicted`` (0 or 1).

    Null and empty texts get the score of a document without words; labels of one class give that
    class's share (0.5 without any); rows are scored one by one, whatever their doc_id.
    """
    vectors, net = train_quality(docs, labels, spec=spec)
    own = [c for c in docs.columns if c not in ("score", "predicted")]
    at = own.index("text")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in own) + ", score double, predicted int"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = Tokens(spec)
        for batch in batches:
            for a, b, words in _docs(batch, at):
                score = net.probability(pooled(words, vectors, tokens).astype(float))
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(score), pa.array((score >= threshold).astype(np.int32))], [*own, "score", "predicted"])
        tokens.seen.clear()
        give_back()

    return docs.select(*(F.col(f"`{c}`") for c in own)).mapInArrow(run, schema)
