"""Benchmark decontamination: n-gram seeds, then Smith-Waterman alignment.

One pass over the texts finds passages that share an n-gram with a test item, however many documents
hold that n-gram. Passages are aligned to the item, so that edited and paraphrased copies score by what
is left of the item; left out are only those with too few words of the item to reach the least score. Documents
are never shuffled; the items, whose size is checked, go along with the tasks in blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import UPPER, Hashes, cut, ngram_hashes, slices

#: ASCII punctuation, read as white space, and capital letters, folded.
_PUNCTUATION = b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
_FOLD = bytes.maketrans(_PUNCTUATION + UPPER.encode(), b" " * len(_PUNCTUATION) + UPPER.lower().encode())


def passage_words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_FOLD).split() if text else []


class Items:
    """Word hashes of a block of test items, and their n-grams sorted by hash."""

    def __init__(self, rows: list[tuple[int, str]], n: int):
        hashes, self.n = Hashes(), n
        self.ids, self.words = [], []
        for item_id, text in rows:
            words = passage_words(text)
            if words:
                self.ids.append(item_id)
                self.words.append(hashes.array(words))
        grams = [ngram_hashes(w, min(n, len(w))) for w in self.words]
        sizes = np.array([len(g) for g in grams], np.int64)
        seed = np.concatenate([*grams, np.zeros(0, np.uint64)])
        item = np.repeat(np.arange(len(grams)), sizes)
        at = np.concatenate([*(np.arange(k) for k in sizes), np.zeros(0, np.int64)]).astype(np.int64)
        order = np.lexsort((at, item, seed))
        self.seed, self.item, self.at = seed[order], item[order], at[order]
        self.short = sorted({len(w) for w in self.words if len(w) < n})


def passages(hit: np.ndarray, item: np.ndarray, at: np.ndarray, items: Items, total: int):
    """(item, from, to, hits) of stretches of a document around seeds of one item."""
    order = np.lexsort((hit, item))
    group: list[int] = []

    def told():
        k, size = int(item[group[0]]), len(items.words[int(item[group[0]])])
        slack = max(4, size // 4)
        begin = min(int(hit[g] - at[g]) for g in group) - slack
        end = max(int(hit[g] - at[g]) + size for g in group) + slack
        return k, max(0, begin), min(total, end), group.copy()

    for g in order.tolist():
        if group and (item[g] != item[group[0]] or hit[g] - hit[group[-1]] > len(items.words[int(item[g])]) or hit[g] - hit[group[0]] > 2 * len(items.words[int(item[g])])):
            yield told()
            group = []
        group.append(g)
    if group:
        yield told()


def align(pairs: list[tuple[np.ndarray, np.ndarray]], match: int = 2, other: int = -1, gap: int = -1) -> np.ndarray:
    """Best local alignment score of each (item words, passage words), all pairs side by side."""
    if not pairs:
        return np.zeros(0)
    rows, cols = max(len(a) for a, _ in pairs), max(len(b) for _, b in pairs)
    a, b = np.zeros((len(pairs), rows), np.uint64), np.zeros((len(pairs), cols), np.uint64)
    real_a, real_b = np.zeros((len(pairs), rows), bool), np.zeros((len(pairs), cols), bool)
    for k, (x, y) in enumerate(pairs):
        a[k, : len(x)], b[k, : len(y)] = x, y
        real_a[k, : len(x)], real_b[k, : len(y)] = True, True
    ramp = -gap * np.arange(cols + 1, dtype=np.int32)
    above, best = np.zeros((len(pairs), cols + 1), np.int32), np.zeros(len(pairs), np.int32)
    for r in range(rows):
        here = np.zeros_like(above)
        same = (a[:, r : r + 1] == b) & real_a[:, r : r + 1] & real_b
        here[:, 1:] = np.maximum(above[:, :-1] + np.where(same, match, other), above[:, 1:] + gap)
        np.maximum(here, 0, out=here)
        above = np.maximum.accumulate(here + ramp, axis=1) - ramp
        np.maximum(best, above.max(1), out=best)
    return best.astype(float)


def rare_seeds(items: Items, df: np.ndarray, common_factor: float) -> list[np.ndarray]:
    """Each item's distinct seeds in at most ``common_factor`` times as many documents as its median seed that occurs."""
    n = len(items.ids)
    there = np.flatnonzero(df > 0)
    there = there[np.lexsort((df[there], items.item[there]))]
    many = np.bincount(items.item[there], minlength=n)
    first = np.cumsum(many) - many
    median = np.ones(n)
    some = many > 0
    low, high = (df[there[first[some] + (many[some] + d) // 2]] for d in (-1, 0))
    median[some] = (low + high) / 2
    rare = np.flatnonzero(df <= common_factor * np.maximum(1.0, median)[items.item])
    rare = rare[np.lexsort((items.seed[rare], items.item[rare]))]
    return [np.unique(x) for x in np.split(items.seed[rare], np.cumsum(np.bincount(items.item[rare], minlength=n))[:-1])]


def _blocks(items: DataFrame, most_bytes: int) -> Iterator[list[tuple[int, str]]]:
    rows = items.select("item_id", "text").where(F.col("item_id").isNotNull())
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = -(-int(total) // most_bytes) or 1
    for k in range(parts):
        part = rows if parts == 1 else rows.where(F.pmod(F.xxhash64("item_id"), F.lit(parts)) == k)
        yield [(r.item_id, r.text) for r in part.orderBy("item_id").collect()]


def find_leaks(
    docs: DataFrame, items: DataFrame, n: int = 4, min_score: float = 0.5, common_factor: float = 10.0, most_bytes: int = 16_000_000
) -> DataFrame:
    """doc_id, item_id, score, n_seeds, start and end (words of the passage) per leaked item and document.

    ``score`` is the local alignment score over that of the whole item; ``n_seeds`` counts the distinct
    seeds of the passage, of which those in more than ``common_factor`` times as many documents as the
    item's median seed that occurs are left out. Such seeds make passages as the others do. Items go
    in blocks of about ``most_bytes``. Null and empty texts on either side match nothing; items shorter
    than n words are their own seed; repeated rows of docs report once per doc_id, and null doc_ids not
    at all; empty tables give no rows.
    """
    docs = docs.where(F.col("doc_id").isNotNull()).select("doc_id", "text")
    out = None
    for rows in _blocks(items, most_bytes):
        part = _find_block(docs, Items(rows, n), min_score, common_factor)
        out = part if out is None else out.unionByName(part)
    return out


def _find_block(docs: DataFrame, items: Items, min_score: float, common_factor: float) -> DataFrame:
    n = items.n
    kind = pa.schema([("doc_id", pa.int64()), ("item", pa.int32()), ("seeds", pa.list_(pa.int64())), ("start", pa.int64()), ("words", pa.binary())])

    def seed_pass(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), [t or "" for t in batch.column(1).to_pylist()]
            for a, b in slices(list(map(len, texts))):
                words = [passage_words(t) for t in texts[a:b]]
                sizes = np.array([len(w) for w in words], np.int64)
                starts = np.cumsum(sizes) - sizes
                h = hashes.array([x for w in words for x in w])
                hits = []
                for size in [n, *items.short]:
                    grams = ngram_hashes(h, size)
                    near = np.searchsorted(items.seed, grams)
                    found = np.flatnonzero((near < len(items.seed)) & (items.seed[np.minimum(near, len(items.seed) - 1)] == grams)) if len(items.seed) else np.zeros(0, np.int64)
                    doc = np.searchsorted(starts, found, side="right") - 1
                    inside = found + size <= starts[doc] + sizes[doc] if len(found) else np.zeros(0, bool)
                    found, doc = found[inside], doc[inside]
                    first = near[found]
                    many = np.searchsorted(items.seed, items.seed[first], side="right") - first if len(found) else first
                    entry = np.repeat(first - np.cumsum(many) + many, many) + np.arange(int(many.sum()))
                    hits.append((np.repeat(doc, many), np.repeat(found, many), entry))
                doc, pos, entry = (np.concatenate(x).astype(np.int64) for x in zip(*hits, strict=True))
                order = np.argsort(doc, kind="stable")
                doc, pos, entry = doc[order], pos[order], entry[order]
                cols: list[list] = [[], [], [], [], []]
                edges = np.flatnonzero(np.diff(doc, prepend=-1, append=-1)) if len(doc) else []
                for lo, hi in zip(edges[:-1], edges[1:], strict=True):
                    d, e = int(doc[lo]), entry[lo:hi]
                    base, size = int(starts[d]), int(sizes[d])
                    for item, begin, end, group in passages(pos[lo:hi] - base, items.item[e], items.at[e], items, size):
                        for c, x in zip(cols, (ids[a + d], item, np.unique(items.seed[e[group]]).view(np.int64), begin, h[base + begin : base + end].tobytes()), strict=True):
                            c.append(x)
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, kind, strict=True)], schema=kind)

    found = cut(docs.mapInArrow(seed_pass, "doc_id long, item int, seeds array<long>, start long, words binary"))
    # Counts of the items' own n-grams alone: bounded by the block of items.
    counts = found.select("doc_id", F.explode("seeds").alias("seed")).distinct().groupBy("seed").count().collect()
    seed, times = np.array([r.seed for r in counts], np.int64).view(np.uint64), np.array([r["count"] for r in counts], float)
    df = np.zeros(len(items.seed))
    if len(seed):
        order = np.argsort(seed)
        near = np.minimum(np.searchsorted(seed[order], items.seed), len(seed) - 1)
        df = np.where(seed[order][near] == items.seed, times[order][near], 0.0)
    rare_of = rare_seeds(items, df, common_factor)
    item_ids, item_words = items.ids, items.words
    row = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("score", pa.float64()), ("n_seeds", pa.int64()), ("start", pa.int64()), ("end", pa.int64())])

    def align_pass(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            todo = []
            for doc, item, seeds, start, words in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                own = np.frombuffer(words, np.uint64)
                # A match takes a word of the item that the passage holds: no score exceeds these alone.
                if np.isin(item_words[item], own).sum() / len(item_words[item]) >= min_score:
                    hits = int(np.isin(np.array(seeds, np.int64).view(np.uint64), rare_of[item]).sum())
                    todo.append((doc, item, hits, start, own))
            todo.sort(key=lambda t: len(t[4]))
            for a, b in slices([len(t[4]) for t in todo], 60_000):
                part = todo[a:b]
                score = align([(item_words[t[1]], t[4]) for t in part])
                cols = [[], [], [], [], [], []]
                for s, (doc, item, hits, start, words) in zip(score, part, strict=True):
                    if (share := s / (2 * len(item_words[item]))) >= min_score:
                        for c, x in zip(cols, (doc, item_ids[item], share, hits, start, start + len(words)), strict=True):
                            c.append(x)
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, row, strict=True)], schema=row)

    best = found.mapInArrow(align_pass, "doc_id long, item_id long, score double, n_seeds long, start long, end long")
    best = best.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", "n_seeds", "start", "end")).alias("b"))
    return best.select("doc_id", "item_id", "b.score", "b.n_seeds", "b.start", "b.end")
