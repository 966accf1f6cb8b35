"""Interpolated modified Kneser-Ney n-gram model of any order from two up.

Counting: tasks emit sorted, counted n-grams, one packed row per shard; shards are merged into sorted hash arrays in
files of the shared folder. The highest order holds counts in the text. From its distinct n-grams each lower order is
made in turn: an n-gram's count there is the number of distinct words before it. Shards are dealt by context and spread
by the following word, so that a frequent context does not meet in one task. What a context needs (its total, and how
many words follow it once, twice and more often) is summed in a smaller exchange, as is what each word needs.
Scoring: workers map the files into memory and look up each slice's distinct words, contexts and n-grams.

Words are identified by 48 bits of their hash, n-grams and contexts of several words by 64.
"""

from __future__ import annotations

import os
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ROLL, Hashes, cut, lower_words_of, mix, pack_sorted, shared_dir, slices, text_bytes, unpack_sorted

END = np.uint64(xxhash.xxh3_64_intdigest(b"") >> 16)
START = np.uint64(xxhash.xxh3_64_intdigest(b"\n<s>") >> 16)
_S16 = np.uint64(16)


def pair_key(context: np.ndarray, word: np.ndarray) -> np.ndarray:
    return mix(mix(context) * ROLL + word)


def context_id(words: list[np.ndarray]) -> np.ndarray:
    """Identity of runs of words, given place by place; of one word it is the word."""
    out = words[0]
    for w in words[1:]:
        out = pair_key(out, w)
    return out


@dataclass(frozen=True)
class Layout:
    """The order, how many shards n-grams and words have, and over how many the n-grams of one context are spread."""

    order: int
    grams: int
    words: int
    spread: int

    @classmethod
    def of(cls, n_bytes: int, order: int = 2) -> Layout:
        if order < 2:
            raise ValueError("the order must be at least 2")
        grams = max(2, -(-n_bytes // 8_000_000))
        return cls(order, grams, max(2, -(-n_bytes // 32_000_000)), max(16, grams // 8))

    def gram_shard(self, context: np.ndarray, word: np.ndarray) -> np.ndarray:
        there = (context % np.uint64(self.grams)) + (mix(word) % np.uint64(min(self.spread, self.grams)))
        return (there % np.uint64(self.grams)).astype(np.int64)

    def word_shard(self, word: np.ndarray) -> np.ndarray:
        return (mix(word) % np.uint64(self.words)).astype(np.int64)


def token_stream(texts: list[str | None], hashes: Hashes, order: int = 2) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """(the order - 1 words before each token, farthest first; tokens; tokens per text): each text is its words and one
    end token, begun by start words."""
    docs = [lower_words_of(t) for t in texts]
    sizes = np.array([len(d) + 1 for d in docs], np.int64)
    ends = np.cumsum(sizes) - 1
    word = np.full(int(sizes.sum()), END)
    inside = np.ones(len(word), bool)
    inside[ends] = False
    word[inside] = hashes.array([w for d in docs for w in d]) >> _S16
    place = np.arange(len(word)) - np.repeat(ends - sizes + 1, sizes)
    before = []
    for back in range(order - 1, 0, -1):
        c = np.full(len(word), START)
        c[back:] = word[:-back] if back < len(word) else c[back:]
        c[place < back] = START
        before.append(c)
    return before, word, sizes


def summed(key: np.ndarray, *values: np.ndarray):
    """Distinct keys, sorted, with the sums of their values."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
    return key[first], *(np.add.reduceat(v[order], first) if len(first) else v[:0] for v in values)


def _runs(a: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    first = np.flatnonzero(np.concatenate(([True], a[1:] != a[:-1])))
    return a[first], np.diff(np.append(first, len(a)))


def _planes(a: np.ndarray, width: int) -> bytes:
    return np.ascontiguousarray(a.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def _from_planes(raw: bytes, width: int) -> np.ndarray:
    p = np.frombuffer(raw, np.uint8).reshape(width, -1)
    out = np.zeros((p.shape[1], 8), np.uint8)
    out[:, :width] = p.T
    return out.view("<u8").ravel()


def _narrow(a: np.ndarray) -> bytes:
    width = max(1, (int(a.max()).bit_length() + 7) // 8) if len(a) else 1
    return bytes([width]) + _planes(a.astype(np.uint64), width)


def _wide(raw: bytes) -> np.ndarray:
    return _from_planes(raw[1:], raw[0])


#: ``kind`` is the order of n-grams, 0 for words and 100 + order for contexts; what the blobs hold depends on it.
ROWS = "kind int, shard int, contexts binary, runs binary, words binary, counts binary"
_KINDS = (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary())


def _row(kind: int, shard: int, *blobs: bytes) -> pa.RecordBatch:
    row = (kind, shard, *blobs, *[b""] * (4 - len(blobs)))
    return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, _KINDS, strict=True)], [c.split()[0] for c in ROWS.split(", ")])


def distinct_grams(before: list[np.ndarray], word: np.ndarray, count: np.ndarray):
    """(key, before, word, sum of counts) of distinct n-grams, by key."""
    key = pair_key(context_id(before), word)
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
    return key[first], [b[order][first] for b in before], word[order][first], np.add.reduceat(count[order], first) if len(first) else count[:0]


def _gram_rows(before: list[np.ndarray], word: np.ndarray, count: np.ndarray, layout: Layout) -> Iterator[pa.RecordBatch]:
    """N-grams packed by shard: contexts sorted and told once, with how many words follow each."""
    context = context_id(before)
    shard = layout.gram_shard(context, word)
    order = np.lexsort((context, shard))
    shard, context, word, count = shard[order], context[order], word[order], count[order]
    before = [b[order] for b in before]
    edges = np.searchsorted(shard, np.arange(layout.grams + 1))
    for s in np.flatnonzero(np.diff(edges)).tolist():
        part = slice(edges[s], edges[s + 1])
        own, runs = _runs(context[part])
        first = edges[s] + np.cumsum(runs) - runs
        told = pack_sorted(own) if len(before) == 1 else b"".join(_planes(b[first], 6) for b in before)
        yield _row(len(before) + 1, s, told, _narrow(runs), _planes(word[part], 6), _narrow(count[part]))


def _unpacked(n: int, contexts: bytes, runs: bytes, words: bytes, counts: bytes):
    many = _wide(runs).astype(np.int64)
    if n == 2:
        before = [unpack_sorted(contexts)]
    else:
        size = len(contexts) // (n - 1)
        before = [_from_planes(contexts[k * size : (k + 1) * size], 6) for k in range(n - 1)]
    return [np.repeat(b, many) for b in before], _from_planes(words, 6), _wide(counts).astype(np.int64)


def count_grams(docs: DataFrame, layout: Layout, most: int = 8_000_000) -> DataFrame:
    """Packed, counted n-grams of each task's texts; a task holds at most about ``most`` tokens at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, held, size = Hashes(), [], 0

        def flush():
            before = [np.concatenate([h[0][k] for h in held]) for k in range(layout.order - 1)]
            word = np.concatenate([h[1] for h in held])
            _, before, word, count = distinct_grams(before, word, np.ones(len(word), np.int64))
            yield from _gram_rows(before, word, count, layout)

        for batch in batches:
            texts = batch.column(0).to_pylist()
            for a, b in slices([len(t or "") for t in texts]):
                before, word, _ = token_stream(texts[a:b], hashes, layout.order)
                held.append((before, word))
                size += len(word) * (layout.order - 1)
                if size >= most:
                    yield from flush()
                    held, size = [], 0
        if held:
            yield from flush()

    return docs.select("text").mapInArrow(run, ROWS)


class SharedFiles:
    """Array files in the shared folder: written under another name and moved, read by memory mapping.

    Where the folder is not a mounted one, files are read into memory. A process keeps ``most`` files at a time, and
    ``most_bytes`` of those in memory, the latest used: systems bound the number of maps.
    """

    def __init__(self, uri: str, most: int = 8192, most_bytes: int = 400_000_000):
        self.uri, self.most, self.most_bytes = uri, most, most_bytes
        self.maps: dict[str, dict[str, np.ndarray]] = {}
        self.sizes: dict[str, int] = {}

    def __getstate__(self):
        return {"uri": self.uri, "most": self.most, "most_bytes": self.most_bytes, "maps": {}, "sizes": {}}

    def _place(self):
        return pafs.FileSystem.from_uri(self.uri)

    def write(self, name: str, arrays: dict[str, np.ndarray]) -> None:
        system, base = self._place()
        system.create_dir(base, recursive=True)
        head = ";".join(f"{k},{v.dtype.str},{len(v)}" for k, v in arrays.items()).encode().ljust(4096)
        part = f"{base}/.{name}-{os.getpid()}-{os.urandom(4).hex()}"
        with system.open_output_stream(part) as out:
            out.write(head)
            for v in arrays.values():
                raw = v.tobytes()
                out.write(raw + bytes(-len(raw) % 8))
        system.move(part, f"{base}/{name}")

    def read(self, name: str) -> dict[str, np.ndarray]:
        if name in self.maps:
            self.maps[name] = self.maps.pop(name)
        else:
            while self.maps and (len(self.maps) >= self.most or sum(self.sizes.values()) > self.most_bytes):
                first = next(iter(self.maps))
                del self.maps[first]
                self.sizes.pop(first, None)
            system, base = self._place()
            if system.get_file_info(f"{base}/{name}").type == pafs.FileType.NotFound:
                self.maps[name] = {}
                return {}
            if isinstance(system, pafs.LocalFileSystem):
                raw = np.memmap(f"{base}/{name}", np.uint8, "r")
            else:
                with system.open_input_stream(f"{base}/{name}") as there:
                    raw = np.frombuffer(there.read(), np.uint8)
                self.sizes[name] = len(raw)
            arrays, at = {}, 4096
            for x in raw[:4096].tobytes().strip().decode().split(";"):
                key, kind, n = x.split(",")
                size = np.dtype(kind).itemsize * int(n)
                arrays[key] = raw[at : at + size].view(kind)
                at += size + -size % 8
            self.maps[name] = arrays
        return self.maps[name]


def squeezed(**numbers: np.ndarray) -> dict[str, np.ndarray]:
    """Numbers as bytes, those over 254 beside them with their places: most are small."""
    out = {}
    for name, a in numbers.items():
        over = np.flatnonzero(a > 254)
        out |= {name: np.minimum(a, 255).astype(np.uint8), f"{name} at": over, f"{name} is": a[over]}
    return out


def picked(table: dict[str, np.ndarray], name: str, at: np.ndarray) -> np.ndarray:
    """The numbers at the given places of a squeezed array."""
    out = table[name][at].astype(np.int64)
    full = np.flatnonzero(out == 255)
    if len(full):
        out[full] = table[f"{name} is"][np.searchsorted(table[f"{name} at"], at[full])]
    return out


def _summary(kind: int, names: np.ndarray, numbers: np.ndarray, shard: np.ndarray, shards: int) -> Iterator[pa.RecordBatch]:
    """Rows of numbers (one array each) per name, by shard."""
    order = np.lexsort((names, shard))
    edges = np.searchsorted(shard[order], np.arange(shards + 1))
    for k in np.flatnonzero(np.diff(edges)).tolist():
        own = order[edges[k] : edges[k + 1]]
        blobs = [_narrow(n[own]) for n in numbers]
        yield _row(kind, k, pack_sorted(names[own]), b"".join(len(x).to_bytes(8, "little") + x for x in blobs))


def _numbers(raw: bytes) -> np.ndarray:
    out, at = [], 0
    while at < len(raw):
        n = int.from_bytes(raw[at : at + 8], "little")
        out.append(_wide(raw[at + 8 : at + 8 + n]).astype(np.int64))
        at += 8 + n
    return np.stack(out)


_WORD = ("total", "one", "two", "more", "before", "count")


def _word_rows(layout: Layout, **given: tuple[np.ndarray, np.ndarray]) -> Iterator[pa.RecordBatch]:
    """Word rows of numbers by name: each a pair of sorted words and values."""
    names = np.unique(np.concatenate([w for w, _ in given.values()]))
    numbers = np.zeros((len(_WORD), len(names)), np.int64)
    for k, (w, values) in given.items():
        numbers[_WORD.index(k), np.searchsorted(names, w)] = values
    yield from _summary(0, names, numbers, layout.word_shard(names), layout.words)


def merge_grams(rows: DataFrame, layout: Layout, files: SharedFiles, n: int) -> DataFrame:
    """Merge the packed n-grams of each shard into a file. Tells the n-grams of the next lower order, or the words, what
    its contexts are, and counts of counts (shard -1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shards: dict[int, list] = {}
        for batch in batches:
            for _, s, *blobs in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                shards.setdefault(s, []).append(blobs)
        while shards:
            s, parts = shards.popitem()
            parts = [_unpacked(n, *p) for p in parts]
            before = [np.concatenate([p[0][k] for p in parts]) for k in range(n - 1)]
            key, before, word, count = distinct_grams(before, np.concatenate([p[1] for p in parts]), np.concatenate([p[2] for p in parts]))
            del parts
            files.write(f"grams{n}-{s}", {"key": key, **squeezed(count=count)})
            yield _row(n, -1, np.array([(count == k).sum() for k in (1, 2, 3, 4)], np.int64).tobytes())
            small = [(count == k).astype(np.int64) for k in (1, 2)]
            context = summed(context_id(before), count, *small, (count > 2).astype(np.int64))
            given = {}
            if n == 2:
                given = {k: (context[0], v) for k, v in zip(_WORD, context[1:], strict=False)}
                given["before"] = summed(word, np.ones(len(word), np.int64))
            else:
                yield from _summary(100 + n, context[0], np.stack(context[1:]), layout.word_shard(context[0]), layout.words)
                _, lower, after, kinds = distinct_grams(before[1:], word, np.ones(len(word), np.int64))
                yield from _gram_rows(lower, after, kinds, layout)
            if n == layout.order:
                given["count"] = summed(word, count)
            if given:
                yield from _word_rows(layout, **given)

    return rows.where(F.col("kind") == n).repartition(layout.grams, "shard").mapInArrow(run, ROWS)


def merge_numbers(rows: DataFrame, layout: Layout, files: SharedFiles) -> DataFrame:
    """Sum the numbers of words and of contexts into files; returns (kind, name, value), a few numbers a shard."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], list] = {}
        told: Counter = Counter()
        for batch in batches:
            for kind, s, names, numbers, *_ in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if s < 0:
                    for k, v in enumerate(np.frombuffer(names, np.int64).tolist(), 1):
                        told[kind, f"n{k}"] += v
                else:
                    held.setdefault((kind, s), []).append((names, numbers))
        while held:
            (kind, s), parts = held.popitem()
            name, *sums = summed(np.concatenate([unpack_sorted(w) for w, _ in parts]), *np.concatenate([_numbers(x) for _, x in parts], axis=1))
            if kind:
                files.write(f"contexts{kind - 100}-{s}", {"name": name, **squeezed(**dict(zip(_WORD, sums, strict=False)))})
                continue
            files.write(f"words-{s}", {"name": name, **squeezed(**dict(zip(_WORD, sums, strict=True)))})
            preceded, count = sums[_WORD.index("before")], sums[_WORD.index("count")]
            for k in (1, 2, 3, 4):
                told[1, f"n{k}"] += int((preceded == k).sum())
            told[1, "often"] += int((preceded > 2).sum())
            told[1, "grams"] += int(preceded.sum())
            told[1, "tokens"] += int(count.sum())
            told[1, "kinds"] += int((count > 0).sum())
        cols = list(zip(*((k, x, v) for (k, x), v in told.items()), strict=True)) or [[], [], []]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.string(), pa.int64()), strict=True)], ["kind", "name", "value"])

    return rows.repartition(layout.words + 1, "kind", "shard").mapInArrow(run, "kind int, name string, value long")


def discounts(n1: float, n2: float, n3: float, n4: float) -> tuple[float, float, float]:
    """Modified discounts of counts 1, 2 and more; fixed ones where a count of counts is lacking."""
    if not (n1 and n2 and n3 and n4):
        return 0.5, 1.0, 1.5
    y = n1 / (n1 + 2 * n2)
    given = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3)
    return tuple(min(max(d, 0.01), k) for d, k in zip(given, (1.0, 2.0, 3.0), strict=True))


@dataclass
class Model:
    files: SharedFiles
    layout: Layout
    tokens: int  # training tokens
    kinds: int  # distinct ones
    discounts: dict[int, tuple]  # of each order, 1 for words
    bigrams: int  # distinct ones
    word_backoff: float  # mass that the lowest order leaves to the uniform distribution

    def numbers(self, table: str, names: np.ndarray, wanted: tuple[str, ...]) -> np.ndarray:
        """Rows of numbers of distinct names; zeros for unknown ones."""
        out = np.zeros((len(wanted), len(names)), np.int64)
        shard = self.layout.word_shard(names)
        for s in np.unique(shard).tolist():
            if len((found := self.files.read(f"{table}-{s}")).get("name", ())):
                own = np.flatnonzero(shard == s)
                at = np.minimum(np.searchsorted(found["name"], names[own]), len(found["name"]) - 1)
                hit = found["name"][at] == names[own]
                for k, name in enumerate(wanted):
                    out[k, own[hit]] = picked(found, name, at[hit])
        return out

    def counts(self, n: int, context: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Counts of n-grams."""
        out = np.zeros(len(word), np.int64)
        shard, key = self.layout.gram_shard(context, word), pair_key(context, word)
        order = np.lexsort((key, shard))
        edges = np.searchsorted(shard[order], np.arange(self.layout.grams + 1))
        for s in np.flatnonzero(np.diff(edges)).tolist():
            if len((table := self.files.read(f"grams{n}-{s}")).get("key", ())):
                own = order[edges[s] : edges[s + 1]]
                at = np.minimum(np.searchsorted(table["key"], key[own]), len(table["key"]) - 1)
                hit = table["key"][at] == key[own]
                out[own[hit]] = picked(table, "count", at[hit])
        return out

    def lowest(self, before: np.ndarray) -> np.ndarray:
        """Continuation probability of words."""
        if not self.bigrams:
            return np.full(len(before), 1 / (self.kinds + 1))
        d = np.array([0.0, *self.discounts[1]])[np.minimum(before, 3)]
        return (before - d) / self.bigrams + self.word_backoff / (self.kinds + 1)

    def log10(self, before: list[np.ndarray], word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(log10 probability, training count of the word) of every token."""
        names, at = np.unique(np.concatenate((before[-1], word)), return_inverse=True)
        *follow, preceded, count = self.numbers("words", names, _WORD)
        c, w = at[: len(word)], at[len(word) :]
        p = self.lowest(preceded)[w]
        follow = np.stack(follow)[:, c]
        for n in range(2, self.layout.order + 1):
            context = context_id(before[len(before) - n + 1 :])
            if n > 2:
                own, c = np.unique(context, return_inverse=True)
                follow = self.numbers(f"contexts{n}", own, _WORD[:4])[:, c]
            gram, first, back = np.unique(c.astype(np.int64) * len(names) + w, return_index=True, return_inverse=True)
            times = self.counts(n, context[first], word[first])[back]
            total, *many = follow
            d1, d2, d3 = self.discounts[n]
            left = d1 * many[0] + d2 * many[1] + d3 * many[2]
            with np.errstate(divide="ignore", invalid="ignore"):
                p = np.where(total > 0, (times - np.array([0.0, d1, d2, d3])[np.minimum(times, 3)] + left * p) / total, p)
        return np.log10(p), count[w]


def train(docs: DataFrame, order: int = 2) -> Model:
    """Count all texts of ``docs`` (text) and write the model to the shared folder."""
    spark = docs.sparkSession
    layout, files = Layout.of(text_bytes(docs), order), SharedFiles(shared_dir(spark))
    rows, numbers = count_grams(docs, layout), None
    for n in range(order, 1, -1):
        # Orders above two are read again for the next one: written, so that their files are made once.
        rows = merge_grams(rows, layout, files, n)
        rows = cut(rows, free=True) if n > 2 else rows
        own = rows.where((F.col("kind") == 0) | (F.col("kind") > 100) | (F.col("shard") < 0))
        numbers = own if numbers is None else numbers.unionByName(own)
    told = merge_numbers(numbers, layout, files).groupBy("kind", "name").agg(F.sum("value").alias("value"))
    of = {(r.kind, r.name): r.value for r in told.collect()}  # eight numbers, and four an order
    counts = {n: discounts(*(of.get((n, f"n{k}"), 0) for k in (1, 2, 3, 4))) for n in range(1, order + 1)}
    tokens = of.get((1, "tokens"), 0)
    if not tokens:
        return Model(files, layout, 0, 0, counts, 0, 1.0)
    kept = counts[1][0] * of[1, "n1"] + counts[1][1] * of[1, "n2"] + counts[1][2] * of[1, "often"]
    return Model(files, layout, tokens, of[1, "kinds"], counts, of[1, "grams"], kept / of[1, "grams"])


def score_texts(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score, score and perplexity of every row of docs (doc_id, text).

    Null and empty texts are one end token; an empty training set gives the uniform distribution;
    null and repeated doc_ids are scored row by row; an empty table gives an empty one.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for a, b in slices([len(t or "") for t in texts]):
                before, word, sizes = token_stream(texts[a:b], hashes, model.layout.order)
                log, known = model.log10(before, word)
                starts = np.cumsum(sizes) - sizes
                base = np.log10((known + 1) / (model.tokens + model.kinds + 1))
                score = np.add.reduceat(log, starts)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(sizes), pa.array(np.add.reduceat((known > 0).astype(np.int64), starts)), pa.array(np.full(b - a, model.tokens)), pa.array(np.add.reduceat(base, starts)), pa.array(score), pa.array(10 ** (-score / sizes))],
                    ["doc_id", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double, perplexity double")


def held_out(col, modulus: int = 7, remainder: int = 2):
    return F.coalesce(F.crc32(col.cast("string")) % modulus == remainder, F.lit(False))


def score_corpus(docs: DataFrame, order: int = 2) -> DataFrame:
    """score_texts() of all rows by a model of those that are not held out."""
    scored = score_texts(docs, train(docs.where(~held_out(F.col("doc_id"))), order))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")
