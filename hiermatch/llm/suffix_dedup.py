"""Exact repeats of long byte strings, by a logarithmic family of suffix arrays.

A suffix counts by its first ``length`` bytes: two suffixes match if these are equal. A batch of texts gets a suffix
array, its suffixes in the order of their bytes; the array is merge-scanned against those of earlier batches (levels),
which tells the suffixes that occurred before; the new ones become a level, and levels of like size merge, so that
there are logarithmically many. Batches come in document order: what a level holds starts earlier.

Two things make the family distributed and small. First, every string of ``length`` bytes has one anchor, its least
hashed stretch of ``length // 2`` bytes, and equal strings have equal anchors: suffixes are dealt to shards by anchor,
neighbours of one anchor together as one segment of text. Anchors are counted first, and suffixes whose anchor is found
once are unique and not dealt; those of very frequent anchors are dealt one by one, by all their bytes, so that no shard
gets a frequent passage with all its surroundings. Second, equal documents are indexed once: of later copies every byte
is covered. Hashes only deal and prune; that two suffixes match is decided by their bytes.

StoredFamily keeps the levels in a shared folder, so that batches can be added from run to run.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_slices, cut, give_back, mix, pack_sorted, shard_bounds, text_bytes, unpack_sorted
from .language_model import SharedFiles, _narrow, _wide

_RNG = np.random.default_rng(17)
#: A random odd number for each byte, and the odd base of the rolling fingerprint with its inverse mod 2**64.
BYTE = _RNG.integers(0, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 2**64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(n, np.uint64)
    if n:
        out[0] = 1
        out[1:] = np.uint64(base)
        np.cumprod(out, out=out)
    return out


class Prints:
    """Fingerprints of substrings of a buffer, by prefix sums mod 2**64."""

    def __init__(self, data: np.ndarray):
        n = len(data)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE[data] * _powers(BASE, n), out=self.sums[1:])
        self.back = _powers(INVERSE, n + 1)

    def at(self, start: np.ndarray, size) -> np.ndarray:
        """Fingerprints of the stretches of ``size`` bytes (a number, or one for each) from ``start`` on."""
        return mix((self.sums[start + size] - self.sums[start]) * self.back[start])

    def anchor(self, start: np.ndarray, size: int) -> np.ndarray:
        """Keys of anchors: mixed once more, for the least of many hashes are no longer evenly spread. The lowest bit is 0."""
        return mix(self.at(start, size) ^ np.uint64(0x5851F42D4C957F2D)) & ~np.uint64(1)

    def all(self, size: int) -> np.ndarray:
        return mix((self.sums[size:] - self.sums[:-size]) * self.back[: len(self.sums) - size])


def anchors(raws: list[bytes], length: int):
    """(window starts, anchor position of each, prints, offsets of the texts) over the texts' joined bytes.

    Windows lie inside one text; a window's anchor is its least hashed stretch, the leftmost of equals.
    """
    sizes = np.array([len(r) for r in raws], np.int64)
    offset = np.concatenate(([0], np.cumsum(sizes)))
    prints = Prints(np.frombuffer(b"".join(raws), np.uint8))
    k = length // 2
    span = length - k + 1
    if offset[-1] < length:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), prints, offset
    key = prints.all(k)
    key &= np.uint64(0xFFFFFFFF00000000)
    key |= np.arange(len(key), dtype=np.uint64)
    have, least = 1, key
    while have < span:
        step = min(have, span - have)
        least = np.minimum(least[:-step], least[step:])
        have += step
    at = (least & np.uint64(0xFFFFFFFF)).astype(np.int64)
    starts = np.concatenate([np.arange(a, b - length + 1) for a, b in zip(offset[:-1], offset[1:], strict=True) if b - a >= length] or [np.zeros(0, np.int64)])
    return starts, at[starts], prints, offset


class SuffixArray:
    """Suffixes of a text by their first ``length`` bytes, distinct and in the order of these bytes."""

    def __init__(self, data: np.ndarray, at: np.ndarray, length: int):
        self.data, self.at, self.length = data, at, length

    def __len__(self) -> int:
        return len(self.at)

    def strings(self, begin: int = 0, end: int | None = None) -> np.ndarray:
        return strings_at(self.data, self.at[begin:end], self.length)

    def scan(self, others: np.ndarray, block: int = 100_000) -> tuple[np.ndarray, np.ndarray]:
        """(whether it is here, its place here) for each of a sorted array of strings, both being passed through in order."""
        here, place = np.zeros(len(others), bool), np.zeros(len(others), np.int64)
        done = 0
        for begin in range(0, len(self), block):
            own = self.strings(begin, begin + block)
            end = len(others) if begin + block >= len(self) else int(np.searchsorted(others, own[-1], side="right"))
            part = others[done:end]
            near = np.searchsorted(own, part)
            place[done:end] = begin + near
            here[done:end] = own[np.minimum(near, len(own) - 1)] == part
            done = end
        return here, place

    def merged(self, other: SuffixArray) -> SuffixArray:
        """One array of both, which hold no string in common."""
        place = np.concatenate([self.scan(other.strings(k, k + 100_000))[1] for k in range(0, len(other), 100_000)] or [np.zeros(0, np.int64)])
        at = np.empty(len(self) + len(other), np.int64)
        theirs = place + np.arange(len(other))
        ours = np.ones(len(at), bool)
        ours[theirs] = False
        at[theirs], at[ours] = other.at + len(self.data), self.at
        return SuffixArray(np.concatenate((self.data, other.data)), at, self.length)


def strings_at(data: np.ndarray, at: np.ndarray, length: int) -> np.ndarray:
    """The ``length`` bytes from each place on, as fixed-width byte strings (compared byte by byte)."""
    if not len(at):
        return np.zeros(0, f"S{length}")
    return np.lib.stride_tricks.sliding_window_view(data, length)[at].view(f"S{length}").ravel()


class SuffixFamily:
    """Suffix arrays of sizes that fall geometrically, over batches that were added in document order."""

    def __init__(self, length: int, levels: list[SuffixArray] | None = None):
        self.length, self.levels = length, levels or []

    def add(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Whether each suffix of a batch, given in document order, occurred before: in an earlier batch or in this one."""
        strings = strings_at(data, at, self.length)
        order = np.argsort(strings, kind="stable")
        strings = strings[order]
        first = np.concatenate(([True], strings[1:] != strings[:-1])) if len(strings) else np.zeros(0, bool)
        strings, earliest = strings[first], order[first]
        known = np.zeros(len(strings), bool)
        for level in self.levels:
            known |= level.scan(strings)[0]
        again = np.ones(len(at), bool)
        again[earliest[~known]] = False
        if not known.all():
            self.levels.append(SuffixArray(data, at[earliest[~known]], self.length))
        while len(self.levels) > 1 and 2 * len(self.levels[-1]) >= len(self.levels[-2]):
            last = self.levels.pop()
            self.levels[-1] = self.levels[-1].merged(last)
        return again


def _merged(key: np.ndarray, least: np.ndarray, greatest: np.ndarray, times: np.ndarray):
    """Distinct keys, sorted, with the least, the greatest and the sum of what they have."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
    if not len(first):
        return key, least, greatest, times
    return key[first], np.minimum.reduceat(least[order], first), np.maximum.reduceat(greatest[order], first), np.add.reduceat(times[order], first)


def _cols(raw: np.ndarray) -> bytes:
    return np.ascontiguousarray(raw.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes()


def _uncols(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, -1).T).view("<u4").ravel().astype(np.int64)


def _shard_rows(shards: int, key: np.ndarray, *numbers: np.ndarray, owners: list[np.ndarray]) -> Iterator[tuple]:
    """(shard, keys, owners that occur there, numbers) of entries sorted by key; numbers[0] points into owners."""
    edges = shard_bounds(key, shards)
    for s in np.flatnonzero(np.diff(edges)).tolist():
        part = slice(edges[s], edges[s + 1])
        mine, at = np.unique(numbers[0][part], return_inverse=True)
        yield (s, pack_sorted(key[part]), b"".join(o[mine].tobytes() for o in owners), _cols(at), *(_cols(n[part]) for n in numbers[1:]))


def _emit(rows, names, kinds):
    rows = list(rows)
    for r in rows:
        yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(r, kinds, strict=True)], names)


def index_anchors(docs: DataFrame, length: int, shards: int, most: int = 1_500_000) -> DataFrame:
    """Packed anchors of each task's texts (content, text), one row per shard."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, contents, size = [], [], 0

        def flush():
            key, doc, often = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(key, kind="stable")
            return _emit(
                _shard_rows(shards, key[order], doc[order], often[order], owners=[np.array(contents, np.int64)]),
                ["shard", "keys", "owners", "doc", "often"], [pa.int32(), *[pa.binary()] * 4],
            )

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for a, b, raws in byte_slices(batch.column(1), 500_000):
                pick = list({ids[k]: k for k in range(b - 1, a - 1, -1)}.values())  # equal texts once
                _, at, prints, offset = anchors([raws[k - a] for k in pick], length)
                at = np.unique(at)
                doc = np.searchsorted(offset, at, side="right") - 1
                key = prints.anchor(at, length // 2)
                order = np.lexsort((key, doc))
                key, doc = key[order], doc[order]
                first = np.flatnonzero(np.concatenate(([True], (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])))) if len(key) else np.zeros(0, np.int64)
                often = np.diff(np.append(first, len(key)))
                held.append((key[first], doc[first] + len(contents), often))
                contents += [ids[k] for k in pick]
                size += len(first)
                if size >= most:
                    yield from flush()
                    held, contents, size = [], [], 0
                    give_back()
        if held:
            yield from flush()
        held = []
        give_back()

    return docs.select("content", "text").mapInArrow(run, "shard int, keys binary, owners binary, doc binary, often binary")


def repeated_anchors(rows: DataFrame, shards: int, frequent: int) -> DataFrame:
    """(content, keys) of anchors that two different texts have, or one has twice; one row per content.

    The lowest bit of a key is 1 if its anchor occurs more than ``frequent`` times in all texts together.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for s, keys, owners, doc, often in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(s, []).append((unpack_sorted(keys), np.frombuffer(owners, np.int64)[_uncols(doc)], _uncols(often)))
        while held:
            _, parts = held.popitem()
            # An anchor that one text has twice counts as of two owners.
            high = [np.where(often > 1, np.iinfo(np.int64).max, owner) for _, owner, often in parts]
            key, least, greatest, times = _merged(*(np.concatenate(x) for x in zip(*((p[0], p[1], h, p[2]) for p, h in zip(parts, high, strict=True)), strict=True)))
            twice, busy = key[least != greatest], times[least != greatest] > frequent
            found: dict[int, list] = {}
            for key, owner, _ in parts:
                near = np.minimum(np.searchsorted(twice, key), len(twice) - 1)
                hit = np.flatnonzero(twice[near] == key) if len(twice) else near[:0]
                if len(hit):
                    key = key | busy[np.maximum(near, 0)].astype(np.uint64) if len(twice) else key
                    deal = (mix(owner[hit].view(np.uint64)) % np.uint64(shards)).astype(np.int64)
                    order = np.argsort(deal, kind="stable")
                    edges = np.searchsorted(deal[order], np.arange(shards + 1))
                    for k in np.flatnonzero(np.diff(edges)).tolist():
                        mine = hit[order[edges[k] : edges[k + 1]]]
                        found.setdefault(k, []).append((owner[mine], key[mine]))
            rows = [(k, *(np.concatenate(x).tobytes() for x in zip(*got, strict=True))) for k, got in found.items()]
            cols = list(zip(*rows, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.binary(), pa.binary()), strict=True)], ["bucket", "owners", "keys"])
            del parts, high, key, least, greatest, times, found, rows, cols
            give_back()

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for k, owners, keys in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(k, []).append((np.frombuffer(owners, np.int64), np.frombuffer(keys, np.int64)))
        while held:
            _, parts = held.popitem()
            owner, key = (np.concatenate(x) for x in zip(*parts, strict=True))
            order = np.argsort(owner, kind="stable")
            own, first = np.unique(owner[order], return_index=True)
            lists = np.split(key[order], first[1:])
            yield pa.RecordBatch.from_arrays([pa.array(own), pa.array(lists, pa.list_(pa.int64()))], ["content", "keys"])
            del parts, owner, key, lists
            give_back()

    found = rows.repartition(shards, "shard").mapInArrow(run, "bucket int, owners binary, keys binary")
    return found.repartition(shards, "bucket").mapInArrow(gather, "content long, keys array<long>")


def _ranked(ids: np.ndarray, contents: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rank of each (doc_id, content) among the distinct ones, and these in order."""
    order = np.lexsort((contents, ids))
    i, c = ids[order], contents[order]
    new = np.concatenate(([True], (i[1:] != i[:-1]) | (c[1:] != c[:-1]))) if len(i) else np.zeros(0, bool)
    rank = np.empty(len(i), np.int64)
    rank[order] = np.cumsum(new) - 1
    return rank, i[new], c[new]


def _pack_places(places: np.ndarray, ids: np.ndarray, contents: np.ndarray, buckets: int) -> Iterator[tuple[int, bytes, bytes]]:
    """(bucket, owners, starts) of sorted places (rank << 32 | start), documents being dealt to buckets by content."""
    rank, start = places >> 32, places & 0xFFFFFFFF
    own, first, many = np.unique(rank, return_index=True, return_counts=True)
    deal = (mix(contents[own].view(np.uint64)) % np.uint64(buckets)).astype(np.int64)
    step = np.diff(start, prepend=0)
    step[first] = start[first]
    by = np.argsort(deal, kind="stable")
    for group in np.split(by, np.flatnonzero(np.diff(deal[by])) + 1) if len(by) else []:
        take = np.concatenate([np.arange(first[g], first[g] + many[g]) for g in group])
        owners = np.stack((ids[own[group]], contents[own[group]], many[group]))
        yield int(deal[group[0]]), owners.tobytes(), _narrow(step[take])


SEGMENTS = "shard int, keys binary, owners binary, doc binary, start binary, many binary, bytes binary"


def index_segments(docs: DataFrame, length: int, shards: int, every: bool = False, most: int = 12_000_000) -> DataFrame:
    """Suffixes of (doc_id, content, text, keys) as packed segments by shard, and, with empty keys, places of those
    repeated within a task's own texts.

    A segment is a stretch of text whose suffixes, neighbours, have one anchor. ``every``: all suffixes, without keys.
    """
    kinds = [pa.int32(), *[pa.binary()] * 6]
    names = [x.split()[0] for x in SEGMENTS.split(", ")]
    half = length // 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        owners: list[list] = [[], []]
        size = 0

        def flush():
            base = np.cumsum([0, *(len(h[-1]) for h in held)])
            key, prints, doc, start, many, begin = (np.concatenate(x) for x in zip(*((*h[:5], h[5] + b) for h, b in zip(held, base, strict=False)), strict=True))
            data = np.concatenate([h[-1] for h in held])
            rank, id_, content = _ranked(*(np.array(o, np.int64) for o in owners))
            place = (rank[doc] << 32) | start
            # Equal segments lie side by side, the earliest first; equal places are one segment of a row that came twice.
            order = np.lexsort((place, prints, key))
            key, prints, place, many, begin = key[order], prints[order], place[order], many[order], begin[order]
            first = np.concatenate(([True], (key[1:] != key[:-1]) | (prints[1:] != prints[:-1]))) if len(key) else np.zeros(0, bool)
            new = ~first
            new[1:] &= place[1:] != place[:-1]
            again = np.unique(_spread(place[new], many[new]))
            key, place, many, begin = key[first], place[first], many[first], begin[first]
            yield from _emit(([k, b"", own, b"", starts, b"", b""] for k, own, starts in _pack_places(again, id_, content, shards)), names, kinds)
            edges = shard_bounds(key, shards)
            for s in np.flatnonzero(np.diff(edges)).tolist():
                part = slice(edges[s], edges[s + 1])
                mine, at = np.unique(place[part] >> 32, return_inverse=True)
                raw = data[_spread(begin[part], many[part] + length - 1)].tobytes()
                row = (s, pack_sorted(key[part]), id_[mine].tobytes() + content[mine].tobytes(), _narrow(at), _narrow(place[part] & 0xFFFFFFFF), _narrow(many[part]), raw)
                yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, kinds, strict=True)], names)

        for batch in batches:
            ids, contents = (batch.column(k).to_pylist() for k in (0, 1))
            keys = None if every else batch.column(3)
            for a, b, raws in byte_slices(batch.column(2), 500_000):
                starts, at, prints, offset = anchors(raws, length)
                doc = np.searchsorted(offset, starts, side="right") - 1
                frequent = np.zeros(len(starts), bool)
                if not every:
                    salt = np.arange(b - a, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
                    told = [keys[a + k].values.to_numpy().view(np.uint64) for k in range(b - a)] or [np.zeros(0, np.uint64)]
                    busy = np.concatenate(told) & np.uint64(1) == 1
                    own = np.concatenate([mix((t & ~np.uint64(1)) ^ salt[k]) for k, t in enumerate(told)])
                    order = np.argsort(own, kind="stable")
                    own, busy = own[order], busy[order]
                    mine = mix(prints.anchor(at, half) ^ salt[doc])
                    near = np.minimum(np.searchsorted(own, mine), len(own) - 1)
                    hit = own[near] == mine if len(own) else np.zeros(len(mine), bool)
                    starts, at, doc, frequent = starts[hit], at[hit], doc[hit], busy[near[hit]]
                cut_here = np.concatenate(([True], (at[1:] != at[:-1]) | (starts[1:] != starts[:-1] + 1) | frequent[1:])) if len(at) else np.zeros(0, bool)
                first = np.flatnonzero(cut_here)
                many = np.diff(np.append(first, len(at)))
                begin, frequent = starts[first], frequent[first]
                whole = prints.at(begin, many + length - 1)
                key = np.where(frequent, mix(whole ^ np.uint64(0x2545F4914F6CDD1D)), prints.anchor(at[first], half))
                # Equal segments keep one text: a run of one letter has as many segments as bytes.
                _, one, of = np.unique(np.stack((key, whole)), axis=1, return_index=True, return_inverse=True)
                size_of = many[one] + length - 1
                text = np.frombuffer(b"".join(raws), np.uint8)[_spread(begin[one], size_of)]
                held.append((key, whole, doc[first] + len(owners[0]), begin - offset[doc[first]], many, (np.cumsum(size_of) - size_of)[of.ravel()], text))
                owners[0] += ids[a:b]
                owners[1] += contents[a:b]
                size += len(held[-1][-1])
                if size >= most:
                    yield from flush()
                    held, owners, size = [], [[], []], 0
                    give_back()
        if held:
            yield from flush()
        held = []
        give_back()

    cols = ["doc_id", "content", "text"] if every else ["doc_id", "content", "text", "keys"]
    return docs.select(*cols).mapInArrow(run, SEGMENTS)


def _spread(begin: np.ndarray, many: np.ndarray) -> np.ndarray:
    """begin, begin + 1, ... of each entry, ``many`` of them."""
    ends = np.cumsum(many)
    total = int(ends[-1]) if len(ends) else 0
    return np.repeat(begin - (ends - many), many) + np.arange(total)


def _parts_of(parts: list[tuple], length: int):
    """(key, rank and start as one place, suffixes, byte offset) of all segments of a shard, its text, ids and contents."""
    owners = [np.frombuffer(p[1], np.int64).reshape(2, -1) for p in parts]
    rank, id_, content = _ranked(*(np.concatenate([o[k] for o in owners]) for k in (0, 1)))
    base = np.cumsum([0, *(o.shape[1] for o in owners)])
    key = np.concatenate([unpack_sorted(p[0]) for p in parts])
    place = np.concatenate([(rank[b : b + o.shape[1]][_wide(p[2]).astype(np.int64)] << 32) | _wide(p[3]).astype(np.int64) for p, o, b in zip(parts, owners, base, strict=False)])
    many = np.concatenate([_wide(p[4]).astype(np.int64) for p in parts])
    size = many + length - 1
    return key, place, many, np.cumsum(size) - size, np.frombuffer(b"".join(p[5] for p in parts), np.uint8), id_, content


def _later(family: SuffixFamily, place: np.ndarray, many: np.ndarray, begin: np.ndarray, data: np.ndarray, batch: int) -> np.ndarray:
    """Add segments in document order to a family, ``batch`` suffixes at a time; the places of those that occurred before."""
    order = np.argsort(place, kind="stable")
    place, many, begin = place[order], many[order], begin[order]
    late = []
    for a, b in _cuts(many, batch):
        size = many[a:b] + family.length - 1
        own = data[_spread(begin[a:b], size)]
        at, there = _spread(np.cumsum(size) - size, many[a:b]), _spread(place[a:b], many[a:b])
        inside = np.argsort(there, kind="stable")  # segments of one text may overlap
        at, there = at[inside], there[inside]
        late.append(there[family.add(own, at)])
    return np.concatenate(late) if late else place[:0]


def _cuts(sizes: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """(from, to) ranges whose sizes sum to about ``most``."""
    ends = np.cumsum(sizes)
    begin = 0
    while begin < len(sizes):
        before = int(ends[begin - 1]) if begin else 0
        end = max(begin + 1, int(np.searchsorted(ends, before + most, side="right")))
        yield begin, end
        begin = end


def _told(rows):
    cols = list(zip(*rows, strict=True)) or [[], [], []]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.binary(), pa.binary()), strict=True)], ["bucket", "owners", "starts"])


def _shard_parts(batches: Iterator[pa.RecordBatch], held: dict[int, list]) -> Iterator[pa.RecordBatch]:
    """Gather a task's segments by shard into ``held``; pass on what was repeated where it stood."""
    for batch in batches:
        for s, keys, owners, doc, start, many, raw in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if keys:
                held.setdefault(s, []).append((keys, owners, doc, start, many, raw))
            else:
                yield _told([(s, owners, start)])


def later_suffixes(rows: DataFrame, length: int, shards: int, batch: int = 50_000, most: int = 400_000) -> DataFrame:
    """(doc_id, content, starts): suffixes that also start earlier, by document order; one row per document.

    Within a shard, anchors are taken up to ``most`` suffixes at a time: those of one anchor are never parted.
    """

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        yield from _shard_parts(batches, held)
        while held:
            _, parts = held.popitem()
            key, place, many, begin, data, id_, content = _parts_of(parts, length)
            order = np.argsort(key, kind="stable")
            key, place, many, begin = key[order], place[order], many[order], begin[order]
            first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
            edges, late = np.append(first, len(key)), []
            for a, b in _cuts(np.add.reduceat(many, first) if len(first) else first, most):
                part = slice(edges[a], edges[b])
                late.append(_later(SuffixFamily(length), place[part], many[part], begin[part], data, batch))
            packed = list(_pack_places(np.unique(np.concatenate(late)) if late else place[:0], id_, content, shards))
            for k in range(0, len(packed), 64):
                yield _told(packed[k : k + 64])
            del parts, key, place, many, begin, data, late, packed
            give_back()

    found = rows.repartition(shards, "shard").mapInArrow(scan, "bucket int, owners binary, starts binary")
    return gathered(found, shards)


def gathered(found: DataFrame, buckets: int) -> DataFrame:
    """(doc_id, content, starts) of packed places that were dealt to buckets by document."""

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for k, owners, starts in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(k, []).append((np.frombuffer(owners, np.int64).reshape(3, -1), starts))
        while held:
            _, parts = held.popitem()
            rank, id_, content = _ranked(*(np.concatenate([p[0][k] for p in parts]) for k in (0, 1)))
            places, at = [], 0
            for own, packed in parts:
                step, many = _wide(packed).astype(np.int64), own[2]
                ends = np.cumsum(step)
                first = np.cumsum(many) - many
                start = ends - np.repeat(ends[first] - step[first], many)
                places.append((np.repeat(rank[at : at + len(many)], many) << 32) | start)
                at += len(many)
            places = np.unique(np.concatenate(places))
            own, first = np.unique(places >> 32, return_index=True)
            lists = [pack_sorted((x & 0xFFFFFFFF).astype(np.uint64)) for x in np.split(places, first[1:])]
            yield pa.RecordBatch.from_arrays([pa.array(id_[own]), pa.array(content[own]), pa.array(lists, pa.binary())], ["doc_id", "content", "starts"])
            del parts, places, lists
            give_back()

    return found.repartition(buckets, "bucket").mapInArrow(gather, "doc_id long, content long, starts binary")


def _covered(size: int, starts: np.ndarray, length: int) -> np.ndarray:
    """Bytes covered by strings of ``length`` at distinct starts."""
    change = np.zeros(size + 1, np.int32)
    change[starts] += 1
    change[starts + length] -= 1
    return np.cumsum(change)[:-1] > 0


def addressed(docs: DataFrame) -> DataFrame:
    """doc_id, id (null last), text (null empty), content and content2 (two hashes of it) and n_bytes."""
    kept = docs.select("doc_id", F.coalesce("doc_id", F.lit(2**63 - 1)).alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    return kept.withColumns({"content": F.xxhash64("text"), "content2": F.xxhash64(F.lit(3), "text"), "n_bytes": F.octet_length("text").cast("long")})


def without(rows: DataFrame, length: int, with_text: bool) -> DataFrame:
    """(i, c, removed, spans, left_sha, left) of rows (doc_id, content, text, starts): texts without the bytes of suffixes at starts."""

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, contents, starts = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(3)
            out = []
            for a, _, raws in byte_slices(batch.column(2), 500_000):
                for k, raw in enumerate(raws):
                    gone = _covered(len(raw), unpack_sorted(starts[a + k].as_py()).astype(np.int64), length)
                    left = np.frombuffer(raw, np.uint8)[~gone].tobytes()
                    out.append((int(gone.sum()), int((np.diff(gone.astype(np.int8), prepend=0) == 1).sum()), hashlib.sha256(left).hexdigest(), left if with_text else None))
            cols = list(zip(*out, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(contents, pa.int64()), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.string(), pa.binary()), strict=True))],
                ["i", "c", "removed", "spans", "left_sha", "left"],
            )

    return rows.mapInArrow(remove, "i long, c long, removed long, spans long, left_sha string, left binary")


def suffix_dedup(docs: DataFrame, length: int = 100, with_text: bool = True, frequent: int = 4096) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and kept bytes of every row of docs (doc_id, text).

    A byte goes if a string of ``length`` bytes that covers it also starts earlier: in a smaller doc_id, or
    before in the same text. Null texts are empty. Rows of one doc_id with different texts are taken in the
    order of a content hash; equal rows with equal doc_id are one document and each get its result. Null
    doc_ids come after all others. An empty table gives an empty one. Kept bytes may cut a code point.
    ``frequent``: suffixes of anchors with more occurrences are dealt to shards one by one; results do not depend on it.
    """
    kept = addressed(docs)
    long = kept.where(F.col("n_bytes") >= length)
    size = text_bytes(docs)
    shards = max(2, -(-size // 16_000_000))
    small = cut(kept.select("doc_id", "id", "content", "content2", "n_bytes", F.sha2(F.encode("text", "UTF-8"), 256).alias("sha")))
    firsts = cut(small.groupBy("content", "content2").agg(F.min("id").alias("first_id")))
    repeats = repeated_anchors(index_anchors(long, length, shards), shards, frequent)
    repeats = repeats.withColumnRenamed("content", "c")
    marked = firsts.join(repeats, F.col("content") == F.col("c")).select("first_id", "c", "content2", "keys")
    marked = marked.withColumnRenamed("content2", "c2")
    held = long.select("id", "content", "content2", "text").join(
        marked, (F.col("id") == F.col("first_id")) & (F.col("content") == F.col("c")) & (F.col("content2") == F.col("c2"))
    )
    held = held.dropDuplicates(["id", "content", "content2"])
    held = cut(held.select(F.col("id").alias("doc_id"), "content", "text", "keys"), free=True)
    late = later_suffixes(index_segments(held, length, shards), length, shards)
    late = late.select(F.col("doc_id").alias("i"), F.col("content").alias("c"), "starts")
    joined = held.select("doc_id", "content", "text").join(late, (F.col("doc_id") == F.col("i")) & (F.col("content") == F.col("c")))

    cleaned = cut(without(joined.select("doc_id", "content", "text", "starts"), length, with_text))
    copies = small.join(firsts, ["content", "content2"])
    copy = (F.col("id") > F.col("first_id")) & (F.col("n_bytes") >= length)
    out = copies.join(cleaned, (F.col("id") == F.col("i")) & (F.col("content") == F.col("c")) & (F.col("id") == F.col("first_id")), "left")
    cols = [
        "doc_id",
        "n_bytes",
        F.when(copy, F.col("n_bytes")).otherwise(F.coalesce("removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copy, 1).otherwise(F.coalesce("spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(copy, F.lit(hashlib.sha256(b"").hexdigest())).otherwise(F.coalesce("left_sha", "sha")).alias("kept_sha256"),
    ]
    if with_text:
        texts = kept.select(F.col("id").alias("k_id"), F.col("content").alias("k_content"), F.encode("text", "UTF-8").alias("raw")).dropDuplicates(["k_id", "k_content"])
        out = out.join(texts, (F.col("id") == F.col("k_id")) & (F.col("content") == F.col("k_content")))
        cols.append(F.when(copy, F.encode(F.lit(""), "UTF-8")).otherwise(F.coalesce("left", "raw")).alias("kept_bytes"))
    return out.select(*cols)


class StoredFamily:
    """A family of suffix arrays in a shared folder, to which batches of documents are added from run to run.

    Batches come in document order: all documents of a batch are later than those of earlier ones. Every suffix is
    indexed, for a later batch may repeat what was unique. Shards, by anchor, are fixed when the family is begun. A
    manifest names each shard's levels after a batch; a batch counts once its mark is written, last of all, so that one that
    failed can be added again.
    """

    def __init__(self, spark, path: str, length: int = 100, shards: int = 64):
        self.spark, self.path = spark, path.rstrip("/")
        place, base = SharedFiles(self.path)._place()
        if place.get_file_info(f"{base}/about").type == pafs.FileType.NotFound:
            SharedFiles(self.path).write("about", {"about": np.array([length, shards], np.int64)})
        self.length, self.shards = (int(x) for x in SharedFiles(self.path).read("about")["about"])

    def batches(self) -> int:
        place, base = SharedFiles(self.path)._place()
        names = [f.base_name for f in place.get_file_info(pafs.FileSelector(base))]
        return max((int(n[5:]) for n in names if n.startswith("done-")), default=0)

    def add(self, docs: DataFrame, with_text: bool = True) -> DataFrame:
        """Add a batch; the rows of suffix_dedup() for it, against all batches before and the batch itself.

        Equal rows with one doc_id are one document. The rules for nulls and empty texts are those of suffix_dedup().
        """
        number, length, shards, files = self.batches() + 1, self.length, self.shards, SharedFiles(self.path)
        kept = addressed(docs)
        held = cut(kept.dropDuplicates(["id", "content", "content2"]).select(F.col("id").alias("doc_id"), "content", "text", "n_bytes"))
        segments = index_segments(held.where(F.col("n_bytes") >= length), length, shards, every=True)
        told = segments.select(*segments.columns, F.lit("").alias("levels"))
        if number > 1:
            none = [F.lit(b"").alias(c) for c in segments.columns[1:]]
            told = told.unionByName(self.spark.read.parquet(f"{self.path}/manifest-{number - 1}").select("shard", *none, "levels"))

        def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            parts: dict[int, list] = {}
            names: dict[int, str] = {}
            for batch in batches:
                for s, name in zip(batch.column(0).to_pylist(), batch.column(7).to_pylist(), strict=True):
                    if name:
                        names[s] = name
                rest = batch.filter(pc.equal(batch.column(7), ""))
                for row in _shard_parts(iter([rest.select(range(7))]), parts):
                    yield row.append_column("levels", pa.array([""] * row.num_rows))
            for s in sorted({*parts, *names}):
                old = [n for n in names.get(s, "").split(",") if n]
                levels = [SuffixArray(t["data"], t["at"], length) for t in map(files.read, old)]
                family = SuffixFamily(length, levels.copy())
                if s in parts:
                    _, place, many, begin, data, id_, content = _parts_of(parts.pop(s), length)
                    late = np.unique(_later(family, place, many, begin, data, 50_000))
                    for row in _pack_places(late, id_, content, shards):
                        yield _told([row]).append_column("levels", pa.array([""]))
                now = []
                for k, level in enumerate(family.levels):
                    at = next((old[j] for j, x in enumerate(levels) if x is level), None)
                    if at is None:
                        at = f"level-{s}-{number}-{k}"
                        files.write(at, {"data": level.data, "at": level.at})
                    now.append(at)
                yield _told([(s, b"", b"")]).append_column("levels", pa.array([",".join(now)]))
                files.maps.clear()
                files.sizes.clear()
                give_back()

        found = cut(told.repartition(shards, "shard").mapInArrow(scan, "bucket int, owners binary, starts binary, levels string"))
        found.where("levels <> ''").select(F.col("bucket").alias("shard"), "levels").write.mode("overwrite").parquet(f"{self.path}/manifest-{number}")
        files.write(f"done-{number}", {"batch": np.array([number])})
        late = gathered(found.where("levels = ''").drop("levels"), shards).select(F.col("doc_id").alias("i"), F.col("content").alias("c"), "starts")
        late = held.join(late, (F.col("doc_id") == F.col("i")) & (F.col("content") == F.col("c"))).select("doc_id", "content", "text", "starts")
        cleaned = cut(without(late, length, with_text))
        out = kept.join(cleaned, (F.col("id") == F.col("i")) & (F.col("content") == F.col("c")), "left")
        cols = [
            "doc_id", "n_bytes", F.coalesce("removed", F.lit(0)).cast("long").alias("n_removed"), F.coalesce("spans", F.lit(0)).cast("long").alias("n_spans"),
            F.coalesce("left_sha", F.sha2(F.encode("text", "UTF-8"), 256)).alias("kept_sha256"),
        ]
        return out.select(*cols, *([F.coalesce("left", F.encode("text", "UTF-8")).alias("kept_bytes")] if with_text else []))
