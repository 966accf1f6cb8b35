"""N-gram Jaccard join by a size-aware heavy-light scheme, exact.

Light sets (few shingles) enumerate the fixed-size subsets that a partner within the threshold must
share: equal subsets are links if one of the two sets has the smaller size that the subset is meant for. Heavy sets go through inverted lists of their prefixes: under one
order of all shingles, two sets within the threshold share one of their first n - ceil(t n) + 1. The
boundary is where a cost estimate from the size histogram is least. Sets near the boundary do both.

The order puts shingles of one document first and frequent ones last, so that lists are short and few sets
reach beyond shingles of their own; document counts come from one packed exchange. Lists of frequent shingles, needed only by sets that have little else, are never paired off:
members are compared with a central member of their list first, and pairs remain only between members
that are not yet in one component, whose frequent shingles alone can reach the threshold (pairs
with a rare shingle in common have been met in the short lists) and whose parity bitmaps allow it: each shingle
flips one bit, so two bitmaps differ in no more bits than the sets differ in shingles, and no link is lost.

Equal sets are one class from the start. The result is one row per document with its component.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache, reduce
from itertools import combinations
from operator import add

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Hashes, byte_slices, cut, give_back, mix, ngram_hashes, pack_sorted, shard_bounds, shared_dir, text_bytes, unpack_sorted
from .language_model import SharedFiles, _narrow, _wide, summed

LIGHT_MOST = 24
PARITY_LONGS = 16


def shingle_sets(texts: list[bytes], n: int, hashes: Hashes) -> tuple[np.ndarray, np.ndarray]:
    """(shingle hashes of all texts, sorted and distinct within each, set sizes)."""
    docs = [t.lower().split() for t in texts]
    sizes = np.array([len(d) for d in docs], np.int64)
    h = hashes.array([w for d in docs for w in d])
    ends = np.cumsum(sizes)
    owner = np.repeat(np.arange(len(docs)), sizes)
    grams, own = ngram_hashes(h, n), owner[: max(0, len(h) - n + 1)]
    inside = own == owner[n - 1 :] if len(grams) else np.zeros(0, bool)
    grams, own = grams[inside], own[inside]
    short = np.flatnonzero((sizes > 0) & (sizes < n))
    if len(short):
        whole = np.array([ngram_hashes(h[ends[k] - sizes[k] : ends[k]], int(sizes[k]))[0] ^ np.uint64(sizes[k]) for k in short], np.uint64)
        grams, own = np.concatenate((grams, whole)), np.concatenate((own, short))
        order = np.argsort(own, kind="stable")
        grams, own = grams[order], own[order]
    counts = np.bincount(own, minlength=len(docs)) if len(own) else np.zeros(len(docs), np.int64)
    sets, end = [grams[:0]], 0
    for k, m in enumerate(counts.tolist()):
        if m:
            s = np.sort(grams[end : end + m])
            end += m
            s = s[np.concatenate(([True], s[1:] != s[:-1]))]
            counts[k] = len(s)
            sets.append(s)
    return np.concatenate(sets), counts


def overlap_needed(a: int, b: int, percent: int) -> int:
    """Least intersection of linked sets of a and b elements."""
    return -(-percent * (a + b) // (100 + percent))


def prefix_length(n, percent: int):
    return n - -(-percent * n // 100) + 1


@lru_cache(maxsize=4096)
def _choices(n: int, k: int) -> np.ndarray:
    return np.array(list(combinations(range(n), k)), np.int64).reshape(-1, k)


def subset_shapes(n: int, boundary: int, percent: int) -> list[tuple[int, int, int]]:
    """(smaller size, larger size, subset size) of all light partners of a set of n."""
    most = min(boundary, 100 * n // percent)
    least = -(-percent * n // 100)
    return [(n, b, overlap_needed(n, b, percent)) for b in range(n, most + 1)] + [(a, n, overlap_needed(a, n, percent)) for a in range(max(1, least), n)]


def subset_keys(s: np.ndarray, boundary: int, percent: int) -> np.ndarray:
    """Hashes of the subsets of each shape; the lowest bit is 1 where s is of the smaller size of the shape.

    Sets of the smaller size are within the threshold of all that have an equal subset; two of the larger size alone need not be.
    """
    mixed, out = mix(s), []
    for a, b, k in subset_shapes(len(s), boundary, percent):
        if k <= len(s):
            key = mix(mixed[_choices(len(s), k)].sum(1, dtype=np.uint64) + np.uint64(a * 1000 + b))
            out.append(key & ~np.uint64(1) | np.uint64(a == len(s)))
    return np.unique(np.concatenate(out)) if out else np.zeros(0, np.uint64)


def light_boundary(histogram: dict[int, int], percent: int, posting: float = 1.0, subset: float = 1.0, verify: float = 40.0) -> int:
    """The boundary of least estimated cost: subsets of light sets against postings and checks of heavy ones."""

    def cost(boundary: int) -> float:
        total = 0.0
        for n, count in histogram.items():
            if n <= boundary:
                total += count * subset * sum(math.comb(n, k) for _, _, k in subset_shapes(n, boundary, percent) if k <= n)
            if n * 100 >= percent * (boundary + 1):
                total += count * (posting * prefix_length(n, percent) + verify)
        return total

    return min(range(LIGHT_MOST + 1), key=cost)


def _key_bits(n_bytes: int) -> int:
    """Bits of a shingle that suffice to count documents: a few more than shingles need to be told apart."""
    return min(60, max(24, n_bytes.bit_length() + 4))


def document_counts(docs: DataFrame, n: int, most_docs: int, shards: int, bits: int, files: SharedFiles, held_most: int = 500_000) -> dict[int, int]:
    """Write the shingles of two documents or more as sorted arrays, a file per shard, marking those of more than
    ``most_docs``; return the histogram of set sizes up to LIGHT_MOST."""
    shift = np.uint64(64 - bits)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, held, size = Hashes(), [], 0
        sizes_seen = np.zeros(4 * LIGHT_MOST, np.int64)

        def flush():
            key, times = np.unique(np.concatenate(held), return_counts=True)
            edges = shard_bounds(key << shift, shards)
            for s in np.flatnonzero(np.diff(edges)).tolist():
                part = slice(edges[s], edges[s + 1])
                yield told(s, pack_sorted(key[part]), _narrow(times[part]))

        def told(s, a, b):
            return pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([a], pa.binary()), pa.array([b], pa.binary())], ["shard", "keys", "times"])

        for batch in batches:
            for _, _, texts in byte_slices(batch.column(0), 1_000_000):
                grams, sizes = shingle_sets(texts, n, hashes)
                sizes_seen += np.bincount(np.minimum(sizes, len(sizes_seen) - 1), minlength=len(sizes_seen))
                held.append(grams >> shift)
                size += len(grams)
                if size >= held_most:
                    yield from flush()
                    held, size = [], 0
        if held:
            yield from flush()
        yield told(-1, b"", sizes_seen.tobytes())
        held = []
        hashes.clear()
        give_back()

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: dict[int, list] = {}
        sizes = np.zeros(4 * LIGHT_MOST, np.int64)
        for batch in batches:
            for s, keys, times in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if s < 0:
                    sizes += np.frombuffer(times, np.int64)
                else:
                    parts.setdefault(s, []).append((keys, times))  # packed until their shard's turn
        while parts:
            s, own = parts.popitem()
            key, times = summed(np.concatenate([unpack_sorted(k) for k, _ in own]), np.concatenate([_wide(t) for _, t in own]).astype(np.int64))
            files.write(f"df-{s}", {"key": key[times > 1], "hot": (times[times > 1] > most_docs).astype(np.uint8)})
            del own, key, times
        give_back()
        yield pa.RecordBatch.from_arrays([pa.array(range(len(sizes)), pa.int32()), pa.array(sizes)], ["n", "sets"])

    rows = docs.select("text").mapInArrow(count, "shard int, keys binary, times binary")
    out = rows.repartition(shards, "shard").mapInArrow(merge, "n int, sets long").groupBy("n").agg(F.sum("sets").alias("sets"))
    return {r.n: r.sets for r in out.collect() if 0 < r.n < 4 * LIGHT_MOST - 1}  # a fixed number of rows


def _classes(grams: np.ndarray, files: SharedFiles, shards: int, bits: int) -> np.ndarray:
    """0 for shingles of one document, 1 for those of a few, 2 for frequent ones."""
    key = grams >> np.uint64(64 - bits)
    order = np.argsort(key)
    s = key[order]
    edges, out = shard_bounds(s << np.uint64(64 - bits), shards), np.zeros(len(grams), np.uint8)
    for k in np.flatnonzero(np.diff(edges)).tolist():
        table = files.read(f"df-{k}")
        if len(table.get("key", ())):
            mine = s[edges[k] : edges[k + 1]]
            at = np.minimum(np.searchsorted(table["key"], mine), len(table["key"]) - 1)
            out[order[edges[k] : edges[k + 1]]] = np.where(table["key"][at] == mine, 1 + table["hot"][at], 0)
    return out


def _fingerprint(s: np.ndarray) -> tuple[int, int]:
    d = xxhash.xxh3_128_digest(s.tobytes())
    return int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)


def parity_bits(s: np.ndarray) -> np.ndarray:
    """A bitmap of PARITY_LONGS longs in which each shingle flips one bit."""
    odd = np.bincount((mix(s) % np.uint64(64 * PARITY_LONGS)).astype(np.int64), minlength=64 * PARITY_LONGS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


SIGNATURES = "kind int, doc_id long, n int, fp1 long, fp2 long, rare int, hot array<long>, parity array<long>, subsets array<long>, shard int, keys binary, entries binary"


def signatures(docs: DataFrame, n: int, percent: int, boundary: int, shards: int, bits: int, files: SharedFiles, held_most: int = 700_000) -> DataFrame:
    """Rows of kind 0, one per document (set size, fingerprint, frequent prefix shingles with a parity bitmap, subsets of light sets),
    and of kind 1, packed rare prefix shingles of a task's sets by shard."""
    names = [x.split()[0] for x in SIGNATURES.split(", ")]
    kinds = [pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), *3 * [pa.list_(pa.int64())], pa.int32(), pa.binary(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        held: list = []
        size, seen = 0, set()

        def rows(part):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*part, strict=True), kinds, strict=True)], names)

        def flush():
            key = np.concatenate([x[0] for x in held])
            counts = [len(x[0]) for x in held]
            entry = np.stack([np.repeat(np.array(c, np.int64), counts) for c in zip(*(x[1] for x in held), strict=True)])
            order = np.argsort(key, kind="stable")
            key, entry = key[order], entry[:, order]
            edges = shard_bounds(key, shards)
            out = []
            for s in np.flatnonzero(np.diff(edges)).tolist():
                part = slice(edges[s], edges[s + 1])
                sets, at = np.unique(entry[:, part], axis=1, return_inverse=True)
                packed = len(sets[0]).to_bytes(4, "little") + sets.tobytes() + _narrow(at.ravel())
                out.append((1, *8 * [None], s, pack_sorted(key[part]), packed))
            for k in range(0, len(out), 16):
                yield rows(out[k : k + 16])

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for a, b, texts in byte_slices(batch.column(1), 1_000_000):
                grams, sizes = shingle_sets(texts, n, hashes)
                classes = _classes(grams, files, shards, bits)
                out, end = [], 0
                for id_, m in zip(ids[a:b], sizes.tolist(), strict=True):
                    s, of = grams[end : end + m], classes[end : end + m]
                    end += m
                    fp = _fingerprint(s)
                    own, rare = int((of == 0).sum()), int((of < 2).sum())
                    tail = parity = subsets = None
                    if m and m * 100 >= percent * (boundary + 1):
                        p = prefix_length(m, percent)
                        few = s[of == 1][: max(0, p - own)]
                        if fp not in seen and len(few):
                            held.append((few, (fp[0], m, rare, own)))
                            size += len(few)
                        if p > rare:
                            tail, parity = s[of == 2][: p - rare].view(np.int64), parity_bits(s)
                    if 0 < m <= boundary:
                        subsets = subset_keys(s, boundary, percent).view(np.int64)
                    seen.add(fp)
                    out.append((0, id_, m, *fp, rare, tail, parity, subsets, None, None, None))
                if out:
                    yield rows(out)
                if len(seen) > 1_000_000:
                    seen.clear()
                if size >= held_most:
                    yield from flush()
                    held, size = [], 0
        if held:
            yield from flush()
        held = []
        hashes.clear()
        give_back()

    return docs.select("doc_id", "text").mapInArrow(run, SIGNATURES)


def short_lists(packed: DataFrame, shards: int, percent: int) -> DataFrame:
    """(token, fp1, n, own, pivot) of the members of inverted lists with two sets or more; own: shingles that no other
    document has; pivot: the fp1 of the member with the fewest rare shingles if both can reach the threshold, else its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for s, keys, entries in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                m = int.from_bytes(entries[:4], "little")
                sets = np.frombuffer(entries, np.int64, 4 * m, 4).reshape(4, m)
                at = _wide(entries[4 + 32 * m :]).astype(np.int64)
                held.setdefault(s, []).append((unpack_sorted(keys), sets[:, at]))
        while held:
            _, parts = held.popitem()
            key = np.concatenate([p[0] for p in parts])
            entry = np.concatenate([p[1] for p in parts], axis=1)
            order = np.lexsort((entry[0], entry[2], key))
            key, entry = key[order], entry[:, order]
            new = np.concatenate(([True], (key[1:] != key[:-1]) | (entry[0, 1:] != entry[0, :-1]))) if len(key) else np.zeros(0, bool)
            key, entry = key[new], entry[:, new]
            first = np.concatenate(([True], key[1:] != key[:-1])) if len(key) else new
            group = np.cumsum(first) - 1
            pivot = entry[:, first][:, group]
            many = np.bincount(group)[group] > 1 if len(key) else first
            _, size, _, own = entry
            fits = (np.minimum(size - own, pivot[1] - pivot[3]) * (100 + percent) >= percent * (size + pivot[1])) & (entry[0] != pivot[0])
            cols = [key.view(np.int64), entry[0], size, own, np.where(fits, pivot[0], entry[0])]
            yield pa.RecordBatch.from_arrays([pa.array(c[many], pa.int64()) for c in cols], ["token", "fp1", "n", "own", "pivot"])

    return packed.repartition(shards, "shard").mapInArrow(run, "token long, fp1 long, n long, own long, pivot long")


def node_sets(docs: DataFrame, nodes: DataFrame, n: int) -> DataFrame:
    """(node, set) for the documents of ``nodes`` (rep)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            ids = batch.column(0).to_pylist()
            for a, b, texts in byte_slices(batch.column(1), 1_000_000):
                grams, sizes = shingle_sets(texts, n, hashes)
                ends = np.cumsum(sizes)
                raw = [grams[e - m : e].tobytes() for e, m in zip(ends, sizes, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(ids[a:b], pa.int64()), pa.array(raw, pa.binary())], ["node", "set"])

    wanted = nodes.select(F.col("rep").alias("_rep")).distinct()
    own = docs.select("doc_id", "text").join(wanted, F.col("doc_id") == F.col("_rep")).select("doc_id", "text")
    return own.mapInArrow(run, "node long, set binary")


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets are within the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                u, v = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                if len(u) > len(v):
                    u, v = v, u
                common = int((v[np.minimum(np.searchsorted(v, u), len(v) - 1)] == u).sum()) if len(u) else 0
                keep.append((100 + percent) * common >= percent * (len(u) + len(v)))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], ["a", "b"])

    first = sets.select(F.col("node").alias("a"), F.col("set").alias("set_a"))
    second = sets.select(F.col("node").alias("b"), F.col("set").alias("set_b"))
    return pairs.join(first, "a").join(second, "b").select("a", "b", "set_a", "set_b").mapInArrow(run, "a long, b long")


def _both_ways(links: DataFrame) -> DataFrame:
    return links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def quick_labels(links: DataFrame) -> DataFrame:
    """(node, label): equal labels are in one component; not all of a component need have one label."""
    least = cut(_both_ways(links).groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("label")))
    up = least.select(F.col("node").alias("label"), F.col("label").alias("upper"))
    return cut(least.join(up, "label", "left").select("node", F.coalesce("upper", "label").alias("label")))


def components(links: DataFrame, rounds: int = 200) -> DataFrame:
    """(node, component) of all nodes with links, component being the least node: alternating star contraction.

    Rounds grow with the logarithm of the longest chain; more than ``rounds`` raise, for components would be unfinished.
    """
    edges = cut(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    last = None
    for _ in range(rounds):
        sym = _both_ways(edges)
        least = cut(sym.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")))
        large = sym.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        large = cut(large.where("a <> b"))
        least = cut(large.groupBy("a").agg(F.min("b").alias("m")))
        small = large.join(least, "a").select("a", "b", "m")
        small = small.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(small.select("a", F.col("m").alias("b")))
        edges = cut(small.where("a <> b").distinct())
        # Done when nothing changes: every node then has one edge, to the least of its component.
        now = edges.agg(F.count("*"), F.sum("b"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == last:
            break
        last = now
    else:
        raise RuntimeError(f"components are unfinished after {rounds} rounds")
    leaves = edges.groupBy("a").agg(F.min("b").alias("component")).select(F.col("a").alias("node"), "component")
    return leaves.unionByName(leaves.select(F.col("component").alias("node"), "component").distinct())


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()


def jaccard_components(docs: DataFrame, n: int = 5, percent: int = 80, most_docs: int = 32, part_size: int = 20_000) -> DataFrame:
    """doc_id, n_shingles, component_id and links_checked (classes that were compared with the row's and are linked) per row of docs.

    Two documents link when 100 * intersection >= percent * union of their sets of n-word shingles. Texts
    with fewer words are one shingle; null and empty texts have none and link with nothing. A null doc_id
    links nothing and has no component. Rows of one doc_id are judged one by one; equal sets are one class.
    An empty table gives an empty one. ``most_docs``: shingles of more documents are frequent; ``part_size``: longer
    lists of frequent shingles are dealt to parts; results depend on neither.
    """
    spark = docs.sparkSession
    n_bytes = text_bytes(docs)
    shards, bits = max(2, -(-n_bytes // 16_000_000)), _key_bits(n_bytes)
    files = SharedFiles(shared_dir(spark))
    histogram = document_counts(docs, n, most_docs, shards, bits, files)
    boundary = light_boundary(histogram, percent)
    told = cut(signatures(docs, n, percent, boundary, shards, bits, files))
    members = told.where("kind = 0").select("doc_id", "n", "fp1", "fp2", "rare", "hot", "parity", "subsets")
    usable = members.where("n > 0 AND doc_id IS NOT NULL")
    reps = usable.groupBy("fp1", "fp2", "n").agg(F.min("doc_id").alias("rep"), F.first("rare").alias("rare"), F.first("hot").alias("hot"), F.first("parity").alias("parity"), F.first("subsets").alias("subsets"))
    reps = cut(reps.where("rep IS NOT NULL"))
    names = cut(reps.select("fp1", "rep"))

    # Light sets: equal subsets are links to the least member of the smaller size, and none where all are of the larger size.
    light = reps.where("subsets IS NOT NULL").select(F.explode("subsets").alias("key"), "rep")
    light = cut(light.select(F.shiftright("key", 1).alias("key"), (F.col("key").bitwiseAND(1) == 1).alias("smaller"), "rep"))
    least = light.groupBy("key").agg(F.min(F.when(F.col("smaller"), F.col("rep"))).alias("first"), F.min("rep").alias("lo"), F.max("rep").alias("hi"))
    least = cut(least.where("first IS NOT NULL AND lo < hi").select("key", "first"))
    light_links = light.join(least, "key").select(F.col("first").alias("a"), F.col("rep").alias("b")).where("a <> b").distinct()
    light_links = cut(light_links)

    # Heavy sets: members of short lists, and of lists of frequent shingles.
    short = cut(short_lists(told.where("kind = 1").select("shard", "keys", "entries"), shards, percent))
    pivots = names.select(F.col("fp1").alias("pivot"), F.col("rep").alias("pivot_rep"))
    short = cut(short.join(names, "fp1").join(pivots, "pivot").select("token", "rep", "n", "own", "pivot_rep"))
    hot = cut(reps.where("hot IS NOT NULL").select(F.explode("hot").alias("token"), "rep", F.col("n").cast("long").alias("n"), F.col("rare").cast("long").alias("rare")))
    sets = cut(node_sets(docs, short.select("rep").unionByName(hot.select("rep")), n), free=True)

    def central(rows: DataFrame) -> DataFrame:
        top = rows.groupBy("token").agg(F.min(F.struct("rare", "rep", "n")).alias("t"))
        return cut(top.select("token", F.col("t.rep").alias("rep2"), F.col("t.n").alias("n2"), F.col("t.rare").alias("rare2")))

    # Frequent shingles in common are all that such a pair shares, or the short lists have met it.
    reach = F.least(F.col("n") - F.col("rare"), F.col("n2") - F.col("rare2")) * (100 + percent) >= (F.col("n") + F.col("n2")) * percent
    able = hot.where((F.col("n") - F.col("rare")) * 100 >= F.col("n") * percent)
    to_centre = able.join(central(able), "token").where(reach).select(F.col("rep2").alias("a"), F.col("rep").alias("b"))
    star = cut(_ordered(short.select(F.col("pivot_rep").alias("a"), F.col("rep").alias("b")).unionByName(to_centre)))
    links = cut(verified(star, sets, percent).unionByName(light_links))
    tested = star

    for again in (True, False):
        labels = quick_labels(links).select(F.col("node").alias("rep"), "label")

        def labelled(rows: DataFrame, labels: DataFrame = labels) -> DataFrame:
            return cut(rows.join(labels, "rep", "left").select(*rows.columns, F.coalesce("label", "rep").alias("label")))

        warm = labelled(able)
        mixed = warm.groupBy("token").agg(F.min(F.struct("rare", "rep", "label")).alias("t"), F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("many"))
        # The members of a long list are dealt to parts, each of which meets the few that are apart.
        mixed = cut(mixed.where("lo < hi").select("token", F.col("t.label").alias("main"), F.ceil(F.col("many") / part_size).cast("int").alias("parts")))
        apart = cut(warm.join(mixed, "token").where("label <> main").select("token", "rep", "n", "rare", "label", "parts"))
        if again:
            other = central(apart).join(labels.withColumnRenamed("rep", "rep2").withColumnRenamed("label", "label2"), "rep2", "left")
            other = cut(other.select("token", "rep2", "n2", "rare2", F.coalesce("label2", "rep2").alias("label2")))
            more = warm.join(other, "token").where(reach & (F.col("label") != F.col("label2"))).select(F.col("rep").alias("a"), F.col("rep2").alias("b"))
        else:
            parities = cut(reps.where("parity IS NOT NULL").select("rep", "parity"))
            other = apart.join(parities, "rep").select("token", F.col("rep").alias("rep2"), F.col("n").alias("n2"), F.col("rare").alias("rare2"), F.col("label").alias("label2"), F.col("parity").alias("parity2"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
            differ = reduce(add, (F.bit_count(F.get("parity", k).bitwiseXOR(F.get("parity2", k))) for k in map(F.lit, range(PARITY_LONGS))))
            once = (F.col("label") == F.col("main")) | (F.col("rep") < F.col("rep2"))  # two members apart meet twice
            alike = differ * (100 + percent) <= (F.col("n") + F.col("n2")) * (100 - percent)
            warm = warm.join(mixed, "token").join(parities, "rep").withColumn("part", F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int"))
            more = warm.join(other, ["token", "part"]).where((F.col("label") != F.col("label2")) & once & reach & alike).select(F.col("rep").alias("a"), F.col("rep2").alias("b"))
            cool = labelled(short.select("token", "rep", "n", "own"))
            split = cut(cool.groupBy("token").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").select("token"))
            cool = cut(cool.join(split, "token"))
            right = cool.select("token", F.col("rep").alias("rep2"), F.col("n").alias("n2"), F.col("own").alias("own2"), F.col("label").alias("label2"))
            shared = F.least(F.col("n") - F.col("own"), F.col("n2") - F.col("own2")) * (100 + percent) >= (F.col("n") + F.col("n2")) * percent
            cross = cool.join(right, "token").where((F.col("rep") < F.col("rep2")) & (F.col("label") != F.col("label2")) & shared)
            more = more.unionByName(cross.select(F.col("rep").alias("a"), F.col("rep2").alias("b")))
        fresh = cut(_ordered(more).join(tested, ["a", "b"], "left_anti"))
        links = cut(links.unionByName(verified(fresh, sets, percent)))
        tested = tested.unionByName(fresh)

    final = cut(components(links))
    degree = _both_ways(links.distinct()).groupBy(F.col("a").alias("node")).agg(F.count_distinct("b").alias("links_checked"))
    classes = reps.select("fp1", "fp2", "n", "rep").join(final, F.col("rep") == F.col("node"), "left").drop("node").join(degree, F.col("rep") == F.col("node"), "left")
    classes = cut(classes.select("fp1", "fp2", F.col("n").alias("n2"), F.coalesce("component", "rep").alias("component_id"), F.coalesce("links_checked", F.lit(0)).alias("links_checked")))
    out = members.select("doc_id", "n", "fp1", "fp2").join(classes, ["fp1", "fp2"], "left")
    linked = F.col("doc_id").isNotNull() & (F.col("n") > 0)
    return out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(linked, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"), F.when(linked, F.col("links_checked")).otherwise(F.lit(0)).alias("links_checked"))
