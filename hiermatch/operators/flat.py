"""Bags of trees of three levels from single rows: no node is a row, and none is shuffled.

A tree is a root over elements over leaves, as of lines over words. Grams are those of index.build_index() with the default
GramSpec, under other codes of 64 bits, which are the same in all tasks.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from . import labelled

LEAVES = 100_000  # at once


def _code(text: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(text, digest_size=8).digest(), "little")


BLANK, STEM = (np.uint64(_code(x)) for x in (b"\xff blank", b"\xff stem"))


def _mix(h: np.ndarray | np.uint64, x: np.ndarray | np.uint64) -> np.ndarray:
    """Codes of pairs."""
    with np.errstate(over="ignore"):
        z = h * np.uint64(0x9E3779B97F4A7C15) + x
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


def _labels(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(code, rank in the order of bytes) of each label."""
    coded = texts.dictionary_encode()
    own = coded.indices.to_numpy(zero_copy_only=False)
    code = np.array([_code(x.encode()) for x in coded.dictionary.to_pylist()], np.uint64)
    rank = np.empty(len(code), np.int64)
    rank[pc.array_sort_indices(coded.dictionary).to_numpy()] = np.arange(len(code))
    return code[own], rank[own]


def _leaf(stem: np.ndarray) -> np.ndarray:
    return _mix(_mix(_mix(stem, BLANK), BLANK), np.uint64(0))


def _windows(sizes: np.ndarray, stem: np.ndarray, code: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(set, gram) of sibling sets that lie one after the other: pairs within circular windows of three sorted siblings."""
    own = np.repeat(np.arange(len(sizes)), sizes)
    code = code[np.lexsort((rank, own))]
    slots = np.where(sizes > 0, np.maximum(sizes, 3), 0)
    at = np.repeat(np.arange(len(sizes)), slots)
    slot = np.arange(len(at)) - np.repeat(np.cumsum(slots) - slots, slots)
    first, f, m = (np.cumsum(sizes) - sizes)[at], sizes[at], slots[at]

    def pick(k: np.ndarray) -> np.ndarray:
        return np.where(k < f, code[np.minimum(first + k, len(code) - 1)], BLANK) if len(code) else np.zeros(0, np.uint64)

    here, bare = pick(slot), np.flatnonzero(sizes == 0)
    made = [_mix(_mix(_mix(stem[at], here), pick((slot + d) % m)), np.uint64(0)) for d in (1, 2)]
    return np.concatenate([at, at, bare]), np.concatenate([*made, _leaf(stem[bare])])


def bags(root: str, elements: np.ndarray, names: pa.Array, leaves: np.ndarray, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(tree, gram, cnt) by tree and gram, from the number of each tree's elements, their labels, the number of each
    element's leaves, and their labels."""
    return counted(*grams(root, elements, names, leaves, words))


def grams(root: str, elements: np.ndarray, names: pa.Array, leaves: np.ndarray, words: pa.Array, absent: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(tree, gram) of each gram and occurrence. ``absent``: leaves without a label, which are nodes but no siblings."""
    top = np.uint64(_code(root.encode()))
    tree = np.repeat(np.arange(len(elements)), elements)
    element = np.repeat(np.arange(len(leaves)), leaves)
    (name, name_rank), (word, word_rank) = _labels(names), _labels(words)
    roots, a = _windows(elements, np.full(len(elements), _mix(_mix(STEM, BLANK), top)), name, name_rank)
    told = ~np.isin(np.arange(len(words)), absent) if absent is not None and len(absent) else None
    below = (leaves, word, word_rank) if told is None else (np.bincount(element[told], minlength=len(leaves)), word[told], word_rank[told])
    held, b = _windows(below[0], _mix(_mix(STEM, top), name), *below[1:])
    c = _leaf(_mix(_mix(STEM, name[element]), word))
    return np.concatenate([roots, tree[held], tree[element]]), np.concatenate([a, b, c])


def counted(of: np.ndarray, gram: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    order = np.lexsort((gram, of))
    of, gram = of[order], gram[order]
    new = np.flatnonzero(np.concatenate([[True], (of[1:] != of[:-1]) | (gram[1:] != gram[:-1])])) if len(of) else np.zeros(0, np.int64)
    return of[new], gram[new].view(np.int64), np.diff(np.append(new, len(of)))


def _lists(xs: pa.Array) -> tuple[np.ndarray, pa.Array]:
    return pc.fill_null(xs.value_lengths(), 0).to_numpy(zero_copy_only=False).astype(np.int64), xs.flatten()


def pieces(batch: pa.RecordBatch, weight: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Slices of a batch with about LEAVES leaves each."""
    ends = np.flatnonzero(np.diff(np.cumsum(weight) // LEAVES)) + 1
    for s, e in zip([0, *ends], [*ends, len(weight)], strict=True):
        yield batch.slice(s, e - s)


def bags_of_lists(rows: DataFrame, root: str) -> DataFrame:
    """(tid, n, grams, cnts) of rows (tid, elements array<struct<name, words>>), as blocks takes them."""

    return rows.select("tid", "elements").mapInArrow(lambda batches: (b for whole in batches for b in bags_of_batch(whole, root)), "tid long, n long, grams array<long>, cnts array<int>")


def bags_of_batch(whole: pa.RecordBatch, root: str) -> Iterator[pa.RecordBatch]:
    lengths, some = _lists(whole["elements"])
    weight = np.add.reduceat(np.append(_lists(some.field("words"))[0], 0), np.minimum(np.cumsum(lengths) - lengths, len(some))) * (lengths > 0)
    for batch in pieces(whole, weight + lengths) if len(weight) else ():
        elements, inner = _lists(batch["elements"])
        leaves, words = _lists(inner.field("words"))
        yield told(batch["tid"], *bags(root, elements, inner.field("name"), leaves, words))


def labels_of_texts(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words, their hashes, size of the bag) of each text of lines over words, as labelled takes them."""
    lengths, lines = _lists(pc.split_pattern(batch["text"], "\n"))
    words = pc.add(pc.count_substring(lines, " "), 1).to_numpy().astype(np.int64)
    first = np.cumsum(lengths) - lengths
    grams = 2 * np.maximum(words, 3) + words  # two a slot of windows, and one a word
    n = np.add.reduceat(grams, first) + 2 * np.maximum(lengths, 3) if len(first) else grams
    return np.add.reduceat(words, first) if len(first) else words, labelled.hashes(pc.split_pattern(lines, " ").flatten()), n


def bags_of_texts(batch: pa.RecordBatch, root: str, name: str) -> Iterator[pa.RecordBatch]:
    """Bags of trees of lines over words from rows (tid, text)."""
    weight = pc.add(pc.count_substring(batch["text"], " "), pc.count_substring(batch["text"], "\n")).to_numpy() + 2
    for part in pieces(batch, weight.astype(np.int64)) if batch.num_rows else ():
        lengths, lines = _lists(pc.split_pattern(part["text"], "\n"))
        leaves, words = _lists(pc.split_pattern(lines, " "))
        yield told(part["tid"], *bags(root, lengths, pa.array([name] * len(lines), pa.string()), leaves, words))


Levels = list[tuple[np.ndarray, pa.Array]]


def _placed(trees: int, levels: Levels) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(order of a level's nodes by parent, their parents' places, how many children each parent has), level by level."""
    place, many = np.arange(trees), trees
    for parents, _ in levels:
        at = place[parents]
        order = np.argsort(at, kind="stable")
        yield order, at[order], np.bincount(at, minlength=many)
        place, many = np.empty(len(order), np.int64), len(order)
        place[order] = np.arange(many)


def sizes_of_levels(trees: int, levels: Levels) -> np.ndarray:
    """The sizes of the bags that bags_of_levels() makes."""
    tree, n = np.arange(trees), np.zeros(trees, np.int64)
    for _, parent, sizes in _placed(trees, levels):
        n += np.bincount(tree, np.where(sizes > 0, 2 * np.maximum(sizes, 3), 1), trees).astype(np.int64)
        tree = tree[parent]
    return n + np.bincount(tree, minlength=trees)


def bags_of_levels(root: str, trees: int, levels: Levels) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(tree, gram, cnt) by tree and gram, from each level's nodes below the roots: (their parents in the level above, labels)."""
    top = np.uint64(_code(root.encode()))
    tree, code, stem, out = np.arange(trees), np.full(trees, top), np.full(trees, _mix(_mix(STEM, BLANK), top)), []
    for (_, labels), (order, parent, sizes) in zip(levels, _placed(trees, levels), strict=True):
        own, rank = (x[order] for x in _labels(labels))
        of, gram = _windows(sizes, stem, own, rank)
        out.append((tree[of], gram))
        tree, stem, code = tree[parent], _mix(_mix(STEM, code[parent]), own), own
    out.append((tree, _leaf(stem)))
    return counted(*(np.concatenate(x) for x in zip(*out, strict=True)))


def _customers(batch: pa.RecordBatch) -> tuple[Levels, np.ndarray, pa.Array]:
    """(levels, tree and label of each part) of sources.customer_rows()."""
    t = np.arange(batch.num_rows)
    held, values = _lists(batch["segment"])
    some = np.flatnonzero(batch["segment"].is_valid().to_numpy(zero_copy_only=False))
    many, orders = _lists(batch["orders"])
    order_tree = np.repeat(t, many)
    priority, items = orders.field("priority"), orders.field("items")
    ranked = np.flatnonzero(priority.is_valid().to_numpy(zero_copy_only=False))
    has, priorities = _lists(priority)
    lines, inner = _lists(items)
    item_order = np.repeat(np.arange(len(orders)), lines)
    parts_of, parts = _lists(inner)
    name = lambda x, k: pa.array([x] * k, pa.string())
    values, priorities, parts = (pc.fill_null(x, "\xff null") for x in (values, priorities, parts))
    one = np.concatenate([some, order_tree]), pa.concat_arrays([name("segment", len(some)), name("order", len(orders))])
    first, second = len(some), held.sum()
    two = np.concatenate([np.repeat(np.arange(len(some)), held[some]), first + ranked, first + item_order]), pa.concat_arrays([values, name("priority", len(ranked)), name("item", len(inner))])
    three = np.concatenate([second + np.repeat(np.arange(len(ranked)), has[ranked]), second + len(ranked) + np.repeat(np.arange(len(inner)), parts_of)]), pa.concat_arrays([priorities, parts])
    return [one, two, three], order_tree[np.repeat(item_order, parts_of)], parts


def parts_of_customers(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(parts, their hashes, size of the bag) of each customer, as labelled takes them. A part is its item's one child, which
    gives five grams: itself, and two bases that begin and two that end with it."""
    levels, tree, parts = _customers(batch)
    return np.bincount(tree, minlength=batch.num_rows), labelled.hashes(parts), sizes_of_levels(batch.num_rows, levels)


def bags_of_customers(whole: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    for at in range(0, whole.num_rows, 1000):
        batch = whole.slice(at, 1000)
        yield told(batch["tid"], *bags_of_levels("customer", batch.num_rows, _customers(batch)[0]))


def told(tid: pa.Array, tree: np.ndarray, gram: np.ndarray, cnt: np.ndarray) -> pa.RecordBatch:
    ends = pa.array(np.searchsorted(tree, np.arange(len(tid) + 1)).astype(np.int32))
    n = np.bincount(tree, cnt, len(tid)).astype(np.int64)
    lists = [pa.ListArray.from_arrays(ends, pa.array(x, t)) for x, t in ((gram, pa.int64()), (cnt, pa.int32()))]
    return pa.RecordBatch.from_arrays([tid, pa.array(n), *lists], ["tid", "n", "grams", "cnts"])


NULL = "\xff null"
FEW = 1024  # trees whose grams meet at once


def _elements(xs: pa.Array) -> tuple[np.ndarray, pa.Array, pa.Array, np.ndarray, pa.Array]:
    """(how many elements each tree has, their keys, their names, how many leaves each has, their labels)."""
    lengths, inner = _lists(xs)
    leaves, words = _lists(inner.field("words"))
    return lengths, inner.field("k"), inner.field("name"), leaves, words


def _grams_of_elements(root: str, xs: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    lengths, _, names, leaves, words = _elements(xs)
    absent = np.flatnonzero(words.is_null().to_numpy(zero_copy_only=False))
    return grams(root, lengths, names, leaves, words.fill_null(NULL), absent)


def bags_met(batches: Iterator[pa.RecordBatch], root: str) -> Iterator[pa.RecordBatch]:
    """(tid, ln, rn, overlap) of rows (tid, x, y): sizes and overlap of the bags of both copies of a tree."""
    for whole in batches:
        for at in range(0, whole.num_rows, FEW):
            batch = whole.slice(at, FEW)
            (i, a), (j, b) = (_grams_of_elements(root, batch[c]) for c in ("x", "y"))
            # The tree in the first ten bits, 53 bits of the gram, the side in the last.
            key = np.concatenate([i.astype(np.uint64) << np.uint64(54) | a >> np.uint64(11) << np.uint64(1), j.astype(np.uint64) << np.uint64(54) | b >> np.uint64(11) << np.uint64(1) | np.uint64(1)])
            key.sort()
            gram, right = key >> np.uint64(1), (key & np.uint64(1)).astype(np.int64)
            starts = np.flatnonzero(np.concatenate([[True], gram[1:] != gram[:-1]])) if len(key) else np.zeros(0, np.int64)
            d = np.add.reduceat(right, starts) if len(key) else starts
            c = np.diff(np.append(starts, len(key))) - d
            n = batch.num_rows
            overlap = np.bincount((key[starts] >> np.uint64(54)).astype(np.int64), np.minimum(c, d), n).astype(np.int64)
            yield pa.RecordBatch.from_arrays([batch["tid"], pa.array(np.bincount(i, minlength=n)), pa.array(np.bincount(j, minlength=n)), pa.array(overlap)], ["tid", "ln", "rn", "overlap"])


def nodes_taken(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(tid, noise) of rows (tid, x, y): nodes of x that y lacks or has under another label. Leaves of an element are told by place."""
    for batch in batches:
        n, kept, nodes = batch.num_rows, [], []
        for c in ("x", "y"):
            lengths, k, _, leaves, words = _elements(batch[c])
            tree, k = np.repeat(np.arange(n), lengths), k.to_numpy().astype(np.int64)
            own = np.repeat(np.arange(len(leaves)), leaves)
            place = np.arange(len(words)) - np.repeat(np.cumsum(leaves) - leaves, leaves)
            kept.append((tree << 32 | k, tree[own] << 32 | k[own], place, words))
            nodes.append(1 + lengths + np.bincount(tree[own], minlength=n))
        (x, xw, xp, xs), (y, yw, yp, ys) = kept
        same = 1 + np.bincount(x[np.isin(x, y)] >> 32, minlength=n)
        theirs = pa.table({"at": yw, "p": yp, "w": ys})
        met = pa.table({"at": xw, "p": xp, "w": xs}).join(theirs, ["at", "p", "w"], join_type="inner")
        same += np.bincount(met["at"].to_numpy() >> 32, minlength=n)
        yield pa.RecordBatch.from_arrays([batch["tid"], pa.array(nodes[0] - same)], ["tid", "noise"])


def postorders(root: str, xs: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(number of nodes of each tree, label codes, first leaves) tree by tree in postorder, siblings by label and then by source order."""
    lengths, _, names, leaves, words = _elements(xs)
    tree = np.repeat(np.arange(len(lengths)), lengths)
    (name, name_rank), (word, word_rank) = _labels(names), _labels(words.fill_null(""))
    own = np.repeat(np.arange(len(leaves)), leaves)
    order = np.lexsort((name_rank, tree))
    size = 1 + np.bincount(tree, leaves + 1, len(lengths)).astype(np.int64)
    base = np.cumsum(size) - size
    ends = np.cumsum((leaves + 1)[order])
    start = np.empty(len(leaves), np.int64)  # of an element, counted over all trees without their roots
    start[order] = ends - (leaves + 1)[order] + tree[order]
    code, first = np.zeros(size.sum(), np.uint64), np.zeros(size.sum(), np.int64)
    code[base + size - 1] = np.uint64(_code(root.encode()))
    code[start + leaves], first[start + leaves] = name, start - base[tree]
    sorted_words = np.lexsort((word_rank, own))
    at = start[own] + np.arange(len(own)) - np.repeat(np.cumsum(leaves) - leaves, leaves)
    code[at], first[at] = word[sorted_words], at - base[tree[own]]
    return size, code.view(np.int64), first
