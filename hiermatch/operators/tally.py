"""How many pairs of trees are at each distance, for forests whose trees are rows (rows.py) and whose elements have one leaf at most.

The bags of two such trees share grams of structure, which classes of trees tell, and five grams for each leaf label that both
have below elements of one name: the label itself, and four bases. So pairs are counted by classes and by common labels, and
none is listed but those that share two labels of repeated elements:

- labels of names that are in no tree twice are fields. Pairs that agree on a set of fields are products of counts, and
  inclusion and exclusion tell how many agree on just so many.
- Other labels are tokens, a second occurrence another one than the first. Pairs of a token are counted alike among the trees that
  hold it, as if they shared no other; pairs that do are listed, and set right.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import store
from . import flat

SHARE = 5  # grams of a label that two trees have
ROWS = 250_000  # at once
PASS = 40_000_000  # pairs of tokens that are dealt at once


def _trees(xs: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, pa.Array, np.ndarray]:
    """(tree, state, label code) of each element, the names, and the class of each tree; only labels of the state one have codes."""
    lengths, _, names, leaves, words = flat._elements(xs)
    tree = np.repeat(np.arange(len(lengths)), lengths)
    state = np.minimum(leaves, 2)
    own = np.repeat(np.arange(len(leaves)), leaves)
    state[own[words.is_null().to_numpy(zero_copy_only=False)]] = 2
    name = flat._labels(names)[0]
    code = np.zeros(len(leaves), np.uint64)
    code[own] = flat._mix(name[own], flat._labels(words.fill_null(flat.NULL))[0])
    kind = flat._mix(name, state.astype(np.uint64))
    cls = np.zeros(len(lengths), np.uint64)  # a sum: elements in any order
    with np.errstate(over="ignore"):
        np.add.at(cls, tree, flat._mix(kind, kind))
    return tree, state, code, names, cls.view(np.int64)


def _classes(both: DataFrame, column: str) -> dict[int, tuple[int, tuple[tuple[str, int, int], ...]]]:
    """Of each class how many trees it has, and how many elements of each (name, state)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, list] = {}
        for batch in batches:
            tree, state, _, names, cls = _trees(batch[column])
            some, first, count = np.unique(cls, return_index=True, return_counts=True)
            for c, at, n in zip(some.tolist(), first.tolist(), count.tolist()):
                if c not in seen:
                    own = slice(*np.searchsorted(tree, [at, at + 1]))
                    held = sorted(zip(names[own].to_pylist(), state[own].tolist()))
                    seen[c] = [0, [f"{held.count(h)} {h[1]} {h[0]}" for h in dict.fromkeys(held)]]
                seen[c][0] += n
        yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int64()), pa.array([v[0] for v in seen.values()], pa.int64()), pa.array([v[1] for v in seen.values()], pa.list_(pa.string()))], ["cls", "trees", "held"])

    got = both.select(column).mapInArrow(run, "cls long, trees long, held array<string>").groupBy("cls").agg(F.sum("trees").alias("trees"), F.first("held").alias("held")).collect()
    parsed = lambda x: (lambda c, s, n: (n, int(s), int(c)))(*x.split(" ", 2))
    return {r["cls"]: (r["trees"], tuple(map(parsed, r["held"]))) for r in got}


def _structure(root: str, held: tuple[tuple[str, int, int], ...]) -> tuple[int, dict]:
    """The size of a class's bags, and the grams of structure in them."""
    names = [n for n, _, c in held for _ in range(c)]
    _, grams = flat.grams(root, np.array([len(names)]), pa.array(names, pa.string()), np.zeros(len(names), np.int64), pa.array([], pa.string()))
    out: dict = {}
    for g in grams[: 2 * max(len(names), 3) if names else 1].tolist():  # the root's
        out[g] = out.get(g, 0) + 1
    for n, state, c in held:  # two blank bases beside a leaf, one without
        out[n] = out.get(n, 0) + (2 if state else 1) * c
    return sum(out.values()) + SHARE * sum(c for _, state, c in held if state), out


def _labels(batch: pa.RecordBatch, column: str, index: dict, fields: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(place of the class of each tree, its fields' codes or 0, tree and code of each token)."""
    tree, state, code, names, cls = _trees(batch[column])
    known = np.array(sorted(index))
    place = np.array([index[c] for c in known.tolist()])[np.searchsorted(known, cls)]
    held = np.zeros((len(cls), len(fields)), np.uint64)
    free = state == 1
    coded = names.dictionary_encode()
    which = coded.indices.to_numpy()
    for k, name in enumerate(fields):
        mine = free & (which == coded.dictionary.index(name).as_py())
        held[tree[mine], k] = code[mine]
        free &= ~mine
    tree, code = tree[free], code[free]
    order = np.lexsort((code, tree))
    tree, code = tree[order], code[order]
    new = np.concatenate([[True], (tree[1:] != tree[:-1]) | (code[1:] != code[:-1])]) if len(tree) else np.zeros(0, bool)
    at = np.arange(len(tree))
    return place, held, tree, flat._mix(code, (at - np.maximum.accumulate(np.where(new, at, 0))).astype(np.uint64))


def _met(key: np.ndarray, cls: np.ndarray, right: np.ndarray, w: np.ndarray, rights: int) -> tuple[np.ndarray, np.ndarray]:
    """(left class * rights + right class, pairs) of the rows of one key, classes first summed."""
    order = np.lexsort((cls, right, key))
    key, cls, right, w = key[order], cls[order], right[order], w[order]
    starts = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (cls[1:] != cls[:-1]) | (right[1:] != right[:-1])]))
    key, cls, right, w = key[starts], cls[starts], right[starts], np.add.reduceat(w, starts)
    lk, lc, lw, rk, rc, rw = (x[s] for s in (~right, right) for x in (key, cls, w))
    lo, hi = np.searchsorted(rk, lk), np.searchsorted(rk, lk, "right")
    out = np.zeros(0, np.int64), np.zeros(0, np.int64)
    upto = np.cumsum(hi - lo)
    cuts = np.unique([0, *np.searchsorted(upto, np.arange(ROWS, int(upto[-1]) if len(upto) else 0, ROWS)), len(lk)])
    for s, e in zip(cuts[:-1], cuts[1:]):
        i, j = flat_expanded(lo[s:e], hi[s:e])
        at, inverse = np.unique(np.concatenate([out[0], lc[s:e][i] * rights + rc[j]]), return_inverse=True)
        total = np.zeros(len(at), np.int64)
        np.add.at(total, inverse, np.concatenate([out[1], lw[s:e][i] * rw[j]]))
        out = at, total
    return out


def flat_expanded(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    times = hi - lo
    own = np.repeat(np.arange(len(lo)), times)
    return own, np.arange(len(own)) - np.repeat(np.cumsum(times) - times - lo, times)


def _by_label(batches: Iterator[pa.RecordBatch], places: tuple[dict, dict], fields: list[str]) -> Iterator[pa.RecordBatch]:
    """(t, kind, cls, w, f0, ..) of every label of either side: its later fields, or all of them if it is a token; alike rows are one.
    kind: 2 for tokens, and 1 for the right side."""
    names = ["t", "kind", "cls", "w", *(f"f{k}" for k in range(len(fields)))]
    for batch in batches:
        parts = []
        for side, column in enumerate("xy"):
            place, held, tree, token = _labels(batch, column, places[side], fields)
            parts.append((token, np.full(len(token), 2 + side), place[tree], held[tree]))
            for k in range(len(fields)):
                some = np.flatnonzero(held[:, k])
                parts.append((held[some, k], np.full(len(some), side), place[some], np.where(np.arange(len(fields)) > k, held[some], np.uint64(0))))
        t, kind, cls, f = (np.concatenate(x) for x in zip(*parts))
        same = flat._mix(t, (cls * 4 + kind).astype(np.uint64))
        for k in range(len(fields)):
            same = flat._mix(same, f[:, k])
        _, first, w = np.unique(same, return_index=True, return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(x[first]) for x in (t.view(np.int64), kind.astype(np.int32), cls.astype(np.int32))] + [pa.array(w.astype(np.int32))] + [pa.array(f[first, k].view(np.int64)) for k in range(len(fields))], names)


def _whole(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Rows in order of a key as tables of about ROWS rows, a key never in two."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= ROWS:
            table = pa.Table.from_batches(held)
            keys = table[key].to_numpy()
            cut = int(np.flatnonzero(np.append(True, keys != keys[-1]))[-1])  # the last key may go on
            if cut:
                yield table.slice(0, cut)
                held, rows = table.slice(cut).to_batches(), len(keys) - cut
    if rows:
        yield pa.Table.from_batches(held)


def _moments(batches: Iterator[pa.RecordBatch], fields: int, rights: int) -> Iterator[pa.RecordBatch]:
    """(token, s, at, pairs): of pairs with a label, by classes, how often they agree on s further fields."""
    for table in _whole(batches, "t"):
        t, kind, cls, w = (table[c].to_numpy() for c in ("t", "kind", "cls", "w"))
        f = [table[f"f{k}"].to_numpy() for k in range(fields)]
        for s in range(fields + 1):
            for some in combinations(range(fields), s):
                for token in (False, True):
                    good = (kind >= 2) == token
                    for k in some:
                        good &= f[k] != 0
                    rows = np.flatnonzero(good)
                    if len(rows):
                        key = t[rows].view(np.uint64)
                        for k in some:
                            key = flat._mix(key, f[k][rows].view(np.uint64) + np.uint64(k))
                        at, pairs = _met(key, cls[rows].astype(np.int64), kind[rows] % 2 == 1, w[rows].astype(np.int64), rights)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), token)), pa.array(np.full(len(at), s, np.int32)), pa.array(at), pa.array(pairs)], ["token", "s", "at", "pairs"])


def _two_tokens(batch: pa.RecordBatch, places: tuple[dict, dict], fields: list[str]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(side, tree, code) of every two tokens of a tree."""
    for side, column in enumerate("xy"):
        _, _, tree, token = _labels(batch, column, places[side], fields)
        order = np.lexsort((token, tree))
        tree, token = tree[order], token[order]
        ends = np.searchsorted(tree, tree, "right")
        i, j = flat_expanded(np.arange(len(tree)) + 1, ends)
        yield side, tree[i], flat._mix(token[i], token[j])


def _sharing_two(both: DataFrame, places: tuple[dict, dict], fields: list[str]) -> DataFrame:
    """(ltid, rtid, c): pairs of different ids that share two tokens or more, and how many twos; dealt in passes, each stored."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = sum(len(code) for batch in batches for _, _, code in _two_tokens(batch, places, fields))
        yield pa.RecordBatch.from_arrays([pa.array([n])], ["n"])

    passes = 1 + both.mapInArrow(count, "n long").agg(F.sum("n")).first()[0] // PASS

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole(batches, "h"):
            h, tid, side = (table[c].to_numpy() for c in ("h", "tid", "side"))
            l, r = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
            lo, hi = np.searchsorted(h[r], h[l]), np.searchsorted(h[r], h[l], "right")
            upto = np.cumsum(hi - lo)
            cuts = np.unique([0, *np.searchsorted(upto, np.arange(ROWS, int(upto[-1]) if len(upto) else 0, ROWS)), len(l)])
            for s, e in zip(cuts[:-1], cuts[1:]):
                i, j = flat_expanded(lo[s:e], hi[s:e])
                x, y = tid[l[s:e][i]], tid[r[j]]
                yield pa.RecordBatch.from_arrays([pa.array(x[x != y]), pa.array(y[x != y])], ["ltid", "rtid"])

    out = None
    for turn in range(passes):

        def deal(batches: Iterator[pa.RecordBatch], turn: int = turn) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                tid = batch["tid"].to_numpy()
                for side, tree, code in _two_tokens(batch, places, fields):
                    mine = code % np.uint64(passes) == turn
                    yield pa.RecordBatch.from_arrays([pa.array(code[mine].view(np.int64)), pa.array(tid[tree[mine]]), pa.array(np.full(int(mine.sum()), side, np.int8))], ["h", "tid", "side"])

        dealt = both.mapInArrow(deal, "h long, tid long, side byte")
        met = store(dealt.repartition("h").sortWithinPartitions("h").mapInArrow(meet, "ltid long, rtid long"))
        out = met if out is None else out.unionByName(met)
        del dealt
        both.sparkSession._jvm.System.gc()  # the shuffle of a pass is dropped before the next one
    return out.groupBy("ltid", "rtid").agg(F.count("*").alias("c"))


def _corrections(both: DataFrame, places: tuple[dict, dict], fields: list[str]) -> list:
    """Rows (l, r, p, f, pairs): pairs of classes l and r that share p tokens, two or more, and f fields."""
    columns = "tid long, cls int" + "".join(f", f{k} long" for k in range(len(fields)))

    def trees(side: int) -> Callable:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                place, held, _, _ = _labels(batch, "xy"[side], places[side], fields)
                yield pa.RecordBatch.from_arrays([batch["tid"], pa.array(place.astype(np.int32)), *(pa.array(held[:, k].view(np.int64)) for k in range(len(fields)))], ["tid", "cls", *(f"f{k}" for k in range(len(fields)))])

        return run

    pairs = store(_sharing_two(both, places, fields))
    l, r = (both.mapInArrow(trees(k), columns).select(*(F.col(c).alias(f"{p}{c}") for c in ("tid", "cls", *(f"f{k}" for k in range(len(fields)))))) for k, p in enumerate("lr"))
    agree = sum((((F.col(f"lf{k}") != 0) & (F.col(f"lf{k}") == F.col(f"rf{k}"))).cast("int") for k in range(len(fields))), F.lit(0))
    rows = pairs.join(l, "ltid").join(r, "rtid").groupBy(F.col("lcls").alias("l"), F.col("rcls").alias("r"), "c", agree.alias("f")).agg(F.count("*").alias("pairs")).collect()
    out = [(x["l"], x["r"], (1 + round((1 + 8 * x["c"]) ** 0.5)) // 2, x["f"], x["pairs"]) for x in rows]

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            (x, xf, xt, xc), (y, yf, yt, yc) = (_labels(batch, c, places[k], fields) for k, c in enumerate("xy"))
            key = np.isin(flat._mix(xc, xt.astype(np.uint64)), flat._mix(yc, yt.astype(np.uint64)))
            p, f = np.bincount(xt[key], minlength=len(x)), ((xf != 0) & (xf == yf)).sum(axis=1)
            some, count = np.unique(np.stack([x, y, p, f])[:, p > 1], axis=1, return_counts=True)
            yield pa.RecordBatch.from_arrays([*(pa.array(some[k].astype(np.int64)) for k in range(4)), pa.array(count)], ["l", "r", "p", "f", "pairs"])

    rows = both.mapInArrow(own, "l long, r long, p long, f long, pairs long").groupBy("l", "r", "p", "f").agg(F.sum("pairs").alias("pairs"))
    return out + [tuple(x) for x in rows.collect()]


def histogram(root: str, both: DataFrame) -> dict[int, int] | None:
    """Pairs of a left and a right tree (tid, x, y) at each distance; None if an element has several leaves, or one without a label."""
    sides = [_classes(both, c) for c in "xy"]
    held = [h for side in sides for _, h in side.values()]
    if any(state == 2 for h in held for _, state, _ in h):
        return None
    most: dict[str, int] = {}
    for h in held:
        for name in {n for n, _, _ in h}:
            most[name] = max(most.get(name, 0), sum(c for n, _, c in h if n == name))
    fields = sorted(n for n, c in most.items() if c == 1)
    places = tuple({c: k for k, c in enumerate(sorted(side))} for side in sides)
    lefts, rights = map(len, places)
    counts = [np.array([side[c][0] for c in sorted(side)], object) for side in sides]
    # By fields that agree, of all pairs and of pairs with a token.
    sums = np.zeros((2, len(fields) + 2, lefts * rights), object)
    sums[0, 0] = np.multiply.outer(*counts).ravel()
    dealt = both.mapInArrow(lambda batches: _by_label(batches, places, fields), "t long, kind int, cls int, w int" + "".join(f", f{k} long" for k in range(len(fields))))
    got = dealt.repartition("t").sortWithinPartitions("t").mapInArrow(lambda batches: _moments(batches, len(fields), rights), "token boolean, s int, at long, pairs long")
    for r in got.groupBy("token", "s", "at").agg(F.sum(F.col("pairs").cast("decimal(38,0)")).alias("pairs")).toLocalIterator():
        sums[int(r["token"]), r["s"] + (0 if r["token"] else 1), r["at"]] += int(r["pairs"])
    del dealt, got
    both.sparkSession._jvm.System.gc()  # the shuffle of labels is dropped before that of tokens
    listed = _corrections(both, places, fields)
    upto = len(fields)
    exact = [[sum((-1) ** (s - f) * comb(s, f) * sums[k, s] for s in range(f, upto + 1)) for f in range(upto + 1)] for k in (0, 1)]
    pairs = np.zeros((upto + 2 + max([x[2] for x in listed], default=0), lefts * rights), object)
    for f in range(upto + 1):
        pairs[f] += exact[0][f] - exact[1][f]
        pairs[f + 1] += exact[1][f]
    for l, r, p, f, n in listed:
        for c, times in ((f, p - 1), (f + 1, -p), (f + p, 1)):
            pairs[c, l * rights + r] += times * n
    made = [[_structure(root, side[c][1]) for c in sorted(side)] for side in sides]
    out: dict[int, int] = {}
    for at in range(lefts * rights):
        (n, x), (m, y) = made[0][at // rights], made[1][at % rights]
        some = np.flatnonzero(pairs[:, at])
        if len(some):
            base = n + m - 2 * sum(min(c, y[g]) for g, c in x.items() if g in y)
            for c in some.tolist():
                out[base - 2 * SHARE * c] = out.get(base - 2 * SHARE * c, 0) + int(pairs[c, at])
    return {d: c for d, c in out.items() if c}
