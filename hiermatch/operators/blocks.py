"""Distances of all pairs of two indexes, block of trees by block of trees: what is not in the result is never a row.

The bags of two blocks meet in one task. Grams that many pairs there share are summed once for each pair of classes of
trees that hold them alike, the others pair by pair; the split decides the work alone, counts are exact.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.dataset
import pyarrow.fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import store

BLOCK = 4096  # trees a side
NEAR_BLOCK = 16384  # the same where pairs are near: classes of trees are looked at, not trees
STRIPE = 1_000_000  # pairs looked at at once
GRAMS = 1_200_000  # rows of one side at once, of stored bags
CELLS = 50_000_000  # of a table of classes by common tokens


def _bags(idx: DataFrame) -> DataFrame:
    """(tid, n, grams, cnts): grams that are null meet nothing, and count for the size alone."""
    if "grams" in idx.columns:  # bags already
        return store(idx)
    bag = F.collect_list(F.when(F.col("gram").isNotNull(), F.struct("gram", F.col("cnt").cast("int").alias("cnt"))))
    return store(idx.groupBy("tid").agg(F.max("n").cast("long").alias("n"), bag.alias("bag")).select("tid", "n", F.col("bag.gram").alias("grams"), F.col("bag.cnt").alias("cnts")))


class _Side:
    """Trees of one block in order of their ids, their grams as rows (tree, code, cnt)."""

    def __init__(self, rows: pa.Table):
        rows = rows.sort_by("tid").combine_chunks()
        self.tid = rows["tid"].combine_chunks()
        self.n = rows["n"].to_numpy()
        grams = rows["grams"].combine_chunks()
        self.tree = np.repeat(np.arange(len(grams)), grams.value_lengths().to_numpy(zero_copy_only=False))
        self.gram, self.cnt = grams.flatten(), rows["cnts"].combine_chunks().flatten().to_numpy()

    def keep(self, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(tree, code, cnt) of some rows, by tree and code."""
        tree, code, cnt = self.tree[mask], self.code[mask], self.cnt[mask]
        order = np.lexsort((code, tree))
        return tree[order], code[order], cnt[order]

    def classes(self, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Each tree's class, and the rows (class, code, cnt) of each class: trees of one class have equal such rows."""
        tree, code, cnt = self.keep(mask)
        ends = np.searchsorted(tree, np.arange(len(self.n) + 1))
        both = np.stack([code, cnt], axis=1).astype(np.int64)
        known: dict[bytes, int] = {}
        own, first = np.empty(len(self.n), np.int64), []
        for k in range(len(self.n)):
            own[k] = known.setdefault(both[ends[k] : ends[k + 1]].tobytes(), len(known))
            if own[k] == len(first):
                first.append(k)
        sizes = [ends[k + 1] - ends[k] for k in first]
        at = np.concatenate([np.arange(ends[k], ends[k + 1]) for k in first]) if first else np.zeros(0, np.int64)
        return own, np.repeat(np.arange(len(first)), sizes), code[at], cnt[at]


def overlap_stripes(left: _Side, right: _Side) -> Iterator[tuple[int, np.ndarray]]:
    """(first left tree, overlaps of the next left trees with all right ones)."""
    codes = pa.concat_arrays([left.gram, right.gram]).dictionary_encode().indices.to_numpy().astype(np.int64)
    left.code, right.code = codes[: len(left.tree)], codes[len(left.tree) :]
    most = int(codes.max()) + 1 if len(codes) else 0
    met = np.bincount(left.code, minlength=most) * np.bincount(right.code, minlength=most)
    often = met > len(left.n) + len(right.n)
    lc, lclass, lcode, lcnt = left.classes(often[left.code])
    rc, rclass, rcode, rcnt = right.classes(often[right.code])
    base = np.zeros((int(lc.max()) + 1, int(rc.max()) + 1), np.int32)
    lorder, rorder = np.argsort(lcode, kind="stable"), np.argsort(rcode, kind="stable")
    lsorted, rsorted = lcode[lorder], rcode[rorder]
    for g in np.flatnonzero(often):
        i = lorder[np.searchsorted(lsorted, g) : np.searchsorted(lsorted, g, "right")]
        j = rorder[np.searchsorted(rsorted, g) : np.searchsorted(rsorted, g, "right")]
        base[np.ix_(lclass[i], rclass[j])] += np.minimum.outer(lcnt[i], rcnt[j]).astype(np.int32)
    few = (met > 0) & ~often
    ltree, lcode, lcnt = left.keep(few[left.code])
    rtree, rcode, rcnt = right.keep(few[right.code])
    order = np.argsort(rcode, kind="stable")
    rtree, rcode, rcnt = rtree[order], rcode[order], rcnt[order]
    step = max(1, STRIPE // len(right.n))
    for at in range(0, len(left.n), step):
        out = np.take(base[lc[at : at + step]], rc, axis=1)
        part = slice(*np.searchsorted(ltree, [at, at + step]))
        lo, hi = np.searchsorted(rcode, lcode[part]), np.searchsorted(rcode, lcode[part], "right")
        times = hi - lo
        each = np.repeat(lo - np.concatenate(([0], np.cumsum(times)[:-1])), times) + np.arange(times.sum()) if len(times) else lo
        if len(each):
            np.add.at(out.reshape(-1), np.repeat(ltree[part] - at, times) * len(right.n) + rtree[each], np.minimum(np.repeat(lcnt[part], times), rcnt[each]).astype(np.int32))
        yield at, out


def _common(lclass: np.ndarray, lcode: np.ndarray, lcnt: np.ndarray, rclass: np.ndarray, rcode: np.ndarray, rcnt: np.ndarray, nl: int, nr: int, often: np.ndarray) -> Callable[[int, int], np.ndarray]:
    """Overlaps of left classes [from, to) with all right ones: a product of tables of tokens, gram by gram if those are large."""
    lorder, rorder = np.argsort(lcode, kind="stable"), np.argsort(rcode, kind="stable")
    lsorted, rsorted = lcode[lorder], rcode[rorder]
    grams = [(lorder[slice(*np.searchsorted(lsorted, [g, g + 1]))], rorder[slice(*np.searchsorted(rsorted, [g, g + 1]))]) for g in np.flatnonzero(often)]
    levels = []
    for i, j in grams:  # min(x, y) is the sum of the steps between counts that both reach
        some = np.union1d(lcnt[i], rcnt[j])
        levels.append(some[some <= min(lcnt[i].max(), rcnt[j].max())])
    width = sum(map(len, levels))
    if (nl + nr) * width <= CELLS:
        x, y, at = np.zeros((nl, width), np.float32), np.zeros((nr, width), np.float32), 0
        for (i, j), some in zip(grams, levels, strict=True):
            x[lclass[i], at : at + len(some)] = (lcnt[i][:, None] >= some) * np.diff(some, prepend=0)
            y[rclass[j], at : at + len(some)] = rcnt[j][:, None] >= some
            at += len(some)
        if x.sum(axis=1).max(initial=0) < 2**24:  # exact in this type
            return lambda lo, hi: np.rint(x[lo:hi] @ y.T).astype(np.int32)

    def one_by_one(lo: int, hi: int) -> np.ndarray:
        base = np.zeros((hi - lo, nr), np.int32)
        for i, j in grams:
            own = i[(lclass[i] >= lo) & (lclass[i] < hi)]
            base[np.ix_(lclass[own] - lo, rclass[j])] += np.minimum.outer(lcnt[own], rcnt[j]).astype(np.int32)
        return base

    return one_by_one


def _groups(cls: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Each tree's group of equal class and size, in order of classes, and the class and size of each."""
    _, first, own = np.unique(cls * (int(n.max()) + 1) + n, return_index=True, return_inverse=True)
    return own, cls[first], n[first]


def near_pairs(left: _Side, right: _Side, tau: int, share: bool, diagonal: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(left trees, right trees, overlaps) of the pairs within ``tau``: pairs that share rarer grams one by one, the others
    for near groups of trees alone."""
    codes = pa.concat_arrays([left.gram, right.gram]).dictionary_encode().indices.to_numpy().astype(np.int64)
    left.code, right.code = codes[: len(left.tree)], codes[len(left.tree) :]
    most = int(codes.max()) + 1 if len(codes) else 0
    met = np.bincount(left.code, minlength=most) * np.bincount(right.code, minlength=most)
    often = met > len(left.n) + len(right.n)
    lc, *lrows = left.classes(often[left.code])
    rc, *rrows = right.classes(often[right.code])
    nr, classes = len(right.n), int(rc.max()) + 1
    common = _common(*lrows, *rrows, int(lc.max()) + 1, classes, often)
    lg, lgc, lgn = _groups(lc, left.n)
    rg, rgc, rgn = _groups(rc, right.n)
    few = (met > 0) & ~often
    order = np.argsort(lg, kind="stable")  # left trees by group, and so by class
    place = np.empty_like(order)
    place[order] = np.arange(len(order))
    mine, theirs = few[left.code], few[right.code]
    ltree, lcode, lcnt = place[left.tree[mine]], left.code[mine], left.cnt[mine]
    by = np.argsort(ltree, kind="stable")
    ltree, lcode, lcnt = ltree[by], lcode[by], lcnt[by]
    by = np.argsort(right.code[theirs], kind="stable")
    rtree, rcode, rcnt = right.tree[theirs][by], right.code[theirs][by], right.cnt[theirs][by]
    lo, hi = np.searchsorted(rcode, lcode), np.searchsorted(rcode, lcode, "right")
    before = np.concatenate(([0], np.cumsum(hi - lo)))  # matches before each row
    starts = np.searchsorted(ltree, np.arange(len(order) + 1))
    upto = before[starts]  # matches before each left tree
    cls, at = lc[order], 0
    while at < len(order):
        end = min(np.searchsorted(cls, cls[at] + max(1, 4 * STRIPE // classes)), np.searchsorted(upto, upto[at] + 2 * STRIPE, "right") - 1)
        end = int(max(end, at + 1))
        c0 = int(cls[at])
        base = common(c0, int(cls[end - 1]) + 1)
        part = slice(starts[at], starts[end])
        times = (hi - lo)[part]
        each = np.repeat(lo[part] - (before[part] - before[part.start]), times) + np.arange(times.sum())
        key, inverse = np.unique(np.repeat(ltree[part] - at, times) * nr + rtree[each], return_inverse=True)
        rare = np.bincount(inverse, np.minimum(np.repeat(lcnt[part], times), rcnt[each]), len(key)).astype(np.int64)
        i, j = order[at + key // nr], key % nr
        overlap = base[lc[i] - c0, rc[j]] + rare
        ok = left.n[i] + right.n[j] - 2 * overlap <= tau
        if diagonal:  # one block met itself: each pair once
            ok &= j > i
        if ok.any():
            yield i[ok], j[ok], overlap[ok]
        g0, g1 = int(lg[order[at]]), int(lg[order[end - 1]]) + 1
        near = np.empty((g1 - g0, len(rgn)), bool)
        for g in range(g0, g1):
            own = base[lgc[g] - c0][rgc]
            near[g - g0] = lgn[g] + rgn - 2 * own <= tau
            if share:
                near[g - g0] &= own > 0
        rows = at + np.flatnonzero(near.any(axis=1)[lg[order[at:end]] - g0])
        step = max(1, STRIPE // nr)
        for k in range(0, len(rows), step):
            some = rows[k : k + step]
            mask = np.take(near[lg[order[some]] - g0], rg, axis=1)
            held = np.isin(key // nr + at, some)
            mask[np.searchsorted(some, key[held] // nr + at), key[held] % nr] = False  # told above
            i, j = np.nonzero(mask)
            i = order[some[i]]
            if diagonal:
                i, j = i[j > i], j[j > i]
            if len(i):
                yield i, j, base[lc[i] - c0, rc[j]]
        at = end


def _allowed(left: _Side, right: _Side, at: int, overlap: np.ndarray, tau: int | None, share: bool, diagonal: bool) -> tuple[np.ndarray, np.ndarray]:
    """(distances, which pairs are looked for) of a stripe."""
    dist = (left.n[at : at + len(overlap), None] + right.n[None, :]) - 2 * overlap
    ok = overlap > 0 if share else np.ones(overlap.shape, bool)
    if tau is not None:
        ok &= dist <= tau
    if diagonal:  # one block met itself: each pair once
        ok &= np.arange(len(right.n))[None, :] > np.arange(at, at + len(overlap))[:, None]
    return dist, ok


def _cuts(bags: DataFrame, block: int) -> list[tuple[int, int, int, int]]:
    """(least size, largest size, first block, blocks) of ranges of sizes, as many trees in each as a block holds; a size of
    more trees has several blocks. The driver gets a row a size."""
    counts = sorted((r["n"], r["count"]) for r in bags.groupBy("n").count().collect())
    out: list[list[int]] = []
    for n, trees in counts or [(0, 0)]:
        if out and out[-1][2] + trees <= block:
            out[-1][1:] = [n, out[-1][2] + trees]
        else:
            out.append([n, n, trees])
    first, cuts = 0, []
    for least, largest, trees in out:
        cuts.append((least, largest, first, max(1, -(-trees // block))))
        first += cuts[-1][3]
    return cuts


def _reach(cut: tuple[int, int, int, int], met: list[tuple[int, int, int, int]], tau: int | None) -> tuple[int, int]:
    """First and last block of the other side whose sizes are within ``tau``; the last is before the first if none is."""
    near = [c for c in met if tau is None or (c[0] <= cut[1] + tau and c[1] >= cut[0] - tau)]
    return (near[0][2], near[-1][2] + near[-1][3] - 1) if near else (0, -1)


def _met(a: DataFrame, b: DataFrame | None, work: Callable[[_Side, _Side, bool], Iterator[tuple]], schema: list[tuple[str, pa.DataType]], block: int, tau: int | None = None) -> DataFrame:
    """Rows that ``work`` gives for every pair of blocks; b None: of one index, every pair of its blocks once. Blocks hold
    trees of like size: those whose sizes differ by more than ``tau`` do not meet."""
    own = b is None
    left = _bags(a)
    right = left if own else _bags(b)
    lcuts = _cuts(left, block)
    rcuts = lcuts if own else _cuts(right, block)

    def dealt(rows: DataFrame, mine: str, other: str, cuts: list[tuple[int, int, int, int]], met: list[tuple[int, int, int, int]], least: bool, most: bool) -> DataFrame:
        reach = [_reach(c, met, tau) for c in cuts]
        array = lambda xs: F.array(*map(F.lit, xs))
        rows = rows.withColumn("cut", F.size(F.filter(array([c[0] for c in cuts]), lambda x: x <= F.col("n"))) - 1)
        pick = lambda xs: F.get(array(xs), F.col("cut"))
        rows = rows.withColumn(mine, (pick([c[2] for c in cuts]) + F.pmod(F.xxhash64("tid"), pick([c[3] for c in cuts]))).cast("int"))
        lo, hi = (F.col(mine) if least else pick([r[0] for r in reach])), (F.col(mine) if most else pick([r[1] for r in reach]))
        return rows.withColumn(other, F.explode(F.when(lo <= hi, F.sequence(lo, hi))))

    x = dealt(left, "lb", "rb", lcuts, rcuts, own, False).select("lb", "rb", F.lit(0).alias("side"), "tid", "n", "grams", "cnts")
    y = dealt(right, "rb", "lb", rcuts, lcuts, False, own).select("lb", "rb", F.lit(1).alias("side"), "tid", "n", "grams", "cnts")
    pairs = max(1, sum(c[3] * (r[1] - r[0] + 1) for c in lcuts for r in [_reach(c, rcuts, tau)]))
    rows = x.unionByName(y).repartition(min(pairs, 256), "lb", "rb").sortWithinPartitions("lb", "rb", "side")
    names, kinds = [s[0] for s in schema], [s[1] for s in schema]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def finished(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            table = pa.Table.from_batches(held)
            sides = [table.filter(pa.compute.equal(table["side"], s)) for s in (0, 1)]
            if all(s.num_rows for s in sides):
                lb, rb = held[0].column(0)[0].as_py(), held[0].column(1)[0].as_py()
                for cols in work(*map(_Side, sides), own and lb == rb):
                    yield pa.RecordBatch.from_arrays([c.cast(t) if isinstance(c, pa.Array) else pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names)

        held: list[pa.RecordBatch] = []
        key = None
        for batch in batches:
            keys = batch.column(0).to_numpy().astype(np.int64) << 32 | batch.column(1).to_numpy()
            edges = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)] if len(keys) else []
            for s, e in zip(edges, edges[1:]):
                if held and keys[s] != key:
                    yield from finished(held)
                    held = []
                key = keys[s]
                held.append(batch.slice(s, e - s))
        if held:
            yield from finished(held)

    types = {pa.int64(): "long", pa.string(): "string"}
    return rows.mapInArrow(run, ", ".join(f"{n} {types[t]}" for n, t in schema))


def _tid(idx: DataFrame) -> pa.DataType:
    return pa.string() if dict(idx.dtypes)["tid"] == "string" else pa.int64()


def overlaps(a: DataFrame, b: DataFrame | None, tau: int | None = None, share: bool = True, block: int | None = None) -> DataFrame:
    """(ltid, rtid, ln, rn, overlap) of all pairs, of those within ``tau``, and of those that share a gram if ``share``.

    ``b`` None: pairs ltid < rtid of one index.
    """
    own = b is None

    def every(left: _Side, right: _Side, diagonal: bool) -> Iterator[tuple]:
        for at, overlap in overlap_stripes(left, right):
            i, j = np.nonzero(_allowed(left, right, at, overlap, tau, share, diagonal)[1])
            yield i + at, j, overlap[i, j]

    def work(left: _Side, right: _Side, diagonal: bool) -> Iterator[tuple]:
        for i, j, overlap in near_pairs(left, right, tau, share, diagonal) if tau is not None else every(left, right, diagonal):
            if len(i):
                x, y, m, n = left.tid.take(pa.array(i)), right.tid.take(pa.array(j)), left.n[i], right.n[j]
                if own and not diagonal:
                    swap = pa.compute.greater(x, y)
                    back = swap.to_numpy(zero_copy_only=False)
                    x, y, m, n = pa.compute.if_else(swap, y, x), pa.compute.if_else(swap, x, y), np.where(back, n, m), np.where(back, m, n)
                yield x, y, m, n, overlap.astype(np.int64)

    long = pa.int64()
    schema = [("ltid", _tid(a)), ("rtid", _tid(a if b is None else b)), ("ln", long), ("rn", long), ("overlap", long)]
    return _met(a, b, work, schema, block or (BLOCK if tau is None else NEAR_BLOCK), tau)


def nearest(a: DataFrame, b: DataFrame, k: int, tau: int | None = None, block: int = BLOCK) -> DataFrame:
    """(ltid, rtid, ln, rn, overlap): the k nearest right trees of every left one in every block, ties by the smaller id, of
    those that share a gram (within ``tau``). The nearest of all are among them."""

    def work(left: _Side, right: _Side, diagonal: bool) -> Iterator[tuple]:
        for at, overlap in overlap_stripes(left, right):
            dist, ok = _allowed(left, right, at, overlap, tau, True, diagonal)
            n = len(right.n)
            rank = np.where(ok, dist * n + np.arange(n), np.iinfo(np.int64).max)
            best = np.argpartition(rank, k - 1, axis=1)[:, :k] if k < n else np.tile(np.arange(n), (len(rank), 1))
            i = np.repeat(np.arange(len(rank)), best.shape[1])
            j = best.ravel()
            good = ok[i, j]
            i, j = i[good], j[good]
            if len(i):
                yield left.tid.take(pa.array(i + at)), right.tid.take(pa.array(j)), left.n[i + at], right.n[j], overlap[i, j].astype(np.int64)

    long = pa.int64()
    return _met(a, b, work, [("ltid", _tid(a)), ("rtid", _tid(b)), ("ln", long), ("rn", long), ("overlap", long)], block)


def _sides(batches: Iterator[pa.RecordBatch], block: int) -> Iterator[_Side]:
    """Trees in the order they come, at most ``block`` or so at once, and grams for GRAMS rows."""
    held, trees, grams = [], 0, 0
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            held.append(part)
            trees, grams = trees + part.num_rows, grams + len(part["grams"].flatten())
            if trees >= block or grams >= GRAMS:
                yield _Side(pa.Table.from_batches(held))
                held, trees, grams = [], 0, 0
    if held:
        yield _Side(pa.Table.from_batches(held))


def _meeting(left: _Side, right: _Side) -> tuple[np.ndarray, ...]:
    """(tree, code, cnt) of either side for the grams that both hold, by tree, and how many codes there are."""
    slots = 2**24
    x, y = (s.gram.to_numpy() & (slots - 1) for s in (left, right))
    seen = np.zeros(slots, bool)
    seen[x] = True
    theirs = np.flatnonzero(seen[y])
    seen = np.zeros(slots, bool)
    seen[y[theirs]] = True
    mine = np.flatnonzero(seen[x])  # the few that only share a slot meet nothing below
    codes = pa.concat_arrays([left.gram.take(pa.array(mine)), right.gram.take(pa.array(theirs))]).dictionary_encode().indices.to_numpy().astype(np.int64)
    return left.tree[mine], codes[: len(mine)], left.cnt[mine], right.tree[theirs], codes[len(mine) :], right.cnt[theirs], int(codes.max()) + 1 if len(codes) else 0


def _expanded(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(k, position) for the positions from lo[k] to hi[k]."""
    times = hi - lo
    own = np.repeat(np.arange(len(lo)), times)
    return own, np.arange(len(own)) - np.repeat(np.cumsum(times) - times - lo, times)


def within_counts(left: _Side, right: _Side, upto: int) -> tuple[np.ndarray, np.ndarray]:
    """(pairs, pairs of one id) at each distance up to ``upto``.

    Grams that few pairs share are summed pair by pair. Those that many share bound what is left of a pair: they are summed
    for trees so small that they alone may bring a pair within ``upto``, and for the single pairs that the others bring there.
    """
    ltree, lcode, lcnt, rtree, rcode, rcnt, most = _meeting(left, right)
    nl, nr = len(left.n), len(right.n)
    met = np.bincount(lcode, minlength=most) * np.bincount(rcode, minlength=most)
    often = met > (nl + nr) // 8
    pairs, same = np.zeros(upto + 1, np.int64), np.zeros(upto + 1, np.int64)
    lheld, rheld = np.bincount(ltree, lcnt * often[lcode], nl).astype(np.int64), np.bincount(rtree, rcnt * often[rcode], nr).astype(np.int64)
    tid, own = right.tid.to_numpy(), left.tid.to_numpy()
    twin = np.minimum(np.searchsorted(tid, own), nr - 1)
    twin = np.where(tid[twin] == own, twin, -1)

    def add(i: np.ndarray, j: np.ndarray, dist: np.ndarray) -> None:
        near = dist <= upto
        pairs[:] += np.bincount(dist[near], minlength=upto + 1)
        same[:] += np.bincount(dist[near & (twin[i] == j)], minlength=upto + 1)

    step = max(1, STRIPE // nr)
    bound = lambda at: left.n[at : at + step, None] + right.n[None, :] - 2 * np.minimum.outer(lheld[at : at + step], rheld)
    rows, cols = np.zeros(nl, bool), np.zeros(nr, bool)
    for at in range(0, nl, step):
        may = bound(at) <= upto
        rows[at : at + step], cols = may.any(axis=1), cols | may.any(axis=0)
    small, narrow = np.flatnonzero(rows), np.flatnonzero(cols)
    base = np.zeros((len(small), len(narrow)), np.int32)
    mine, theirs = np.flatnonzero(often[lcode] & rows[ltree]), np.flatnonzero(often[rcode] & cols[rtree])
    mine, theirs = mine[np.argsort(lcode[mine], kind="stable")], theirs[np.argsort(rcode[theirs], kind="stable")]
    lplace, rplace = np.cumsum(rows) - 1, np.cumsum(cols) - 1
    grams = np.flatnonzero(often)
    spans = [(np.searchsorted(c, grams), np.searchsorted(c, grams, "right")) for c in (lcode[mine], rcode[theirs])]
    for a, b, c, d in zip(*spans[0], *spans[1], strict=True):
        if b > a and d > c:
            i, j = mine[a:b], theirs[c:d]
            base[np.ix_(lplace[ltree[i]], rplace[rtree[j]])] += np.minimum.outer(lcnt[i], rcnt[j]).astype(np.int32)

    few = (met > 0) & ~often
    mine, theirs = np.flatnonzero(few[lcode]), np.flatnonzero(few[rcode])
    theirs = theirs[np.argsort(rcode[theirs], kind="stable")]
    upto_code = np.concatenate(([0], np.cumsum(np.bincount(rcode[theirs], minlength=most))))
    lo, hi = upto_code[lcode[mine]], upto_code[lcode[mine] + 1]
    held = np.flatnonzero(often[lcode])
    starts = np.searchsorted(ltree[held], np.arange(nl + 1))  # the grams that many share, for single pairs
    there = np.flatnonzero(often[rcode])
    keys = rtree[there] * most + rcode[there]
    there = there[np.argsort(keys, kind="stable")]
    keys = np.sort(keys)
    for at in range(0, nl, step):
        end = min(nl, at + step)
        out = np.zeros((end - at, nr), np.int32)
        part = slice(*np.searchsorted(ltree[mine], [at, end]))
        k, each = _expanded(lo[part], hi[part])
        i, j = mine[part][k], theirs[each]
        np.add.at(out.reshape(-1), (ltree[i] - at) * nr + rtree[j], np.minimum(lcnt[i], rcnt[j]).astype(np.int32))
        may = bound(at) - 2 * out <= upto
        some = np.flatnonzero(rows[at:end])
        if len(some):
            may[np.ix_(some, narrow)] = False  # exact here
            overlap = out[np.ix_(some, narrow)] + base[lplace[at + some]]
            dist = left.n[at + some, None] + right.n[None, narrow] - 2 * overlap
            a, b = np.nonzero(dist <= upto)
            add(at + some[a], narrow[b], dist[a, b])
        i, j = np.nonzero(may)
        for s in range(0, len(i), 4096):
            x, y = i[s : s + 4096] + at, j[s : s + 4096]
            k, each = _expanded(starts[x], starts[x + 1])
            row = held[each]
            want = y[k] * most + lcode[row]
            pos = np.minimum(np.searchsorted(keys, want), max(len(keys) - 1, 0))
            got = np.flatnonzero(keys[pos] == want) if len(keys) else np.zeros(0, np.int64)
            overlap = np.bincount(k[got], np.minimum(lcnt[row[got]], rcnt[there[pos[got]]]), len(x)).astype(np.int64)
            add(x, y, left.n[x] + right.n[y] - 2 * (overlap + out[x - at, y]))
    return pairs, same


def histogram(left: DataFrame, right: DataFrame, upto: int, block: int = BLOCK) -> DataFrame:
    """(dist, pairs, same) of all pairs within ``upto`` of two tables of bags (tid, n, grams, cnts): how many there are at each
    distance, and how many of them have one id. The right table is stored, and every task of the left one reads it: no bag
    is shuffled and no pair is a row."""
    place = store(right)._stored_at

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, at = pa.fs.FileSystem.from_uri(place) if ":/" in place else (pa.fs.LocalFileSystem(), place)
        counts = np.zeros((2, upto + 1), np.int64)
        for x in _sides(batches, block):
            stored = pa.dataset.dataset(at, filesystem=files, format="parquet").to_batches(columns=["tid", "n", "grams", "cnts"], batch_size=512, batch_readahead=1, fragment_readahead=1, use_threads=False)
            for y in _sides(stored, block):
                counts += np.stack(within_counts(x, y, upto))
                pa.default_memory_pool().release_unused()
        some = np.flatnonzero(counts[0])
        yield pa.RecordBatch.from_arrays([pa.array(some), *(pa.array(c[some]) for c in counts)], ["dist", "pairs", "same"])

    counts = left.mapInArrow(run, "dist long, pairs long, same long")
    return counts.groupBy("dist").agg(F.sum("pairs").alias("pairs"), F.sum("same").alias("same"))


def spanning_edges(idx: DataFrame, tau: int, block: int = BLOCK) -> DataFrame:
    """(ltid, rtid): edges with the components of all pairs within ``tau``, no more than trees in every pair of blocks.
    Trees that are near no other have none."""

    def work(left: _Side, right: _Side, diagonal: bool) -> Iterator[tuple]:
        n = len(left.n)
        label = np.concatenate([np.arange(n), np.arange(len(right.n)) + (0 if diagonal else n)])
        for at, overlap in overlap_stripes(left, right):
            ok = _allowed(left, right, at, overlap, tau, False, diagonal)[1]
            for i in np.flatnonzero(ok.any(axis=1)).tolist():
                some = np.unique(np.append(label[n:][ok[i]], label[i + at]))
                if len(some) > 1:
                    label[np.isin(label, some)] = some[0]
        node = np.arange(len(label)) if not diagonal else np.arange(n)
        moved = np.flatnonzero(label[: len(node)] != node)
        if len(moved):
            tid = pa.concat_arrays([left.tid, right.tid])
            yield tid.take(pa.array(moved)), tid.take(pa.array(label[moved]))

    return _met(idx, None, work, [("ltid", _tid(idx)), ("rtid", _tid(idx))], block)
