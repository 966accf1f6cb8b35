"""Edit-distance baselines of single tree pairs, for ground truth and comparison; costs are 1 each.

Trees are (label, [children]). Exponential measures refuse trees over a size cap.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import permutations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import map_bag_overlap, map_bag_size
from ..sources.markup import parse_bracket, to_bracket
from ..storage import store
from . import flat
from . import rows as tree_rows


def size(t) -> int:
    return 1 + sum(map(size, t[1]))


def frozen(t):
    return (t[0], tuple(frozen(c) for c in t[1]))


def canonical(t):
    """The tree with all sibling sets in order of their canonical subtrees."""
    return (t[0], tuple(sorted(canonical(c) for c in t[1])))


def ordered(a, b) -> int:
    """Ordered edit distance, by key-root dynamic programming."""

    def flat(t):
        labels, left = [], []

        def walk(n):
            first = None
            for c in n[1]:
                at = walk(c)
                first = at if first is None else first
            labels.append(n[0])
            left.append(len(labels) - 1 if first is None else first)
            return left[-1]

        walk(t)
        roots = sorted({v: k for k, v in enumerate(left)}.values())
        return labels, left, roots

    la, ia, ra = flat(a)
    lb, ib, rb = flat(b)
    tree = [[0] * len(lb) for _ in la]
    for i in ra:
        for j in rb:
            x, y = ia[i], ib[j]
            rows, cols = i - x + 2, j - y + 2
            d = [[r + c if not r or not c else 0 for c in range(cols)] for r in range(rows)]
            for r in range(1, rows):
                for c in range(1, cols):
                    p, q = x + r - 1, y + c - 1
                    if ia[p] == x and ib[q] == y:
                        d[r][c] = min(d[r - 1][c] + 1, d[r][c - 1] + 1, d[r - 1][c - 1] + (la[p] != lb[q]))
                        tree[p][q] = d[r][c]
                    else:
                        d[r][c] = min(d[r - 1][c] + 1, d[r][c - 1] + 1, d[ia[p] - x][ib[q] - y] + tree[p][q])
    return tree[-1][-1]


def _padded(size: np.ndarray, code: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(labels, first leaves, key roots): a column for each tree, key roots in order at the end of theirs, after those of -1."""
    n, p = int(size.max()), len(size)
    at, tree = np.arange(len(code)) - np.repeat(np.cumsum(size) - size, size), np.repeat(np.arange(p), size)
    labels, leaves = np.zeros((n, p), np.int64), np.zeros((n, p), np.int64)
    labels[at, tree], leaves[at, tree] = code, first
    last = np.zeros((n, p), np.int64)
    np.maximum.at(last, (first, tree), at + 1)  # of the nodes with one first leaf the last is a key root
    roots = np.sort(last, axis=0) - 1
    return labels, leaves, roots[n - int((last > 0).sum(axis=0).max()) :]


def ordered_many(a: tuple, b: tuple) -> np.ndarray:
    """ordered() of many pairs, step by step for all at once; a side is (nodes of each tree, labels, first leaves) in postorder."""
    (la, ia, ra), (lb, ib, rb) = _padded(*a), _padded(*b)
    p = np.arange(la.shape[1])
    tree = np.zeros((len(la), len(lb), len(p)), np.int16 if len(la) + len(lb) < 2**15 else np.int32)
    for i in ra:
        for j in rb:
            some = np.flatnonzero((i >= 0) & (j >= 0))
            k, m = i[some], j[some]
            x, y = ia[k, some], ib[m, some]
            own = p[: len(some)]
            rows, cols = int((k - x).max(initial=-1)) + 2, int((m - y).max(initial=-1)) + 2
            d = np.zeros((rows, cols, len(some)), tree.dtype)
            d[:, 0], d[0] = np.arange(rows)[:, None], np.arange(cols)[:, None]
            right = [(q := np.minimum(y + c - 1, m), ib[q, some] - y, lb[q, some], y + c - 1 <= m) for c in range(1, cols)]
            for r in range(1, rows):
                at = np.minimum(x + r - 1, k)
                up, label, inside = ia[at, some] - x, la[at, some], x + r - 1 <= k
                for c, (q, over, other, within) in enumerate(right, 1):
                    whole = (up == 0) & (over == 0)
                    best = np.where(whole, d[r - 1, c - 1] + (label != other), d[up, over, own] + tree[at, q, some])
                    d[r, c] = np.minimum(best, np.minimum(d[r - 1, c], d[r, c - 1]) + 1)
                    told = np.flatnonzero(whole & inside & within)
                    tree[at[told], q[told], some[told]] = d[r, c, told]
    return tree[a[0] - 1, b[0] - 1, p].astype(np.int64)


CELLS = 4_000_000  # of distances of subtrees at once


def _part(side: tuple, starts: np.ndarray, some: np.ndarray) -> tuple:
    size, code, first = side
    at = np.repeat(starts[some] - (np.cumsum(size[some]) - size[some]), size[some]) + np.arange(size[some].sum())
    return size[some], code[at], first[at]


def _distances_of_rows(batches: Iterator[pa.RecordBatch], root: str) -> Iterator[pa.RecordBatch]:
    """(ltid, rtid, dist) by sorted_ordered of rows (tid, x, y), pairs of like sizes at once."""
    for batch in batches:
        a, b = (flat.postorders(root, batch[c]) for c in ("x", "y"))
        (at, _, _), (bt, _, _) = a, b
        starts = [np.cumsum(s) - s for s in (at, bt)]
        order, out, s = np.lexsort((bt, at)), np.zeros(batch.num_rows, np.int64), 0
        while s < len(order):
            e = s + max(1, CELLS // int(at[order[s]] * bt[order[s:]].max()))
            some = order[s:e]
            out[some] = ordered_many(_part(a, starts[0], some), _part(b, starts[1], some))
            s = e
        yield pa.RecordBatch.from_arrays([batch["tid"], batch["tid"], pa.array(out)], ["ltid", "rtid", "dist"])


def sorted_ordered(a, b, tie: str = "asc") -> int:
    """Siblings put in label order, ties by source order or its reverse (in ``b``), then the ordered distance."""
    return ordered(*in_label_order(a, b, tie))


def in_label_order(a, b, tie: str = "asc"):
    def order(t, back):
        kids = [order(c, back) for c in (reversed(t[1]) if back else t[1])]
        return (t[0], sorted(kids, key=lambda c: c[0]))

    return order(a, False), order(b, tie == "desc")


def orders(t) -> Iterator:
    """All trees that differ from ``t`` by sibling orders alone."""

    def product(lists):
        if not lists:
            yield ()
            return
        for head in orders(lists[0]):
            for tail in product(lists[1:]):
                yield (head, *tail)

    seen = set()
    for kids in permutations(t[1]):
        for made in product(kids):
            if made not in seen:
                seen.add(made)
                yield (t[0], made)


def permutation_min(a, b, max_fanout: int = 4, max_nodes: int = 8) -> int:
    """Least ordered distance over all sibling orders of both trees."""

    def fan(t):
        return max([len(t[1]), *map(fan, t[1])])

    a, b = frozen(a), frozen(b)
    if max(fan(a), fan(b)) > max_fanout or max(size(a), size(b)) > max_nodes:
        raise ValueError("too large for all sibling orders")
    return min(ordered(x, y) for x in orders(a) for y in orders(b))


def unordered_exact(a, b, max_nodes: int = 9) -> int:
    """Unordered edit distance by recursion over forests: the first root of one side is deleted, or matched with a
    node of the other after deletions above it. Exponential."""
    if max(size(a), size(b)) > max_nodes:
        raise ValueError(f"more than {max_nodes} nodes")

    def weight(f):
        return sum(map(size, f))

    def canon(f):
        return tuple(sorted(canonical(t) for t in f))

    @lru_cache(maxsize=None)
    def dist(f, g):
        if not f or not g:
            return weight(f) + weight(g)
        # The largest root of either side goes or stays; roots that stay are matched with each other.
        best = 1 + dist(canon(f[0][1] + f[1:]), g)
        for k in range(len(g)):
            best = min(best, 1 + dist(f, canon(g[k][1] + g[:k] + g[k + 1 :])))
        for k in range(len(g)):
            inner = (f[0][0] != g[k][0]) + dist(canon(f[0][1]), canon(g[k][1]))
            if inner < best:
                best = min(best, inner + dist(canon(f[1:]), canon(g[:k] + g[k + 1 :])))
        return best

    return dist(canon((frozen(a),)), canon((frozen(b),)))


def assignment(cost: list[list[float]]) -> float:
    """Least total of a square cost matrix (shortest augmenting paths)."""
    n = len(cost)
    u, v, match = [0.0] * (n + 1), [0.0] * (n + 1), [0] * (n + 1)
    for i in range(1, n + 1):
        match[0], j0 = i, 0
        low, way, used = [float("inf")] * (n + 1), [0] * (n + 1), [False] * (n + 1)
        while True:
            used[j0] = True
            i0, delta, j1 = match[j0], float("inf"), 0
            for j in range(1, n + 1):
                if not used[j]:
                    cur = cost[i0 - 1][j - 1] - u[i0] - v[j]
                    if cur < low[j]:
                        low[j], way[j] = cur, j0
                    if low[j] < delta:
                        delta, j1 = low[j], j
            for j in range(n + 1):
                if used[j]:
                    u[match[j]] += delta
                    v[j] -= delta
                else:
                    low[j] -= delta
            j0 = j1
            if not match[j0]:
                break
        while j0:
            match[j0], j0 = match[way[j0]], way[j0]
    return -v[0]


def constrained(a, b) -> int:
    """Distance in which separate subtrees map to separate subtrees: least-cost matching at every pair of nodes."""
    a, b = frozen(a), frozen(b)

    @lru_cache(maxsize=None)
    def trees(x, y):
        best = (x[0] != y[0]) + forests(x[1], y[1])
        for c in y[1]:
            best = min(best, size(y) - size(c) + trees(x, c))
        for c in x[1]:
            best = min(best, size(x) - size(c) + trees(c, y))
        return best

    @lru_cache(maxsize=None)
    def forests(f, g):
        n, m = len(f), len(g)
        wf, wg = sum(map(size, f)), sum(map(size, g))
        if not n or not m:
            return wf + wg
        cost = [[0.0] * (n + m) for _ in range(n + m)]
        for i in range(n + m):
            for j in range(n + m):
                if i < n and j < m:
                    cost[i][j] = trees(f[i], g[j])
                elif i < n:
                    cost[i][j] = size(f[i])
                elif j < m:
                    cost[i][j] = size(g[j])
        best = round(assignment(cost))
        for t in g:
            best = min(best, wg - (size(t) - 1) + forests(f, t[1]))
        for t in f:
            best = min(best, wf - (size(t) - 1) + forests(t[1], g))
        return best

    return trees(a, b)


def matching_heuristic(a, b) -> int:
    """Length of an insert, delete and rename script from a greedy top-down pairing of like subtrees: an upper bound."""

    def prints(t):
        return Counter([t[0]]) + sum((prints(c) for c in t[1]), Counter())

    def cost(x, y):
        total = int(x[0] != y[0])
        left, right = list(x[1]), list(y[1])
        rated = sorted(((sum(((px := prints(c)) - (py := prints(d))).values()) + sum((py - px).values()), i, j) for i, c in enumerate(left) for j, d in enumerate(right)))
        done_l, done_r = set(), set()
        for worth, i, j in rated:
            if i not in done_l and j not in done_r and worth < size(left[i]) + size(right[j]):
                done_l.add(i)
                done_r.add(j)
                total += min(cost(left[i], right[j]), size(left[i]) + size(right[j]))
        return total + sum(size(c) for i, c in enumerate(left) if i not in done_l) + sum(size(d) for j, d in enumerate(right) if j not in done_r)

    return cost(a, b)


def with_moves_upper(a, b) -> int:
    """Upper bound with subtree moves at cost 1: equal subtrees pair off wherever they are, the rest by labels; or a script without moves."""

    def subtrees(t, depth=0):
        yield canonical(t)
        for c in t[1]:
            yield from subtrees(c, depth + 1)

    theirs = Counter(subtrees(b))
    moved, left = 0, Counter()
    used: Counter = Counter()

    def walk(t):
        nonlocal moved
        c = canonical(t)
        if t[1] and theirs[c] > used[c]:
            used[c] += 1
            moved += 1
            return
        left[t[0]] += 1
        for k in t[1]:
            walk(k)

    walk(a)
    if canonical(a) == canonical(b):
        return 0
    right: Counter = Counter()
    take = Counter(used)

    def walk_b(t):
        c = canonical(t)
        if t[1] and take[c] > 0:
            take[c] -= 1
            return
        right[t[0]] += 1
        for k in t[1]:
            walk_b(k)

    walk_b(b)
    lost, gained = sum((left - right).values()), sum((right - left).values())
    kept = sum((left & right).values())
    return min(moved + kept + lost + gained, matching_heuristic(a, b))


MEASURES: dict[str, Callable] = {
    "unordered_exact": unordered_exact, "permutation_min": permutation_min, "ordered": ordered, "sorted_ordered": sorted_ordered,
    "constrained": constrained, "matching_heuristic": matching_heuristic, "with_moves_upper": with_moves_upper,
}


def numbered(a, b):
    """Both trees with numbers for labels, in order of their first places: equal for pairs that only differ by what labels say."""
    known: dict = {}

    def walk(t):
        return (known.setdefault(t[0], len(known)), tuple(walk(c) for c in t[1]))

    return walk(a), walk(b)


@lru_cache(maxsize=300_000)
def _known_distance(measure: str, options: tuple, a, b) -> int:
    return MEASURES[measure](a, b, **dict(options))


def distance(measure: str, a, b, **options) -> int:
    """The measure of a pair. All measures ask labels for equality alone, but for sorting, which comes first here: pairs of
    one pattern are measured once a worker."""
    if measure == "sorted_ordered":
        a, b = in_label_order(a, b, options.pop("tie", "asc"))
        measure = "ordered"
    return _known_distance(measure, tuple(sorted(options.items())), *numbered(a, b))


def tree_strings(nodes: DataFrame) -> DataFrame:
    """(tid, tree, nodes): each tree as bracket text with siblings in source order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for rows in batch.column(1).to_pylist():
                made: dict = {}
                kids: dict = {}
                for r in rows:
                    made[r["nid"]] = (r["label"] or "", [])
                    kids.setdefault(r["pid"], []).append((r["ord"], r["nid"]))
                for pid, below in kids.items():
                    if pid is not None and pid in made:
                        made[pid][1].extend(made[nid] for _, nid in sorted(below))
                top = [nid for _, nid in sorted(kids.get(None, []))]
                texts.append(to_bracket(made[top[0]]) if top else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string()), batch.column(2)], ["tid", "tree", "nodes"])

    rows = nodes.groupBy("tid").agg(F.collect_list(F.struct("nid", "pid", "label", "ord")).alias("n"), F.count("*").alias("nodes"))
    return rows.mapInArrow(run, "tid long, tree string, nodes long")


def edit_distances(pairs: DataFrame, measure: str, **options) -> DataFrame:
    """(ltid, rtid, dist) of rows (ltid, rtid, ltree, rtree); null where a tree is over the measure's cap."""
    beside = getattr(pairs, "_beside", None)
    if beside and measure == "sorted_ordered" and options.get("tie", "asc") == "asc":
        root, both = beside
        return both.mapInArrow(lambda batches: _distances_of_rows(batches, root), "ltid long, rtid long, dist long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                try:
                    out.append(distance(measure, parse_bracket(x), parse_bracket(y), **options))
                except ValueError:
                    out.append(None)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.int64())], ["ltid", "rtid", "dist"])

    return pairs.select("ltid", "rtid", "ltree", "rtree").mapInArrow(run, "ltid long, rtid long, dist long")


def paired(a: DataFrame, b: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """(ltid, rtid, ltree, rtree) of trees of one id, or of given pairs."""
    left = tree_strings(a).select(F.col("tid").alias("ltid"), F.col("tree").alias("ltree"))
    right = tree_strings(b).select(F.col("tid").alias("rtid"), F.col("tree").alias("rtree"))
    if pairs is None:
        out = left.join(right, F.col("ltid") == F.col("rtid")).select("ltid", "rtid", "ltree", "rtree")
        out._beside = tree_rows.side_by_side(a, b)
        return out
    return pairs.select("ltid", "rtid").join(left, "ltid").join(right, "rtid").select("ltid", "rtid", "ltree", "rtree")


def label_lower_bound(a: DataFrame, b: DataFrame) -> DataFrame:
    """(ltid, rtid, bound) over trees of one id: the larger side of their label bags' difference, never over the distance."""

    def maps(nodes, name):
        counted = nodes.groupBy("tid", "label").agg(F.count("*").alias("c"))
        return counted.groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("label", "c"))).alias(name))

    both = maps(a, "x").join(maps(b, "y"), "tid")
    common = map_bag_overlap(F.col("x"), F.col("y"))
    return both.select(F.col("tid").alias("ltid"), F.col("tid").alias("rtid"), F.greatest(map_bag_size(F.col("x")) - common, map_bag_size(F.col("y")) - common).alias("bound"))


def canonical_hash(nodes: DataFrame, depth: int) -> DataFrame:
    """(tid, hash): equal for trees that differ by sibling order alone; one aggregation per level, from the deepest."""
    below = None
    for d in range(depth, -1, -1):
        level = nodes.where(F.col("depth") == d).select("tid", "nid", "pid", "label")
        if below is not None:
            kids = below.groupBy("tid", F.col("pid").alias("nid")).agg(F.array_sort(F.collect_list("h")).alias("kids"))
            level = level.join(kids, ["tid", "nid"], "left")
            text = F.concat(F.lit("{"), F.col("label"), F.coalesce(F.array_join("kids", ""), F.lit("")), F.lit("}"))
        else:
            text = F.concat(F.lit("{"), F.col("label"), F.lit("}"))
        below = level.select("tid", "pid", F.md5(text).alias("h"))
    return below.select("tid", F.col("h").alias("hash"))


def rank_agreement(distances: DataFrame, x: str, y: str) -> DataFrame:
    """(pairs, spearman) of two distance columns, by average ranks: pairs of values are counted first, and ranks come from the counts."""
    both = store(distances.groupBy(F.col(x).alias("x"), F.col(y).alias("y")).agg(F.count("*").alias("c")))

    def ranks(c, name):
        per = both.groupBy(c).agg(F.sum("c").alias("t"))  # a row per value
        return per.select(c, (F.sum("t").over(W.orderBy(c)) - (F.col("t") - 1) / 2).alias(name))

    rows = both.where("x IS NOT NULL AND y IS NOT NULL").join(ranks("x", "a"), "x").join(ranks("y", "b"), "y")
    total = both.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("pairs"))
    used = rows.agg(F.sum("c").alias("n"), (F.sum(F.col("c") * F.col("a")) / F.sum("c")).alias("ma"), (F.sum(F.col("c") * F.col("b")) / F.sum("c")).alias("mb"))
    da, db = F.col("a") - F.col("ma"), F.col("b") - F.col("mb")
    sums = rows.crossJoin(F.broadcast(used)).agg(F.sum(F.col("c") * da * db).alias("ab"), F.sum(F.col("c") * da * da).alias("aa"), F.sum(F.col("c") * db * db).alias("bb"))
    return total.crossJoin(F.broadcast(sums)).select("pairs", F.round(F.col("ab") / F.nullif(F.sqrt(F.col("aa") * F.col("bb")), F.lit(0.0)), 6).alias("spearman"))
