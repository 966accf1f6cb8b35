"""Near pairs of trees that are one row each, without an index: their bags of grams are made only where a pair is a candidate.

Each leaf label gives grams of its own: itself, and the bases that it begins. Label bags that differ by d labels thus belong to
gram bags that differ by ``weight`` * d at least, and trees within tau by tau // weight labels at most. The rarest labels
of each tree, SHARED more than that, give the candidates. Any order of labels is exact; counts by slots of their hashes make
it nearly that of rarity.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import store
from . import blocks

SLOTS = 2**20
WEIGHT = 3  # of a leaf label: its own gram, and the two bases that begin with it
SHARED = 3  # tokens of a candidate
GROUP = 256  # trees of a token that meet in one task, a side

Bagger = Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]]
#: (how many labels each tree has, their hashes tree by tree, sizes of the trees' bags) of a batch.
Labels = Callable[[pa.RecordBatch], tuple[np.ndarray, np.ndarray, np.ndarray]]


def hashes(labels: pa.Array) -> np.ndarray:
    """64 bits of each label, the same in all tasks."""
    coded = labels.dictionary_encode()
    made = np.array([int.from_bytes(hashlib.blake2b(x.encode(), digest_size=8).digest(), "little") for x in coded.dictionary.to_pylist()], np.uint64).view(np.int64)
    return made[coded.indices.to_numpy()]


def _parts(batches: Iterator[pa.RecordBatch], rows: int = 1000) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def slot_counts(*sides: tuple[DataFrame, Labels]) -> np.ndarray:
    """How many of the labels of all sides fall into each slot; the driver gets SLOTS numbers a side at most."""
    out = np.zeros(SLOTS, np.int64)
    for rows, labels in sides:

        def run(batches: Iterator[pa.RecordBatch], labels: Labels = labels) -> Iterator[pa.RecordBatch]:
            counts = np.zeros(SLOTS, np.int64)
            for batch in _parts(batches):
                counts += np.bincount(labels(batch)[1] & (SLOTS - 1), minlength=SLOTS)
            some = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(counts[some])], ["slot", "c"])

        got = rows.mapInArrow(run, "slot int, c long").groupBy("slot").agg(F.sum("c").alias("c")).toArrow()
        out[got["slot"].to_numpy()] += got["c"].to_numpy()
    return out


def prefixed(rows: DataFrame, labels: Labels, counts: np.ndarray, most: int) -> DataFrame:
    """(tid, key, n, w, tokens) of rows (tid, key, ..): the size of the bag, the number of labels and the tokens of the ``most``
    rarest ones; a label's second occurrence is another token than its first."""
    shared = rows.sparkSession.sparkContext.broadcast(np.minimum(counts, 2**31 - 1).astype(np.int32))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = shared.value
        for batch in _parts(batches):
            sizes, h, n = labels(batch)
            tree = np.repeat(np.arange(len(sizes)), sizes)
            order = np.lexsort((h, df[h & (SLOTS - 1)], tree))
            h = h[order]
            at = np.arange(len(h))
            new = np.concatenate([[True], (h[1:] != h[:-1]) | (tree[1:] != tree[:-1])]) if len(h) else np.zeros(0, bool)
            k = at - np.maximum.accumulate(np.where(new, at, 0))
            kept = at - np.repeat(np.cumsum(sizes) - sizes, sizes) < most
            with np.errstate(over="ignore"):
                token = h[kept] + k[kept] * np.int64(0x1E3779B97F4A7C15)
            ends = np.concatenate(([0], np.cumsum(np.minimum(sizes, most)))).astype(np.int32)
            tokens = pa.ListArray.from_arrays(pa.array(ends), pa.array(token))
            yield pa.RecordBatch.from_arrays([batch["tid"], batch["key"], pa.array(n), pa.array(sizes), tokens], ["tid", "key", "n", "w", "tokens"])

    return rows.mapInArrow(run, f"tid long, key {dict(rows.dtypes)['key']}, n long, w long, tokens array<long>")


def candidates(x: DataFrame, y: DataFrame | None, bound: int, tau: int) -> DataFrame:
    """(ltid, rtid, token): pairs of trees (tid, n, w, tokens) that share SHARED of their tokens, or all they must, have sizes within tau and may have
    labels within the bound; with one of those tokens. Two trees of no more labels than that are left out. ``y`` None: pairs ltid < rtid of one side."""
    side = lambda z, p: z.select(F.col("tid").alias(f"{p}tid"), F.col("n").alias(f"{p}n"), F.col("w").alias(f"{p}w"), F.posexplode("tokens").alias(f"{p}p", "token"))
    rows = side(x, "l").join(side(x if y is None else y, "r"), "token")
    rows = rows.where((F.abs(F.col("lw") - F.col("rw")) <= bound) & (F.abs(F.col("ln") - F.col("rn")) <= tau))
    rows = rows.where((F.col("lw") > bound) | (F.col("rw") > bound))
    if y is None:
        rows = rows.where("ltid < rtid")
    # Labels within the bound have so many in common, and at most bound of either side's come before the last of any SHARED.
    least = F.least(F.lit(SHARED), F.ceil((F.col("lw") + F.col("rw") - bound) / 2))
    found = rows.groupBy("ltid", "rtid").agg(F.min("token").alias("token"), F.count("*").alias("c"), F.max(least).alias("least"))
    return found.where("c >= least").select("ltid", "rtid", "token")


def _overlaps(left: blocks._Side, right: blocks._Side, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Overlaps of single pairs of trees."""
    codes = pa.concat_arrays([left.gram, right.gram]).dictionary_encode().indices.to_numpy().astype(np.int64)
    lcode, rcode = codes[: len(left.tree)], codes[len(left.tree) :]
    most = int(codes.max()) + 1 if len(codes) else 1
    keys = right.tree * most + rcode
    order = np.argsort(keys, kind="stable")
    keys, cnt = keys[order], right.cnt[order]
    starts = np.searchsorted(left.tree, np.arange(len(left.n) + 1))
    out = np.zeros(len(i), np.int64)
    upto = np.cumsum(starts[i + 1] - starts[i])
    cuts = np.searchsorted(upto, np.arange(0, (upto[-1] if len(upto) else 0) + blocks.STRIPE, blocks.STRIPE))
    for s, e in zip(cuts, [*cuts[1:], len(i)]):
        if e > s and len(keys):
            k, row = blocks._expanded(starts[i[s:e]], starts[i[s:e] + 1])
            want = j[s:e][k] * most + lcode[row]
            pos = np.minimum(np.searchsorted(keys, want), len(keys) - 1)
            got = np.flatnonzero(keys[pos] == want)
            out[s:e] = np.bincount(k[got], np.minimum(left.cnt[row[got]], cnt[pos[got]]), e - s).astype(np.int64)
    return out


def verified(pairs: DataFrame, left: DataFrame, right: DataFrame | None, bags: Bagger, tau: int) -> DataFrame:
    """(ltid, rtid, overlap, dist) of the candidates within ``tau``. Trees (tid, ..) are sent where they have pairs, as
    rows, and get their bags there; pairs of one token meet in one task, in parts if they have many trees."""
    own = right is None
    many = pairs.groupBy("token").agg(F.greatest(F.count_distinct("ltid"), F.count_distinct("rtid")).alias("trees"))
    parts = F.ceil(F.col("trees") / GROUP).cast("int")
    placed = pairs.join(many, "token").withColumn("p", parts)
    total = pairs.count()
    tasks = max(1, total // 64)
    at = F.pmod(F.xxhash64("token", F.pmod(F.xxhash64("ltid"), "p"), F.pmod(F.xxhash64("rtid"), "p")), F.lit(tasks)).alias("b")
    placed = store(placed.select(at, "ltid", "rtid"))
    go = [placed.select("b", F.col(c).alias("tid")).distinct() for c in ("ltid", "rtid")]
    if own:
        trees = left.join(go[0].unionByName(go[1]).distinct(), "tid").withColumn("side", F.lit(0))
    else:
        trees = left.join(go[0], "tid").withColumn("side", F.lit(0)).unionByName(right.join(go[1], "tid").withColumn("side", F.lit(1)))

    def run(some: pa.Table, bodies: pa.Table) -> pa.Table:
        sides = []
        for k in (0,) if own else (0, 1):
            one = bodies.filter(pa.compute.equal(bodies["side"], k)).drop_columns(["side", "at"]).combine_chunks()
            got = [b for batch in one.to_batches() for b in bags(batch)]
            sides.append(blocks._Side(pa.Table.from_batches(got)))
        x, y = sides[0], sides[-1]
        i, j = (np.searchsorted(s.tid.to_numpy(), some[c].to_numpy()) for s, c in ((x, "ltid"), (y, "rtid")))
        overlap = _overlaps(x, y, i, j)
        dist = x.n[i] + y.n[j] - 2 * overlap
        good = np.flatnonzero((dist <= tau) & (overlap > 0))
        return pa.table({"ltid": some["ltid"].take(pa.array(good)), "rtid": some["rtid"].take(pa.array(good)), "overlap": overlap[good], "dist": dist[good]})

    def cogroup(a: pa.Table, b: pa.Table) -> pa.Table:
        if not a.num_rows or not b.num_rows:
            return pa.table({c: pa.array([], pa.int64()) for c in ("ltid", "rtid", "overlap", "dist")})
        return run(a, b)

    return placed.groupBy("b").cogroup(trees.withColumnRenamed("b", "at").groupBy("at")).applyInArrow(cogroup, "ltid long, rtid long, overlap long, dist long")


def self_near(rows: DataFrame, labels: Labels, bags: Bagger, tau: int) -> DataFrame:
    """(ltid, rtid, overlap, dist) of the pairs ltid < rtid within ``tau`` that share a gram, of trees (tid, key, ..), one row
    each: equal keys are equal trees."""
    bound = tau // WEIGHT
    made = prefixed(rows, labels, slot_counts((rows, labels)), bound + SHARED)
    classes = made.groupBy("key").agg(F.min("tid").alias("tid"), F.first("n").alias("n"), F.first("w").alias("w"), F.first("tokens").alias("tokens"), F.collect_list("tid").alias("members"))
    classes = store(classes.drop("key"))
    trees = rows.drop("key")
    # Trees of more labels than the bound share one with all that are near.
    large = F.col("w") > bound
    met = candidates(classes.drop("members"), None, bound, tau)
    found = verified(store(met), trees, None, bags, tau)
    tiny = trees.join(classes.where(~large).select("tid"), "tid", "left_semi")
    few = blocks.overlaps(tiny.mapInArrow(lambda batches: (b for batch in batches for b in bags(batch)), "tid long, n long, grams array<long>, cnts array<int>"), None, tau)
    few = few.select("ltid", "rtid", "overlap", (F.col("ln") + F.col("rn") - 2 * F.col("overlap")).alias("dist"))
    pairs = found.unionByName(few)
    return told(pairs, classes)


def near(a: DataFrame, b: DataFrame, labels: Labels, bags: Bagger, tau: int, weight: int = WEIGHT) -> DataFrame:
    """(ltid, rtid, overlap, dist) of all pairs within ``tau`` of two sides of trees (tid, key, ..), one row each. ``weight``: how
    much two bags differ at least for each label that one side lacks."""
    bound = tau // weight
    a, b = store(a), store(b)
    counts = slot_counts((a, labels), (b, labels))
    x, y = (store(prefixed(i, labels, counts, bound + SHARED).drop("key")) for i in (a, b))
    # Trees of more labels than the bound share one with all that are near; of the others all pairs are looked at.
    pairs = candidates(x, y, bound, tau)
    found = verified(store(pairs), a.drop("key"), b.drop("key"), bags, tau)
    made = lambda batches: (z for batch in batches for z in bags(batch))
    tiny = [i.join(j.where(F.col("w") <= bound).select("tid"), "tid", "left_semi").drop("key").mapInArrow(made, "tid long, n long, grams array<long>, cnts array<int>") for i, j in ((a, x), (b, y))]
    few = blocks.overlaps(*tiny, tau, share=False)
    return found.unionByName(few.select("ltid", "rtid", "overlap", (F.col("ln") + F.col("rn") - 2 * F.col("overlap")).alias("dist")))


def told(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """Pairs of classes (tid, n, members) as pairs of their members, with those within a class."""
    of = lambda c, m: classes.where(F.size("members") > 1).select(F.col("tid").alias(c), F.col("members").alias(m))
    rows = pairs.join(of("ltid", "x"), "ltid", "left").join(of("rtid", "y"), "rtid", "left")
    rows = rows.withColumn("x", F.explode(F.coalesce("x", F.array("ltid")))).withColumn("y", F.explode(F.coalesce("y", F.array("rtid"))))
    out = rows.select(F.least("x", "y").alias("ltid"), F.greatest("x", "y").alias("rtid"), "overlap", "dist")
    alike = classes.where(F.size("members") > 1).select("n", "members", F.explode("members").alias("ltid"))
    alike = alike.select("ltid", F.explode(F.filter("members", lambda m: m > F.col("ltid"))).alias("rtid"), F.col("n").alias("overlap"), F.lit(0).cast("long").alias("dist"))
    return out.unionByName(alike)
