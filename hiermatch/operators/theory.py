"""Measures of base strategies: recall of sibling pairs, error, node weight and shares of change."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import permutations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import BLANK, choices, optimal_w
from ..spec import GramSpec
from . import flat
from .index import base_rows, bases_of, build_index

NODES = "tid long, nid string, pid string, label string, depth int, ord int, path array<string>"


def star(spark: SparkSession, trees: dict[int, list[str]]) -> DataFrame:
    """Trees of one root over leaves of the given labels."""
    rows = []
    for tid, labels in trees.items():
        rows.append((tid, "r", None, "root", 0, 0, ["root"]))
        rows += [(tid, f"r.{k}", "r", x, 1, k, ["root", x]) for k, x in enumerate(labels)]
    return spark.createDataFrame(rows, NODES)


def stars(spark: SparkSession, least: int, most: int, changed: int = 0) -> DataFrame:
    """For each f a root over f leaves a00, a01, ...; the first ``changed`` renamed to b00, ...; tid is f."""
    return stars_of(spark.range(least, most + 1).select(F.col("id").alias("tid"), F.col("id").alias("f")), changed)


def stars_of(fs: DataFrame, changed: int = 0, turned: Column | None = None) -> DataFrame:
    """stars() of given trees (tid, f); the first ``turned`` leaves in reverse order."""
    name = F.concat(F.when(F.col("k") < changed, "b").otherwise("a"), F.lpad(F.col("k").cast("string"), 2, "0"))
    root = fs.select("tid", F.lit("r").alias("nid"), F.lit(None).cast("string").alias("pid"), F.lit("root").alias("label"), F.lit(0).alias("depth"), F.lit(0).alias("ord"), F.array(F.lit("root")).alias("path"))
    leaves = fs.withColumn("k", F.explode(F.sequence(F.lit(0), F.col("f").cast("int") - 1)))
    at = F.col("k") if turned is None else F.when(F.col("k") < turned, turned - 1 - F.col("k")).otherwise(F.col("k")).cast("int")
    kids = leaves.select("tid", F.concat(F.lit("r."), F.col("k").cast("string")).alias("nid"), F.lit("r").alias("pid"), name.alias("label"), F.lit(1).alias("depth"), at.alias("ord"), F.array(F.lit("root"), name).alias("path"))
    return root.unionByName(kids)


def base_recall(nodes: DataFrame, spec: GramSpec) -> DataFrame:
    """(tid, nid, rho): share of a sibling set's unordered pairs that are in some base."""
    pairs = bases_of(nodes, spec).where("size(base) >= 2")
    seen = pairs.select("tid", "nid", F.explode(F.flatten(F.transform("base", lambda x: F.transform(F.filter("base", lambda y: y > x), lambda y: F.concat_ws(",", x, y))))).alias("pair"))
    found = seen.where("pair LIKE '%,%'").groupBy("tid", "nid").agg(F.count_distinct("pair").alias("found"))
    f = nodes.where("pid IS NOT NULL").groupBy("tid", F.col("pid").alias("nid")).agg(F.count("*").alias("f")).where("f > 1")
    return f.join(found, ["tid", "nid"], "left").select("tid", "nid", F.round(F.coalesce("found", F.lit(0)) / (F.col("f") * (F.col("f") - 1) / 2), 6).alias("rho"))


def base_places(f: int, spec: GramSpec) -> np.ndarray:
    """A row for each base that index.made_bases() makes of f labels: their places, which are blanks from f on."""
    if spec.base == "single":
        return np.arange(f)[:, None]
    if spec.base == "consecutive":
        return np.arange(max(f - spec.q + 1, 0))[:, None] + np.arange(spec.q)
    if spec.base == "permutation":
        if spec.q == 2:
            at = np.arange(f * max(f - 1, 0))
            i, j = at // max(f - 1, 1), at % max(f - 1, 1)
            return np.stack([i, j + (j >= i)], axis=1)
        return np.array(list(permutations(range(f), spec.q)), np.int64).reshape(-1, spec.q)
    local = spec.w == "local" and spec.base == "window"
    w = max(-(-(f + 1) // 2), 2) if local else spec.w
    picks = np.arange(1, w)[:, None] * [0, 1] if local else np.array(choices(w, spec.q, spec.anchor))
    m = f if spec.base == "nopad" else max(f, w)
    at = np.arange(m)[:, None, None] + picks
    if spec.base == "nowrap":
        return at[at.max(axis=2) < m]
    if spec.base == "nopad":
        at = at[:, picks.max(axis=1) < m]
    return at.reshape(-1, at.shape[2]) % max(m, 1)


BASES = 1_000_000  # made at once


def _base_codes(lists: pa.Array, spec: GramSpec) -> tuple[np.ndarray, np.ndarray]:
    """(list, code) of the bases of lists of labels."""
    sizes, labels = flat._lists(lists)
    code = np.append(flat._labels(labels.fill_null(BLANK))[0], np.uint64(flat._code(BLANK.encode())))
    first, of, out = np.cumsum(sizes) - sizes, [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]
    for f in np.unique(sizes):
        own, places = np.flatnonzero(sizes == f), base_places(int(f), spec)
        held = np.where(places < f, first[own][:, None, None] + places, len(code) - 1)
        made = np.zeros(held.shape[:2], np.uint64)
        for k in range(held.shape[2]):
            made = flat._mix(made, code[held[:, :, k]])
        of.append(np.repeat(own, len(places)))
        out.append(made.ravel())
    return np.concatenate(of), np.concatenate(out)


def _gone(x: pa.Array, y: pa.Array, spec: GramSpec) -> tuple[np.ndarray, np.ndarray]:
    """How many bases of each left list the right one lacks, and how many it has."""
    (i, a), (j, b) = (_base_codes(z, spec) for z in (x, y))
    total = np.bincount(i, minlength=len(x))
    key = flat._mix(np.concatenate([a, b]), np.concatenate([i, j]).astype(np.uint64))
    order = np.argsort(key, kind="stable")
    key, left = key[order], order < len(a)
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    c = np.add.reduceat(left.astype(np.int64), starts) if len(key) else starts
    d = np.diff(np.append(starts, len(key))) - c
    own = np.concatenate([i, j])[order[starts]]
    return np.bincount(own, np.maximum(c - d, 0), len(x)).astype(np.int64), total


def change_share(before: DataFrame, after: DataFrame, spec: GramSpec) -> DataFrame:
    """(tid, changed, total, share): bases (with their parent's key) that are gone after an operation, of all before. A sibling
    set is one row, with its labels before and after: bases are made and met there, and none is a row."""
    kid = F.struct("ord", "nid", "label") if spec.base == "unsorted" else F.col("label")
    side = lambda nodes, k: nodes.where("pid IS NOT NULL").select("tid", "pid", kid.alias("kid"), F.lit(k).alias("side"))
    kids = lambda k: F.array_sort(F.collect_list(F.when(F.col("side") == k, F.col("kid"))))
    sets = side(before, 0).unionByName(side(after, 1)).groupBy("tid", "pid").agg(F.max(F.col("side") == 0).alias("is_before"), F.max(F.col("side") == 1).alias("is_after"), kids(0).alias("x"), kids(1).alias("y"))
    label = lambda c: F.transform(c, lambda z: z["label"]) if spec.base == "unsorted" else F.col(c)
    sets = sets.where("is_before").select("tid", label("x").alias("x"), F.when(F.col("is_after"), label("y")).alias("y"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            sizes = flat._lists(whole["x"])[0] + flat._lists(whole["y"])[0]
            made = sizes**2 if spec.base == "permutation" or spec.w == "local" else sizes * 8
            ends = np.flatnonzero(np.diff(np.cumsum(made) // BASES)) + 1
            for s, e in zip([0, *ends], [*ends, whole.num_rows], strict=True):
                batch = whole.slice(s, e - s)
                there = batch["y"].is_valid().to_numpy(zero_copy_only=False)
                gone, total = _gone(batch["x"], batch["y"], spec)
                yield pa.RecordBatch.from_arrays([batch["tid"], pa.array(np.where(there, gone, total)), pa.array(total)], ["tid", "g", "c"])

    gone = sets.mapInArrow(run, f"tid {dict(before.dtypes)['tid']}, g long, c long").where("c > 0")
    return gone.groupBy("tid").agg(F.sum("g").alias("changed"), F.sum("c").alias("total")).withColumn("share", F.round(F.col("changed") / F.col("total"), 6))


def node_weight(nodes: DataFrame, spec: GramSpec) -> DataFrame:
    """(tid, label, weight): bases that hold each label (trees whose sibling labels differ)."""
    rows = base_rows(nodes, spec).select("tid", F.explode(F.split("base", ",")).alias("label")).where("label <> '*'")
    return rows.groupBy("tid", "label").agg(F.count("*").alias("weight"))


def optimal_windows(nodes: DataFrame) -> DataFrame:
    """(tid, pid, f, w): each sibling set's window that encodes all its pairs."""
    f = nodes.where("pid IS NOT NULL").groupBy("tid", "pid").agg(F.count("*").alias("f"))
    return f.select("tid", "pid", "f", optimal_w(F.col("f")).cast("long").alias("w"))


def reorder_effect(nodes: DataFrame, changed: DataFrame, spec: GramSpec) -> DataFrame:
    """(tid, lost, n): grams that go when siblings take another source order, without sorting."""
    loose = GramSpec(spec.p, spec.q, spec.w, "unsorted", spec.anchor, spec.code)
    x, y = build_index(nodes, loose), build_index(changed, loose).select("tid", "gram", F.col("cnt").alias("d"))
    gone = x.join(y, ["tid", "gram"], "left").select("tid", "n", F.greatest(F.col("cnt") - F.coalesce("d", F.lit(0)), F.lit(0)).alias("g"))
    return gone.groupBy("tid").agg(F.sum("g").alias("lost"), F.max("n").alias("n"))


def window_table(spark: SparkSession, least: int = 2, most: int = 25) -> DataFrame:
    """window_of_stars() of one star of each fan-out."""
    return window_of_stars(stars(spark, least, most), stars(spark, least, most, 1)).drop("tid")


def window_of_stars(tree: DataFrame, other: DataFrame) -> DataFrame:
    """(tid, f, w, rho, error, bound, weight_min, weight_max, expected) of stars and of those with one leaf renamed, at each
    one's optimal window."""
    spec = GramSpec(2, 2, "local", code="label")
    weight = node_weight(tree, spec).groupBy("tid").agg(F.min("weight").alias("weight_min"), F.max("weight").alias("weight_max"))
    fan = tree.where("pid IS NOT NULL").groupBy("tid").agg(F.count("*").alias("f"))
    rows = base_recall(tree, spec).select("tid", "rho").join(change_share(tree, other, spec).select("tid", "share"), "tid").join(weight, "tid").join(fan, "tid")
    w = optimal_w(F.col("f")).cast("long")
    return rows.select(
        "tid", "f", w.alias("w"), "rho", F.col("share").alias("error"), F.round(F.lit(2.0) / F.col("f"), 6).alias("bound"),
        "weight_min", "weight_max", (2 * w - 2).alias("expected"),
    )
