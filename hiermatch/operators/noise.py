"""Deterministic noise and tree edits, drawn from hashes of (seed, tree, node)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import md5_60
from . import flat, rows


def draw(seed: str, tid: Column, nid: Column) -> Column:
    """0 to 99, the same in every engine and run."""
    return md5_60(F.concat_ws("|", F.lit(seed), tid.cast("string"), nid)) % 100


def _lineage(nid: Column) -> Column:
    """Keys of a node and its ancestors below the root."""
    parts = F.split(nid, r"\.")
    return F.when(F.size(parts) > 1, F.transform(F.sequence(F.lit(2), F.size(parts)), lambda k: F.array_join(F.slice(parts, 1, k), "."))).otherwise(F.array().cast("array<string>"))


def drop_elements(nodes: DataFrame, rate: int, seed: str = "m") -> DataFrame:
    """Drop ``rate`` percent of the nodes below the root, with their subtrees. No join: lineage is in the key."""
    return nodes.where(~F.exists(_lineage(F.col("nid")), lambda a: draw(seed, F.col("tid"), a) < rate))


def misspelt(label: Column, how: Column) -> Column:
    """A label with its first letter replaced, its last one lost, or its first two swapped."""
    n = F.char_length(label)
    return F.when((how == 0) | (n < 2), F.concat(F.lit("~"), F.substring(label, 2, 1000))).when(how == 1, label.substr(F.lit(1), n - 1)).otherwise(
        F.concat(F.substring(label, 2, 1), F.substring(label, 1, 1), F.substring(label, 3, 1000))
    )


def misspell(nodes: DataFrame, rate: int, seed: str = "s") -> DataFrame:
    """Misspell the labels of ``rate`` percent of the value leaves (keys ending in v)."""
    hit = F.col("nid").endswith(".v") & (draw(seed, F.col("tid"), F.col("nid")) < rate)
    new = F.when(hit, misspelt(F.col("label"), md5_60(F.concat_ws("|", F.lit(seed), F.col("nid"), F.col("label"))) % 3)).otherwise(F.col("label"))
    return relabelled(nodes, new)


def relabelled(nodes: DataFrame, new: Column, leaves_only: bool = True) -> DataFrame:
    out = nodes.withColumn("label", new)
    return out.withColumn("path", F.concat(F.slice("path", 1, F.size("path") - 1), F.array("label"))) if leaves_only else out


def make_noisy(nodes: DataFrame, missing: int, spelling: int, seed: str = "n") -> tuple[DataFrame, DataFrame]:
    """(noisy copy, truth(ltid, rtid)): each tree and its copy have one id."""
    noisy = misspell(drop_elements(nodes, missing, seed + "m"), spelling, seed + "s")
    forest = rows.forest_of(nodes)
    noisy = rows.named(noisy, forest and forest.noisy(missing, spelling, seed))
    return noisy, nodes.select(F.col("tid").alias("ltid"), F.col("tid").alias("rtid")).distinct()


def taken(nodes: DataFrame, noisy: DataFrame) -> DataFrame:
    """(tid, noise): how many of a tree's nodes its copy lacks or has under another label."""
    met = rows.side_by_side(nodes, noisy)
    if met:
        return met[1].mapInArrow(flat.nodes_taken, "tid long, noise long")
    now = noisy.select("tid", "nid", F.col("label").alias("now"))
    hurt = nodes.select("tid", "nid", "label").join(now, ["tid", "nid"], "left").groupBy("tid")
    return hurt.agg(F.sum((F.col("now").isNull() | (F.col("now") != F.col("label"))).cast("long")).alias("noise"))


def rename(nodes: DataFrame, nid: str, label: str) -> DataFrame:
    """Rename the node ``nid`` of every tree, in the paths below it too."""
    depth = nid.count(".")
    inside = (F.col("nid") == nid) | F.col("nid").startswith(nid + ".")
    path = F.transform("path", lambda x, i: F.when(i == depth, F.lit(label)).otherwise(x))
    return nodes.withColumn("label", F.when(F.col("nid") == nid, label).otherwise(F.col("label"))).withColumn("path", F.when(inside, path).otherwise(F.col("path")))


def delete_node(nodes: DataFrame, nid: str) -> DataFrame:
    """Delete ``nid``: its children move up to its parent."""
    depth, parent = nid.count("."), nid.rpartition(".")[0]
    below = F.col("nid").startswith(nid + ".")
    cut = F.filter("path", lambda x, i: i != depth)
    moved = lambda c: F.concat(F.lit(parent + "."), F.lit(nid.rpartition(".")[2] + "_"), F.substring(c, len(nid) + 2, 10_000))
    return nodes.where(F.col("nid") != nid).select(
        "tid", F.when(below, moved(F.col("nid"))).otherwise(F.col("nid")).alias("nid"),
        F.when(below, F.when(F.col("pid") == nid, F.lit(parent)).otherwise(moved(F.col("pid")))).otherwise(F.col("pid")).alias("pid"),
        "label", (F.col("depth") - below.cast("int")).alias("depth"), "ord", F.when(below, cut).otherwise(F.col("path")).alias("path"),
    )


def insert_node(nodes: DataFrame, parent: str, key: str, label: str) -> DataFrame:
    """A new leaf ``key`` under ``parent`` of every tree that has it."""
    at = nodes.where(F.col("nid") == parent)
    new = at.select("tid", F.lit(f"{parent}.{key}").alias("nid"), F.lit(parent).alias("pid"), F.lit(label).alias("label"), (F.col("depth") + 1).alias("depth"), F.lit(10_000).alias("ord"), F.concat("path", F.array(F.lit(label))).alias("path"))
    return nodes.unionByName(new)


def move_subtree(nodes: DataFrame, nid: str, to: str) -> DataFrame:
    """Move the subtree at ``nid`` under ``to`` in trees that have both."""
    key = nid.rpartition(".")[2]
    goal = nodes.where(F.col("nid") == to).select("tid", F.col("path").alias("_to"), F.col("depth").alias("_depth"))
    rows = nodes.join(goal, "tid", "left")
    inside = ((F.col("nid") == nid) | F.col("nid").startswith(nid + ".")) & F.col("_to").isNotNull()
    depth = nid.count(".")
    there = lambda c: F.concat(F.lit(f"{to}.{key}"), F.substring(c, len(nid) + 1, 10_000))
    return rows.select(
        "tid", F.when(inside, there(F.col("nid"))).otherwise(F.col("nid")).alias("nid"),
        F.when(inside, F.when(F.col("nid") == nid, F.lit(to)).otherwise(there(F.col("pid")))).otherwise(F.col("pid")).alias("pid"), "label",
        F.when(inside, F.col("depth") - depth + F.col("_depth") + 1).otherwise(F.col("depth")).cast("int").alias("depth"), "ord",
        F.when(inside, F.concat("_to", F.slice("path", depth + 1, 1000))).otherwise(F.col("path")).alias("path"),
    )


def shuffle_siblings(nodes: DataFrame, seed: str = "o") -> DataFrame:
    """Another source order of all siblings; labels and structure stay."""
    return nodes.withColumn("ord", (md5_60(F.concat_ws("|", F.lit(seed), F.col("tid").cast("string"), F.col("nid"))) % 1_000_000).cast("int"))
