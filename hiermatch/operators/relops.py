"""Relational operators on nodes, indexes and matches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import md5_60
from ..storage import store


def filter_by_label(nodes: DataFrame, labels: list[str]) -> DataFrame:
    return nodes.where(F.col("label").isin(labels)).select("tid", "nid", "label")


def roots(nodes: DataFrame) -> DataFrame:
    return nodes.where(F.col("pid").eqNullSafe(F.lit(None))).select("tid", "nid", "label")


def inner_nodes(nodes: DataFrame) -> DataFrame:
    kids = nodes.where("pid IS NOT NULL").select("tid", F.col("pid").alias("nid"))
    return nodes.select("tid", "nid", "label").join(kids, ["tid", "nid"], "left_semi")


def leaves(nodes: DataFrame) -> DataFrame:
    # Both sides are all nodes: by its estimate, which exploded rows do not enter, Spark would send one to the driver.
    kids = nodes.where("pid IS NOT NULL").select("tid", F.col("pid").alias("nid")).hint("merge")
    return nodes.select("tid", "nid", "label").join(kids, ["tid", "nid"], "left_anti")


def subtree_of(nodes: DataFrame, nid: str) -> DataFrame:
    return nodes.where((F.col("nid") == nid) | F.col("nid").startswith(nid + ".")).select("tid", "nid", "label")


def validate_forest(nodes: DataFrame) -> DataFrame:
    """(fault, trees): trees without one root, with an orphan, with a key twice, with nodes in a cycle, or with a path
    unlike their depth."""
    root = nodes.groupBy("tid").agg(F.count(F.when(F.col("pid").isNull(), 1)).alias("c")).where("c <> 1").select(F.lit("roots").alias("fault"), "tid")
    up = nodes.select("tid", F.col("nid").alias("pid"))
    orphan = nodes.where("pid IS NOT NULL").join(up, ["tid", "pid"], "left_anti").select(F.lit("orphan").alias("fault"), "tid").distinct()
    twice = nodes.groupBy("tid", "nid").count().where("count > 1").select(F.lit("twice").alias("fault"), "tid").distinct()
    cycle = in_cycles(nodes).select(F.lit("cycle").alias("fault"), "tid").distinct()
    out = root.unionByName(orphan).unionByName(twice).unionByName(cycle)
    if "path" in nodes.columns:
        out = out.unionByName(nodes.where(F.size("path") != F.col("depth") + 1).select(F.lit("depth").alias("fault"), "tid").distinct())
    return out.groupBy("fault").agg(F.count("*").alias("trees"))


def in_cycles(nodes: DataFrame) -> DataFrame:
    """(tid, nid) of nodes whose pointers upwards never end: after as many doublings as the largest tree's size has bits,
    every other node has come to a root or to a missing parent."""
    most = nodes.groupBy("tid").count().agg(F.max("count")).first()[0] or 1
    state = store(nodes.where("pid IS NOT NULL").select("tid", "nid", F.col("pid").alias("up")).distinct())
    for _ in range(int(most).bit_length()):
        if state.isEmpty():
            break
        # What has no pointer of its own is a root or missing: who points there is done.
        hop = state.select("tid", F.col("nid").alias("up"), F.col("up").alias("next"))
        state = store(state.join(hop, ["tid", "up"]).select("tid", "nid", F.col("next").alias("up")).distinct())
    return state.select("tid", "nid")


def nav_parent(nodes: DataFrame) -> DataFrame:
    up = nodes.select("tid", F.col("nid").alias("pid"), F.col("label").alias("parent"))
    return nodes.join(up, ["tid", "pid"]).select("tid", "nid", "label", "parent")


def nav_children(nodes: DataFrame) -> DataFrame:
    kids = nodes.where("pid IS NOT NULL").groupBy("tid", F.col("pid").alias("nid")).agg(F.count("*").alias("children"))
    return nodes.join(kids, ["tid", "nid"], "left").select("tid", "nid", F.coalesce("children", F.lit(0)).alias("children"))


def nav_ancestors(nodes: DataFrame) -> DataFrame:
    """(tid, nid, ancestor): keys hold those of all ancestors."""
    parts = F.split("nid", r"\.")
    ups = F.when(F.size(parts) > 1, F.transform(F.sequence(F.lit(1), F.size(parts) - 1), lambda k: F.array_join(F.slice(parts, 1, k), ".")))
    return nodes.select("tid", "nid", F.explode(ups).alias("ancestor"))


def nav_descendants(nodes: DataFrame) -> DataFrame:
    return nav_ancestors(nodes).groupBy("tid", F.col("ancestor").alias("nid")).agg(F.count("*").alias("descendants"))


def depth_recursive(nodes: DataFrame, rounds: int = 64) -> DataFrame:
    """(tid, nid, depth) from parent pointers alone: each round doubles the length of the pointers. Cycles raise."""
    state = store(nodes.select("tid", "nid", F.col("pid").alias("up"), F.when(F.col("pid").isNull(), 0).otherwise(1).cast("long").alias("depth")))
    for _ in range(rounds):
        if state.where("up IS NOT NULL").isEmpty():
            return state.select("tid", "nid", "depth")
        hop = state.select("tid", F.col("nid").alias("up"), F.col("up").alias("next"), F.col("depth").alias("more"))
        state = store(state.join(hop, ["tid", "up"], "left").select("tid", "nid", F.col("next").alias("up"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")))
    raise RuntimeError("pointers never end: the forest has cycles")


def join_size_band(a: DataFrame, b: DataFrame, tau: int) -> DataFrame:
    """(ltid, rtid) of trees whose sizes differ by at most tau: bands of tau + 1 sizes meet by equality."""
    left = a.groupBy("tid").agg(F.max("n").alias("ln")).withColumn("band", F.explode(F.array(*((F.floor(F.col("ln") / (tau + 1)) + d) for d in (-1, 0, 1)))))
    right = b.groupBy("tid").agg(F.max("n").alias("rn")).withColumn("band", F.floor(F.col("rn") / (tau + 1)))
    return left.withColumnRenamed("tid", "ltid").join(right.withColumnRenamed("tid", "rtid"), "band").where(F.abs(F.col("ln") - F.col("rn")) <= tau).select("ltid", "rtid")


def matched_trees(idx: DataFrame, matches: DataFrame) -> DataFrame:
    return idx.select("tid").distinct().join(matches.select(F.col("ltid").alias("tid")), "tid", "left_semi")


def unmatched_trees(idx: DataFrame, matches: DataFrame) -> DataFrame:
    return idx.select("tid").distinct().join(matches.select(F.col("ltid").alias("tid")), "tid", "left_anti")


def private_grams(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("gram").distinct().join(b.select("gram"), "gram", "left_anti")


def best_match_outer(idx: DataFrame, matches: DataFrame) -> DataFrame:
    best = matches.groupBy("ltid").agg(F.min(F.struct("dist", "rtid")).alias("m"))
    trees = idx.select(F.col("tid").alias("ltid")).distinct()
    return trees.join(best, "ltid", "left").select("ltid", F.col("m.rtid").alias("rtid"), F.col("m.dist").alias("dist"))


def gram_diff_report(a: DataFrame, b: DataFrame) -> DataFrame:
    """(tid, shared, missing, extra) of trees of one id."""
    x, y = a.select("tid", "gram", F.col("cnt").alias("x")), b.select("tid", "gram", F.col("cnt").alias("y"))
    both = x.join(y, ["tid", "gram"], "full_outer").fillna(0, ["x", "y"])
    return both.groupBy("tid").agg(F.sum(F.least("x", "y")).alias("shared"), F.sum(F.greatest(F.col("x") - F.col("y"), F.lit(0))).alias("missing"), F.sum(F.greatest(F.col("y") - F.col("x"), F.lit(0))).alias("extra"))


def explain_pair(profile_a: DataFrame, profile_b: DataFrame) -> DataFrame:
    """(tid, gram, state, cnt): shared, missing and extra grams of trees of one id, readable."""
    x = profile_a.groupBy("tid", "gram").agg(F.count("*").alias("x"))
    y = profile_b.groupBy("tid", "gram").agg(F.count("*").alias("y"))
    both = x.join(y, ["tid", "gram"], "full_outer").fillna(0, ["x", "y"])
    states = F.array(
        F.struct(F.lit("shared").alias("state"), F.least("x", "y").alias("cnt")),
        F.struct(F.lit("missing").alias("state"), (F.col("x") - F.least("x", "y")).alias("cnt")),
        F.struct(F.lit("extra").alias("state"), (F.col("y") - F.least("x", "y")).alias("cnt")),
    )
    return both.select("tid", "gram", F.inline(states)).where("cnt > 0")


def distinct_grams(idx: DataFrame) -> DataFrame:
    return idx.agg(F.count_distinct("gram").alias("grams"))


def approx_distinct_grams(idx: DataFrame, error: float = 0.02) -> DataFrame:
    return idx.agg(F.approx_count_distinct("gram", error).alias("grams"))


def size_percentiles(idx: DataFrame) -> DataFrame:
    n = idx.groupBy("tid").agg(F.max("n").alias("n"))
    return n.agg(*(F.round(F.expr(f"percentile(n, {q / 100})"), 6).alias(f"p{q}") for q in (25, 50, 75, 90)))


def matches_rollup(rows: DataFrame, keys: list[str], cube: bool = False) -> DataFrame:
    """Counts and mean distances by the keys with all subtotals."""
    return (rows.cube(*keys) if cube else rows.rollup(*keys)).agg(F.count("*").alias("matches"), F.round(F.avg("dist"), 6).alias("avg_dist"))


def pr_pivot(curves: DataFrame, taus: list[int]) -> DataFrame:
    """One row per name with the recall at each threshold (name, tau, recall)."""
    return curves.groupBy("name").pivot("tau", taus).agg(F.max("recall")).select("name", *(F.col(str(t)).alias(f"tau_{t}") for t in taus))


def match_ranking(matches: DataFrame, tiles: int = 4) -> DataFrame:
    w = W.partitionBy("ltid").orderBy("dist", "rtid")
    d = W.partitionBy("ltid").orderBy("dist")
    return matches.select("ltid", "rtid", "dist", F.rank().over(d).cast("long").alias("rank"), F.dense_rank().over(d).cast("long").alias("dense_rank"), F.round(F.percent_rank().over(d), 6).alias("percent_rank"), F.ntile(tiles).over(w).cast("long").alias("tile"))


def running_recall(matches: DataFrame, truth: DataFrame) -> DataFrame:
    """(dist, hits, running): true pairs found up to each distance."""
    per = matches.join(truth, ["ltid", "rtid"]).groupBy("dist").agg(F.count("*").alias("hits"))
    return per.select("dist", "hits", F.sum("hits").over(W.orderBy("dist").rowsBetween(W.unboundedPreceding, 0)).alias("running"))


def dist_range_frame(matches: DataFrame, width: int = 2) -> DataFrame:
    """(ltid, rtid, dist, near): matches of the same tree at distances within ``width`` below."""
    w = W.partitionBy("ltid").orderBy("dist").rangeBetween(-width, 0)
    return matches.select("ltid", "rtid", "dist", F.count("*").over(w).alias("near"))


def hot_grams(idx: DataFrame, k: int = 20) -> DataFrame:
    """The k grams of most trees: a top-k report."""
    return idx.groupBy("gram").agg(F.count("*").alias("trees")).orderBy(F.desc("trees"), "gram").limit(k)


def closest_pairs(matches: DataFrame, k: int = 20) -> DataFrame:
    return matches.select("ltid", "rtid", "dist").orderBy("dist", "ltid", "rtid").limit(k)


def forest_union(*forests: DataFrame) -> DataFrame:
    """One forest of several, tree ids spread so that they stay apart: tid * number + which."""
    out = None
    for k, f in enumerate(forests):
        part = f.withColumn("tid", F.col("tid") * len(forests) + k)
        out = part if out is None else out.unionByName(part)
    return out


def sample_trees(nodes: DataFrame, percent: int, seed: str = "t") -> DataFrame:
    """A sample of whole trees by hash of their id: the same trees in every run and engine."""
    return nodes.where(md5_60(F.concat_ws("|", F.lit(seed), F.col("tid").cast("string"))) % 100 < percent)


def sample_stratified(idx: DataFrame, width: int, percent: int, seed: str = "u") -> DataFrame:
    """(tid, n, stratum) of about ``percent`` of the trees of each size class of ``width`` grams, drawn by hash."""
    n = idx.groupBy("tid").agg(F.max("n").alias("n")).withColumn("stratum", F.floor(F.col("n") / width))
    return n.where(md5_60(F.concat_ws("|", F.lit(seed), F.col("tid").cast("string"), F.col("stratum").cast("string"))) % 100 < percent)


def implode_index(idx: DataFrame) -> DataFrame:
    return idx.groupBy("tid").agg(F.array_sort(F.collect_list(F.struct("gram", "cnt"))).alias("bag"))


def explode_index(imploded: DataFrame) -> DataFrame:
    rows = imploded.select("tid", F.inline("bag"))
    return rows.select("tid", "gram", "cnt", F.sum("cnt").over(W.partitionBy("tid")).alias("n"))


def version_asof(versions: DataFrame, times: DataFrame) -> DataFrame:
    """(key, at, version): the latest version of each key at each time, by one sort of both (key, ts, version; key, at)."""
    rows = versions.select("key", F.col("ts").alias("t"), "version", F.lit(0).alias("ask")).unionByName(times.select("key", F.col("at").alias("t"), F.lit(None).cast("long").alias("version"), F.lit(1).alias("ask")))
    w = W.partitionBy("key").orderBy("t", "ask").rowsBetween(W.unboundedPreceding, 0)
    return rows.withColumn("version", F.last("version", ignorenulls=True).over(w)).where("ask = 1").select("key", F.col("t").alias("at"), "version")


def version_interval(versions: DataFrame) -> DataFrame:
    """(key, version, from_ts, to_ts): the interval in which each version holds."""
    w = W.partitionBy("key").orderBy("ts", "version")
    return versions.select("key", "version", F.col("ts").alias("from_ts"), F.lead("ts").over(w).alias("to_ts"))
