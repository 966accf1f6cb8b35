"""Accuracy of matches against a truth, and statistics of forests and indexes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..storage import store
from . import rows as tree_rows
from . import tally


def precision_recall(matches: DataFrame, truth: DataFrame, taus: list[int]) -> DataFrame:
    """(tau, returned, hits, relevant, precision, recall) at each threshold.

    Matches are summed per distance first, so that the grid of thresholds costs a few rows.
    """
    marked = matches.join(truth.withColumn("hit", F.lit(1)), ["ltid", "rtid"], "left")
    per = marked.groupBy("dist").agg(F.count("*").alias("c"), F.count("hit").alias("h"))
    grid = matches.sparkSession.createDataFrame([(t,) for t in taus], "tau long")
    rows = grid.join(per, F.col("dist") <= F.col("tau"), "left").groupBy("tau").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("returned"), F.coalesce(F.sum("h"), F.lit(0)).alias("hits"))
    return _rates(rows.crossJoin(truth.agg(F.count("*").alias("relevant"))))  # one row


def split_by_classes(a: DataFrame, b: DataFrame, common_share: float = 0.01, common_least: int = 20, hint: str | None = None) -> tuple[tuple[DataFrame, DataFrame], tuple[DataFrame, DataFrame], DataFrame, DataFrame]:
    """((tid, cls, n), (cls, n, trees)) of either index, (lc, rc, base) of classes that share common grams and (ltid, rtid,
    rare) of trees that share rarer ones. Trees of equal size with equal common parts are a class. ``hint``: how grams meet.
    """
    a, b = store(a), store(b)
    trees = a.select("tid").unionAll(b.select("tid")).distinct().count()
    least = max(common_least, common_share * trees)
    df = a.select("gram").unionAll(b.select("gram")).groupBy("gram").agg(F.count("*").alias("df"))
    common = store(df.where(F.col("df") > least).select("gram"))

    def classed(idx: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
        part = idx.join(common, "gram", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_list(F.struct("gram", "cnt"))).alias("part"))
        own = idx.groupBy("tid").agg(F.max("n").alias("n")).join(part, "tid", "left")
        own = store(own.withColumn("cls", F.xxhash64("n", "part")))
        sizes = store(own.groupBy("cls").agg(F.first("n").alias("n"), F.count("*").alias("trees"), F.first("part").alias("part")))
        return own.select("tid", "cls", "n"), sizes.select("cls", "n", "trees"), sizes.where("part IS NOT NULL").select("cls", F.inline("part"))

    hinted = lambda df: df.hint(hint) if hint else df
    (ta, ca, ga), (tb, cb, gb) = classed(a), classed(b)
    met = ga.select(F.col("cls").alias("lc"), "gram", F.col("cnt").alias("x")).join(hinted(gb.select(F.col("cls").alias("rc"), "gram", F.col("cnt").alias("y"))), "gram")
    met = store(met.groupBy("lc", "rc").agg(F.sum(F.least("x", "y")).alias("base")))
    rare_a, rare_b = (i.join(common, "gram", "left_anti") for i in (a, b))
    listed = rare_a.select(F.col("tid").alias("ltid"), "gram", F.col("cnt").alias("x")).join(hinted(rare_b.select(F.col("tid").alias("rtid"), "gram", F.col("cnt").alias("y"))), "gram")
    return (ta, ca), (tb, cb), met, listed.groupBy("ltid", "rtid").agg(F.sum(F.least("x", "y")).alias("rare"))


def distance_histogram(a: DataFrame, b: DataFrame, common_share: float = 0.01, common_least: int = 20) -> DataFrame:
    """(dist, pairs) over all pairs of two indexes, without listing them: the product of the collections in few rows.

    Grams of more than ``common_share`` of the trees are common. Trees of equal size with equal common parts are a class,
    and a pair that shares common grams alone has the distance of its classes: such pairs are counted by products of
    class sizes. Pairs that share rarer grams, met by equality, are moved to their own distances. The split only
    decides how much is listed; counts are exact. Suits collections with few classes. Copies of trees that are rows are counted
    by tally.histogram(), if it takes them.
    """
    beside = tree_rows.side_by_side(a, b)
    counts = tally.histogram(*beside) if beside else None
    if counts is not None:
        return a.sparkSession.createDataFrame(list(counts.items()), "dist long, pairs long")
    (ta, ca), (tb, cb), met, listed = split_by_classes(a, b, common_share, common_least)
    left, right = (c.select(F.col("cls").alias(k), F.col("n").alias(n), F.col("trees").alias(t)) for c, k, n, t in ((ca, "lc", "ln", "lt"), (cb, "rc", "rn", "rt")))
    classes = left.crossJoin(right).join(met, ["lc", "rc"], "left")  # classes, not trees
    every = classes.select((F.col("ln") + F.col("rn") - 2 * F.coalesce("base", F.lit(0))).alias("dist"), (F.col("lt") * F.col("rt")).alias("pairs"))
    listed = listed.join(ta.select(F.col("tid").alias("ltid"), F.col("cls").alias("lc"), F.col("n").alias("ln")), "ltid")
    listed = listed.join(tb.select(F.col("tid").alias("rtid"), F.col("cls").alias("rc"), F.col("n").alias("rn")), "rtid")
    listed = listed.join(met, ["lc", "rc"], "left").withColumn("far", F.col("ln") + F.col("rn") - 2 * F.coalesce("base", F.lit(0)))
    moves = F.array(F.struct(F.col("far").alias("dist"), F.lit(-1).cast("long").alias("pairs")), F.struct((F.col("far") - 2 * F.col("rare")).alias("dist"), F.lit(1).cast("long").alias("pairs")))
    return every.unionByName(listed.select(F.inline(moves))).groupBy("dist").agg(F.sum("pairs").alias("pairs")).where("pairs <> 0")


def curve_from(histogram: DataFrame, true_distances: DataFrame, relevant: int | DataFrame, taus: list[int]) -> DataFrame:
    """precision_recall() from counts of all pairs per distance and the distances (dist) of the true pairs."""
    true = true_distances.groupBy("dist").agg(F.count("*").alias("h"))
    return curve_of_counts(histogram.join(true, "dist", "left").select("dist", F.col("pairs").alias("c"), F.coalesce("h", F.lit(0)).alias("h")), relevant, taus)


def curve_of_counts(per: DataFrame, relevant: int | DataFrame, taus: list[int]) -> DataFrame:
    """precision_recall() from (dist, c, h): pairs and true pairs at each distance."""
    spark = per.sparkSession
    grid = spark.createDataFrame([(t,) for t in taus], "tau long")
    rows = grid.join(per, F.col("dist") <= F.col("tau"), "left").groupBy("tau").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("returned"), F.coalesce(F.sum("h"), F.lit(0)).alias("hits"))
    total = spark.createDataFrame([(relevant,)], "relevant long") if isinstance(relevant, int) else relevant
    return _rates(rows.crossJoin(F.broadcast(total)))  # one row


def _rates(rows: DataFrame) -> DataFrame:
    return rows.select(
        "tau", "returned", "hits", "relevant",
        F.when(F.col("returned") > 0, F.round(F.col("hits") / F.col("returned"), 6)).otherwise(1.0).alias("precision"),
        F.when(F.col("relevant") > 0, F.round(F.col("hits") / F.col("relevant"), 6)).otherwise(1.0).alias("recall"),
    )


def f1(curve: DataFrame) -> DataFrame:
    total = F.col("returned") + F.col("relevant")
    return curve.select("tau", F.when(total > 0, F.round(2 * F.col("hits") / total, 6)).otherwise(1.0).alias("f1"))


def best_threshold(curve: DataFrame) -> DataFrame:
    """(tau, f1) of the best threshold, the smallest of equals."""
    return f1(curve).orderBy(F.desc("f1"), "tau").limit(1)


def average_precision(curve: DataFrame) -> DataFrame:
    step = F.col("recall") - F.coalesce(F.lag("recall").over(W.orderBy("tau")), F.lit(0.0))
    return curve.select((step * F.col("precision")).alias("a")).agg(F.round(F.sum("a"), 6).alias("average_precision"))


def forest_stats(nodes: DataFrame) -> DataFrame:
    per = nodes.groupBy("tid").agg(F.count("*").alias("n"), F.max("depth").alias("d"), F.sum("depth").alias("s"))
    return per.agg(
        F.count("*").alias("trees"), F.sum("n").alias("nodes"), F.round(F.avg("n"), 6).alias("avg_nodes"), F.max("n").alias("max_nodes"),
        F.round(F.sum("s") / F.sum("n"), 6).alias("avg_depth"), F.max("d").cast("long").alias("max_depth"),
    )


def fanout_histogram(nodes: DataFrame) -> DataFrame:
    f = nodes.where("pid IS NOT NULL").groupBy("tid", "pid").agg(F.count("*").alias("f"))
    return f.groupBy("f").agg(F.count("*").alias("sets"))


def index_stats(idx: DataFrame) -> DataFrame:
    return idx.agg(F.count_distinct("tid").alias("trees"), F.sum("cnt").alias("grams"), F.count("*").alias("rows"), F.count_distinct("gram").alias("distinct_grams"))
