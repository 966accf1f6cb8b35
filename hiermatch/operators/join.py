"""Distances and joins over bags of grams. Results are matches(ltid, rtid, overlap, dist)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import map_bag_overlap
from ..spec import GramSpec
from ..storage import store
from . import blocks, flat
from . import rows as tree_rows
from .evaluate import precision_recall, split_by_classes
from .index import bag_maps, build_index


def left_of(idx: DataFrame) -> DataFrame:
    return idx.select(F.col("tid").alias("ltid"), "gram", F.col("cnt").alias("lcnt"), F.col("n").alias("ln"))


def right_of(idx: DataFrame) -> DataFrame:
    return idx.select(F.col("tid").alias("rtid"), "gram", F.col("cnt").alias("rcnt"), F.col("n").alias("rn"))


def sizes_of(idx: DataFrame) -> DataFrame:
    return idx.groupBy("tid").agg(F.max("n").alias("n"))


def overlaps(a: DataFrame, b: DataFrame, tau: int | None = None, hint: str | None = None, self_join: bool = False) -> DataFrame:
    """(ltid, rtid, ln, rn, overlap) of pairs with a gram in common: an equality join on grams, then a sum.

    A baseline: a gram of many trees gives the product of both counts, and grams of schema labels are in nearly all
    trees. join() meets the same pairs by their rarest grams.
    ``tau`` drops pairs whose sizes differ by more before the sum. ``hint``: merge, shuffle_hash or broadcast.
    """
    right = right_of(b).hint(hint) if hint else right_of(b)
    rows = left_of(a).join(right, "gram")
    if self_join:
        rows = rows.where("ltid < rtid")
    if tau is not None:
        rows = rows.where(F.abs(F.col("ln") - F.col("rn")) <= tau)
    return rows.groupBy("ltid", "rtid").agg(F.max("ln").alias("ln"), F.max("rn").alias("rn"), F.sum(F.least("lcnt", "rcnt")).alias("overlap"))


DIST = "ln + rn - 2 * overlap"


def _matches(rows: DataFrame) -> DataFrame:
    return rows.select("ltid", "rtid", "overlap", F.expr(DIST).alias("dist"))


def gram_join(a: DataFrame, b: DataFrame, tau: int) -> DataFrame:
    """The baseline: pairs within ``tau`` that share a gram, by the plain equality join of trees."""
    return _matches(overlaps(a, b, tau)).where(F.col("dist") <= tau)


def _sharing(ta: DataFrame, tb: DataFrame, met: DataFrame, listed: DataFrame) -> DataFrame:
    """(ltid, rtid, ln, rn, overlap) of the pairs that share rarer grams, from split_by_classes()."""
    rare = listed.join(ta.select(F.col("tid").alias("ltid"), F.col("cls").alias("lc"), F.col("n").alias("ln")), "ltid")
    rare = rare.join(tb.select(F.col("tid").alias("rtid"), F.col("cls").alias("rc"), F.col("n").alias("rn")), "rtid").join(met, ["lc", "rc"], "left")
    return rare.select("ltid", "rtid", "ln", "rn", (F.coalesce("base", F.lit(0)) + F.col("rare")).alias("overlap"))


def equi(a: DataFrame, b: DataFrame, tau: int, strategy: str | None = None) -> DataFrame:
    """Pairs within ``tau`` that share a gram. ``strategy``: merge, hash or broadcast joins of grams; None: by blocks.

    Joins of grams pair classes of trees by grams that many have and trees by the rarer ones. Trees of two classes are
    listed if the classes are near, or if they share rarer grams: pairs that are far are never rows.
    """
    if strategy is None:
        return _matches(blocks.overlaps(a, b, tau))
    hint = {"merge": "merge", "hash": "shuffle_hash", "broadcast": "broadcast"}[strategy]
    (ta, ca), (tb, cb), met, listed = split_by_classes(a, b, hint=hint)
    far = F.col("ln") + F.col("rn") - 2 * F.col("base")
    left, right = (c.select(F.col("cls").alias(k), F.col("n").alias(n)) for c, k, n in ((ca, "lc", "ln"), (cb, "rc", "rn")))
    near = met.join(left, "lc").join(right, "rc").where(far <= tau)
    x, y = ta.select(F.col("tid").alias("ltid"), F.col("cls").alias("lc")), tb.select(F.col("tid").alias("rtid"), F.col("cls").alias("rc"))
    rare = store(_sharing(ta, tb, met, listed))
    alike = near.join(x, "lc").join(y, "rc").select("ltid", "rtid", "ln", "rn", F.col("base").alias("overlap"))
    return _matches(alike.join(rare.select("ltid", "rtid"), ["ltid", "rtid"], "left_anti").unionByName(rare)).where(F.col("dist") <= tau)


def _small_classes(idx: DataFrame, tau: int) -> tuple[DataFrame, DataFrame]:
    """((tid, n, bag), (n, bag, trees)) of trees of at most ``tau`` grams: members, and classes of equal gram sets and sizes."""
    members = idx.where(F.col("n") <= tau).groupBy("tid").agg(F.max("n").cast("int").alias("n"), F.array_sort(F.collect_set("gram")).alias("bag"))
    members = store(members)
    return members, store(members.groupBy("n", "bag").agg(F.count("*").alias("trees")))


def disjoint_pairs(a: DataFrame, b: DataFrame, tau: int, self_join: bool = False) -> DataFrame:
    """Pairs within ``tau`` that share no gram: both are no larger than tau together. Few trees are so small.

    Trees of equal gram sets are one class. Of two classes that hold the commonest gram none is looked at: where all
    trees have one, as under a common root label, nothing is left. Classes meet by equality of size and of whether
    they hold that gram; members come back for classes that are disjoint, and each such pair is a result.
    """
    left, left_classes = _small_classes(a, tau)
    right, right_classes = (left, left_classes) if self_join else _small_classes(b, tau)
    both = left_classes if self_join else left_classes.unionByName(right_classes)
    common = both.select(F.explode("bag").alias("gram"), "trees").groupBy("gram").agg(F.sum("trees").alias("trees"))
    common = common.agg(F.max_by("gram", F.struct("trees", "gram")).alias("common"))  # one row

    def marked(classes: DataFrame) -> DataFrame:
        return classes.select("n", "bag").crossJoin(F.broadcast(common)).withColumn("has", F.array_contains("bag", F.col("common"))).drop("common")

    x = marked(left_classes).select(
        F.col("n").alias("ln"), F.col("bag").alias("lbag"), F.explode(F.sequence(F.lit(0), F.lit(tau) - F.col("n"))).alias("rn"),
        F.when(F.col("has"), F.array(F.lit(False))).otherwise(F.array(F.lit(False), F.lit(True))).alias("may"),
    ).withColumn("has", F.explode("may")).drop("may")
    y = marked(right_classes).select(F.col("n").alias("rn"), F.col("bag").alias("rbag"), "has")
    apart = x.join(y, ["rn", "has"]).where(~F.arrays_overlap("lbag", "rbag")).select("ln", "lbag", "rn", "rbag")
    out = apart.join(left.select(F.col("tid").alias("ltid"), F.col("n").alias("ln"), F.col("bag").alias("lbag")), ["ln", "lbag"])
    out = out.join(right.select(F.col("tid").alias("rtid"), F.col("n").alias("rn"), F.col("bag").alias("rbag")), ["rn", "rbag"])
    if self_join:
        out = out.where("ltid < rtid")
    return out.select("ltid", "rtid", F.lit(0).cast("long").alias("overlap"), (F.col("ln") + F.col("rn")).cast("long").alias("dist"))


def complete(a: DataFrame, b: DataFrame, tau: int, strategy: str | None = None) -> DataFrame:
    """All pairs within ``tau``: the equality join and the pairs that share nothing."""
    a, b = store(a), store(b)
    return equi(a, b, tau, strategy).unionByName(disjoint_pairs(a, b, tau))


def nested_loop(a: DataFrame, b: DataFrame, tau: int, max_pairs: float = 5e8) -> DataFrame:
    """The baseline: the distance of every pair. Refused beyond ``max_pairs``, for its cost is the product of both sizes."""
    left, right = bag_maps(a), bag_maps(b)
    pairs = left.count() * right.count()
    if pairs > max_pairs:
        raise ValueError(f"{pairs} pairs: use join() instead")
    rows = left.select(F.col("tid").alias("ltid"), F.col("bag").alias("lbag"), F.col("n").alias("ln")).crossJoin(right.select(F.col("tid").alias("rtid"), F.col("bag").alias("rbag"), F.col("n").alias("rn")))
    return _matches(rows.select("ltid", "rtid", "ln", "rn", map_bag_overlap(F.col("lbag"), F.col("rbag")).alias("overlap"))).where(F.col("dist") <= tau)


def for_pairs(a: DataFrame, b: DataFrame, pairs: DataFrame) -> DataFrame:
    """Distances of given pairs (ltid, rtid); trees that the indexes lack give none."""
    sized = pairs.select("ltid", "rtid").distinct().join(sizes_of(b).select(F.col("tid").alias("rtid"), F.col("n").alias("rn")), "rtid")
    met = sized.join(left_of(a), "ltid").join(right_of(b).select("rtid", "gram", "rcnt"), ["rtid", "gram"], "left")
    shared = F.sum(F.least("lcnt", F.coalesce("rcnt", F.lit(0))))
    return _matches(met.groupBy("ltid", "rtid").agg(F.max("ln").alias("ln"), F.max("rn").alias("rn"), shared.alias("overlap")))


def same_trees(a: DataFrame, b: DataFrame) -> DataFrame:
    """Distances of the trees that have one id in both indexes: bags meet by tree and gram, and no pair is listed. Two copies of
    trees that are rows meet within the row."""
    beside = tree_rows.side_by_side(a, b)
    if beside:
        root, both = beside
        met = both.mapInArrow(lambda batches: flat.bags_met(batches, root), "tid long, ln long, rn long, overlap long")
        return _matches(met.select(F.col("tid").alias("ltid"), F.col("tid").alias("rtid"), "ln", "rn", "overlap"))
    x, y = left_of(a).withColumnRenamed("ltid", "tid"), right_of(b).withColumnRenamed("rtid", "tid")
    met = x.join(y, ["tid", "gram"], "full_outer").groupBy("tid").agg(
        F.max("ln").alias("ln"), F.max("rn").alias("rn"), F.sum(F.least(F.coalesce("lcnt", F.lit(0)), F.coalesce("rcnt", F.lit(0)))).alias("overlap")
    )
    return _matches(met.where("ln IS NOT NULL AND rn IS NOT NULL").select(F.col("tid").alias("ltid"), F.col("tid").alias("rtid"), "ln", "rn", "overlap"))


def verified(a: DataFrame, b: DataFrame, pairs: DataFrame, tau: int) -> DataFrame:
    """The pairs within ``tau`` of candidates that share a gram."""
    met = pairs.join(left_of(a), "ltid").join(right_of(b), ["rtid", "gram"])
    got = met.groupBy("ltid", "rtid").agg(F.max("ln").alias("ln"), F.max("rn").alias("rn"), F.sum(F.least("lcnt", "rcnt")).alias("overlap"))
    return _matches(got).where(F.col("dist") <= tau)


def tokens(idx: DataFrame, frequency: DataFrame, most: int | None = None) -> DataFrame:
    """(tid, gram, k, n, pos): occurrences k of each gram as single tokens, rarest first within the tree; the first ``most``."""
    rows = idx.join(frequency, "gram")
    by_tree = W.partitionBy("tid").orderBy("df", "gram")
    if most is not None:
        rows = rows.withColumn("rank", F.row_number().over(by_tree)).where(F.col("rank") <= most)
    upto = F.col("cnt").cast("int") if most is None else F.least(F.col("cnt").cast("int"), F.lit(most))
    before = F.coalesce(F.sum("cnt").over(by_tree.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumn("before", before).select("tid", "gram", "n", "before", F.explode(F.sequence(F.lit(1), upto)).alias("k"))
    rows = rows.select("tid", "gram", "k", "n", (F.col("before") + F.col("k")).cast("int").alias("pos"))
    return rows if most is None else rows.where(F.col("pos") <= most)


def prefixes(a: DataFrame, b: DataFrame | None, tau: int) -> tuple[DataFrame, DataFrame]:
    """The tau + 1 rarest tokens of each tree of both indexes, under one order; b None: of one index, once."""
    every = a.select("gram") if b is None else a.select("gram").unionAll(b.select("gram"))
    df = every.groupBy("gram").agg(F.count("*").alias("df"))
    left = store(tokens(a, df, tau + 1))
    return left, left if b is None else store(tokens(b, df, tau + 1))


def prefix_candidates(a: DataFrame, b: DataFrame | None, tau: int, positional: bool = True, made: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(ltid, rtid) that share one of their tau + 1 rarest tokens: any pair within tau that shares a token does.

    ``b`` None: pairs ltid < rtid of one index. ``positional``: drop pairs whose remaining tokens cannot make up the
    overlap needed.
    """
    left, right = made or prefixes(a, b, tau)
    x = left.select(F.col("tid").alias("ltid"), "gram", "k", F.col("n").alias("ln"), F.col("pos").alias("lp"))
    y = right.select(F.col("tid").alias("rtid"), "gram", "k", F.col("n").alias("rn"), F.col("pos").alias("rp"))
    rows = x.join(y, ["gram", "k"]).where(F.abs(F.col("ln") - F.col("rn")) <= tau)
    if b is None:
        rows = rows.where("ltid < rtid")
    if not positional:
        return rows.select("ltid", "rtid").distinct()
    # Tokens before the first shared one are unshared, and so is the difference of what follows it.
    rows = rows.groupBy("ltid", "rtid").agg(F.min(F.struct("lp", "rp", "ln", "rn")).alias("s"))
    rest = F.abs((F.col("s.ln") - F.col("s.lp")) - (F.col("s.rn") - F.col("s.rp")))
    return rows.where(F.col("s.lp") + F.col("s.rp") - 2 + rest <= tau).select("ltid", "rtid")


#: A candidate of the prefix join costs about as much as this many pairs of a block.
CANDIDATE_COST = 50


def by_blocks(a: DataFrame, b: DataFrame, left: DataFrame, right: DataFrame) -> bool:
    """Whether all pairs of trees in blocks are less work than the candidates of these prefixes: where trees differ by few
    tokens, their rarest ones are common too."""
    x, y = (p.groupBy("gram", "k").agg(F.count("*").cast("double").alias(c)) for p, c in ((left, "x"), (right, "y")))
    work = x.join(y, ["gram", "k"]).agg(F.sum(F.col("x") * F.col("y"))).first()[0] or 0.0
    trees = [float(i.select("tid").distinct().count()) for i in (a, b)]
    return trees[0] * trees[1] < CANDIDATE_COST * work


def prefix(a: DataFrame, b: DataFrame, tau: int, positional: bool = True, completed: bool = True) -> DataFrame:
    """All pairs within ``tau`` by prefix candidates and exact verification, or by blocks if that is less work. Both indexes
    are read from storage."""
    a, b = store(a), store(b)
    made = prefixes(a, b, tau)
    if by_blocks(a, b, *made):
        return _matches(blocks.overlaps(a, b, tau, share=not completed))
    found = verified(a, b, store(prefix_candidates(a, b, tau, positional, made)), tau)
    return found.unionByName(disjoint_pairs(a, b, tau)) if completed else found


def join(a: DataFrame, b: DataFrame, tau: int) -> DataFrame:
    """The join to use: prefix candidates, verified and completed."""
    return prefix(a, b, tau)


def self_join(idx: DataFrame, tau: int, completed: bool = True) -> DataFrame:
    """Pairs ltid < rtid of one collection within ``tau``."""
    idx = store(idx)
    made = prefixes(idx, None, tau)
    if by_blocks(idx, idx, *made):
        return _matches(blocks.overlaps(idx, None, tau, share=not completed))
    found = verified(idx, idx, store(prefix_candidates(idx, None, tau, made=made)), tau)
    return found.unionByName(disjoint_pairs(idx, idx, tau, self_join=True)) if completed else found


def normalised(rows: DataFrame, limit: float | None = None) -> DataFrame:
    """(ltid, rtid, ndist) from overlaps: the distance over the sum of both sizes, within [0, 1]."""
    out = rows.select("ltid", "rtid", F.round(F.expr(f"({DIST}) / cast(ln + rn as double)"), 6).alias("ndist"))
    return out if limit is None else out.where(F.col("ndist") <= limit)


def matrix(a: DataFrame, b: DataFrame) -> DataFrame:
    """Distances of all pairs, by blocks. The result has a row per pair; nothing else grows with their number."""
    return _matches(blocks.overlaps(a, b, share=False))


def class_matrix(a: DataFrame, b: DataFrame, share: bool = False) -> DataFrame:
    """matrix() told by classes: (kind, ltid, rtid, overlap, dist).

    Trees of one side with equal sizes and equal common grams are a class, named by its least tree. Kinds left and right
    give each tree (ltid) its class (rtid). Kind pair gives the trees that share rarer grams, kind class two classes: the
    distance of all their members that are no such pair. ``share``: only pairs that share a gram.
    """
    (ta, ca), (tb, cb), met, listed = split_by_classes(a, b)
    none = F.lit(None).cast("long")
    names = [t.groupBy("cls").agg(F.min("tid").alias("id")) for t in (ta, tb)]
    member = [t.join(x, "cls").select(F.lit(side).alias("kind"), F.col("tid").alias("ltid"), F.col("id").alias("rtid"), none.alias("overlap"), none.alias("dist"))
              for side, t, x in (("left", ta, names[0]), ("right", tb, names[1]))]
    left = ca.join(names[0], "cls").select(F.col("cls").alias("lc"), F.col("id").alias("ltid"), F.col("n").alias("ln"))
    right = cb.join(names[1], "cls").select(F.col("cls").alias("rc"), F.col("id").alias("rtid"), F.col("n").alias("rn"))
    both = met.join(left, "lc").join(right, "rc") if share else left.crossJoin(right).join(met, ["lc", "rc"], "left")  # classes, not trees
    told = _matches(both.withColumn("overlap", F.coalesce("base", F.lit(0)).cast("long")))
    pairs = _matches(_sharing(ta, tb, met, listed))
    return member[0].unionByName(member[1]).unionByName(told.withColumn("kind", F.lit("class"))).unionByName(pairs.withColumn("kind", F.lit("pair")))


def topk(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """The k nearest right trees of each left tree among those that share a gram: the nearest of every block, ranked."""
    rank = F.row_number().over(W.partitionBy("ltid").orderBy("dist", "rtid"))
    return _matches(blocks.nearest(a, b, k)).withColumn("rank", rank.cast("long")).where(F.col("rank") <= k)


def mutual_nearest(a: DataFrame, b: DataFrame, tau: int) -> DataFrame:
    """mutual_best() of the pairs within ``tau`` that share a gram, without listing them: both sides' nearest meet."""
    ahead = _matches(blocks.nearest(a, b, 1, tau)).groupBy("ltid").agg(F.min(F.struct("dist", "rtid", "overlap")).alias("m"))
    back = _matches(blocks.nearest(b, a, 1, tau)).groupBy(F.col("ltid").alias("rtid")).agg(F.min(F.struct("dist", F.col("rtid").alias("ltid"))).alias("m"))
    ahead = ahead.select("ltid", "m.rtid", "m.overlap", "m.dist")
    return ahead.join(back.select("m.ltid", "rtid"), ["ltid", "rtid"]).select("ltid", "rtid", "overlap", "dist")


def mutual_best(matches: DataFrame) -> DataFrame:
    """Pairs that are each other's nearest, ties by the smaller id."""
    best_l = F.row_number().over(W.partitionBy("ltid").orderBy("dist", "rtid"))
    best_r = F.row_number().over(W.partitionBy("rtid").orderBy("dist", "ltid"))
    ranked = matches.select("ltid", "rtid", "overlap", "dist", best_l.alias("a"), best_r.alias("b"))
    return ranked.where("a = 1 AND b = 1").drop("a", "b")


def clusters(matches: DataFrame, rounds: int = 200) -> DataFrame:
    """(tid, cluster): connected components of matches by the least id, with pointer jumping each round.

    Rounds grow with the logarithm of the longest chain; more than ``rounds`` raise, for labels would be unfinished.
    """
    both = matches.select(F.col("ltid").alias("x"), F.col("rtid").alias("y"))
    both = store(both.unionByName(both.select(F.col("y").alias("x"), F.col("x").alias("y"))).distinct())
    state = store(both.groupBy("x").agg(F.min("y").alias("m")).select(F.col("x").alias("tid"), F.least("x", "m").alias("cluster")))
    for _ in range(rounds):
        near = both.join(state.select(F.col("tid").alias("y"), "cluster"), "y").groupBy("x").agg(F.min("cluster").alias("c"))
        jump = state.select(F.col("tid").alias("cluster"), F.col("cluster").alias("up"))
        new = state.join(near, state["tid"] == near["x"], "left").join(jump, "cluster", "left")
        new = store(new.select("tid", F.least("cluster", "c", "up").alias("cluster"), (F.least("c", "up") < F.col("cluster")).alias("moved")))
        state = new.select("tid", "cluster")
        if new.where("moved").isEmpty():
            return state
    raise RuntimeError(f"components are unfinished after {rounds} rounds")


def probe(idx: DataFrame, tree: DataFrame, tau: int, most_rows: int = 100_000, completed: bool = True) -> DataFrame:
    """Matches (ltid: probe, rtid: stored) of probe trees in a stored index.

    The probes' grams, if few enough, go to the index instead of a shuffle of it. Of an index that write_index()
    partitioned (column ``part``), only the folders of those grams are read.
    """
    tree = store(tree)
    small = tree.limit(most_rows + 1).count() <= most_rows
    within = idx
    if small and "part" in idx.columns:
        parts = int(idx.agg(F.max("part")).first()[0] or 0) + 1
        wanted = [r["part"] for r in tree.select(F.pmod("gram", F.lit(parts)).alias("part")).distinct().collect()]  # no more than there are folders
        within = idx.where(F.col("part").isin(wanted))
    if small:
        met = left_of(tree).hint("broadcast").join(right_of(within), "gram").where(F.abs(F.col("ln") - F.col("rn")) <= tau)
        got = met.groupBy("ltid", "rtid").agg(F.max("ln").alias("ln"), F.max("rn").alias("rn"), F.sum(F.least("lcnt", "rcnt")).alias("overlap"))
        found = _matches(got).where(F.col("dist") <= tau)
    else:
        found = prefix(tree, idx, tau, completed=False)
    return found.unionByName(disjoint_pairs(tree, idx, tau)) if completed else found


def join_work(a: DataFrame, b: DataFrame, tau: int) -> DataFrame:
    """(method, work): pairs of the nested loop, gram matches of the equality join, candidate rows of the prefix join."""
    a, b = store(a), store(b)
    na, nb = (x.agg(F.count_distinct("tid").alias("n")) for x in (a, b))
    loop = na.crossJoin(nb.withColumnRenamed("n", "m")).select(F.lit("nested loop").alias("method"), (F.col("n") * F.col("m")).alias("work"))
    fa, fb = (x.groupBy("gram").agg(F.count("*").alias(c)) for x, c in ((a, "x"), (b, "y")))
    gram = fa.join(fb, "gram").agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).alias("work")).select(F.lit("gram join").alias("method"), "work")
    df = a.select("gram").unionAll(b.select("gram")).groupBy("gram").agg(F.count("*").alias("df"))
    pa, pb = (tokens(x, df, tau + 1).groupBy("gram", "k").agg(F.count("*").alias(c)) for x, c in ((a, "x"), (b, "y")))
    pre = pa.join(pb, ["gram", "k"]).agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).alias("work")).select(F.lit("prefix join").alias("method"), "work")
    return loop.unionByName(gram).unionByName(pre)


def plan_cost(a: DataFrame, b: DataFrame, tau: int, budget: float = 1e12) -> dict[str, int]:
    """Estimated work of each strategy; refuses if the best one is beyond the budget."""
    work = {r["method"]: r["work"] for r in join_work(a, b, tau).collect()}
    if min(work["gram join"], work["prefix join"]) > budget:
        raise ValueError(f"too much work: {work}")
    return work


def label_bags(nodes: DataFrame) -> DataFrame:
    """The bags of labels alone, which ignore structure, as an index."""
    bags = nodes.groupBy("tid", F.col("label").alias("gram")).agg(F.count("*").alias("cnt"))
    return bags.select("tid", "gram", "cnt", F.sum("cnt").over(W.partitionBy("tid")).alias("n"))


def label_bag_distance(nodes_a: DataFrame, nodes_b: DataFrame) -> DataFrame:
    """Matches by the bags of labels alone."""
    return _matches(blocks.overlaps(label_bags(nodes_a), label_bags(nodes_b)))


def path_bag_distance(nodes_a: DataFrame, nodes_b: DataFrame) -> DataFrame:
    """Matches by the bags of root-to-node paths."""
    bags = [x.groupBy("tid", F.array_join("path", "/").alias("gram")).agg(F.count("*").alias("cnt")) for x in (nodes_a, nodes_b)]
    sized = [b.select("tid", "gram", "cnt", F.sum("cnt").over(W.partitionBy("tid")).alias("n")) for b in bags]
    return _matches(blocks.overlaps(*sized))


class Forest:
    """A collection of trees, to be indexed, joined and judged: Forest(nodes).index(spec).join(other, tau).evaluate(truth)."""

    def __init__(self, nodes: DataFrame, idx: DataFrame | None = None, spec: GramSpec | None = None):
        self.nodes, self.idx, self.spec = nodes, idx, spec

    def index(self, spec: GramSpec = GramSpec()) -> Forest:
        return Forest(self.nodes, store(build_index(self.nodes, spec)), spec)

    def join(self, other: Forest, tau: int) -> Matches:
        if self.idx is None or other.idx is None or self.spec != other.spec:
            raise ValueError("index both forests by one spec first")
        return Matches(join(self.idx, other.idx, tau), tau)


class Matches:
    """Pairs found within a threshold."""

    def __init__(self, rows: DataFrame, tau: int):
        self.rows, self.tau = rows, tau

    def evaluate(self, truth: DataFrame, taus: list[int] | None = None) -> DataFrame:
        """Precision and recall against truth(ltid, rtid) at the thresholds, by default at the join's own."""
        if taus and max(taus) > self.tau:
            raise ValueError("pairs were joined up to a smaller threshold")
        return precision_recall(self.rows, truth, taus or [self.tau])
