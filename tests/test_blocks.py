"""Pairs by blocks and by classes against the plain equality join of trees; plans and counts that must not grow with pairs."""

import random

import pytest
from pyspark.sql import functions as F

from hiermatch.operators import blocks, edit, evaluate, flat, index, join, noise, relops
from hiermatch.plans import queries, workloads
from hiermatch.sources import dialogue_rows, dialogue_tree, order_tree, supplier_tree
from hiermatch.storage import store

DIR = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def sides(spark):
    own = order_tree(spark, DIR).where("tid < 150")
    return store(index.build_index(own)), store(index.build_index(noise.make_noisy(own, 20, 20)[0]))


def same(x, y):
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()


@pytest.mark.parametrize("block", (60, 4096))
def test_blocks_give_all_pairs(sides, block):
    a, b = sides
    plain = join.overlaps(a, b)
    assert same(blocks.overlaps(a, b, block=block), plain)
    near = plain.where("ln + rn - 2 * overlap <= 20")
    assert same(blocks.overlaps(a, b, 20, block=block), near) and near.count() > 0
    assert same(blocks.overlaps(a, None, 20, block=block), join.overlaps(a, a, self_join=True).where("ln + rn - 2 * overlap <= 20"))
    assert blocks.overlaps(a, b, share=False, block=block).count() == a.select("tid").distinct().count() * b.select("tid").distinct().count()
    best = join.mutual_best(join.gram_join(a, b, 20))
    ahead = blocks.nearest(a, b, 3, block=block)
    assert ahead.exceptAll(plain).isEmpty() and ahead.select("ltid").distinct().count() == a.select("tid").distinct().count()
    assert same(join.mutual_nearest(a, b, 20), best)
    want = {r.tid: r.cluster for r in join.clusters(join.gram_join(a, a, 12).where("ltid < rtid")).collect()}
    assert {r.tid: r.cluster for r in join.clusters(blocks.spanning_edges(a, 12, block)).collect()} == want


def test_classes_give_the_near_pairs(sides):
    a, b = sides
    for strategy in ("merge", "hash"):
        assert same(join.equi(a, b, 20, strategy), join.gram_join(a, b, 20))


def test_pairs_are_not_shuffled(spark):
    """Far pairs are no rows before the result, and none of the result is moved."""
    frames = [queries.QUERIES[name](spark, DIR) for name in ("join_gram", "join_self", "join_normalised", "distance_path_bag")]
    own = supplier_tree(spark, DIR)
    frames += [join.label_bag_distance(own, noise.make_noisy(own, 20, 20)[0]), join.matrix(*queries.clean_and_noisy(spark, DIR, "supplier"))]
    for frame in frames:
        text = frame._jdf.queryExecution().executedPlan().toString()
        assert text.count("Exchange") <= 1 and "Join" not in text and text.index("MapInArrow") < text.index("Exchange")


@pytest.mark.parametrize("share", (False, True))
def test_class_matrix_holds_the_matrix(sides, share):
    """Membership, pairs of classes and pairs of trees, put together, are the matrix; every pair is told once."""
    told = store(join.class_matrix(*sides, share=share))
    of = lambda kind, tree, cls: told.where(F.col("kind") == kind).select(F.col("ltid").alias(tree), F.col("rtid").alias(cls))
    pairs = told.where("kind = 'pair'").drop("kind")
    far = told.where("kind = 'class'").select(F.col("ltid").alias("lc"), F.col("rtid").alias("rc"), "overlap", "dist")
    far = far.join(of("left", "ltid", "lc"), "lc").join(of("right", "rtid", "rc"), "rc").select("ltid", "rtid", "overlap", "dist")
    whole = far.join(pairs.select("ltid", "rtid"), ["ltid", "rtid"], "left_anti").unionByName(pairs)
    assert same(whole, join._matches(blocks.overlaps(*sides, share=share))) and pairs.count() > 0


def test_class_matrix_grows_with_classes(spark):
    ids = spark.range(3_000).select(F.col("id").alias("tid"), F.lit(1).cast("long").alias("gram"), F.lit(1).cast("long").alias("cnt"), F.lit(1).cast("long").alias("n"))
    assert join.class_matrix(ids, ids).count() == 6_001  # of 9 million pairs


def test_no_number_of_pairs_is_refused(spark):
    ids = spark.range(24_000).select(F.col("id").alias("tid"), F.lit(1).cast("long").alias("gram"), F.lit(1).cast("long").alias("cnt"), F.lit(1).cast("long").alias("n"))
    assert join.matrix(ids, ids).columns == ["ltid", "rtid", "overlap", "dist"]  # 576 million pairs


def test_curve_lists_no_matches(spark, sides):
    a, b = sides
    truth = a.select(F.col("tid").alias("ltid"), F.col("tid").alias("rtid")).distinct()
    plain = evaluate.precision_recall(join.matrix(a, b), truth, [0, 20, 40])
    relevant = a.select("tid").distinct().agg(F.count("*").alias("relevant"))
    assert same(evaluate.curve_from(evaluate.distance_histogram(a, b), join.same_trees(a, b).select("dist"), relevant, [0, 20, 40]), plain)
    told = queries.curve_of(spark, DIR, "supplier", 20, queries.TAUS)._jdf.queryExecution().analyzed().toString()
    assert "hit" not in told.split("hits")[0]


def test_leaves_are_not_broadcast(spark):
    found = relops.leaves(order_tree(spark, DIR))
    assert "Broadcast" not in found._jdf.queryExecution().executedPlan().toString()
    assert found.count() == order_tree(spark, DIR).where("nid LIKE '%.v'").count()


def test_patterns_are_measured_once():
    edit._known_distance.cache_clear()
    shape = lambda k: (("r", [(f"a{k}", [(f"x{k}", [])]), ("b", [])]), ("r", [("b", []), (f"a{k}", [(f"y{k}", [])])]))
    for measure, options in (("permutation_min", {"max_nodes": 9}), ("unordered_exact", {}), ("constrained", {}), ("sorted_ordered", {"tie": "desc"})):
        before = edit._known_distance.cache_info().misses
        got = {edit.distance(measure, *shape(k), **options) for k in range(50)}
        assert got == {edit.MEASURES[measure](*shape(0), **options)} and edit._known_distance.cache_info().misses == before + 1
    rng = random.Random(3)
    tree = lambda n: (rng.choice("abc"), [tree(n - 1) for _ in range(rng.randrange(3))] if n else [])
    for _ in range(200):
        a, b = tree(2), tree(2)
        for measure in ("ordered", "sorted_ordered", "constrained", "matching_heuristic", "with_moves_upper"):
            assert edit.distance(measure, a, b) == edit.MEASURES[measure](a, b), measure


def test_rank_agreement_counts_values(spark):
    rng = random.Random(5)
    rows = [(rng.randrange(6), rng.randrange(6)) for _ in range(400)]
    got = edit.rank_agreement(spark.createDataFrame(rows, "x long, y long"), "x", "y")
    ranks = lambda v: [sum(w < x for w in v) + (sum(w == x for w in v) + 1) / 2 for x in v]
    a, b = (ranks([r[k] for r in rows]) for k in (0, 1))
    m = (len(rows) + 1) / 2
    want = sum((x - m) * (y - m) for x, y in zip(a, b)) / (sum((x - m) ** 2 for x in a) * sum((y - m) ** 2 for y in b)) ** 0.5
    assert got.first().pairs == 400 and abs(got.first().spearman - want) < 2e-6
    flat = edit.rank_agreement(spark.createDataFrame([(1, 1), (1, 2)], "x long, y long"), "x", "y").first()
    assert flat.pairs == 2 and flat.spearman is None


@pytest.mark.parametrize(("cells", "stripe"), ((blocks.CELLS, blocks.STRIPE), (0, 50)))
def test_near_pairs(cells, stripe, monkeypatch):
    """Near pairs of two random sides against all distances, by tables of tokens and gram by gram, in stripes of any size."""
    pa = blocks.pa
    draw = random.Random(5)

    def side(many):
        bags = [{g: draw.randint(1, 3) for g in draw.sample(range(6), draw.randint(0, 4))} | {draw.randint(100, 160): 1} for _ in range(many)]
        rows = {"tid": list(range(many)), "n": [sum(b.values()) for b in bags], "grams": [list(b) for b in bags], "cnts": [list(b.values()) for b in bags]}
        return bags, pa.table(rows, pa.schema([("tid", pa.int64()), ("n", pa.int64()), ("grams", pa.list_(pa.int64())), ("cnts", pa.list_(pa.int32()))]))

    monkeypatch.setattr(blocks, "CELLS", cells)
    monkeypatch.setattr(blocks, "STRIPE", stripe)
    (x, left), (y, right) = side(80), side(70)
    for share in (True, False):
        got = [r for i, j, o in blocks.near_pairs(blocks._Side(left), blocks._Side(right), 5, share, False) for r in zip(i.tolist(), j.tolist(), o.tolist(), strict=True)]
        want = [(i, j, o) for i, a in enumerate(x) for j, b in enumerate(y) for o in [sum(min(c, b.get(g, 0)) for g, c in a.items())] if sum(a.values()) + sum(b.values()) - 2 * o <= 5 and (o or not share)]
        assert sorted(got) == want and want


def test_trees_of_far_sizes_do_not_meet(spark):
    cuts = blocks._cuts(spark.createDataFrame([(n,) for n in [5] * 10 + [9] * 3 + [40] * 7], "n long"), 4)
    assert cuts == [(5, 5, 0, 3), (9, 9, 3, 1), (40, 40, 4, 2)]
    assert [blocks._reach(c, cuts, 8) for c in cuts] == [(0, 3), (0, 3), (4, 5)]
    assert [blocks._reach(c, cuts, None) for c in cuts] == [(0, 5)] * 3 and blocks._reach((20, 20, 0, 1), cuts, 5) == (0, -1)


@pytest.mark.parametrize("block", (60, 4096))
def test_histogram_of_blocks(sides, block):
    a, b = sides
    plain = join.matrix(a, b).where("dist <= 40").groupBy("dist").agg(F.count("*").alias("pairs"), F.sum((F.col("ltid") == F.col("rtid")).cast("long")).alias("same"))
    assert same(blocks.histogram(blocks._bags(a), blocks._bags(b), 40, block), plain)


def test_dialogues_from_rows(spark):
    """Bags made from rows are those of the index, and no word is a row."""
    own = dialogue_tree(spark, DIR)
    for nodes, rows in ((own, dialogue_rows(spark, DIR)), (noise.make_noisy(own, 20, 20)[0], dialogue_rows(spark, DIR, 20))):
        want = index.build_index(nodes, workloads.MD5).groupBy("tid", "n").agg(F.sort_array(F.collect_list(F.col("cnt").cast("int"))).alias("cnts"))
        assert same(flat.bags_of_lists(rows, "dialogue").select("tid", "n", F.sort_array("cnts").alias("cnts")), want)
    curve = workloads.dialogue_curve(spark, DIR)
    assert "Generate" not in curve._jdf.queryExecution().executedPlan().toString()
    assert same(curve, workloads.whole_curve(*workloads.clean_and_noisy(spark, DIR, "dialogue"), workloads.DIALOGUE_TAUS))


def test_flat_bags_of_odd_trees():
    pa = blocks.pa
    rows = [[], [("x", None)], [("x", []), ("x", [""])], [("y", ["b", "a", "b", "é"]), (None, ["a"])]]
    of = lambda f: [f(e) for r in rows for e in r]
    tree, gram, cnt = flat.bags("r", blocks.np.array([len(r) for r in rows]), pa.array(of(lambda e: e[0] or ""), pa.string()), blocks.np.array(of(lambda e: len(e[1] or []))), pa.array([w for e in of(lambda e: e[1] or []) for w in e], pa.string()))
    n = [int(cnt[tree == k].sum()) for k in range(4)]
    assert n == [1, 6 + 1, 6 + 1 + 6 + 1, 6 + 8 + 4 + 6 + 1] and len(set(zip(tree.tolist(), gram.tolist()))) == len(tree)
