import random
from collections import Counter
from itertools import permutations

import pytest
from pyspark.sql import functions as F

from hiermatch.operators import edit, index, join, noise, theory
from hiermatch.plans import queries
from hiermatch.sources import NODE_SCHEMA, markup
from hiermatch.spec import GramSpec


def random_tree(rng, n):
    nodes = [("abcdef"[rng.randrange(6)], [])]
    for _ in range(n - 1):
        child = ("abcdef"[rng.randrange(6)], [])
        rng.choice(nodes)[1].append(child)
        nodes.append(child)
    return nodes[0]


def shuffled(rng, t):
    kids = [shuffled(rng, c) for c in t[1]]
    rng.shuffle(kids)
    return (t[0], kids)


def brute_bag(t, p, q, w):
    """An independent reading of the fragment definition."""
    bag = Counter()

    def walk(node, above):
        stem = (above + [node[0]])[-p:]
        stem = tuple(["*"] * (p - len(stem)) + stem)
        labels = sorted(c[0] for c in node[1])
        if not labels:
            bag[stem, ("*",) * q] += 1
            return
        labels += ["*"] * (w - len(labels))
        for s in range(len(labels)):
            for rest in permutations(range(1, w), q - 1):
                bag[stem, tuple(labels[(s + d) % len(labels)] for d in (0, *rest))] += 1
        for c in node[1]:
            walk(c, above + [node[0]])

    walk(t, [])
    return bag


def forest(spark, trees):
    rows = [r for tid, t in enumerate(trees) for r in markup.tree_rows(tid, t)]
    return spark.createDataFrame(rows, NODE_SCHEMA)


def bag_distance(a, b):
    return sum((a - b).values()) + sum((b - a).values())


@pytest.mark.parametrize("p,q,w", [(2, 2, 3), (1, 2, 4), (3, 3, 3)])
def test_index_against_brute_force(spark, p, q, w):
    rng = random.Random(p * 100 + q * 10 + w)
    trees = [random_tree(rng, rng.randrange(1, 14)) for _ in range(20)]
    got = index.build_index(forest(spark, trees), GramSpec(p, q, w, code="label")).collect()
    for tid, t in enumerate(trees):
        want = {".".join(s) + "|" + ",".join(b): c for (s, b), c in brute_bag(t, p, q, w).items()}
        assert {r.gram: r.cnt for r in got if r.tid == tid} == want


def test_sibling_order_does_not_matter(spark):
    rng = random.Random(3)
    trees = [random_tree(rng, 12) for _ in range(10)]
    a, b = (index.build_index(forest(spark, ts)) for ts in (trees, [shuffled(rng, t) for t in trees]))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_all_joins_agree_with_the_nested_loop(spark):
    rng = random.Random(5)
    left, right = ([random_tree(rng, rng.randrange(1, 9)) for _ in range(25)] for _ in range(2))
    a, b = (index.build_index(forest(spark, ts)) for ts in (left, right))
    bags = [[brute_bag(t, 2, 2, 3) for t in ts] for ts in (left, right)]
    for tau in (4, 15, 30):
        want = {(i, j, bag_distance(x, y)) for i, x in enumerate(bags[0]) for j, y in enumerate(bags[1]) if bag_distance(x, y) <= tau}
        for found in (join.nested_loop(a, b, tau), join.complete(a, b, tau), join.prefix(a, b, tau), join.prefix(a, b, tau, positional=False)):
            assert {(r.ltid, r.rtid, r.dist) for r in found.collect()} == want


def test_edit_distance_order():
    rng = random.Random(7)
    for _ in range(40):
        a, b = random_tree(rng, rng.randrange(1, 6)), random_tree(rng, rng.randrange(1, 6))
        exact = edit.unordered_exact(a, b)
        best = edit.permutation_min(a, b)
        assert exact <= best <= min(edit.ordered(a, b), edit.sorted_ordered(a, b))
        assert exact <= edit.constrained(a, b) and exact <= edit.matching_heuristic(a, b)
        assert edit.unordered_exact(a, shuffled(rng, a)) == 0


def test_bracket_round_trip():
    t = ("a{", [("b\\", []), ("c", [("d}", [])])])
    assert markup.parse_bracket(markup.to_bracket(t)) == t


def test_markup():
    assert markup.parse_html("<html><body><p>x<p>y<br><b>z<b>u</body></html>")[0] == "html"
    assert markup.parse_json('{"k": [1, "a"]}') == ("object", [("k", [("[]", [("1", [])]), ("[]", [("a", [])])])])
    assert markup.parse_xml('<a x="1"><b>t u</b></a>') == ("a", [("@x", [("1", [])]), ("b", [("t", []), ("u", [])])])


def test_moves_and_renames(spark):
    before = markup.parse_bracket("{r{x{c}{d}}{x{e}}}"), markup.parse_bracket("{r{x{c}}{x{d}{e}}}")
    single, window = (
        [Counter(r.gram for r in index.grams(forest(spark, [t]), s).collect()) for t in before]
        for s in (GramSpec(2, 1, 1, "single", code="label"), GramSpec(2, 2, 3, code="label"))
    )
    assert single[0] == single[1]  # one-label bases miss the move
    assert window[0] != window[1]
    ranks = spark.createDataFrame([(1, 1, 1, False), (1, 2, 3, True), (1, 3, 2, False)], "tid long, ra int, rb int, renamed boolean")
    rows = {r["base"]: r for r in queries.gap_of(ranks).collect()}
    assert rows["window"].gap == 0 and rows["consecutive"].gap == 0.5


def test_optimal_window(spark):
    for r in theory.window_table(spark, 3, 8).collect():
        assert r.rho == 1.0 and r.error <= r.bound + 1e-6 and r.weight_min == r.weight_max == r.expected


def test_noise_is_repeatable(spark):
    nodes = forest(spark, [random_tree(random.Random(k), 10) for k in range(10)])
    a, b = (noise.drop_elements(nodes, 30).select("tid", "nid") for _ in range(2))
    assert a.exceptAll(b).isEmpty() and a.count() < nodes.count()
    up = a.select("tid", F.col("nid").alias("pid"))
    assert noise.drop_elements(nodes, 30).where("pid IS NOT NULL").join(up, ["tid", "pid"], "left_anti").isEmpty()


def test_sorting_failure_covers_all_orders(spark):
    d = "/root/testdata/sf0.001"
    got = queries.QUERIES["exp_sorting_failure"](spark, d).select("ltid").collect()
    trees = queries.order_tree(spark, d).select("tid").distinct().collect()
    assert sorted(r.ltid for r in got) == sorted(r.tid for r in trees)
