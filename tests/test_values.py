"""Edit distances against independent readings of their definitions, by brute force on small trees."""

import random
from functools import lru_cache
from itertools import combinations, permutations

import pytest
from pyspark.sql import functions as F

from hiermatch.functions import permutation_bases, window_bases
from hiermatch.operators import edit, index, plain
from hiermatch.sources import markup
from hiermatch.spec import GramSpec
from test_trees import brute_bag, forest, random_tree

T = markup.parse_bracket


def flat(t):
    """Labels, and whether one node is above another, of a tree's nodes in preorder."""
    labels, above = [], []

    def walk(n, up):
        k = len(labels)
        labels.append(n[0])
        above.append(set(up))
        for c in n[1]:
            walk(c, [*up, k])

    walk(t, [])
    return labels, above


def mappings(a, b, keep):
    """Least cost over one-to-one node mappings that keep ancestors and satisfy ``keep``."""
    (la, ua), (lb, ub) = flat(a), flat(b)
    best = len(la) + len(lb)
    for k in range(1, min(len(la), len(lb)) + 1):
        for some in combinations(range(len(la)), k):
            for image in permutations(range(len(lb)), k):
                if all((x in ua[y]) == (p in ub[q]) for x, p in zip(some, image) for y, q in zip(some, image)) and keep(some, image, ua, ub):
                    best = min(best, len(la) + len(lb) - 2 * k + sum(la[x] != lb[p] for x, p in zip(some, image)))
    return best


def left_to_right(some, image, ua, ub):
    """Preorder and ancestors together give the order of siblings."""
    return all((x < y) == (p < q) for x, p in zip(some, image) for y, q in zip(some, image))


def separate(some, image, ua, ub):
    """Disjoint subtrees map to disjoint ones: a third node is properly below the nearest ancestor of two on both sides or on neither."""

    def nearest(u, x, y):
        return max((u[x] | {x}) & (u[y] | {y}))

    pairs = list(zip(some, image))
    for x, p in pairs:
        for y, q in pairs:
            for z, r in pairs:
                m, n = nearest(ua, x, y), nearest(ub, p, q)
                if (m in ua[z]) != (n in ub[r]):
                    return False
    return True


def trees(seed, count, most):
    rng = random.Random(seed)
    return [(random_tree(rng, rng.randrange(1, most)), random_tree(rng, rng.randrange(1, most))) for _ in range(count)]


def test_unordered_distance_is_the_best_mapping():
    for a, b in trees(1, 60, 6):
        assert edit.unordered_exact(a, b) == mappings(a, b, lambda *_: True)


def test_ordered_distance_is_the_best_mapping_from_left_to_right():
    for a, b in trees(2, 60, 6):
        assert edit.ordered(a, b) == mappings(a, b, left_to_right)


def test_constrained_distance_is_the_best_separate_mapping():
    for a, b in trees(3, 60, 6):
        assert edit.constrained(a, b) == mappings(a, b, separate)


def test_permutation_minimum_by_recursion_over_forests():
    @lru_cache(maxsize=None)
    def far(f, g):
        if not f or not g:
            return sum(map(edit.size, f + g))
        x, y = f[-1], g[-1]
        return min(far(f[:-1] + x[1], g) + 1, far(f, g[:-1] + y[1]) + 1, far(f[:-1], g[:-1]) + far(x[1], y[1]) + (x[0] != y[0]))

    for a, b in trees(4, 25, 6):
        assert edit.permutation_min(a, b) == min(far((x,), (y,)) for x in edit.orders(edit.frozen(a)) for y in edit.orders(edit.frozen(b)))


@pytest.mark.parametrize("a,b,want", [
    ("{a{x}{x{y}}}", "{a{x{y}}{x}}", (0, 2)),  # ties: equal trees in either order of equal labels
    ("{a{b}{c}}", "{a{c}{b}}", (0, 0)),
    ("{r{b{1}{2}{3}}{c}}", "{r{z{1}{2}{3}}{c}}", (1, 3)),  # a renamed root of a subtree jumps over its sibling
])
def test_label_sorting_goes_wrong_on_ties_and_renames(a, b, want):
    assert (edit.unordered_exact(T(a), T(b)), edit.sorted_ordered(T(a), T(b))) == want


@pytest.mark.parametrize("a,b,moves,script", [
    ("{r{x{a}{b}}{y}}", "{r{x}{y{a}{b}}}", 4, 4),  # single leaves are no subtrees to move: two go and two come
    ("{r{x{m{a}{b}{c}}}{y}}", "{r{x}{y{m{a}{b}{c}}}}", 3, 3),  # x becomes y, one leaf goes and one comes
    ("{r{x{m{a}{b}{c}{d}}}{y{1}{2}{3}{4}}}", "{r{x}{y{m{a}{b}{c}{d}}{1}{2}{3}{4}}}", None, 10),  # or m moves
    ("{r{a}}", "{r{a}}", 0, 0),
    ("{r{a}{b}}", "{r{a}{c}}", 2, 2),  # a heuristic script does not rename single leaves
])
def test_bounds_on_worked_examples(a, b, moves, script):
    assert edit.matching_heuristic(T(a), T(b)) == script
    if moves is None:
        assert 1 <= edit.with_moves_upper(T(a), T(b)) <= script
    else:
        assert edit.with_moves_upper(T(a), T(b)) <= moves


def test_heuristic_script_is_an_upper_bound():
    for a, b in trees(6, 80, 7):
        assert edit.unordered_exact(a, b) <= edit.matching_heuristic(a, b) <= edit.size(a) + edit.size(b)


def test_plain_bags_equal_the_index(spark):
    made = [a for a, _ in trees(7, 15, 14)]
    for spec in (GramSpec(code="md5"), GramSpec(3, 3, 4, code="md5"), GramSpec(2, 2, 3, anchor="any", code="md5")):
        got = {(r.tid, r.gram): r.cnt for r in index.build_index(forest(spark, made), spec).collect()}
        want = {}
        for tid, t in enumerate(made):
            for g, c in plain.bag_of(((r[1], r[2], r[3]) for r in markup.tree_rows(tid, t)), spec).items():
                want[tid, plain.code_of_gram(g)] = c
        assert got == want
    assert {k: c for k, c in plain.bag_of(((r[1], r[2], r[3]) for r in markup.tree_rows(0, made[3])), GramSpec()).items()} == {
        ".".join(s) + "|" + ",".join(b): c for (s, b), c in brute_bag(made[3], 2, 2, 3).items()
    }


def test_start_anywhere_has_both_places_of_the_start(spark):
    row = spark.createDataFrame([(["a", "b", "c", "d"],)], "x array<string>")
    first, any_ = (sorted(map(tuple, row.select(window_bases(F.col("x"), 3, 2, anchor)).first()[0])) for anchor in ("first", "any"))
    assert any_ == sorted(first + [(y, x) for x, y in first])


def test_windows_give_all_nodes_one_weight_and_permutations_do_not(spark):
    for f in (3, 6, 9):
        labels = [f"n{k}" for k in range(f)]
        bases = spark.createDataFrame([(labels,)], "x array<string>").select(window_bases(F.col("x"), 3, 2).alias("w"), permutation_bases(F.col("x"), 2).alias("p")).first()
        for x in labels:
            assert sum(x in b for b in bases.w) == 4 and sum(x in b for b in bases.p) == 2 * (f - 1)
