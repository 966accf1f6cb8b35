"""Plans: how often data moves, and what Python or pairing nodes may not appear."""

import re

from pyspark.sql import functions as F

from hiermatch.operators import evaluate, index, join, noise, relops
from hiermatch.plans import queries, workloads
from hiermatch.sources import customer_tree, load, markup, order_tree, read_index, read_matches, read_nodes, write_index, write_matches, write_nodes
from hiermatch.spec import GramSpec
from hiermatch.storage import store

DIR = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_index_moves_nodes_once(spark):
    for recipe, scans, moves in ((order_tree, 2, 2), (customer_tree, 4, 4)):
        text = plan(index.build_index(recipe(spark, DIR)))
        assert text.count("Exchange") <= moves and text.count("FileScan") <= scans
        assert "Python" not in text and "Arrow" not in text
    stored = store(order_tree(spark, DIR))
    for spec in (GramSpec(), GramSpec(base="unsorted"), GramSpec(w="local"), GramSpec(2, 1, 1, "single")):
        assert len(re.findall(r"Exchange hashpartitioning", plan(index.build_index(stored, spec)))) == 1


def test_index_of_single_sibling_sets_is_the_same(spark):
    own = order_tree(spark, DIR)
    a, b = index.build_index(own), index.build_index(own, whole_trees=False)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_index_needs_no_paths(spark):
    own = order_tree(spark, DIR)
    for p in (1, 2, 3):
        a, b = (index.build_index(n, GramSpec(p=p)) for n in (own, own.drop("path")))
        assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_joins_read_a_stored_index(spark):
    idx = index.build_index(order_tree(spark, DIR))
    found = join.self_join(idx, 20)
    text = plan(found)
    assert text.count("Exchange") < 25 and "lineitem" not in text and "CartesianProduct" not in text
    assert "BroadcastNestedLoopJoin" not in text.replace("BroadcastNestedLoopJoin BuildRight, Cross", "")  # a single row
    brute = join.overlaps(idx, idx, self_join=True).select("ltid", "rtid", "overlap", F.expr(join.DIST).alias("dist")).where("dist <= 20")
    assert found.exceptAll(brute).isEmpty() and brute.exceptAll(found).isEmpty() and found.count() > 0


def test_disjoint_trees_under_one_root_are_not_paired(spark):
    rows = [(t, g, 1, 3) for t in range(3000) for g in (0, 10 + t, 5000 + t)]  # one gram in all
    idx = spark.createDataFrame(rows, "tid long, gram long, cnt long, n long")
    assert join.disjoint_pairs(idx, idx, 20, self_join=True).isEmpty()
    apart = idx.where("gram <> 0 OR tid < 2")  # trees 0 and 1 alone share a gram
    got = join.disjoint_pairs(apart.where("tid < 6"), apart.where("tid < 6"), 20, self_join=True)
    assert {(r.ltid, r.rtid) for r in got.collect()} == {(i, j) for i in range(6) for j in range(i + 1, 6)} - {(0, 1)}


def test_histogram_of_all_distances(spark):
    own = customer_tree(spark, DIR)
    a, b = index.build_index(own), index.build_index(noise.make_noisy(own, 20, 20)[0])
    want = {r.dist: r["count"] for r in join.matrix(a, b).groupBy("dist").count().collect()}
    for share, least in ((0.01, 20), (0.5, 1000), (0.0, 0)):
        assert {r.dist: r.pairs for r in evaluate.distance_histogram(a, b, share, least).collect()} == want
    curve = {r.tau: r for r in workloads.whole_curve(a, b, [0, 200, 400]).collect()}
    truth = own.select(F.col("tid").alias("ltid"), F.col("tid").alias("rtid")).distinct()
    plain = {r.tau: r for r in evaluate.precision_recall(join.matrix(a, b), truth, [0, 200, 400]).collect()}
    assert {t: tuple(curve[t][c] for c in plain[t].asDict()) for t in plain} == {t: tuple(r) for t, r in plain.items()}


def test_forest_chain(spark):
    own = customer_tree(spark, DIR)
    noisy, truth = noise.make_noisy(own, 5, 5)
    found = join.Forest(own).index(GramSpec()).join(join.Forest(noisy).index(GramSpec()), 60)
    rows = found.evaluate(truth, [20, 60]).collect()
    assert [r.tau for r in sorted(rows)] == [20, 60] and max(r.recall for r in rows) > 0


def test_files_round_trip(spark, tmp_path):
    own = order_tree(spark, DIR).where("tid < 50")
    for fmt in ("parquet", "orc", "json", "csv"):
        write_nodes(own, f"{tmp_path}/n-{fmt}", fmt)
        back = read_nodes(spark, f"{tmp_path}/n-{fmt}", fmt)
        assert back.exceptAll(own.select(back.columns)).isEmpty() and back.count() == own.count()
    idx = index.build_index(own)
    matches = join.join(idx, idx, 8)
    for fmt in ("parquet", "csv"):
        write_matches(matches, f"{tmp_path}/m-{fmt}", fmt)
        assert read_matches(spark, f"{tmp_path}/m-{fmt}", fmt).exceptAll(matches).isEmpty()
    write_index(idx, f"{tmp_path}/idx", 8)
    stored = read_index(spark, f"{tmp_path}/idx")
    probe = idx.where("tid < 3")
    found = join.probe(stored, probe, 30)
    assert re.search(r"PartitionFilters: \[[^\]]*part#", plan(found))
    want = join.nested_loop(probe, idx, 30)
    assert found.exceptAll(want).isEmpty() and want.exceptAll(found).isEmpty()


def test_broken_forests_are_told(spark):
    kind = "tid long, nid string, pid string, label string, depth int, ord int"
    rows = [(1, "r", None, "a", 0, 0), (1, "r.x", "r", "b", 1, 0)]
    rows += [(2, "r", None, "a", 0, 0), (2, "s", None, "a", 0, 0), (3, "r", None, "a", 0, 0), (3, "r.x", "gone", "b", 1, 0)]
    rows += [(4, "r", None, "a", 0, 0), (4, "x", "y", "b", 1, 0), (4, "y", "z", "b", 1, 0), (4, "z", "x", "b", 1, 0), (4, "w", "x", "b", 1, 0)]
    rows += [(5, "r", None, "a", 0, 0), (5, "r.x", "r", "b", 1, 0), (5, "r.x", "r", "c", 1, 1), (6, "q", "q", "b", 0, 0)]
    rows += [(7, f"n{k}", f"n{k - 1}" if k else None, "a", k, 0) for k in range(40)]
    got = {r.fault: r.trees for r in relops.validate_forest(spark.createDataFrame(rows, kind)).collect()}
    assert got == {"roots": 2, "orphan": 1, "cycle": 2, "twice": 1}
    assert {(r.tid, r.nid) for r in relops.in_cycles(spark.createDataFrame(rows, kind)).collect()} == {(4, "x"), (4, "y"), (4, "z"), (4, "w"), (6, "q")}
    assert relops.validate_forest(order_tree(spark, DIR)).isEmpty()
    assert relops.validate_forest(spark.createDataFrame([], kind)).isEmpty()


def test_table_functions(spark):
    a = queries.QUERIES["udtf_page_nodes"](spark, DIR)
    b = markup.page_tree(load(spark, DIR, "pages")).select(a.columns)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    got = spark.sql("SELECT * FROM json_nodes(5, '{\"k\": [1, null]}')").collect()
    assert [(r.nid, r.label) for r in sorted(got)] == [("r", "object"), ("r.0", "k"), ("r.0.0", "[]"), ("r.0.0.0", "1"), ("r.0.1", "[]"), ("r.0.1.0", "null")]
    assert spark.sql("SELECT * FROM xml_nodes(1, '<broken')").isEmpty() and spark.sql("SELECT * FROM tree_grams(NULL, 2, 2, 3)").isEmpty()


def test_unfinished_loops_raise(spark):
    import pytest

    chain = spark.createDataFrame([(k, k + 1) for k in range(64)], "ltid long, rtid long")
    assert {r.cluster for r in join.clusters(chain).collect()} == {0}
    with pytest.raises(RuntimeError):
        join.clusters(chain, rounds=2)


def test_small_queries_read_given_tables(spark):
    for name in ("fn_num_bases", "fn_falling_factorial", "node_weight", "base_error", "exp_optimal_window"):
        assert "FileScan parquet" in plan(queries.QUERIES[name](spark, DIR)), name
