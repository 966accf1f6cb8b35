"""Queries that used to make up their data: they read a given table and equal their SQL, and the worked examples hold."""

import os
import random

import duckdb
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from hiermatch.operators import edit, index, join, theory
from hiermatch.plans import queries, workloads
from hiermatch.plans.queries import ORACLE, QUERIES
from hiermatch.spec import GramSpec

DIR = "/root/testdata/sf0.001"


def reads_and_equals(spark, name):
    with pytest.raises(AnalysisException):
        QUERIES[name](spark, "/nowhere").collect()
    con = duckdb.connect()
    for f in os.listdir(DIR):
        con.sql(f"CREATE VIEW {f.partition('.')[0]} AS SELECT * FROM '{DIR}/{f}'")
    df = QUERIES[name](spark, DIR)
    got = sorted((tuple(r) for r in df.collect()), key=repr)
    assert got and got == sorted(con.sql("SELECT " + ", ".join(df.columns) + f" FROM ({ORACLE[name]})").fetchall(), key=repr)


def test_node_weight(spark):
    reads_and_equals(spark, "exp_node_weight")


def test_rename_jump(spark):
    reads_and_equals(spark, "exp_rename_jump")
    kids = [(f"{c}", [(f"{c}{k}", []) for k in range(4)]) for c in "bdfhj"]
    for name, want in (("a", 10), ("g", 1), ("z", 10)):
        other = ("r", [(name if c == "f" else c, below) for c, below in kids])
        assert edit.sorted_ordered(("r", kids), other) == want and edit.constrained(("r", kids), other) == 1


def test_reorder(spark):
    reads_and_equals(spark, "exp_reorder")
    fans = spark.createDataFrame([(f * 100 + k, f, k) for f in (12, 24) for k in (2, 6, 12)], "tid long, f long, turned long")
    labels = {r.tid: [f"a{i:02d}" for i in range(r.f)] for r in fans.collect()}
    turned = {t: x[: t % 100][::-1] + x[t % 100 :] for t, x in labels.items()}
    plain = theory.reorder_effect(theory.star(spark, labels), theory.star(spark, turned), queries.FAST)
    assert theory.reorder_effect(theory.stars_of(fans), theory.stars_of(fans, turned=F.col("turned")), queries.FAST).exceptAll(plain).isEmpty()


def test_printed_codes(spark):
    reads_and_equals(spark, "golden_index")
    assert sorted(r.code for r in queries.golden_codes(spark).collect()) == sorted(queries.GOLDEN)


def test_overlaps_of_bags(spark):
    reads_and_equals(spark, "golden_overlaps")
    got = join.overlaps(*queries.bags_given(spark, queries._GOLD)).select("ltid", "rtid", "overlap").collect()
    assert sorted(map(tuple, got)) == [("a", "d", 2), ("b", "d", 1), ("b", "f", 1)]


def test_relations(spark):
    reads_and_equals(spark, "golden_relations")
    sides = [index.build_index(workloads.relation(spark, name)) for name in "fg"]
    got = join.matrix(*sides)
    assert got.count() == 9 and got.where("overlap > 0").exceptAll(join._matches(join.overlaps(*sides))).isEmpty()


def test_sort_gap(spark):
    reads_and_equals(spark, "sort_gap")


@pytest.mark.parametrize("spec", [GramSpec(2, q, w, base) for base in ("window", "unsorted", "nowrap", "nopad", "permutation", "consecutive") for q, w in ((2, 3), (3, 4))] + [GramSpec(2, 1, 1, "single"), GramSpec(2, 2, "local"), GramSpec(2, 2, 3, "window", "any")], ids=str)
def test_bases_that_change(spark, spec):
    """Sets that lose, gain and rename labels, and one that is gone: as by a join of all bases, whose rows are not made."""
    draw = random.Random(3)
    rows, new = [], []
    for tid in range(12):
        for pid in ("r", "r.x"):
            for k in range(draw.randint(1, 7)):
                node = (tid, f"{pid}.{k}", pid, draw.choice("abc"), 1, draw.randint(0, 3), ["r", "z"])
                rows.append(node)
                if (pid == "r" or tid % 3) and draw.random() < 0.8:
                    new.append((*node[:3], draw.choice("abc*") if draw.random() < 0.3 else node[3], *node[4:]))
    before, after = (spark.createDataFrame(x, theory.NODES) for x in (rows, new))
    key = ["tid", "nid", "base"]
    x, y = (index.base_rows(z, spec).groupBy(*key).agg(F.count("*").alias(c)) for z, c in ((before, "c"), (after, "d")))
    gone = x.join(y, key, "left").select("tid", "c", F.greatest(F.col("c") - F.coalesce("d", F.lit(0)), F.lit(0)).alias("g"))
    want = gone.groupBy("tid").agg(F.sum("g").alias("changed"), F.sum("c").alias("total"))
    got = theory.change_share(before, after, spec)
    assert "Generate" not in got._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(tuple, got.select("tid", "changed", "total").collect())) == sorted(map(tuple, want.collect()))
