"""Trees that are rows, against the same operators on their nodes."""

import random

import pytest
from pyspark.sql import functions as F

from hiermatch.operators import edit, evaluate, index, join, noise, rows, tally
from hiermatch.sources import order_tree


def same(x, y):
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()


def plain(df):
    return df.select("*")  # no forest is named


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Orders without lines, with nulls, equal lines, short and like parts."""
    where, draw = str(tmp_path_factory.mktemp("orders")), random.Random(5)
    orders = [(k, draw.choice([1, 2, 31, None]), draw.choice(["a", "b", None]), draw.choice(["1995-01-02 00:00:00", "1996-03-04 00:00:00", None])) for k in range(150)]
    lines = [(k, n, draw.choice([1, 2, 12, 21, 3000, 40001, None]), 1) for k in range(150) for n in range(1, draw.randint(0, 8) + 1) for _ in range(draw.choice((1, 1, 1, 2)))]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_orderpriority string, d string").select("o_orderkey", "o_custkey", "o_orderpriority", F.to_timestamp("d").alias("o_orderdate")).write.parquet(f"{where}/orders.parquet")
    more = [F.lit(1.0).alias(c) for c in ("l_quantity", "l_extendedprice")]
    spark.createDataFrame(lines, "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long").select("*", *more, F.current_timestamp().alias("l_shipdate")).write.parquet(f"{where}/lineitem.parquet")
    return where


@pytest.mark.parametrize("tables", ("odd", "/root/testdata/sf0.001"))
def test_rows_are_the_nodes(spark, odd, tables):
    own = order_tree(spark, odd if tables == "odd" else tables)
    noisy = noise.make_noisy(own, 20, 20)[0]
    bare, bare_noisy = plain(own), plain(noisy)
    want = [noise.taken(bare, bare_noisy), join.same_trees(index.build_index(bare), index.build_index(bare_noisy)), edit.edit_distances(edit.paired(bare, bare_noisy), "sorted_ordered")]
    got = [noise.taken(own, noisy), join.same_trees(index.build_index(own), index.build_index(noisy)), edit.edit_distances(edit.paired(own, noisy), "sorted_ordered")]
    for x, y in zip(got, want, strict=True):
        assert "nid" not in x._jdf.queryExecution().executedPlan().toString()  # no node is a row
        assert same(x, y) and x.count() >= 150


def test_lines_without_an_order_are_nodes(spark, odd, tmp_path):
    for t in ("orders", "lineitem"):
        df = spark.read.parquet(f"{odd}/{t}.parquet")
        (df.where("o_orderkey > 9") if t == "orders" else df).write.parquet(f"{tmp_path}/{t}.parquet")
    own = order_tree(spark, str(tmp_path))
    assert rows.side_by_side(own, noise.make_noisy(own, 20, 20)[0]) is None
    got = join.same_trees(index.build_index(own), index.build_index(noise.make_noisy(own, 20, 20)[0]))
    assert got.where("ltid <= 9").count() > 0


@pytest.mark.parametrize("rate", (30, 3))
def test_distances_are_counted_without_pairs(spark, tmp_path, rate, monkeypatch):
    """Few values, so that pairs share fields, parts and several like parts: the histogram of the indexes, which are not built."""
    draw = random.Random(rate)
    orders = [(k, draw.randint(1, 9), draw.choice("abc"), draw.choice(["1995-01-02 00:00:00", "1996-03-04 00:00:00"])) for k in range(120)]
    lines = [(k, n, draw.choice([1, 2, 12, 21, 3000, 4001]), 1) for k in range(120) for n in range(1, draw.randint(0, 6) + 1)]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_orderpriority string, d string").select("o_orderkey", "o_custkey", "o_orderpriority", F.to_timestamp("d").alias("o_orderdate")).write.parquet(f"{tmp_path}/orders.parquet")
    more = [F.lit(1.0).alias(c) for c in ("l_quantity", "l_extendedprice")]
    spark.createDataFrame(lines, "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long").select("*", *more, F.current_timestamp().alias("l_shipdate")).write.parquet(f"{tmp_path}/lineitem.parquet")
    own = order_tree(spark, str(tmp_path))
    a, b = index.build_index(own), index.build_index(noise.make_noisy(own, rate, rate)[0])
    want = evaluate.distance_histogram(plain(a), plain(b))
    monkeypatch.setattr(evaluate, "split_by_classes", None)
    monkeypatch.setattr(tally, "PASS", 1500)
    monkeypatch.setattr(tally, "ROWS", 200)
    assert same(evaluate.distance_histogram(a, b), want) and want.count() > 30
