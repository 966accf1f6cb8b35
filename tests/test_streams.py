"""Streams against their batch twins."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from hiermatch import streaming
from hiermatch.operators import index, join
from hiermatch.plans import workloads
from hiermatch.sources import node_stream, supplier_tree
from hiermatch.spec import GramSpec
from hiermatch.storage import store

DIR = "/root/testdata/sf0.001"
MD5 = GramSpec(code="md5")


def drain(query):
    try:
        query.processAllAvailable()
    finally:
        query.stop()


def test_states_sum_to_the_index(spark, tmp_path):
    nodes, changes = workloads.session_replay(spark, DIR)
    first = nodes.select(F.lit(0).alias("seq"), F.lit("insert").alias("op"), "tid", "nid", "pid", "label", "ord").where("tid % 20 = 1")
    second = changes.where("tid % 20 = 1")
    schema = "seq int, op string, tid long, nid string, pid string, label string, ord int"
    gone = first.where("nid LIKE '%.v' AND tid % 40 = 1").select(F.lit(2).alias("seq"), F.lit("delete").alias("op"), "tid", "nid", "pid", "label", "ord")
    renamed = first.where("nid LIKE 'r.e%' AND nid NOT LIKE '%.v'").select(F.lit(3).alias("seq"), F.lit("rename").alias("op"), "tid", "nid", "pid", F.concat("label", F.lit("2")).alias("label"), "ord")
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    for k, part in enumerate((first, second, gone.unionByName(renamed))):
        part.select(*[F.col(c.split()[0]) for c in schema.split(", ")]).coalesce(1).write.parquet(f"{tmp_path}/made-{k}")
    query = streaming.index_deltas(stream, MD5).writeStream.format("memory").queryName("deltas").option("checkpointLocation", f"{tmp_path}/c").start()
    try:
        for k in range(3):
            for f in (tmp_path / f"made-{k}").glob("part-*.parquet"):
                f.rename(tmp_path / "in" / f"{k}-{f.name}")
            query.processAllAvailable()
    finally:
        query.stop()
    got = spark.sql("SELECT tid, gram, sum(cnt) AS cnt FROM deltas GROUP BY tid, gram HAVING sum(cnt) <> 0")
    own = first.select("tid", "nid", "pid", "label", "ord").unionByName(second.select("tid", "nid", "pid", "label", "ord").join(first, ["tid", "nid"], "left_anti").select("tid", "nid", "pid", "label", "ord"))
    own = own.join(gone.select("tid", "nid"), ["tid", "nid"], "left_anti").join(renamed.select("tid", "nid", F.col("label").alias("new")), ["tid", "nid"], "left")
    own = own.select("tid", "nid", "pid", F.coalesce("new", "label").alias("label"), "ord")
    want = index.build_index(own, MD5).select("tid", "gram", "cnt")
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty() and got.count() > 100


def test_late_rows_are_left_out_and_counted(spark, tmp_path):
    schema = "user_id long, ts timestamp, props string"
    at = lambda day, hour=0: dt.datetime(2024, 1, day, hour)
    batches = ([(1, at(1, 5), '{"k": 1}'), (1, at(9), '{"k": 2}')], [(1, at(8, 23), '{"k": 4}'), (1, at(1, 6), '{"k": 8}')], [(2, at(20), '{"k": 16}')])
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).json(f"{tmp_path}/in")
    query = streaming.windowed_counts(stream, late="2 days").writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", f"{tmp_path}/c").start()
    try:
        for k, rows in enumerate(batches):
            spark.createDataFrame(rows, schema).coalesce(1).write.json(f"{tmp_path}/made-{k}")
            for f in (tmp_path / f"made-{k}").glob("part-*.json"):
                f.rename(tmp_path / "in" / f"{k}-{f.name}")
            query.processAllAvailable()
        dropped = streaming.dropped_late(query)
    finally:
        query.stop()
    got = {(r.start.day, r.sum_k) for r in spark.sql("SELECT * FROM late").collect()}
    assert got == {(1, 1), (8, 4), (9, 2)} and dropped == 1  # a day's delay is in time, a week's is not


def test_trees_of_a_stream_are_indexed_and_matched(spark, tmp_path):
    own = supplier_tree(spark, DIR)
    idx = store(index.build_index(own))
    own.coalesce(1).write.parquet(f"{tmp_path}/in")
    drain(streaming.index_stream(node_stream(spark, f"{tmp_path}/in"), GramSpec(), f"{tmp_path}/idx", f"{tmp_path}/c1"))
    got = spark.read.parquet(f"{tmp_path}/idx").drop("batch")
    assert got.exceptAll(idx).isEmpty() and got.count() == idx.count()
    drain(streaming.match_stream(node_stream(spark, f"{tmp_path}/in"), idx, 20, GramSpec(), f"{tmp_path}/m", f"{tmp_path}/c2"))
    found, want = spark.read.parquet(f"{tmp_path}/m").drop("batch"), join.nested_loop(idx, idx, 20)
    assert found.exceptAll(want).isEmpty() and want.exceptAll(found).isEmpty()


def test_streams_meet_within_a_time_bound(spark, tmp_path):
    kind = "tid long, gram long, ts timestamp"
    at = lambda minute: dt.datetime(2024, 1, 1, 0, minute)
    spark.createDataFrame([(1, 7, at(0)), (2, 8, at(5))], kind).coalesce(1).write.parquet(f"{tmp_path}/l")
    spark.createDataFrame([(10, 7, at(20)), (11, 7, at(40)), (12, 8, at(6)), (13, 9, at(5))], kind).coalesce(1).write.parquet(f"{tmp_path}/r")
    left, right = (spark.readStream.schema(kind).parquet(f"{tmp_path}/{x}") for x in "lr")
    drain(streaming.stream_stream_match(left, right).writeStream.format("memory").queryName("met").option("checkpointLocation", f"{tmp_path}/c").start())
    assert {(r.ltid, r.rtid) for r in spark.sql("SELECT * FROM met").collect()} == {(1, 10), (2, 12)}


def test_changes_sent_again_count_once(spark, tmp_path):
    kind = "seq long, ts timestamp, op string"
    rows = [(k % 5, dt.datetime(2024, 1, 1, 0, k % 5), "insert") for k in range(15)]
    spark.createDataFrame(rows, kind).coalesce(1).write.parquet(f"{tmp_path}/in")
    drain(streaming.once(spark.readStream.schema(kind).parquet(f"{tmp_path}/in")).writeStream.format("memory").queryName("once").option("checkpointLocation", f"{tmp_path}/c").start())
    assert sorted(r.seq for r in spark.sql("SELECT * FROM once").collect()) == [0, 1, 2, 3, 4]


@pytest.mark.parametrize("p", [1, 2, 3])
def test_replay_equals_a_rebuild(spark, p):
    spec = GramSpec(p=p, code="md5")
    before, changes = workloads.session_replay(spark, DIR)
    got = streaming.incremental_index(index.build_index(before, spec), before, changes, spec)
    want = index.build_index(workloads.session_tree(spark, DIR), spec)
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
