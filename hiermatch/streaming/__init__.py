"""Incremental and streaming maintenance of indexes."""

from __future__ import annotations

import json
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.index import build_index, grams, with_sizes
from ..operators.join import probe
from ..operators.plain import bag_of, code_of_gram
from ..sources import event_nodes  # noqa: F401  (nodes of streamed events)
from ..spec import GramSpec

# changes(seq, op, tid, nid, pid, label, ord): op is insert, delete (a leaf) or rename


def apply_changes(nodes: DataFrame, changes: DataFrame) -> DataFrame:
    """Nodes after the changes; the last one of each node counts. Paths are rebuilt in changed trees alone."""
    last = changes.withColumn("k", F.row_number().over(W.partitionBy("tid", "nid").orderBy(F.desc("seq")))).where("k = 1").drop("k")
    own = nodes.select("tid", "nid", "pid", "label", "ord")
    old = own.join(last.select("tid", "nid", F.col("op"), F.col("label").alias("new")), ["tid", "nid"], "left")
    kept = old.where("op IS NULL OR op <> 'delete'").select("tid", "nid", "pid", F.when(F.col("op") == "rename", F.col("new")).otherwise(F.col("label")).alias("label"), "ord")
    new = last.where("op = 'insert'").join(own, ["tid", "nid"], "left_anti").select("tid", "nid", "pid", "label", "ord")
    return kept.unionByName(new)


def affected(nodes: DataFrame, changes: DataFrame, p: int) -> DataFrame:
    """(tid, nid) whose grams a change can touch: the parent of a changed node, the node, and what lies up to p - 1 levels below."""
    nodes = nodes.select("tid", "nid", "pid")
    at = changes.select("tid", "nid").distinct()
    touched = at.unionByName(changes.where("pid IS NOT NULL").select("tid", F.col("pid").alias("nid")))
    level = at
    for _ in range(p - 1):
        level = nodes.join(level.select("tid", F.col("nid").alias("pid")), ["tid", "pid"]).select("tid", "nid")
        touched = touched.unionByName(level)
    return touched.distinct()


def _grams_at(nodes: DataFrame, where: DataFrame, spec: GramSpec) -> DataFrame:
    """Grams anchored at the given nodes; stems and sibling sets are read from the trees that hold them."""
    trees = nodes.join(where.select("tid").distinct(), "tid", "left_semi")
    from ..operators.index import fingerprint, profile

    rows = profile(trees, spec).join(where, ["tid", "nid"], "left_semi")
    return rows.select("tid", fingerprint(F.col("stem"), F.col("base"), spec.code).alias("gram")).groupBy("tid", "gram").agg(F.count("*").alias("cnt"))


def index_delta(nodes: DataFrame, changes: DataFrame, spec: GramSpec) -> DataFrame:
    """(tid, gram, cnt): what the changes add to (or, negative, take from) the index."""
    before, after = nodes.select("tid", "nid", "pid", "label", "ord"), apply_changes(nodes, changes)
    where = affected(before, changes, spec.p).unionByName(affected(after, changes, spec.p)).distinct()
    plus = _grams_at(after, where, spec)
    minus = _grams_at(before, where, spec).withColumn("cnt", -F.col("cnt"))
    return plus.unionByName(minus).groupBy("tid", "gram").agg(F.sum("cnt").alias("cnt")).where("cnt <> 0")


def incremental_index(idx: DataFrame, nodes: DataFrame, changes: DataFrame, spec: GramSpec) -> DataFrame:
    """The index after the changes, from the one before: equal to a rebuild, though only affected grams are made."""
    rows = idx.select("tid", "gram", "cnt").unionByName(index_delta(nodes, changes, spec))
    return with_sizes(rows.groupBy("tid", "gram").agg(F.sum("cnt").alias("cnt")).where("cnt > 0"))


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str | None = None) -> DataFrame:
    """Per window and user: events, event types and values; ``late`` sets a watermark for streams."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", late) if late else rows
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return rows.groupBy(window.alias("w"), "user_id").agg(F.count("*").alias("events"), F.sum(F.get_json_object("props", "$.k").cast("long")).alias("sum_k")).select(F.col("w.start").alias("start"), "user_id", "events", "sum_k")


def session_counts(events: DataFrame, gap: str = "6 hours", late: str | None = None) -> DataFrame:
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", late) if late else rows
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), "user_id", "events")


DELTAS = "tid long, gram long, cnt long"


def index_deltas(changes: DataFrame, spec: GramSpec) -> DataFrame:
    """A stream of changes (seq, op, tid, nid, pid, label) to one of index deltas (tid, gram, cnt), by a state per tree.

    The state holds a tree's nodes as JSON; changes of a batch count in the order of seq. Sums of deltas by (tid, gram)
    are the index, with md5 codes. A tree and its changes within one batch must fit a task's memory.
    """
    import pandas as pd

    def step(key, frames, state):
        nodes = json.loads(state.get[0]) if state.exists else {}
        before = bag_of(((n, *v) for n, v in nodes.items()), spec) if nodes else Counter()
        rows = pd.concat(list(frames)).sort_values("seq", kind="stable")
        for op, nid, pid, label in zip(rows["op"], rows["nid"], rows["pid"], rows["label"], strict=True):
            if op == "delete":
                nodes.pop(nid, None)
            elif op == "rename" and nid in nodes:
                nodes[nid][1] = label
            elif op == "insert" and nid not in nodes:
                nodes[nid] = [None if pd.isna(pid) else pid, label]
        after = bag_of(((n, *v) for n, v in nodes.items()), spec) if nodes else Counter()
        state.update((json.dumps(nodes),))
        changed = [(key[0], code_of_gram(g), after[g] - before[g]) for g in {*before, *after} if after[g] != before[g]]
        yield pd.DataFrame(changed, columns=["tid", "gram", "cnt"]).astype("int64")

    rows = changes.select("tid", "seq", "op", "nid", "pid", "label")
    return rows.groupBy("tid").applyInPandasWithState(step, DELTAS, "nodes string", "append", "NoTimeout")


def dropped_late(query) -> int:
    """Rows that a streaming query has left out as later than its watermark, of the progress it still remembers."""
    return sum(o.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for o in json.loads(p.json)["stateOperators"])


def index_stream(nodes: DataFrame, spec: GramSpec, path: str, checkpoint: str):
    """A stream of whole trees' nodes to index rows: each batch is indexed and appended under its number, so that a
    repeated batch replaces itself. ``checkpoint`` is a shared folder."""

    def write(batch: DataFrame, number: int) -> None:
        build_index(batch, spec).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return nodes.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).start()


def match_stream(nodes: DataFrame, idx: DataFrame, tau: int, spec: GramSpec, path: str, checkpoint: str):
    """Match each batch's new trees with a stored index."""

    def write(batch: DataFrame, number: int) -> None:
        probe(idx, build_index(batch, spec), tau).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return nodes.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).start()


def stream_stream_match(left: DataFrame, right: DataFrame, late: str = "1 hour", within: str = "interval 30 minutes") -> DataFrame:
    """Pairs of streamed gram rows (tid, gram, ts) with equal grams close in time."""
    x = left.select(F.col("tid").alias("ltid"), "gram", F.col("ts").alias("lts")).withWatermark("lts", late)
    y = right.select(F.col("tid").alias("rtid"), F.col("gram").alias("g"), F.col("ts").alias("rts")).withWatermark("rts", late)
    return x.join(y, F.expr(f"gram = g AND rts BETWEEN lts - {within} AND lts + {within}")).select("ltid", "rtid", "gram", "lts", "rts")


def once(changes: DataFrame, late: str = "1 hour") -> DataFrame:
    """Changes (seq, ts, ...) that were sent again, dropped within the watermark."""
    return changes.withWatermark("ts", late).dropDuplicatesWithinWatermark(["seq"])


def gram_rows(nodes: DataFrame, spec: GramSpec) -> DataFrame:
    return grams(nodes, spec)
