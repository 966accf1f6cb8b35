"""From nodes to bags: sorted siblings, stems, bases, grams and the counted index."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import (
    BLANK, choices, code_of, consecutive_bases, local_window_bases, md5_60, optimal_w, pad, permutation_bases, single_bases, window_bases, windows,
)
from ..spec import GramSpec
from . import rows as tree_rows


def sibling_arrays(nodes: DataFrame, ordered: str = "label") -> DataFrame:
    """(tid, pid, labels, f): each sibling set's labels, by label or by source order. One shuffle."""
    kids = nodes.where("pid IS NOT NULL").groupBy("tid", "pid")
    if ordered == "label":
        return kids.agg(F.array_sort(F.collect_list("label")).alias("labels")).withColumn("f", F.size("labels"))
    got = kids.agg(F.array_sort(F.collect_list(F.struct("ord", "nid", "label"))).alias("s"))
    return got.select("tid", "pid", F.transform("s", lambda x: x["label"]).alias("labels"), F.size("s").alias("f"))


def sorted_siblings(nodes: DataFrame) -> DataFrame:
    """(tid, pid, pos, label, f) in label order: rows throughout, so that a sibling set of any size can spill."""
    w = W.partitionBy("tid", "pid")
    return nodes.where("pid IS NOT NULL").select(
        "tid", "pid", (F.row_number().over(w.orderBy("label", "nid")) - 1).cast("long").alias("pos"), "label", F.count("*").over(w).alias("f")
    )


def padded_siblings(nodes: DataFrame, w: int) -> DataFrame:
    """(tid, pid, slot, label, m): sibling rows with blank rows up to w."""
    arrays = sibling_arrays(nodes).select("tid", "pid", pad(F.col("labels"), w).alias("s"))
    return arrays.select("tid", "pid", F.posexplode("s").alias("slot", "label"), F.size("s").cast("long").alias("m")).select(
        "tid", "pid", F.col("slot").cast("long").alias("slot"), "label", "m"
    )


def window_positions(nodes: DataFrame, w: int) -> DataFrame:
    """(tid, pid, start, window): the labels of every window, blanks as *."""
    rows = sibling_arrays(nodes).select("tid", "pid", F.posexplode(windows(F.col("labels"), w)).alias("start", "x"))
    return rows.select("tid", "pid", F.col("start").cast("long").alias("start"), F.array_join("x", ",", BLANK).alias("window"))


def made_bases(labels, spec: GramSpec):
    """The bases of a sibling array by the spec's strategy, as an array."""
    if spec.w == "local" and spec.base == "window":
        return local_window_bases(labels)
    if spec.base in ("window", "unsorted"):
        return window_bases(labels, spec.w, spec.q, spec.anchor)
    if spec.base == "nowrap":
        return window_bases(labels, spec.w, spec.q, spec.anchor, wrap=False)
    if spec.base == "nopad":
        return window_bases(labels, spec.w, spec.q, spec.anchor, padded=False)
    if spec.base == "single":
        return single_bases(labels)
    if spec.base == "consecutive":
        return consecutive_bases(labels, spec.q)
    return permutation_bases(labels, spec.q)


def bases_of(nodes: DataFrame, spec: GramSpec) -> DataFrame:
    """(tid, nid, base): the bases of every inner node, nid being the parent of their labels."""
    arrays = sibling_arrays(nodes, "ord" if spec.base == "unsorted" else "label")
    return arrays.select("tid", F.col("pid").alias("nid"), F.explode(made_bases(F.col("labels"), spec)).alias("base"))


def base_rows(nodes: DataFrame, spec: GramSpec) -> DataFrame:
    """bases_of with readable bases."""
    return bases_of(nodes, spec).select("tid", "nid", F.array_join("base", ",", BLANK).alias("base"))


def window_bases_wide(nodes: DataFrame, w: int) -> DataFrame:
    """(tid, nid, base) at q = 2 by window functions alone, for sibling sets too wide for arrays."""
    sib = sorted_siblings(nodes)
    part = W.partitionBy("tid", "pid").orderBy("pos")
    # A ring of m slots: the set itself, and its first labels (or blanks) again after its end.
    ahead = sib.select("tid", "pid", "pos", "label", "f", *(F.lead(F.struct("label"), d).over(part).alias(f"n{d}") for d in range(1, w)))
    heads = sib.where(F.col("pos") < w).groupBy("tid", "pid").agg(F.array_sort(F.collect_list(F.struct("pos", "label"))).alias("h"))
    joined = ahead.join(heads, ["tid", "pid"])
    m = F.greatest(F.col("f"), F.lit(w))

    def partner(d: int):
        k = (F.col("pos") + d) % m
        wrapped = F.get(F.transform("h", lambda x: x["label"]), k.cast("int"))
        return F.when(F.col(f"n{d}").isNotNull(), F.col(f"n{d}")["label"]).when(k < F.col("f"), wrapped)

    full = joined.select("tid", F.col("pid").alias("nid"), F.explode(F.array(*(F.struct(F.col("label").alias("x"), partner(d).alias("y")) for d in range(1, w)))).alias("b"))
    # Blank starts exist only in sets shorter than the window, which arrays hold.
    blank = heads.where(F.size("h") < w).select("tid", F.col("pid").alias("nid"), F.transform("h", lambda x: x["label"]).alias("labels"))
    size = F.size("labels")
    pairs = F.flatten(F.transform(F.sequence(size, F.lit(w - 1)), lambda s: F.transform(F.sequence(F.lit(1), F.lit(w - 1)), lambda d: F.struct(F.lit(None).cast("string").alias("x"), F.get(F.col("labels"), (s + d) % w).alias("y")))))
    both = full.unionByName(blank.select("tid", "nid", F.explode(pairs).alias("b")))
    return both.select("tid", "nid", F.concat_ws(",", F.coalesce("b.x", F.lit(BLANK)), F.coalesce("b.y", F.lit(BLANK))).alias("base"))


def _stem_of_path(p: int):
    n = F.size("path")
    blanks = F.array_repeat(F.lit(None).cast("string"), F.greatest(F.lit(p) - n, F.lit(0)))
    return F.concat(blanks, F.slice("path", F.greatest(n - p + 1, F.lit(1)), p))


def stems(nodes: DataFrame, p: int) -> DataFrame:
    """(tid, nid, stem): the node's label after those of its p - 1 nearest ancestors, blanks above the root."""
    if "path" in nodes.columns:
        return nodes.select("tid", "nid", _stem_of_path(p).alias("stem"))
    out = nodes.select("tid", "nid", F.col("pid").alias("_up"), F.array("label").alias("stem"))
    up = nodes.select("tid", F.col("nid").alias("_up"), F.col("pid").alias("_next"), F.col("label").alias("_label"))
    for _ in range(p - 1):
        out = out.join(up, ["tid", "_up"], "left").select("tid", "nid", F.col("_next").alias("_up"), F.concat(F.array("_label"), F.col("stem")).alias("stem"))
    return out.select("tid", "nid", "stem")


def stem_rows(nodes: DataFrame, p: int) -> DataFrame:
    return stems(nodes, p).select("tid", "nid", F.array_join("stem", ".", BLANK).alias("stem"))


def node_sets(nodes: DataFrame, spec: GramSpec, whole_trees: bool = True) -> DataFrame:
    """(tid, nid, stem, labels): every node's stem beside its children's labels in order. One shuffle, of nodes on tid.

    A node is told twice, as itself and as a child of its parent, and both meet in one aggregate. All later steps group
    within the tree and move nothing. ``whole_trees`` False deals single sibling sets instead, for forests in which one
    tree holds a large share of all nodes.
    """
    if "path" in nodes.columns:
        own = nodes.select("tid", "nid", "pid", "label", "ord", _stem_of_path(spec.p).alias("stem"))
    else:
        own = nodes.select("tid", "nid", "pid", "label", "ord").join(stems(nodes, spec.p), ["tid", "nid"])
    kid = F.struct("ord", "nid", "label") if spec.base == "unsorted" else F.col("label")
    none = F.lit(None)
    kind = "struct<ord:int,nid:string,label:string>" if spec.base == "unsorted" else "string"
    as_node = F.struct(F.col("nid").alias("at"), F.col("stem"), none.cast(kind).alias("kid"))
    as_kid = F.struct(F.col("pid").alias("at"), none.cast("array<string>").alias("stem"), kid.cast(kind).alias("kid"))
    rows = own.repartition("tid") if whole_trees else own
    rows = rows.select("tid", F.inline(F.when(F.col("pid").isNull(), F.array(as_node)).otherwise(F.array(as_node, as_kid))))
    sets = rows.groupBy("tid", "at").agg(F.first("stem", ignorenulls=True).alias("stem"), F.collect_list("kid").alias("kids"))
    labels = F.array_sort("kids")
    labels = F.transform(labels, lambda x: x["label"]) if spec.base == "unsorted" else labels
    return sets.where("stem IS NOT NULL").select("tid", F.col("at").alias("nid"), "stem", labels.alias("labels"))


def profile(nodes: DataFrame, spec: GramSpec, whole_trees: bool = True) -> DataFrame:
    """(tid, nid, stem, base): all grams of every tree; a leaf has one, of blanks."""
    sets = node_sets(nodes, spec, whole_trees)
    blank = F.array(F.array(*([F.lit(None).cast("string")] * (1 if spec.base == "single" else spec.q))))
    if spec.w == "local" or spec.base not in ("window", "unsorted"):
        made = F.when(F.size("labels") == 0, blank).otherwise(made_bases(F.col("labels"), spec))
        return sets.select("tid", "nid", "stem", F.explode(made).alias("base"))
    # Slots become rows before bases are formed: arrays of literal places stay within generated code, lambdas do not.
    leaf = F.size("labels") == 0
    slots = sets.select("tid", "nid", "stem", leaf.alias("leaf"), pad(F.col("labels"), F.when(leaf, 1).otherwise(spec.w)).alias("slots"))
    at = slots.select("tid", "nid", "stem", "leaf", "slots", F.size("slots").alias("m"), F.posexplode("slots").alias("slot", "label"))
    pick = lambda d: F.col("label") if d == 0 else F.get("slots", (F.col("slot") + d) % F.col("m"))
    bases = F.array(*(F.array(*map(pick, c)) for c in choices(spec.w, spec.q, spec.anchor)))
    return at.select("tid", "nid", "stem", F.explode(F.when(F.col("leaf"), blank).otherwise(bases)).alias("base"))


def gram_text(stem, base):
    return F.concat(F.array_join(stem, ".", BLANK), F.lit("|"), F.array_join(base, ",", BLANK))


def fingerprint(stem, base, code: str):
    """A gram's code: readable text, 60 bits of md5 of that text, or 64 bits over both arrays."""
    if code == "label":
        return gram_text(stem, base)
    return md5_60(gram_text(stem, base)) if code == "md5" else F.xxhash64(stem, F.lit(0), base)


def grams(nodes: DataFrame, spec: GramSpec, whole_trees: bool = True) -> DataFrame:
    """(tid, gram), one row per gram and occurrence."""
    return profile(nodes, spec, whole_trees).select("tid", fingerprint(F.col("stem"), F.col("base"), spec.code).alias("gram"))


def with_sizes(counted: DataFrame) -> DataFrame:
    """idx(tid, gram, cnt, n) from counted rows (tid, gram, cnt)."""
    sizes = counted.groupBy("tid").agg(F.sum("cnt").alias("n"))
    return counted.join(sizes, "tid")


def build_index(nodes: DataFrame, spec: GramSpec = GramSpec(), whole_trees: bool = True) -> DataFrame:
    """idx(tid, gram, cnt, n): each tree's bag, counted; n is its size. Nodes move once, by tree."""
    counted = grams(nodes, spec, whole_trees).groupBy("tid", "gram").agg(F.count("*").alias("cnt"))
    forest = tree_rows.forest_of(nodes)
    return tree_rows.named(counted.select("tid", "gram", "cnt", F.sum("cnt").over(W.partitionBy("tid")).alias("n")), forest and forest.indexed(spec))


def label_dictionary(nodes: DataFrame) -> DataFrame:
    """(label, code): codes from 1 in label order; 0 stays for blanks. Codes are dealt without gathering labels in one task."""
    labels = nodes.select("label").where("label IS NOT NULL").distinct()
    ranged = labels.repartitionByRange("label").select("label", F.spark_partition_id().alias("part"))
    ranged = ranged.withColumn("k", F.row_number().over(W.partitionBy("part").orderBy("label")))
    sizes = ranged.groupBy("part").agg(F.max("k").alias("size"))
    before = sizes.select("part", (F.sum("size").over(W.orderBy("part")) - F.col("size")).alias("before"))
    return ranged.join(F.broadcast(before), "part").select("label", (F.col("before") + F.col("k")).cast("long").alias("code"))  # a row per partition


def label_codes(nodes: DataFrame, code: str = "md5") -> DataFrame:
    return nodes.select("label").distinct().select("label", code_of(F.col("label"), code).alias("code"))


def sweep(nodes: DataFrame, specs: list[GramSpec]) -> DataFrame:
    """(p, q, w, base, grams, distinct_grams, trees) of each spec."""
    out = None
    for s in specs:
        idx = build_index(nodes, s)
        row = idx.agg(F.sum("cnt").alias("grams"), F.count("*").alias("distinct_grams"), F.count_distinct("tid").alias("trees"))
        row = row.select(F.lit(s.p).alias("p"), F.lit(s.q).alias("q"), F.lit(str(s.w)).alias("w"), F.lit(s.base).alias("base"), "grams", "distinct_grams", "trees")
        out = row if out is None else out.unionByName(row)
    return out


def optimal_spec(nodes: DataFrame, stat: str = "max", most: int | None = None, p: int = 2) -> GramSpec:
    """A spec whose window suits the forest's fan-out (max, p99 or avg): one number reaches the driver. ``most`` bounds it."""
    f = nodes.where("pid IS NOT NULL").groupBy("tid", "pid").agg(F.count("*").alias("f"))
    value = {"max": F.max("f"), "p99": F.percentile_approx("f", 0.99), "avg": F.round(F.avg("f"))}[stat]
    got = f.agg(value.alias("v")).select(optimal_w(F.col("v").cast("int")).alias("w")).first()["w"] or 2
    return GramSpec(p=p, w=max(2, got if most is None else min(most, got)))


# --- bags -------------------------------------------------------------------------------------------


def _bag(idx: DataFrame) -> DataFrame:
    return idx.select("tid", "gram", "cnt")


def bag_plus(a: DataFrame, b: DataFrame) -> DataFrame:
    return with_sizes(_bag(a).unionByName(_bag(b)).groupBy("tid", "gram").agg(F.sum("cnt").alias("cnt")))


def bag_meet(a: DataFrame, b: DataFrame) -> DataFrame:
    both = _bag(a).join(_bag(b).withColumnRenamed("cnt", "cnt2"), ["tid", "gram"])
    return with_sizes(both.select("tid", "gram", F.least("cnt", "cnt2").alias("cnt")))


def bag_minus(a: DataFrame, b: DataFrame) -> DataFrame:
    both = _bag(a).join(_bag(b).withColumnRenamed("cnt", "cnt2"), ["tid", "gram"], "left")
    return with_sizes(both.select("tid", "gram", (F.col("cnt") - F.coalesce("cnt2", F.lit(0))).alias("cnt")).where("cnt > 0"))


def bag_maps(idx: DataFrame) -> DataFrame:
    """(tid, bag, n): each tree's bag as a map."""
    return idx.groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("gram", "cnt"))).alias("bag"), F.max("n").alias("n"))
