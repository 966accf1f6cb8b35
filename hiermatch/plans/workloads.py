"""The experiments as queries: accuracy over all thresholds, ablations, scale-up, replay, repaired labels, leaks."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


from .. import streaming
from ..operators import blocks, edit, evaluate, flat, index, join, noise, strings, theory
from ..sources import dialogue_rows, event_nodes, load, markup, order_tree, part_tree, session_tree, supplier_tree
from ..operators import rows as tree_rows
from ..spec import GramSpec
from ..storage import store
from . import sqltext as q
from .registry import FAST, MD5, add, both_sql, clean_and_noisy, nodes, one_sql, pair_sql

# --- accuracy over the whole range of thresholds ------------------------------------------------------

ORDER_TAUS = list(range(0, 127, 6))  # to twice the average bag
CUSTOMER_TAUS = list(range(0, 961, 40))
PAGE_TAUS = list(range(0, 321, 20))
DIALOGUE_TAUS = list(range(0, 601, 40))


def whole_curve(a: DataFrame, b: DataFrame, taus: list[int]) -> DataFrame:
    """Precision and recall of two indexes whose true pairs have equal ids, at any thresholds."""
    beside = tree_rows.side_by_side(a, b)
    if not beside:
        a, b = store(a), store(b)
    relevant = (beside[1] if beside else a.select("tid").distinct()).agg(F.count("*").alias("relevant"))
    return evaluate.curve_from(evaluate.distance_histogram(a, b), join.same_trees(a, b).select("dist"), relevant, taus)


def _grid(taus: list[int]) -> str:
    return ", ".join(f"({t})" for t in taus)


def curve_sql(taus: list[int], histogram: str) -> list[str]:
    """CTEs up to ``curve`` from a histogram (dist, pairs) and the indexes a and b."""
    return [
        f"hist AS MATERIALIZED ({histogram})",
        """hit AS MATERIALIZED (SELECT a.n + b.n - 2 * coalesce(o, 0) AS dist FROM a_size a JOIN b_size b ON a.tid = b.tid LEFT JOIN
          (SELECT l.tid, sum(least(l.cnt, r.cnt))::BIGINT AS o FROM a_idx l JOIN b_idx r ON l.tid = r.tid AND l.gram = r.gram GROUP BY 1) m ON m.tid = a.tid)""",
        f"""counts AS (SELECT tau::BIGINT AS tau, (SELECT coalesce(sum(pairs), 0)::BIGINT FROM hist WHERE dist <= tau) AS returned,
          (SELECT count(*) FROM hit WHERE dist <= tau) AS hits, (SELECT count(*) FROM a_size) AS relevant FROM (VALUES {_grid(taus)}) g(tau))""",
        'curve AS (SELECT *, CASE WHEN returned > 0 THEN round(hits / returned, 6) ELSE 1.0 END AS "precision", round(hits / relevant, 6) AS recall FROM counts)',
    ]


ALL_DISTANCES = "SELECT dist, count(*) AS pairs FROM pairs GROUP BY dist"


def _classes(name: str) -> list[str]:
    return [
        f"{name}_part AS (SELECT tid, list(struct_pack(g := gram, c := cnt) ORDER BY gram) AS part FROM {name}_idx WHERE gram IN (SELECT gram FROM often) GROUP BY tid)",
        f"{name}_own AS MATERIALIZED (SELECT tid, n, part, dense_rank() OVER (ORDER BY n, part) AS cls FROM {name}_size LEFT JOIN {name}_part USING (tid))",
        f"{name}_cls AS MATERIALIZED (SELECT cls, any_value(n) AS n, count(*) AS trees, any_value(part) AS part FROM {name}_own GROUP BY cls)",
        f"{name}_cg AS MATERIALIZED (SELECT cls, e.g AS gram, e.c AS cnt FROM (SELECT cls, unnest(part) AS e FROM {name}_cls WHERE part IS NOT NULL))",
    ]


#: The histogram by classes of common grams, for collections whose pairs are too many to list.
BY_CLASSES = [
    *q.SIZES, "often AS MATERIALIZED (SELECT gram FROM (SELECT gram FROM a_idx UNION ALL SELECT gram FROM b_idx) GROUP BY gram HAVING count(*) > 300)",
    *_classes("a"), *_classes("b"),
    "cmet AS MATERIALIZED (SELECT x.cls AS lc, y.cls AS rc, sum(least(x.cnt, y.cnt))::BIGINT AS o FROM a_cg x JOIN b_cg y USING (gram) GROUP BY 1, 2)",
    """listed AS MATERIALIZED (SELECT x.tid AS ltid, y.tid AS rtid, sum(least(x.cnt, y.cnt))::BIGINT AS rare FROM (SELECT * FROM a_idx WHERE gram NOT IN (SELECT gram FROM often)) x
      JOIN (SELECT * FROM b_idx WHERE gram NOT IN (SELECT gram FROM often)) y USING (gram) GROUP BY 1, 2)""",
]
CLASS_DISTANCES = """SELECT dist, sum(pairs)::BIGINT AS pairs FROM (
  SELECT x.n + y.n - 2 * coalesce(o, 0) AS dist, x.trees * y.trees AS pairs FROM a_cls x CROSS JOIN b_cls y LEFT JOIN cmet ON lc = x.cls AND rc = y.cls
  UNION ALL SELECT x.n + y.n - 2 * coalesce(o, 0) - 2 * move, sign FROM (SELECT ltid, rtid, unnest([0, rare]) AS move, unnest([-1, 1]) AS sign FROM listed)
    JOIN a_own x ON x.tid = ltid JOIN b_own y ON y.tid = rtid LEFT JOIN cmet ON lc = x.cls AND rc = y.cls) GROUP BY dist"""


def orders_sql(body: str, rate: int, taus: list[int], kind: str = "window") -> str:
    own = [*q.index("a", q.order_nodes(), kind=kind), *q.index("b", q.noisy("SELECT * FROM a_nodes", rate, rate), kind=kind)]
    return q.query([*own, *BY_CLASSES, *curve_sql(taus, CLASS_DISTANCES)], body)


for _rate in (10, 20, 30):
    add(f"exp_effect_orders_{_rate}", lambda s, d, r=_rate: whole_curve(*clean_and_noisy(s, d, "order", r, kept=False), ORDER_TAUS), orders_sql("SELECT * FROM curve", _rate, ORDER_TAUS))
    add(f"exp_effect_customers_{_rate}", lambda s, d, r=_rate: whole_curve(*clean_and_noisy(s, d, "customer", r), CUSTOMER_TAUS),
        pair_sql("customer", "SELECT * FROM curve", _rate, curve_sql(CUSTOMER_TAUS, ALL_DISTANCES)))


def dialogue_curve(s: SparkSession, d: str, rate: int = 20) -> DataFrame:
    """whole_curve() of dialogues, which are few and long: bags are made from rows and meet block by block."""
    own = flat.bags_of_lists(dialogue_rows(s, d), "dialogue")
    counts = blocks.histogram(own, flat.bags_of_lists(dialogue_rows(s, d, rate), "dialogue"), DIALOGUE_TAUS[-1])
    relevant = load(s, d, "conversations").agg(F.count_distinct("conv_id").alias("relevant"))
    return evaluate.curve_of_counts(counts.select("dist", F.col("pairs").alias("c"), F.col("same").alias("h")), relevant, DIALOGUE_TAUS)


add("exp_effect_dialogues", dialogue_curve, pair_sql("dialogue", "SELECT * FROM curve", more=curve_sql(DIALOGUE_TAUS, ALL_DISTANCES)))


def pages_curve(s: SparkSession, d: str, rate: int) -> DataFrame:
    own = markup.page_tree(load(s, d, "pages"))
    return whole_curve(index.build_index(own), index.build_index(noise.make_noisy(own, rate, rate)[0]), PAGE_TAUS)


for _rate in (10, 20, 30):
    add(f"exp_effect_pages_{_rate}", lambda s, d, r=_rate: pages_curve(s, d, r))


def best_of(s: SparkSession, d: str) -> DataFrame:
    """(noise, tau, precision, recall, f1) at each noise rate's best threshold on orders."""
    out = None
    for rate in (10, 20, 30):
        curve = whole_curve(*clean_and_noisy(s, d, "order", rate), ORDER_TAUS)
        one = curve.join(evaluate.best_threshold(curve), "tau").select(F.lit(rate).alias("noise"), "tau", "precision", "recall", "f1")
        out = one if out is None else out.unionByName(one)
    return out


_BEST = "SELECT {0} AS noise, tau, \"precision\", recall, round(2 * hits / (returned + relevant), 6) AS f1 FROM curve ORDER BY f1 DESC, tau LIMIT 1"
add("exp_effect_best", best_of, " UNION ALL ".join(f"SELECT * FROM ({orders_sql(_BEST.format(r), r, ORDER_TAUS)})" for r in (10, 20, 30)))

# --- ablation of the base strategy --------------------------------------------------------------------

KINDS = ("window", "single", "consecutive", "permutation", "nowrap", "nopad", "unsorted")


def spec_of(kind: str) -> GramSpec:
    return GramSpec(2, 1, 1, kind) if kind == "single" else GramSpec(base=kind)


def ablation(recipe: str, taus: list[int], kinds: tuple[str, ...]):
    def run(s: SparkSession, d: str) -> DataFrame:
        out = None
        for kind in kinds:
            rows = evaluate.f1(whole_curve(*clean_and_noisy(s, d, recipe, 20, spec_of(kind)), taus)).select(F.lit(kind).alias("base"), "tau", "f1")
            out = rows if out is None else out.unionByName(rows)
        return out

    return run


def _unsorted(ctes: list[str], kind: str) -> list[str]:
    return [x.replace("ORDER BY label, nid", "ORDER BY nid") for x in ctes] if kind == "unsorted" else ctes


_F1 = "SELECT '{0}' AS base, tau, round(2 * hits / (returned + relevant), 6) AS f1 FROM curve"
_GRID = CUSTOMER_TAUS[::3]
add("exp_ablation_bases", ablation("customer", _GRID, KINDS), " UNION ALL ".join(
    "SELECT * FROM (" + q.query([*_unsorted(both_sql("customer", kind="window" if k == "unsorted" else k), k), *curve_sql(_GRID, ALL_DISTANCES)], _F1.format(k)) + ")" for k in KINDS))
_SORTED_KINDS = tuple(k for k in KINDS if k != "unsorted")
add("exp_ablation_bases_orders", ablation("order", ORDER_TAUS, _SORTED_KINDS), " UNION ALL ".join(f"SELECT * FROM ({orders_sql(_F1.format(k), 20, ORDER_TAUS, k)})" for k in _SORTED_KINDS))


def ablation_sorted_edit(s: SparkSession, d: str) -> DataFrame:
    """(measure, trees, spearman): how label sorting with ordered edit distance, and grams, rank orders by how much noise
    they took (dropped and misspelt nodes)."""
    own = order_tree(s, d)
    noisy = noise.make_noisy(own, 20, 20)[0]
    if not tree_rows.side_by_side(own, noisy):
        noisy = store(noisy)
    hurt = noise.taken(own, noisy).withColumnRenamed("tid", "ltid")
    a, b = index.build_index(own), index.build_index(noisy)
    rows = join.same_trees(a, b).select("ltid", F.col("dist").alias("gram")).join(edit.edit_distances(edit.paired(own, noisy), "sorted_ordered").select("ltid", F.col("dist").alias("edit")), "ltid")
    rows = store(rows.join(hurt, "ltid"))
    out = [edit.rank_agreement(rows, "noise", m).select(F.lit(m).alias("measure"), F.col("pairs").alias("trees"), "spearman") for m in ("gram", "edit")]
    return out[0].unionByName(out[1])


add("exp_ablation_sorted_edit", ablation_sorted_edit)

# --- sorting and the edit distance; weight of nodes; relations of trees -------------------------------


#: New names of the element ``nation``, which is third of balance, name, nation and region.
JUMPS = (("first", "a"), ("same", "nation_"), ("last", "z"))


def rename_jump(s: SparkSession, d: str) -> DataFrame:
    """(tid, place, sorted_edit, unordered_edit, gram): one of a supplier's four elements is renamed to sort first, in place or
    last: edit distances after sorting and without order, and the distance of grams."""
    own, out = supplier_tree(s, d), None
    a = store(index.build_index(own, MD5))
    for place, name in JUMPS:
        other = noise.rename(own, "r.nation", name)
        pairs = store(edit.paired(own, other))
        one = join.same_trees(a, index.build_index(other, MD5)).select(F.col("ltid").alias("tid"), F.lit(place).alias("place"), F.col("dist").alias("gram"))
        for measure, column in (("sorted_ordered", "sorted_edit"), ("constrained", "unordered_edit")):
            one = one.join(edit.edit_distances(pairs, measure).select(F.col("ltid").alias("tid"), F.col("dist").alias(column)), "tid")
        one = one.select("tid", "place", "sorted_edit", "unordered_edit", "gram")
        out = one if out is None else out.unionByName(one)
    return out


# In place the rename is all; a jump costs its two nodes once gone and once new.
_RENAMED = "SELECT tid, nid, pid, CASE WHEN nid = 'r.nation' THEN '{}' ELSE label END AS label, depth FROM a_nodes"
_JUMP = """SELECT a.tid, '{}' AS place, {}::BIGINT AS sorted_edit, 1::BIGINT AS unordered_edit, (a.n + b.n - 2 * o)::BIGINT AS gram FROM a_size a JOIN b_size b USING (tid)
  JOIN (SELECT tid, sum(least(l.cnt, r.cnt)) AS o FROM a_idx l JOIN b_idx r USING (tid, gram) GROUP BY 1) m USING (tid)"""
add("exp_rename_jump", rename_jump, " UNION ALL ".join(
    "SELECT * FROM (" + q.query([*q.index("a", q.supplier_nodes()), *q.index("b", _RENAMED.format(x)), *q.SIZES], _JUMP.format(p, 1 if p == "same" else 4)) + ")" for p, x in JUMPS))


def customer_fans(s: SparkSession, d: str) -> DataFrame:
    """(tid, f): customers of two orders or more, and how many they have."""
    return load(s, d, "orders").groupBy(F.col("o_custkey").cast("long").alias("tid")).agg(F.count("*").alias("f")).where("f > 1")


FANS = "SELECT o_custkey::BIGINT AS tid, count(*) AS f FROM orders GROUP BY 1 HAVING count(*) > 1"


def node_weights(s: SparkSession, d: str) -> DataFrame:
    """(base, tid, siblings, changed, total): bases that the rename of one order changes, of a customer's, by strategy."""
    fans, out = store(customer_fans(s, d)), None
    for kind in ("permutation", "window"):
        got = theory.change_share(theory.stars_of(fans), theory.stars_of(fans, 1), GramSpec(base=kind, code="label"))
        one = got.join(fans, "tid").select(F.lit(kind).alias("base"), "tid", F.col("f").alias("siblings"), "changed", "total")
        out = one if out is None else out.unionByName(one)
    return out


# f(f-1) ordered pairs, or 2 bases a slot of at least three; the renamed node is in 2(f-1), or in 4.
add("exp_node_weight", node_weights, f"""SELECT 'permutation' AS base, tid, f AS siblings, (2 * (f - 1))::BIGINT AS changed, (f * (f - 1))::BIGINT AS total FROM ({FANS})
UNION ALL SELECT 'window', tid, f, 4, 2 * greatest(f, 3) FROM ({FANS})""")

#: Two small relations of trees in the style of the text, nested as we choose.
RELATIONS = {
    "f": ("{x{y{v}{z}}{w}}", "{a{b}{c{b}}}", "{a{e}{b{h}}}"),
    "g": ("{a{b}{c{d}{e}}}", "{d{a{h}}{i}}", "{x{y{w}{z}}{w}}"),
}


def relation(s: SparkSession, name: str) -> DataFrame:
    rows = [r for tid, t in enumerate(RELATIONS[name], 1) for r in markup.tree_rows(tid, markup.parse_bracket(t))]
    return s.createDataFrame(rows, theory.NODES)


# The matrix of two small relations of trees: regions, and their noisy copies.
add("golden_relations", lambda s, d: join.matrix(*clean_and_noisy(s, d, "geo")), pair_sql("geo", "SELECT ltid, rtid, overlap, dist FROM pairs"))

# --- efficiency and scale-up --------------------------------------------------------------------------

SCALED = ("order", "customer", "part", "session", "dialogue", "vector")


def scale_up(s: SparkSession, d: str) -> DataFrame:
    """(recipe, trees, nodes, grams, per_node): bags grow in proportion to trees."""
    out = None
    for recipe in SCALED:
        own = nodes(recipe)(s, d)
        size = own.agg(F.count_distinct("tid").alias("trees"), F.count("*").alias("nodes"))
        grams = index.build_index(own, FAST).agg(F.sum("cnt").alias("grams"))
        row = size.crossJoin(grams).select(F.lit(recipe).alias("recipe"), "trees", "nodes", "grams", F.round(F.col("grams") / F.col("nodes"), 4).alias("per_node"))  # one row each
        out = row if out is None else out.unionByName(row)
    return out


add("exp_scale_up", scale_up, " UNION ALL ".join("SELECT * FROM (" + one_sql(r, f"SELECT '{r}' AS recipe, t.trees, t.nodes, g.grams, round(g.grams / t.nodes, 4) AS per_node FROM (SELECT count(DISTINCT tid) AS trees, count(*) AS nodes FROM a_nodes) t, (SELECT sum(cnt)::BIGINT AS grams FROM a_idx) g") + ")" for r in SCALED))


def time_joins(s: SparkSession, sf_dir: str, sizes: tuple[int, ...], methods: tuple[str, ...] = ("nested loop", "gram join", "prefix join"), tau: int = 8) -> list[dict]:
    """Wall-clock seconds of each join over the first so many orders and their noisy copies: the size is the experiment's
    variable. Indexes are stored beforehand; pair counts tell that all methods found the same."""
    own = order_tree(s, sf_dir)
    ids = own.select("tid").distinct()
    out = []
    for size in sizes:
        some = store(own.join(ids.orderBy(F.xxhash64("tid")).limit(size), "tid", "left_semi"))
        a, b = store(index.build_index(some)), store(index.build_index(noise.make_noisy(some, 20, 20)[0]))
        run = {"nested loop": lambda: join.nested_loop(a, b, tau, 1e12), "gram join": lambda: join.gram_join(a, b, tau).unionByName(join.disjoint_pairs(a, b, tau)), "prefix join": lambda: join.join(a, b, tau)}  # noqa: B023
        for method in methods:
            begun = time.time()
            found = run[method]().count()
            out.append({"trees": size, "method": method, "seconds": round(time.time() - begun, 3), "pairs": found})
    return out


def time_index(s: SparkSession, sf_dir: str, recipes: tuple[str, ...] = ("order", "customer")) -> list[dict]:
    """Seconds, nodes and grams of index builds."""
    out = []
    for recipe in recipes:
        own = store(nodes(recipe)(s, sf_dir))
        begun = time.time()
        idx = store(index.build_index(own))
        took = time.time() - begun
        grams = idx.agg(F.sum("cnt")).first()[0]
        out.append({"recipe": recipe, "nodes": own.count(), "grams": grams, "seconds": round(took, 3), "grams_per_second": round(grams / took)})
    return out


# --- replay of changes --------------------------------------------------------------------------------

LATE_HOUR = 12


def session_replay(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """(nodes of the events before noon, the later events as inserts)."""
    events = load(s, d, "events")
    tid = F.col("user_id") * 100 + F.dayofmonth("ts")
    early, late = (events.where(c) for c in (F.hour("ts") < LATE_HOUR, F.hour("ts") >= LATE_HOUR))
    made = event_nodes(late, tid).withColumn("ord", F.lit(0))
    changes = made.select(F.lit(1).alias("seq"), F.lit("insert").alias("op"), "tid", "nid", "pid", "label", "ord")
    return event_nodes(early, tid).withColumn("ord", F.lit(0)), changes


def incremental_sessions(s: SparkSession, d: str) -> DataFrame:
    before, changes = session_replay(s, d)
    return streaming.incremental_index(store(index.build_index(before, MD5)), before, changes, MD5)


add("incremental_sessions", incremental_sessions, one_sql("session", "SELECT * FROM a_idx"))


def incremental_touched(s: SparkSession, d: str) -> DataFrame:
    """(changed_rows, index_rows, less): index rows that a replay writes, of all that a rebuild writes."""
    before, changes = session_replay(s, d)
    delta = streaming.index_delta(before, changes, MD5).agg(F.count("*").alias("changed_rows"))
    whole = index.build_index(session_tree(s, d), MD5).agg(F.count("*").alias("index_rows"))
    return delta.crossJoin(whole).withColumn("less", F.col("changed_rows") < F.col("index_rows"))  # one row each


_EARLY = "SELECT * FROM ({0}) WHERE tid IN (SELECT t FROM early) AND (nid = 'r' OR split_part(nid, '.', 2) IN (SELECT 'e' || event_id FROM ev))".format(q.session_nodes())
_EV = [f"ev AS (SELECT * FROM events WHERE hour(ts) < {LATE_HOUR})", "early AS (SELECT DISTINCT user_id * 100 + day(ts) AS t FROM ev)"]
add("incremental_touched", incremental_touched, q.query([*_EV, *q.index("a", _EARLY), *q.index("b", q.session_nodes())],
    "SELECT *, changed_rows < index_rows AS less FROM (SELECT count(*) FILTER (coalesce(x, 0) <> coalesce(y, 0)) AS changed_rows, count(y) AS index_rows FROM (SELECT a.cnt AS x, b.cnt AS y FROM a_idx a FULL JOIN b_idx b USING (tid, gram)))"))

# --- labels repaired inside the distance --------------------------------------------------------------


def repaired(noisy: DataFrame, clean: DataFrame, tau: int = 2) -> DataFrame:
    """Leaves whose label the clean collection lacks get its nearest label within ``tau`` edits, the first of equals."""
    known = store(clean.select("label").distinct())
    strange = noisy.select("label").distinct().join(known, "label", "left_anti")
    near = strings.qgram_join(strange.select(F.col("label").alias("id"), F.col("label").alias("s")), known.select(F.col("label").alias("id"), F.col("label").alias("s")), 2, tau)
    best = store(near.groupBy(F.col("lid").alias("label")).agg(F.min(F.struct("dist", "rid")).alias("b")).select("label", F.col("b.rid").alias("fixed")))
    rows = noisy.join(best, "label", "left").withColumn("label", F.coalesce("fixed", "label")).drop("fixed")
    path = F.when(F.col("nid").endswith(".v"), F.concat(F.slice("path", 1, F.size("path") - 1), F.array("label"))).otherwise(F.col("path"))
    return rows.withColumn("path", path)


FUZZY_TAUS = list(range(0, 41, 4))


def fuzzy_gain(s: SparkSession, d: str) -> DataFrame:
    """(labels, tau, recall, f1) of parts against misspelt copies, with labels as they are and repaired by string matching."""
    own = store(part_tree(s, d))
    noisy = store(noise.misspell(own, 40, "f"))
    a, out = store(index.build_index(own)), None
    for name, other in (("raw", noisy), ("repaired", repaired(noisy, own))):
        curve = whole_curve(a, index.build_index(other), FUZZY_TAUS)
        one = curve.join(evaluate.f1(curve), "tau").select(F.lit(name).alias("labels"), "tau", "recall", "f1")
        out = one if out is None else out.unionByName(one)
    return out


_NOISY_PART = q.spelt("SELECT * FROM a_nodes", 40, "f")
_FIXED = """fixed AS MATERIALIZED (SELECT label, arg_min(k, (d, k)) AS fix FROM (SELECT x.label, y.label AS k, levenshtein(x.label, y.label) AS d
  FROM (SELECT DISTINCT label FROM c_nodes WHERE label NOT IN (SELECT label FROM a_nodes)) x JOIN (SELECT DISTINCT label FROM a_nodes) y ON levenshtein(x.label, y.label) <= 2) GROUP BY label)"""
_FIXED_PART = "SELECT tid, nid, pid, coalesce(fix, label) AS label, depth FROM c_nodes LEFT JOIN fixed USING (label)"
_GAIN = "SELECT '{0}' AS labels, tau, recall, round(2 * hits / (returned + relevant), 6) AS f1 FROM curve"
_PART_INDEX = q.index("a", q.part_nodes())
add("exp_fuzzy_gain", fuzzy_gain, " UNION ALL ".join("SELECT * FROM (" + q.query(
    [*_PART_INDEX, f"c_nodes AS MATERIALIZED ({_NOISY_PART})", _FIXED, *q.index("b", n), *BY_CLASSES, *curve_sql(FUZZY_TAUS, CLASS_DISTANCES)], _GAIN.format(name)) + ")"
    for name, n in (("raw", "SELECT * FROM c_nodes"), ("repaired", _FIXED_PART))))

# --- test items in documents, by sentences ------------------------------------------------------------

LEAST_SENTENCE = 20


def sentences(rows: DataFrame, key: str) -> DataFrame:
    """(key, s): distinct ASCII sentences of at least LEAST_SENTENCE characters of rows (key, text)."""
    parts = rows.select(key, F.explode(F.split("text", r"[.\n]")).alias("s")).select(key, F.btrim("s").alias("s"))
    return parts.where((F.char_length("s") >= LEAST_SENTENCE) & (F.char_length("s") == F.octet_length("s"))).distinct()


def benchmark_leak(s: SparkSession, d: str, tau: int = 2) -> DataFrame:
    """(doc_id, item_id, sentences): items' sentences that a document has within ``tau`` edits.

    Distinct sentences meet, not documents; lengths that no item has are dropped before grams are made.
    """
    docs, items = sentences(load(s, d, "documents"), "doc_id"), store(sentences(load(s, d, "benchmark"), "item_id"))
    lengths = items.select(F.explode(F.sequence(F.char_length("s") - tau, F.char_length("s") + tau)).alias("n")).distinct()
    docs = store(docs.withColumn("n", F.char_length("s")).join(lengths, "n", "left_semi").drop("n"))
    pairs = strings.qgram_join(*(x.select(F.col("s").alias("id"), "s").distinct() for x in (docs, items)), 3, tau)
    hits = docs.join(pairs, F.col("s") == F.col("lid")).select("doc_id", "rid").join(items, F.col("rid") == F.col("s")).select("doc_id", "item_id", "rid")
    return hits.groupBy("doc_id", "item_id").agg(F.count_distinct("rid").alias("sentences"))


def _sentence_sql(table: str, key: str) -> str:
    return f"SELECT DISTINCT {key}, s FROM (SELECT {key}, trim(unnest(regexp_split_to_array(text, '[.\\n]')), ' ') AS s FROM {table}) WHERE length(s) >= {LEAST_SENTENCE} AND length(s) = strlen(s)"


add("benchmark_leak", benchmark_leak, f"""WITH d AS MATERIALIZED ({_sentence_sql('documents', 'doc_id')}), i AS MATERIALIZED ({_sentence_sql('benchmark', 'item_id')}),
near AS MATERIALIZED (SELECT x.s AS ds, y.s AS s FROM (SELECT DISTINCT s FROM d) x JOIN (SELECT DISTINCT s FROM i) y ON abs(length(x.s) - length(y.s)) <= 2 AND levenshtein(x.s, y.s) <= 2)
SELECT doc_id, item_id, count(DISTINCT near.s) AS sentences FROM d JOIN near ON d.s = near.ds JOIN i ON i.s = near.s GROUP BY 1, 2""")


