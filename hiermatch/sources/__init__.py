"""Trees from tables, markup and text. All sources give rows (tid, nid, pid, label, depth, ord, path).

``nid`` is a dotted key below its parent's, ``path`` the labels from the root to the node, so that
neither stems nor subtrees need a join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import bucket, date_label
from ..operators import rows as tree_rows

NODE_COLUMNS = ("tid", "nid", "pid", "label", "depth", "ord", "path")
NODE_SCHEMA = "tid long, nid string, pid string, label string, depth int, ord int, path array<string>"


NODE_ARRAY = "array<struct<nid:string,pid:string,label:string,depth:int,ord:int,path:array<string>>>"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _node(nid: Column, labels: list[Column], ord_: int | Column = 0) -> Column:
    text = nid.cast("string")
    parent = F.when(F.instr(text, ".") > 0, F.regexp_replace(text, r"\.[^.]*$", ""))
    return F.struct(
        text.alias("nid"), parent.alias("pid"), labels[-1].cast("string").alias("label"), F.lit(len(labels) - 1).alias("depth"),
        (F.lit(ord_) if isinstance(ord_, int) else ord_.cast("int")).alias("ord"), F.array(*(x.cast("string") for x in labels)).alias("path"),
    )


def nest(rows: DataFrame, tid: Column, nodes: list[tuple]) -> DataFrame:
    """Nodes of one row each: (nid, labels from the root down[, order]); one pass, no shuffle."""
    made = [_node(F.lit(n[0]) if isinstance(n[0], str) else n[0], [F.lit(x) if isinstance(x, str) else x for x in n[1]], *n[2:]) for n in nodes]
    return rows.select(tid.cast("long").alias("tid"), F.explode(F.array(*made)).alias("n")).select("tid", "n.*")


def from_relations(root: DataFrame, key: str, name: str, fields: dict[str, Column], children: list[tuple[DataFrame, str, str, Column, dict[str, Column]]] = ()) -> DataFrame:
    """A root table and child tables: every field is an element over its value, every child row an element.

    children: (table, key of its root, element name, order within the root, fields).
    """
    own = [("r", [name])]
    for k, (field, value) in enumerate(fields.items()):
        own += [(f"r.{field}", [name, field], k), (f"r.{field}.v", [name, field, value])]
    out = nest(root, F.col(key), own)
    for table, ref, element, order, inner in children:
        rows = table.withColumn("_n", F.row_number().over(W.partitionBy(ref).orderBy(order)))
        at = F.concat(F.lit(f"r.{element}"), F.col("_n").cast("string"))
        made: list[tuple] = [(at, [name, element], F.col("_n") + len(fields))]
        for k, (field, value) in enumerate(inner.items()):
            if field:
                made += [(F.concat(at, F.lit(f".{field}")), [name, element, field], k), (F.concat(at, F.lit(f".{field}.v")), [name, element, field, value])]
            else:
                made.append((F.concat(at, F.lit(".v")), [name, element, value]))
        out = out.unionByName(nest(rows, F.col(ref), made))
    return out


LINE_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")


def order_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """order over customer, priority and date values, and an item with its part for every line."""
    orders, lines = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    fields = {"customer": F.col("o_custkey"), "priority": F.col("o_orderpriority"), "date": date_label(F.col("o_orderdate"))}
    out = from_relations(orders, "o_orderkey", "order", fields, [(lines, "l_orderkey", "item", F.struct(*LINE_ORDER), {"": F.col("l_partkey")})])
    return tree_rows.named(out, tree_rows.Forest("order", lambda: order_rows(spark, sf_dir), tree_rows.order_elements))


def order_rows(spark: SparkSession, sf_dir: str) -> DataFrame | None:
    """order_tree() as one row a tree, for tree_rows.order_elements()."""
    orders, lines = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    key = lambda c: F.col(c).cast("long").alias("tid")
    orders = orders.select(key("o_orderkey"), F.col("o_custkey").alias("customer"), F.col("o_orderpriority").alias("priority"), date_label(F.col("o_orderdate")).alias("date"))
    return tree_rows.order_rows(orders, lines.select(key("l_orderkey"), F.col("l_linenumber").alias("line"), F.col("l_partkey").alias("part")))


def supplier_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation, region = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    places = nation.join(F.broadcast(region), nation["n_regionkey"] == region["r_regionkey"])  # 25 rows of a fixed table
    rows = load(spark, sf_dir, "supplier").join(F.broadcast(places), F.col("s_nationkey") == F.col("n_nationkey"))
    fields = {"nation": F.col("n_name"), "region": F.col("r_name"), "balance": bucket(F.col("s_acctbal"), 1000), "name": F.col("s_name")}
    return from_relations(rows, "s_suppkey", "supplier", fields)


def customer_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer over its segment and orders, each with priority and items. Lines are gathered by order, then all is one row an order."""
    customer, orders, lines = (load(spark, sf_dir, t) for t in ("customer", "orders", "lineitem"))
    top = nest(customer, F.col("c_custkey"), [("r", ["customer"]), ("r.segment", ["customer", "segment"]), ("r.segment.v", ["customer", "segment", F.col("c_mktsegment")])])
    items = lines.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.array_sort(F.collect_list(F.struct(*LINE_ORDER))).alias("items"))
    own = orders.select("o_orderkey", "o_custkey", "o_orderpriority").join(items, "o_orderkey", "left")
    own = own.join(customer.select(F.col("c_custkey").alias("o_custkey")), "o_custkey", "left_semi")
    at = F.concat(F.lit("r.o"), F.col("o_orderkey").cast("string"))
    lit = lambda *names: [F.lit(n) if isinstance(n, str) else n for n in names]
    order = F.array(
        _node(at, lit("customer", "order")), _node(F.concat(at, F.lit(".p")), lit("customer", "order", "priority")),
        _node(F.concat(at, F.lit(".p.v")), lit("customer", "order", "priority", F.col("o_orderpriority"))),
    )

    def item(x: Column, k: Column) -> Column:
        one = F.concat(at, F.lit(".i"), (k + 1).cast("string"))
        return F.array(_node(one, lit("customer", "order", "item")), _node(F.concat(one, F.lit(".v")), lit("customer", "order", "item", x["l_partkey"])))

    below = F.coalesce(F.flatten(F.transform("items", item)), F.array().cast(NODE_ARRAY))
    return top.unionByName(own.select(F.col("o_custkey").cast("long").alias("tid"), F.inline(F.concat(order, below))))


def customer_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer_tree() as one row a tree, for noisy_customers(). Lines of one number and part are alike, so that no more of them
    is gathered."""
    customer, orders, lines = (load(spark, sf_dir, t) for t in ("customer", "orders", "lineitem"))
    items = lines.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey"))).alias("items"))
    own = orders.select("o_orderkey", "o_custkey", "o_orderpriority").join(items, "o_orderkey", "left")
    own = own.select("o_custkey", F.struct("o_orderkey", "o_orderpriority", F.transform(F.coalesce("items", F.array().cast("array<struct<l_linenumber:int,l_partkey:bigint>>")), lambda x: x["l_partkey"]).alias("parts")).alias("o"))
    own = own.groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.collect_list("o").alias("o"))
    rows = customer.select("c_custkey", "c_mktsegment").join(own, "c_custkey", "left")
    return rows.select(F.col("c_custkey").cast("long").alias("tid"), "c_mktsegment", "o")


def noisy_customers(rows: DataFrame, rate: int = 0) -> DataFrame:
    """(tid, key, segment array<string>, orders array<struct<priority array<string>, items array<array<string>>>>) of customer_rows():
    an element that is gone is null or left out, and one whose value is gone is empty. ``rate``: as noise.make_noisy() has it."""
    from ..operators.noise import draw, misspelt
    from ..functions import md5_60

    tid = F.col("tid")
    kept = lambda nid: draw("nm", tid, nid) >= rate if rate else F.lit(True)

    def value(nid: Column, label: Column) -> Column:
        if not rate:
            return F.array(label)
        spelt = F.when(draw("ns", tid, nid) < rate, misspelt(label, md5_60(F.concat_ws("|", F.lit("ns"), nid, label)) % 3)).otherwise(label)
        return F.when(kept(nid), F.array(spelt)).otherwise(F.array().cast("array<string>"))

    def order(o: Column) -> Column:
        at = F.concat(F.lit("r.o"), o["o_orderkey"].cast("string"))
        p = F.concat(at, F.lit(".p"))
        i = lambda k: F.concat(at, F.lit(".i"), (k + 1).cast("string"))
        items = F.transform(o["parts"], lambda x, k: F.when(kept(i(k)), value(F.concat(i(k), F.lit(".v")), x.cast("string"))))
        return F.struct(F.when(kept(p), value(F.concat(p, F.lit(".v")), o["o_orderpriority"])).alias("priority"), F.filter(items, lambda x: x.isNotNull()).alias("items"))

    orders = F.filter("o", lambda o: kept(F.concat(F.lit("r.o"), o["o_orderkey"].cast("string")))) if rate else F.col("o")
    segment = F.when(kept(F.lit("r.segment")), value(F.lit("r.segment.v"), F.col("c_mktsegment")))
    return rows.select("tid", tid.alias("key"), segment.alias("segment"), F.transform(orders, order).alias("orders"))


def part_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = load(spark, sf_dir, "part")
    top = from_relations(part, "p_partkey", "part", {"brand": F.col("p_brand"), "type": F.col("p_type"), "size": bucket(F.col("p_size"), 10)})
    words = part.select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("k", "word"))
    at = F.concat(F.lit("r.w"), F.col("k").cast("string"))
    return top.unionByName(nest(words, F.col("p_partkey"), [(at, ["part", F.col("word")], F.col("k") + 3)]))


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region over nations over customers and suppliers: few trees with wide sibling sets."""
    nation = load(spark, sf_dir, "nation")
    at = F.concat(F.lit("r.n"), F.col("n_nationkey").cast("string"))
    out = nest(load(spark, sf_dir, "region"), F.col("r_regionkey"), [("r", ["region"])])
    out = out.unionByName(nest(nation, F.col("n_regionkey"), [(at, ["region", F.col("n_name")])]))
    for table, p, value in (("customer", "c", F.col("c_mktsegment")), ("supplier", "s", bucket(F.col("s_acctbal"), 1000))):
        rows = load(spark, sf_dir, table).join(F.broadcast(nation), F.col(f"{p}_nationkey") == F.col("n_nationkey"))
        key = F.concat(at, F.lit(f".{p}"), F.col("c_custkey" if p == "c" else "s_suppkey").cast("string"))
        out = out.unionByName(nest(rows, F.col("n_regionkey"), [(key, ["region", F.col("n_name"), table]), (F.concat(key, F.lit(".v")), ["region", F.col("n_name"), table, value])]))
    return out


def session_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user-day over event types over property values; tid is user * 100 + day of month."""
    events = load(spark, sf_dir, "events")
    tid = F.col("user_id") * 100 + F.dayofmonth("ts")
    rows = events.select(tid.alias("t"), "event_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    root = nest(rows.select("t").distinct(), F.col("t"), [("r", ["session"])])
    at = F.concat(F.lit("r.e"), F.col("event_id").cast("string"))
    return root.unionByName(nest(rows, F.col("t"), [(at, ["session", F.col("event_type")]), (F.concat(at, F.lit(".v")), ["session", F.col("event_type"), F.col("k")])]))


def event_nodes(events: DataFrame, tid) -> DataFrame:
    """Session nodes (root, events, values) of rows (event_id, event_type, props)."""
    k = F.get_json_object("props", "$.k")
    at = F.concat(F.lit("r.e"), F.col("event_id").cast("string"))
    none = F.lit(None).cast("string")
    rows = [
        F.struct(F.lit("r").alias("nid"), none.alias("pid"), F.lit("session").alias("label"), F.array(F.lit("session")).alias("path")),
        F.struct(at.alias("nid"), F.lit("r").alias("pid"), F.col("event_type").alias("label"), F.array(F.lit("session"), F.col("event_type")).alias("path")),
        F.struct(F.concat(at, F.lit(".v")).alias("nid"), at.alias("pid"), k.alias("label"), F.array(F.lit("session"), F.col("event_type"), k).alias("path")),
    ]
    return events.select(tid.alias("tid"), F.inline(F.array(*rows))).dropDuplicates(["tid", "nid"])


def dialogue_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    root = nest(rows.select("conv_id").distinct(), F.col("conv_id"), [("r", ["dialogue"])])
    turn = F.concat(F.lit("r.t"), F.col("turn").cast("string"))
    words = rows.select("conv_id", "turn", "role", F.posexplode(F.split("text", r"[ \n]+")).alias("k", "word"))
    return root.unionByName(nest(rows, F.col("conv_id"), [(turn, ["dialogue", F.col("role")], F.col("turn"))])).unionByName(
        nest(words, F.col("conv_id"), [(F.concat(turn, F.lit(".w"), F.col("k").cast("string")), ["dialogue", F.col("role"), F.col("word")], F.col("k"))])
    )


def dialogue_rows(spark: SparkSession, sf_dir: str, missing: int = 0) -> DataFrame:
    """dialogue_tree() as one row a tree, (tid, elements array<struct<name, words>>); ``missing``: without the nodes that
    noise.drop_elements() takes from it at that rate."""
    from ..operators.noise import draw

    rows = load(spark, sf_dir, "conversations").groupBy(F.col("conv_id").cast("long").alias("tid")).agg(F.collect_list(F.struct("turn", "role", "text")).alias("turns"))
    kept = lambda nid: draw("nm", F.col("tid"), nid) >= missing
    at = lambda t: F.concat(F.lit("r.t"), t["turn"].cast("string"))

    def element(t: Column) -> Column:
        words = F.split(t["text"], r"[ \n]+")
        if missing:
            words = F.filter(words, lambda _, k: kept(F.concat(at(t), F.lit(".w"), k.cast("string"))))
        return F.struct(t["role"].alias("name"), words.alias("words"))

    turns = F.filter("turns", lambda t: kept(at(t))) if missing else F.col("turns")
    return rows.select("tid", F.transform(turns, element).alias("elements"))


def document_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """document over lines over words."""
    docs = load(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("i", "line"))
    at = F.concat(F.lit("r.l"), F.col("i").cast("string"))
    words = lines.select("doc_id", "i", F.posexplode(F.split("line", " ")).alias("k", "word"))
    out = nest(docs, F.col("doc_id"), [("r", ["document"])]).unionByName(nest(lines, F.col("doc_id"), [(at, ["document", "line"], F.col("i"))]))
    return out.unionByName(nest(words, F.col("doc_id"), [(F.concat(at, F.lit(".w"), F.col("k").cast("string")), ["document", "line", F.col("word")], F.col("k"))]))


def document_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The texts of document_tree(), (tid, key, text): equal keys are equal trees."""
    text = F.coalesce("text", F.lit(""))
    return load(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("tid"), F.md5(text).alias("key"), text.alias("text"))


def vector_tree(spark: SparkSession, sf_dir: str, width: float = 0.1) -> DataFrame:
    rows = load(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("i", "x"))
    root = nest(rows.select("vec_id").distinct(), F.col("vec_id"), [("r", ["vector"])])
    label = F.concat(F.col("i").cast("string"), F.lit(":"), F.floor(F.col("x").cast("double") / width).cast("long").cast("string"))
    return root.unionByName(nest(rows, F.col("vec_id"), [(F.concat(F.lit("r.c"), F.col("i").cast("string")), ["vector", label], F.col("i"))]))


def from_struct(df: DataFrame, tid: str, name: str = "row") -> DataFrame:
    """Nodes of nested columns: struct fields are elements, arrays and maps repeat theirs, scalars are leaves."""
    from pyspark.sql import types as T

    out = nest(df, F.col(tid), [("r", [name])])

    def walk(rows: DataFrame, value: Column, kind, nid: Column, labels: list[Column]):
        nonlocal out
        if isinstance(kind, T.StructType):
            for f in kind.fields:
                at, below = F.concat(nid, F.lit(f".{f.name}")), [*labels, F.lit(f.name)]
                out = out.unionByName(nest(rows.where(value.isNotNull()), F.col(tid), [(at, below)]))
                walk(rows, value.getField(f.name), f.dataType, at, below)
        elif isinstance(kind, T.ArrayType):
            n = len(labels)
            more = rows.withColumn(f"_n{n}", nid).select("*", F.posexplode(value).alias(f"_k{n}", f"_x{n}"))
            at = F.concat(F.col(f"_n{n}"), F.lit(".e"), F.col(f"_k{n}").cast("string"))
            if isinstance(kind.elementType, (T.StructType, T.ArrayType, T.MapType)):
                out = out.unionByName(nest(more, F.col(tid), [(at, [*labels, F.lit("element")])]))
                walk(more, F.col(f"_x{n}"), kind.elementType, at, [*labels, F.lit("element")])
            else:
                out = out.unionByName(nest(more.where(F.col(f"_x{n}").isNotNull()), F.col(tid), [(at, [*labels, F.col(f"_x{n}")])]))
        elif isinstance(kind, T.MapType):
            n = len(labels)
            more = rows.withColumn(f"_n{n}", nid).select("*", F.explode(value).alias(f"_m{n}", f"_x{n}"))
            at = F.concat(F.col(f"_n{n}"), F.lit(".m"), F.md5(F.col(f"_m{n}").cast("string")))
            out = out.unionByName(nest(more, F.col(tid), [(at, [*labels, F.col(f"_m{n}")])]))
            walk(more, F.col(f"_x{n}"), kind.valueType, at, [*labels, F.col(f"_m{n}")])
        else:
            out = out.unionByName(nest(rows.where(value.isNotNull()), F.col(tid), [(F.concat(nid, F.lit(".v")), [*labels, value])]))

    for f in df.schema.fields:
        if f.name != tid:
            at = F.lit(f"r.{f.name}")
            out = out.unionByName(nest(df, F.col(tid), [(at, [F.lit(name), F.lit(f.name)])]))
            walk(df, F.col(f.name), f.dataType, at, [F.lit(name), F.lit(f.name)])
    return out


def write_index(idx: DataFrame, path: str, parts: int = 16) -> None:
    """An index as Parquet, partitioned by gram so that probes read few folders."""
    idx.withColumn("part", F.pmod("gram", F.lit(parts))).repartition("part").write.mode("overwrite").partitionBy("part").parquet(path)


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def write_nodes(nodes: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Nodes in any of Spark's formats; ``path`` becomes text where arrays cannot be held."""
    rows = nodes.withColumn("path", F.to_json("path")) if fmt == "csv" else nodes
    rows.write.mode("overwrite").format(fmt).option("header", "true").save(path)


def read_nodes(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    if fmt == "csv":
        rows = spark.read.schema(NODE_SCHEMA.replace("array<string>", "string")).option("header", "true").csv(path)
        return rows.withColumn("path", F.from_json("path", "array<string>"))
    return spark.read.schema(NODE_SCHEMA).format(fmt).load(path)


def write_matches(matches: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Matches (ltid, rtid, overlap, dist) in any of Spark's formats."""
    matches.write.mode("overwrite").format(fmt).option("header", "true").save(path)


def read_matches(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    return spark.read.schema("ltid long, rtid long, overlap long, dist long").option("header", "true").format(fmt).load(path)


def node_stream(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Nodes as a stream of the files that appear in a folder."""
    return spark.readStream.schema(NODE_SCHEMA).format(fmt).load(path)
