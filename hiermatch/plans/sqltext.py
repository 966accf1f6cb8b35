"""SQL (DuckDB) for trees, grams and bags: the relational twin that queries are checked against."""

from __future__ import annotations

from itertools import permutations


def h60(text: str) -> str:
    return f"('0x' || substr(md5({text}), 1, 15))::BIGINT"


def _parts(table: str, tid: str, name: str, fields: dict[str, str]) -> list[str]:
    out = [f"SELECT {tid}::BIGINT AS tid, 'r' AS nid, NULL AS pid, '{name}' AS label, 0 AS depth FROM {table}"]
    for f, v in fields.items():
        out.append(f"SELECT {tid}::BIGINT, 'r.{f}', 'r', '{f}', 1 FROM {table}")
        out.append(f"SELECT {tid}::BIGINT, 'r.{f}.v', 'r.{f}', ({v})::VARCHAR, 2 FROM {table}")
    return out


LINE_ORDER = "l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate"
_ITEMS = f"(SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_ORDER}) AS k FROM lineitem)"


def _union(parts: list[str]) -> str:
    return " UNION ALL ".join(parts)


def order_nodes() -> str:
    return _union([
        *_parts("orders", "o_orderkey", "order", {"customer": "o_custkey", "priority": "o_orderpriority", "date": "strftime(o_orderdate, '%Y-%m-%d')"}),
        f"SELECT l_orderkey::BIGINT, 'r.item' || k, 'r', 'item', 1 FROM {_ITEMS}",
        f"SELECT l_orderkey::BIGINT, 'r.item' || k || '.v', 'r.item' || k, l_partkey::VARCHAR, 2 FROM {_ITEMS}",
    ])


def supplier_nodes() -> str:
    table = "(SELECT * FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
    return _union(_parts(table, "s_suppkey", "supplier", {"nation": "n_name", "region": "r_name", "balance": "floor(s_acctbal / 1000)::BIGINT", "name": "s_name"}))


def customer_nodes() -> str:
    o = "(SELECT orders.* FROM orders JOIN customer ON o_custkey = c_custkey)"
    i = f"(SELECT o_custkey, o_orderkey, k, l_partkey FROM {_ITEMS} l JOIN {o} ON l_orderkey = o_orderkey)"
    return _union([
        *_parts("customer", "c_custkey", "customer", {"segment": "c_mktsegment"}),
        f"SELECT o_custkey::BIGINT, 'r.o' || o_orderkey, 'r', 'order', 1 FROM {o}",
        f"SELECT o_custkey::BIGINT, 'r.o' || o_orderkey || '.p', 'r.o' || o_orderkey, 'priority', 2 FROM {o}",
        f"SELECT o_custkey::BIGINT, 'r.o' || o_orderkey || '.p.v', 'r.o' || o_orderkey || '.p', o_orderpriority, 3 FROM {o}",
        f"SELECT o_custkey::BIGINT, 'r.o' || o_orderkey || '.i' || k, 'r.o' || o_orderkey, 'item', 2 FROM {i}",
        f"SELECT o_custkey::BIGINT, 'r.o' || o_orderkey || '.i' || k || '.v', 'r.o' || o_orderkey || '.i' || k, l_partkey::VARCHAR, 3 FROM {i}",
    ])


def part_nodes() -> str:
    words = "(SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word, generate_subscripts(string_split(p_name, ' '), 1) - 1 AS k FROM part)"
    return _union([
        *_parts("part", "p_partkey", "part", {"brand": "p_brand", "type": "p_type", "size": "floor(p_size / 10)::BIGINT"}),
        f"SELECT p_partkey::BIGINT, 'r.w' || k, 'r', word, 1 FROM {words}",
    ])


def geo_nodes() -> str:
    out = ["SELECT r_regionkey::BIGINT AS tid, 'r' AS nid, NULL AS pid, 'region' AS label, 0 AS depth FROM region",
           "SELECT n_regionkey::BIGINT, 'r.n' || n_nationkey, 'r', n_name, 1 FROM nation"]
    for table, p, key, value in (("customer", "c", "c_custkey", "c_mktsegment"), ("supplier", "s", "s_suppkey", "floor(s_acctbal / 1000)::BIGINT")):
        rows = f"(SELECT *, 'r.n' || n_nationkey AS up, 'r.n' || n_nationkey || '.{p}' || {key} AS here FROM {table} JOIN nation ON {p}_nationkey = n_nationkey)"
        out += [f"SELECT n_regionkey::BIGINT, here, up, '{table}', 2 FROM {rows}", f"SELECT n_regionkey::BIGINT, here || '.v', here, ({value})::VARCHAR, 3 FROM {rows}"]
    return _union(out)


def session_nodes() -> str:
    rows = "(SELECT user_id * 100 + day(ts) AS t, event_id, event_type, regexp_extract(props, '\"k\": *(-?[0-9]+)', 1) AS k FROM events)"
    return _union([
        f"SELECT DISTINCT t::BIGINT AS tid, 'r' AS nid, NULL AS pid, 'session' AS label, 0 AS depth FROM {rows}",
        f"SELECT t::BIGINT, 'r.e' || event_id, 'r', event_type, 1 FROM {rows}",
        f"SELECT t::BIGINT, 'r.e' || event_id || '.v', 'r.e' || event_id, k, 2 FROM {rows}",
    ])


def dialogue_nodes() -> str:
    s = "regexp_split_to_array(text, '[ \\n]+')"
    words = f"(SELECT conv_id, turn, role, unnest({s}) AS word, generate_subscripts({s}, 1) - 1 AS k FROM conversations)"
    return _union([
        "SELECT DISTINCT conv_id::BIGINT AS tid, 'r' AS nid, NULL AS pid, 'dialogue' AS label, 0 AS depth FROM conversations",
        "SELECT conv_id::BIGINT, 'r.t' || turn, 'r', role, 1 FROM conversations",
        f"SELECT conv_id::BIGINT, 'r.t' || turn || '.w' || k, 'r.t' || turn, word, 2 FROM {words}",
    ])


def document_nodes() -> str:
    lines = "(SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) - 1 AS i FROM documents)"
    words = f"(SELECT doc_id, i, unnest(string_split(line, ' ')) AS word, generate_subscripts(string_split(line, ' '), 1) - 1 AS k FROM {lines})"
    return _union([
        "SELECT doc_id::BIGINT AS tid, 'r' AS nid, NULL AS pid, 'document' AS label, 0 AS depth FROM documents",
        f"SELECT doc_id::BIGINT, 'r.l' || i, 'r', 'line', 1 FROM {lines}",
        f"SELECT doc_id::BIGINT, 'r.l' || i || '.w' || k, 'r.l' || i, word, 2 FROM {words}",
    ])


def vector_nodes() -> str:
    rows = "(SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) - 1 AS i FROM embeddings)"
    return _union([
        "SELECT vec_id::BIGINT AS tid, 'r' AS nid, NULL AS pid, 'vector' AS label, 0 AS depth FROM embeddings",
        f"SELECT vec_id::BIGINT, 'r.c' || i, 'r', i || ':' || floor(x::DOUBLE / 0.1)::BIGINT, 1 FROM {rows}",
    ])


def _draw(seed: str, tid: str, nid: str) -> str:
    h = h60(f"'{seed}|' || {tid} || '|' || {nid}")
    return f"({h} % 100)"


def dropped(nodes: str, rate: int, seed: str) -> str:
    draw = _draw(seed, "tid", "array_to_string(s[1:k], '.')")
    return f"SELECT tid, nid, pid, label, depth FROM (SELECT *, string_split(nid, '.') AS s FROM ({nodes})) WHERE len(list_filter(range(2, len(s) + 1), lambda k: {draw} < {rate})) = 0"


def spelt(nodes: str, rate: int, seed: str) -> str:
    how = h60(f"'{seed}|' || nid || '|' || label")
    new = f"""CASE WHEN nid LIKE '%.v' AND {_draw(seed, 'tid', 'nid')} < {rate} THEN
      CASE WHEN {how} % 3 = 0 OR length(label) < 2 THEN '~' || substr(label, 2)
           WHEN {how} % 3 = 1 THEN left(label, length(label) - 1)
           ELSE substr(label, 2, 1) || substr(label, 1, 1) || substr(label, 3) END ELSE label END"""
    return f"SELECT tid, nid, pid, {new} AS label, depth FROM ({nodes})"


def noisy(nodes: str, missing: int, spelling: int, seed: str = "n") -> str:
    return spelt(dropped(nodes, missing, seed + "m"), spelling, seed + "s")


def siblings(name: str) -> str:
    return f"{name}_sib AS MATERIALIZED (SELECT tid, pid, row_number() OVER (PARTITION BY tid, pid ORDER BY label, nid) - 1 AS pos, label, count(*) OVER (PARTITION BY tid, pid) AS f FROM {name}_nodes WHERE pid IS NOT NULL)"


def rings(name: str, w: int) -> str:
    return f"""{name}_ring AS MATERIALIZED (SELECT s.tid, s.pid, s.slot, b.label, s.m FROM
      (SELECT tid, pid, m, unnest(range(m)) AS slot FROM (SELECT DISTINCT tid, pid, greatest(f, {w}) AS m FROM {name}_sib)) s
      LEFT JOIN {name}_sib b ON b.tid = s.tid AND b.pid = s.pid AND b.pos = s.slot)"""


def window_bases(name: str, w: int, q: int) -> str:
    picks = list(permutations(range(1, w), q - 1))
    cols = ", ".join(f"d{k}" for k in range(1, q)) or "d0"
    values = ", ".join("(" + ", ".join(map(str, p)) + ")" for p in picks) if q > 1 else "(0)"
    joins = " ".join(f"JOIN {name}_ring r{k} ON r{k}.tid = r0.tid AND r{k}.pid = r0.pid AND r{k}.slot = (r0.slot + o.d{k}) % r0.m" for k in range(1, q))
    base = " || ',' || ".join(f"coalesce(r{k}.label, '*')" for k in range(q))
    return f"{name}_bases AS (SELECT r0.tid, r0.pid AS nid, {base} AS base FROM {name}_ring r0 CROSS JOIN (VALUES {values}) o({cols}) {joins})"


def other_bases(name: str, kind: str, w: int = 3, q: int = 2) -> str:
    """Bases of size 2 by the other strategies."""
    j = f"FROM {name}_sib a JOIN {name}_sib b ON a.tid = b.tid AND a.pid = b.pid"
    pair = "a.tid, a.pid AS nid, a.label || ',' || b.label AS base"
    if kind == "single":
        return f"{name}_bases AS (SELECT tid, pid AS nid, label AS base FROM {name}_sib)"
    if kind == "consecutive":
        return f"{name}_bases AS (SELECT {pair} {j} AND b.pos = a.pos + 1)"
    if kind == "permutation":
        return f"{name}_bases AS (SELECT {pair} {j} AND b.pos <> a.pos)"
    if kind == "nopad":
        return f"{name}_bases AS (SELECT {pair} {j} CROSS JOIN range(1, {w}) o(d) WHERE o.d < a.f AND b.pos = (a.pos + o.d) % a.f)"
    return f"{name}_bases AS (SELECT x.tid, x.pid AS nid, coalesce(x.label, '*') || ',' || coalesce(y.label, '*') AS base FROM {name}_ring x JOIN {name}_ring y ON x.tid = y.tid AND x.pid = y.pid AND y.slot - x.slot BETWEEN 1 AND {w - 1})"


def stems(name: str, p: int) -> str:
    joins = " ".join(f"LEFT JOIN {name}_nodes n{k} ON n{k}.tid = n0.tid AND n{k}.nid = n{k - 1}.pid" for k in range(1, p))
    stem = " || '.' || ".join(f"coalesce(n{k}.label, '*')" for k in range(p - 1, -1, -1))
    return f"{name}_stems AS (SELECT n0.tid, n0.nid, {stem} AS stem FROM {name}_nodes n0 {joins})"


def index(name: str, nodes: str, p: int = 2, q: int = 2, w: int = 3, kind: str = "window", code: str = "md5") -> list[str]:
    """CTEs {name}_nodes, _sib, _ring, _bases, _stems, _prof, _gram and _idx."""
    size = 1 if kind == "single" else q
    blank = ",".join("*" * size)
    text = "stem || '|' || base"
    gram = h60(text) if code == "md5" else text
    return [
        f"{name}_nodes AS MATERIALIZED ({nodes})", siblings(name), rings(name, w),
        window_bases(name, w, q) if kind == "window" else other_bases(name, kind, w, q), stems(name, p),
        f"""{name}_prof AS (SELECT s.tid, s.nid, stem, base FROM {name}_stems s JOIN (SELECT * FROM {name}_bases UNION ALL
          SELECT tid, nid, '{blank}' FROM {name}_nodes n WHERE NOT EXISTS (SELECT 1 FROM {name}_nodes k WHERE k.tid = n.tid AND k.pid = n.nid)) b
          ON b.tid = s.tid AND b.nid = s.nid)""",
        f"{name}_gram AS (SELECT tid, {gram} AS gram FROM {name}_prof)",
        f"{name}_idx AS MATERIALIZED (SELECT tid, gram, count(*) AS cnt, (sum(count(*)) OVER (PARTITION BY tid))::BIGINT AS n FROM {name}_gram GROUP BY tid, gram)",
    ]


OVERLAPS = "SELECT l.tid AS ltid, r.tid AS rtid, max(l.n) AS ln, max(r.n) AS rn, sum(least(l.cnt, r.cnt))::BIGINT AS overlap FROM a_idx l JOIN b_idx r USING (gram) GROUP BY 1, 2"
SIZES = ["a_size AS (SELECT tid, max(n) AS n FROM a_idx GROUP BY tid)", "b_size AS (SELECT tid, max(n) AS n FROM b_idx GROUP BY tid)"]
OVER = f"over_ AS MATERIALIZED ({OVERLAPS})"
ALL_PAIRS = "pairs AS (SELECT a.tid AS ltid, b.tid AS rtid, coalesce(overlap, 0)::BIGINT AS overlap, (a.n + b.n - 2 * coalesce(overlap, 0))::BIGINT AS dist FROM a_size a CROSS JOIN b_size b LEFT JOIN over_ ON over_.ltid = a.tid AND over_.rtid = b.tid)"
MET = "met AS (SELECT ltid, rtid, overlap, (ln + rn - 2 * overlap)::BIGINT AS dist FROM over_)"


def prefix_join(left: str, right: str, tau: int) -> list[str]:
    """CTEs up to ``joined``: pairs within tau of two indexes, met by their tau + 1 rarest tokens, with those that share none."""
    token = """{0}_tok AS (SELECT tid, gram, k, n FROM (SELECT *, unnest(range(before + 1, before + cnt + 1)) AS pos, unnest(range(1, cnt + 1)) AS k FROM
      (SELECT i.*, coalesce(sum(cnt) OVER (PARTITION BY tid ORDER BY df, i.gram ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM {0}_idx i JOIN freq USING (gram))
      WHERE before <= {1}) WHERE pos <= {1} + 1)"""
    every = f"SELECT gram FROM {left}_idx" + ("" if left == right else f" UNION ALL SELECT gram FROM {right}_idx")
    small = f"SELECT tid, max(n) AS n FROM {{0}}_idx WHERE n <= {tau} GROUP BY tid"
    return [
        f"freq AS MATERIALIZED (SELECT gram, count(*) AS df FROM ({every}) GROUP BY gram)",
        *(token.format(t, tau) for t in dict.fromkeys((left, right))),
        f"cand AS MATERIALIZED (SELECT DISTINCT x.tid AS ltid, y.tid AS rtid FROM {left}_tok x JOIN {right}_tok y ON x.gram = y.gram AND x.k = y.k AND abs(x.n - y.n) <= {tau})",
        f"""near AS (SELECT ltid, rtid, max(x.n) AS ln, max(y.n) AS rn, sum(least(x.cnt, y.cnt))::BIGINT AS overlap
          FROM cand JOIN {left}_idx x ON x.tid = ltid JOIN {right}_idx y ON y.tid = rtid AND y.gram = x.gram GROUP BY 1, 2)""",
        f"""apart AS (SELECT x.tid AS ltid, y.tid AS rtid, x.n + y.n AS dist FROM ({small.format(left)}) x JOIN ({small.format(right)}) y ON x.n + y.n <= {tau}
          WHERE NOT EXISTS (SELECT 1 FROM {left}_idx l JOIN {right}_idx r ON l.gram = r.gram WHERE l.tid = x.tid AND r.tid = y.tid AND l.n <= {tau} AND r.n <= {tau}))""",
        f"""joined AS (SELECT ltid, rtid, overlap, (ln + rn - 2 * overlap)::BIGINT AS dist FROM near WHERE ln + rn - 2 * overlap <= {tau}
          UNION ALL SELECT ltid, rtid, 0::BIGINT, dist::BIGINT FROM apart)""",
    ]


def class_matrix(share: bool = False) -> list[str]:
    """CTEs up to ``told``: the matrix of a_idx and b_idx by classes of trees with equal sizes and common grams."""
    both = "SELECT tid, gram FROM a_idx UNION ALL SELECT tid, gram FROM b_idx"
    trees = "SELECT count(DISTINCT tid) FROM (SELECT tid FROM a_idx UNION ALL SELECT tid FROM b_idx)"

    def side(x: str) -> list[str]:
        return [
            f"{x}_part AS (SELECT tid, list(struct_pack(g := gram, c := cnt) ORDER BY gram) AS part FROM {x}_idx WHERE gram IN (SELECT gram FROM often) GROUP BY tid)",
            f"{x}_own AS MATERIALIZED (SELECT tid, n, min(tid) OVER (PARTITION BY n, part) AS cls FROM (SELECT tid, max(n) AS n FROM {x}_idx GROUP BY tid) LEFT JOIN {x}_part USING (tid))",
            f"{x}_cg AS MATERIALIZED (SELECT o.cls, i.gram, i.cnt FROM {x}_own o JOIN {x}_idx i ON i.tid = o.cls AND o.tid = o.cls WHERE gram IN (SELECT gram FROM often))",
        ]

    return [
        f"often AS MATERIALIZED (SELECT gram FROM ({both}) WHERE gram IS NOT NULL GROUP BY gram HAVING count(*) > greatest(20, 0.01 * ({trees})))",
        *side("a"), *side("b"),
        "cmet AS MATERIALIZED (SELECT x.cls AS lc, y.cls AS rc, sum(least(x.cnt, y.cnt))::BIGINT AS o FROM a_cg x JOIN b_cg y USING (gram) GROUP BY 1, 2)",
        """rarer AS MATERIALIZED (SELECT x.tid AS ltid, y.tid AS rtid, sum(least(x.cnt, y.cnt))::BIGINT AS r FROM (SELECT * FROM a_idx WHERE gram NOT IN (SELECT gram FROM often)) x
          JOIN (SELECT * FROM b_idx WHERE gram NOT IN (SELECT gram FROM often)) y USING (gram) GROUP BY 1, 2)""",
        f"""told AS (SELECT 'left' AS kind, tid AS ltid, cls AS rtid, NULL::BIGINT AS overlap, NULL::BIGINT AS dist FROM a_own UNION ALL SELECT 'right', tid, cls, NULL, NULL FROM b_own
          UNION ALL SELECT 'class', x.tid, y.tid, coalesce(o, 0), (x.n + y.n - 2 * coalesce(o, 0))::BIGINT FROM a_own x JOIN b_own y ON x.tid = x.cls AND y.tid = y.cls
            LEFT JOIN cmet ON lc = x.cls AND rc = y.cls WHERE {"o IS NOT NULL" if share else "true"}
          UNION ALL SELECT 'pair', ltid, rtid, coalesce(o, 0) + r, (x.n + y.n - 2 * (coalesce(o, 0) + r))::BIGINT FROM rarer JOIN a_own x ON x.tid = ltid JOIN b_own y ON y.tid = rtid
            LEFT JOIN cmet ON lc = x.cls AND rc = y.cls)""",
    ]


def query(ctes: list[str], body: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(ctes) + "\n" + body
