"""Line dedup, in DataFrame functions alone.

Lines are exploded with their normalised key hashed, documents are counted per
hash, lines of hashes over the threshold are dropped except in the smallest
document that holds them, and the others are joined again by position.

Text itself moves in one shuffle only, by doc_id: counting and dropping handle
hashes and positions. Hot lines are summed before the shuffle; the join of hot
hashes with their holders is between two plain exchanges, which the adaptive
planner splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ASCII_SPACE, ascii_lower, cut


def line_keys(line):
    return ascii_lower(F.btrim(line, F.lit(ASCII_SPACE)))


def lines_of(text):
    """All lines of a text; a null or empty one is one empty line."""
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def dedup_lines(docs: DataFrame, min_chars: int = 10, min_docs: int = 2) -> DataFrame:
    """``docs`` (doc_id, text, any others) with lines of other documents dropped.

    Returns the columns of docs with ``text`` cleaned, plus ``n_lines`` (before) and ``n_dropped``, which
    take the place of columns of that name. Other columns may have any names: they travel in one struct.
    A null text stays null and counts as one empty line; an empty table gives an empty one.
    Rows with equal doc_id count as one document and each keeps or loses the same keys. Rows
    with a null doc_id are returned unchanged and hold no line.
    """
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("whole"))
    text, doc_id = F.col("whole.text"), F.col("whole.doc_id")
    rows = (
        docs.where(F.col("doc_id").isNotNull())
        .select("doc_id", F.xxhash64("text").alias("version"), lines_of(F.col("text")).alias("lines"))
        .select("doc_id", "version", F.posexplode("lines").alias("pos", "line"))
        .select("doc_id", "version", "pos", line_keys(F.col("line")).alias("k"))
    )
    seen = cut(
        rows.where(F.char_length("k") >= min_chars).select(
            F.xxhash64("k").alias("h1"), F.xxhash64(F.lit(7), "k").alias("h2"), "doc_id", "version", "pos"
        )
    )
    counts = [F.min("doc_id").alias("keeper"), F.max("doc_id").alias("last")]
    if min_docs != 2:
        counts.append(F.count_distinct("doc_id").alias("n"))
    per_hash = seen.groupBy("h1", "h2").agg(*counts)
    common = per_hash.where(F.col("keeper") < F.col("last") if min_docs == 2 else F.col("n") >= min_docs)
    common = cut(common.select("h1", "h2", "keeper"))
    dropped = (
        seen.join(common, ["h1", "h2"])
        .where(F.col("doc_id") != F.col("keeper"))
        .groupBy(F.col("doc_id").alias("in_doc"), F.col("version").alias("in_version"))
        .agg(F.collect_set("pos").alias("gone"))
    )
    out = whole.join(dropped, (doc_id == F.col("in_doc")) & (F.xxhash64(text) == F.col("in_version")), "left")
    # The lines are bound to a variable, so that a text is split once and not for each line that stays.
    left = F.array_except(F.sequence(F.lit(0), F.size("gone") + F.col("n_left") - 1), F.col("gone"))
    out = out.select("whole", "gone", (F.size(lines_of(text)) - F.coalesce(F.size("gone"), F.lit(0))).alias("n_left"))
    kept = F.transform(F.array(lines_of(text)), lambda lines: F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n"))
    cleaned = F.when(F.col("gone").isNull(), text).otherwise(F.get(kept, 0))
    others = (c for c in docs.columns if c not in ("n_lines", "n_dropped"))
    return out.select(
        *((cleaned if c == "text" else F.col(f"whole.`{c}`")).alias(c) for c in others),
        (F.col("n_left") + F.coalesce(F.size("gone"), F.lit(0))).cast("long").alias("n_lines"),
        F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_dropped"),
    )


def line_digest(docs: DataFrame) -> DataFrame:
    clean = dedup_lines(docs.select("doc_id", "text"))
    return clean.select(
        "doc_id", "n_lines", "n_dropped", F.sha2(F.encode(F.coalesce("text", F.lit("")), "UTF-8"), 256).alias("kept_sha256")
    )


LINE_SQL = """
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
keyed AS (
  SELECT doc_id, pos, line,
         translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM lines),
common AS (
  SELECT k, min(doc_id) AS keeper FROM keyed WHERE length(k) >= 10
  GROUP BY k HAVING count(DISTINCT doc_id) >= 2),
judged AS (
  SELECT keyed.doc_id, pos, line, keeper IS NOT NULL AND keeper <> keyed.doc_id AS gone
  FROM keyed LEFT JOIN common USING (k))
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM judged GROUP BY doc_id
"""
