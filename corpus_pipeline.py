"""From raw documents to packed training sequences.

Each stage takes (spark, docs, sf_dir) and returns a frame, which is written as Parquet and read
again as the next one's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hiermatch.llm import decontaminate, jaccard_join, line_dedup, packing, quality_model
from hiermatch.llm.common import cut, read


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject."""
    return quality_model.score_quality(docs, read(spark, sf_dir, "labels")).where("predicted = 1").select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that smaller doc_ids hold."""
    clean = line_dedup.dedup_lines(docs).select(*docs.columns)
    return clean.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else clean


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies, the one of the smallest doc_id. Rows of equal doc_id and text are one
    document, whatever their other columns. Rows without a doc_id stay."""
    groups = jaccard_join.jaccard_components(docs)
    stay = cut(groups.where("doc_id = component_id").select("doc_id").distinct())
    kept = docs.join(stay, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"]).select(*docs.columns)
    return kept.unionByName(docs.where("doc_id IS NULL"))


def benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    leaks = cut(decontaminate.find_leaks(docs, read(spark, sf_dir, "benchmark")).select("doc_id").distinct())
    return docs.join(leaks, "doc_id", "left_anti").select(*docs.columns)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of power-of-two length with their token ids."""
    return packing.pack_documents(docs, packing.tokenizer_text())


STAGES = [
    ("quality classifier", quality),
    ("line dedup", lines),
    ("n-gram Jaccard join", near_copies),
    ("benchmark decontamination", benchmarks),
    ("packing", sequences),
]

#: The classifier, the tokenizer and alignment have no SQL form: tests/llm/test_pipeline.py holds each stage and run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
