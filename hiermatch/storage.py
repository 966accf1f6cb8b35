"""Frames written to the folder that all executors share, so that later steps read them instead of computing them again.

The folder is the session's ``spark.checkpoint.dir``. Only a session on one machine may do without: it gets a
temporary folder. What is written goes when the session's JVM ends.
"""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """A new folder name under the one that all executors share. On a cluster without that setting this raises."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        if not _own:
            _own.append(f"file://{tempfile.mkdtemp(prefix='hiermatch-')}")
            drop_at_end(spark, _own[0])
        base = _own[0]
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def drop_at_end(spark: SparkSession, path: str) -> None:
    """Have the session's JVM delete an existing folder when it ends."""
    with contextlib.suppress(Exception):  # a courtesy: no result depends on it
        place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)


def store(df: DataFrame) -> DataFrame:
    """The frame, written once as Parquet and read back. A stored frame is returned as it is."""
    if getattr(df, "_stored_at", None):
        return df
    spark = df.sparkSession
    path = shared_folder(spark)
    df.write.parquet(path)
    drop_at_end(spark, path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out
