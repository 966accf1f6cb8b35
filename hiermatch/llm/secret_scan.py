"""Secret scan over an incremental blob ledger.

Every version of a text is addressed by its content. A ledger, kept as Parquet in a shared folder,
remembers which (blob, rule version) pairs were scanned; only unseen pairs are scanned, once each,
and findings are joined back to every row (path and version) that holds the blob.
"""

from __future__ import annotations

import math
import re
import uuid
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir

RULES_VERSION = "1"
#: The kinds in their order, base kinds first, then those that the method adds.
BASE_KINDS = ("assign", "access", "hex")
KINDS = (*BASE_KINDS, "key_block", "web_token", "host_token", "link_password", "entropy")
_ASSIGN = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
_ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")
_HEX = re.compile(r"[0-9a-f]{32,}")
_KEY_BLOCK = re.compile(r"-----BEGIN [A-Z ]*PRIVATE KEY-----(?:[^-]|-(?!----END))*-----END [A-Z ]*PRIVATE KEY-----")
_WEB_TOKEN = re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}")
_HOST_TOKEN = re.compile(r"(?:gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|sk_live_[A-Za-z0-9]{16,}|AIza[A-Za-z0-9_-]{35})")
_LINK_PASSWORD = re.compile(r"[a-z][a-z0-9+.-]{1,15}://[^\s/:@]+:[^\s/:@]+@[^\s/]+")
_LONG = re.compile(r"[A-Za-z0-9+/=_-]{32,}")
_KEYWORD = re.compile(r"(?ai)passw|secret|token|api_?key")


def _bits(s: str) -> float:
    return -sum(c / len(s) * math.log2(c / len(s)) for c in Counter(s).values())


def find_secrets(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by start, then kind as listed."""
    found = []
    if _KEYWORD.search(text):
        found += [("assign", m.start(), m.end()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [("access", *m.span()) for m in _ACCESS.finditer(text)]
    found += [("hex", *m.span()) for m in _HEX.finditer(text)]
    if "-----BEGIN" in text:
        found += [("key_block", *m.span()) for m in _KEY_BLOCK.finditer(text)]
    if "eyJ" in text:
        found += [("web_token", *m.span()) for m in _WEB_TOKEN.finditer(text)]
    found += [("host_token", *m.span()) for m in _HOST_TOKEN.finditer(text)]
    if "://" in text:
        found += [("link_password", *m.span()) for m in _LINK_PASSWORD.finditer(text)]
    for m in _LONG.finditer(text):
        s = m[0]
        if any(c.isdigit() for c in s) and any(c.isupper() for c in s) and any(c.islower() for c in s) and _bits(s) >= 4.0:
            found.append(("entropy", *m.span()))
    return sorted(found, key=lambda f: (f[1], KINDS.index(f[0]), f[2]))


FINDING = "array<struct<kind:string,start:long,end:long>>"


def scan_blobs(texts: DataFrame) -> DataFrame:
    """(blob, findings) of rows (blob, text); map-only."""
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hits = [[{"kind": k, "start": a, "end": b} for k, a, b in find_secrets(t or "")] for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(hits, kind)], ["blob", "findings"])

    return texts.select("blob", "text").mapInArrow(run, f"blob string, findings {FINDING}")


LEDGER = f"blob string, rule_version string, findings {FINDING}"


class Ledger:
    """Scanned (blob, rule_version) pairs with their findings, in a shared folder that outlives the session."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _runs(self) -> list[str]:
        place = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        system = place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        return [s.getPath().toString() for s in system.listStatus(place)] if system.exists(place) else []

    def read(self) -> DataFrame:
        """blob, rule_version, findings; pairs that two runs scanned at one time appear once."""
        runs = self._runs()
        if not runs:
            return self.spark.createDataFrame([], LEDGER)
        rows = self.spark.read.schema(LEDGER).parquet(*runs)
        return rows if len(runs) == 1 else rows.groupBy("blob", "rule_version").agg(F.first("findings").alias("findings"))

    def append(self, found: DataFrame) -> None:
        """Each row is a fact by itself: what a failed run may leave is right, and what it lacks is scanned again."""
        found.select("blob", "rule_version", "findings").write.parquet(f"{self.path}/run-{uuid.uuid4().hex}")


def scan_versions(versions: DataFrame, ledger: Ledger, version: str = RULES_VERSION, key: list[str] | None = None) -> DataFrame:
    """``key`` columns (default doc_id) of every row of versions (key, text), with its blob and findings.

    Rows are any historical versions: of a path, a commit or a document. Blobs that the ledger has under this rule
    version are not scanned again; others are scanned at one row that holds them and appended to the ledger. Null
    texts are empty, null and repeated keys are reported row by row, and an empty table gives an empty one.
    """
    key = key or ["doc_id"]
    at = versions.select(F.struct(*key).alias("at"), F.coalesce("text", F.lit("")).alias("text"))
    at = at.withColumn("blob", F.sha2(F.encode("text", "UTF-8"), 256))
    paths = at.select("at", "blob")
    seen = ledger.read().where(F.col("rule_version") == version).select("blob")
    fresh = paths.groupBy("blob").agg(F.min("at").alias("holder")).join(seen, "blob", "left_anti")
    fresh = fresh.select(F.col("blob").alias("new_blob"), "holder")
    one = at.join(fresh, F.col("at").eqNullSafe(F.col("holder")) & (F.col("blob") == F.col("new_blob")))
    found = scan_blobs(one).groupBy("blob").agg(F.first("findings").alias("findings"))
    ledger.append(found.withColumn("rule_version", F.lit(version)))
    hits = ledger.read().where((F.col("rule_version") == version) & (F.size("findings") > 0)).select("blob", "findings")
    out = paths.join(hits, "blob", "left")
    return out.select(*(F.col(f"at.`{k}`").alias(k) for k in key), "blob", F.coalesce("findings", F.array().cast(FINDING)).alias("findings"))


def scan_documents(docs: DataFrame, ledger: Ledger | None = None, version: str = RULES_VERSION) -> DataFrame:
    """doc_id, blob and findings of every row of docs; without a ledger, a new one for this run alone."""
    return scan_versions(docs, ledger or Ledger(docs.sparkSession, shared_dir(docs.sparkSession)), version)


def secrets_digest(docs: DataFrame) -> DataFrame:
    found = scan_documents(docs)
    base = F.filter("findings", lambda f: f["kind"].isin(*BASE_KINDS))
    told = lambda spans: F.array_join(F.transform(spans, lambda f: F.concat_ws(":", f["kind"], f["start"].cast("string"), f["end"].cast("string"))), ",")
    count = lambda kind: F.size(F.filter("findings", lambda f: f["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select(
        "doc_id", *map(count, BASE_KINDS), F.sha2(F.encode(told(base), "UTF-8"), 256).alias("base_sha256"), told(F.col("findings")).alias("spans")
    )
