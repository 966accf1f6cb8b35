"""URL filter: a rule list first, then gradient-boosted trees on lexical features.

The trees are trained from labelled URLs, of which a bounded sample (a parameter) reaches the driver.
Rates and counts of host suffixes are taken over all labelled URLs and joined to the rows; every URL is
scored in its task with the small model shipped along.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut

#: Fixed values: (verdict, host, path) of the rule list.
RULES = (
    ("block", "net", "/"),
    ("allow", "example.net", "/en/"),
    ("block", "example.com", "/de/"),
    ("allow", "org", "/fr/"),
)
#: Words of unwanted hosts, which label the training URLs where no labels are given. No feature has words.
UNWANTED = ("casino", "bets", "betting", "pills", "viagra", "poker", "loans", "ads", "adserver", "tracker", "porn", "xxx", "adult", "spam", "warez")


def url_parts(url):
    """(host, path) columns: both empty for a null or a value without ``://``."""
    at = F.locate("://", url)
    rest = F.when(at > 0, url.substr(at + 3, F.char_length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = ascii_lower(F.regexp_extract(rest, r"^([^/?#]*)", 1))
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def rule_of(host, path, rules=RULES):
    """(rule, verdict) of the longest rule that fits host and path; null where none does."""
    name = verdict = F.lit(None).cast("string")
    for what, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1], r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name = F.when(fits, F.lit(h + p)).otherwise(name)
        verdict = F.when(fits, F.lit(what)).otherwise(verdict)
    return name, verdict


def seed_label(host):
    """1 where a dash- or dot-separated part of the host is an unwanted word: weak labels for training."""
    return F.arrays_overlap(F.split(host, "[-.]"), F.array(*map(F.lit, UNWANTED))).cast("int")


FEATURES = (
    "url_length", "host_length", "path_length", "host_depth", "path_depth", "digit_ratio", "host_digit_ratio", "entropy",
    "host_entropy", "parameters", "dashes", "host_dashes", "longest_label", "vowel_ratio", "fragment", "secure", "suffix_rate", "suffix_count",
)


def _entropy(s: str) -> float:
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values()) if n else 0.0


def host_suffix(host):
    """The last two labels of a host."""
    return F.substring_index(host, ".", -2)


def smoothed(n, bad, overall: float):
    """Share of bad urls, drawn towards the overall one."""
    return (bad + 10 * overall) / (n + 10)


def suffix_counts(labelled: DataFrame) -> DataFrame:
    """(suffix, n, bad, n_odd, bad_odd): labelled urls of each host suffix, all and those of odd hash."""
    odd = F.pmod(F.xxhash64("url"), F.lit(2))
    rows = labelled.where("host <> ''").select(host_suffix(F.col("host")).alias("suffix"), F.col("label").cast("long").alias("bad"), odd.alias("odd"))
    return rows.groupBy("suffix").agg(F.count("*").alias("n"), F.sum("bad").alias("bad"), F.sum("odd").alias("n_odd"), F.sum(F.col("bad") * F.col("odd")).alias("bad_odd"))


def with_suffix(parts: DataFrame, counts: DataFrame, hot_share: int = 1000) -> DataFrame:
    """parts with n and bad of their host suffix, null where no labelled url has it.

    Suffixes of more than one in ``hot_share`` rows, fewer than that many, are joined by broadcast, the others by key.
    """
    parts = parts.withColumn("suffix", host_suffix(F.col("host")))
    counts = counts.select("suffix", "n", "bad")
    rows = cut(parts.groupBy("suffix").agg(F.count("*").alias("rows")))
    total = rows.agg(F.sum("rows")).first()[0] or 0
    hot = rows.where(F.col("rows") * hot_share > total).select("suffix")
    hot = hot.join(counts, "suffix", "left").collect()
    hot = F.broadcast(cut(parts.sparkSession.createDataFrame(hot, counts.schema)))
    few = parts.join(hot, "suffix", "left_anti").join(counts, "suffix", "left")
    return few.unionByName(parts.join(hot, "suffix"))


def lexical(url: str, host: str, path: str, rate: float, count: float) -> list[float]:
    n, query = max(1, len(url)), url.partition("?")[2].partition("#")[0]
    return [
        len(url), len(host), len(path), host.count("."), sum(1 for x in path.split("/") if x),
        sum(c.isdigit() for c in url) / n, sum(c.isdigit() for c in host) / max(1, len(host)), _entropy(url), _entropy(host),
        len([x for x in query.split("&") if x]), url.count("-"), host.count("-"), max(map(len, host.split("."))),
        sum(c in "aeiou" for c in host) / max(1, len(host)), float("#" in url), float(url[:8].lower() == "https://"), rate, count,
    ]


@dataclass
class BoostedTrees:
    """Logistic gradient boosting over histogram-binned features, in numpy."""

    trees: int = 60
    depth: int = 3
    rate: float = 0.2
    bins: int = 32
    l2: float = 1.0
    base: float = 0.0
    edges: list = field(default_factory=list)
    model: list = field(default_factory=list)

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], 1)

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        p = np.clip(y.mean() if len(y) else 0.0, 1e-3, 1 - 1e-3)
        self.base = float(np.log(p / (1 - p)))
        self.edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) if len(x) else np.zeros(0) for j in range(x.shape[1])]
        self.model = []
        if not len(y) or y.min() == y.max():
            return self
        b, score = self._binned(x), np.full(len(y), self.base)
        for _ in range(self.trees):
            q = 1 / (1 + np.exp(-score))
            tree, leaf = self._grow(b, q - y, q * (1 - q), np.arange(len(y)), self.depth)
            self.model.append(tree)
            score += self._walk(tree, b)
        return self

    def _grow(self, b, g, h, rows, depth):
        value = float(-self.rate * g[rows].sum() / (h[rows].sum() + self.l2))
        best = (1e-6, -1, 0)
        if depth and len(rows) > 10:
            total_g, total_h = g[rows].sum(), h[rows].sum()
            for j in range(b.shape[1]):
                gl = np.cumsum(np.bincount(b[rows, j], g[rows], self.bins + 1))[:-1]
                hl = np.cumsum(np.bincount(b[rows, j], h[rows], self.bins + 1))[:-1]
                gain = gl**2 / (hl + self.l2) + (total_g - gl) ** 2 / (total_h - hl + self.l2) - total_g**2 / (total_h + self.l2)
                gain[(hl < 1e-3) | (total_h - hl < 1e-3)] = 0
                if (at := int(gain.argmax())) >= 0 and gain[at] > best[0]:
                    best = (float(gain[at]), j, at)
        if best[1] < 0:
            return value, rows
        left = b[rows, best[1]] <= best[2]
        return (best[1], best[2], self._grow(b, g, h, rows[left], depth - 1)[0], self._grow(b, g, h, rows[~left], depth - 1)[0]), rows

    def _walk(self, tree, b):
        if not isinstance(tree, tuple):
            return np.full(len(b), tree)
        left = b[:, tree[0]] <= tree[1]
        return np.where(left, self._walk(tree[2], b), self._walk(tree[3], b))

    def probability(self, x: np.ndarray) -> np.ndarray:
        b = self._binned(x)
        score = np.full(len(x), self.base)
        for tree in self.model:
            score += self._walk(tree, b)
        return 1 / (1 + np.exp(-score))


def train_urls(labelled: DataFrame, counts: DataFrame, most: int = 20_000):
    """(overall rate, trees) from rows (url, host, path, label) and the counts of their suffixes.

    At most ``most`` rows, those of the smallest hash of their url, are fetched; their suffix rates are
    smoothed towards the overall rate and taken from the urls whose hash has the other parity.
    """
    n, bad = counts.agg(F.sum("n"), F.sum("bad")).first()
    overall = bad / n if n else 0.0
    odd, suffix = F.pmod(F.xxhash64("url"), F.lit(2)), host_suffix(F.col("host"))
    rows = labelled.where("host <> ''").orderBy(F.xxhash64("url"), "url").limit(most).select("url", "host", "path", "label", odd.alias("odd"), suffix.alias("suffix")).collect()
    own = labelled.sparkSession.createDataFrame([(x,) for x in sorted({r.suffix for r in rows})], "suffix string")
    known = {c.suffix: c for c in counts.join(F.broadcast(own), "suffix").collect()}  # no more than the sample

    def told(r):
        c = known[r.suffix]
        n, bad = (c.n - c.n_odd, c.bad - c.bad_odd) if r.odd else (c.n_odd, c.bad_odd)
        return lexical(r.url, r.host, r.path, smoothed(n, bad, overall), math.log1p(c.n))

    x = np.array([told(r) for r in rows], float).reshape(len(rows), len(FEATURES))
    return overall, BoostedTrees().fit(x, np.array([r.label for r in rows], float))


def judge_urls(pages: DataFrame, labelled: DataFrame | None = None, rules=RULES, threshold: float = 0.5) -> DataFrame:
    """page_id, host, path, rule, verdict and ``score`` (probability that the method blocks) of every page.

    ``labelled`` (url, label 0/1) trains the trees; without it, urls of the pages are labelled by
    unwanted host words, weakly: the trees see lengths, shares and counts, so they also judge hosts that no word names. Null, empty and malformed urls have empty parts, fit no rule and are scored
    like others; equal rows get equal verdicts.
    """
    host, path = url_parts(F.col("url"))
    parts = pages.select("page_id", F.coalesce("url", F.lit("")).alias("url")).withColumns({"host": host, "path": path})
    if labelled is None:
        train = parts.select("url", "host", "path", seed_label(F.col("host")).alias("label")).distinct()
    else:
        train = labelled.select("url", host.alias("host"), path.alias("path"), F.col("label").cast("int").alias("label")).dropna()
    counts = cut(suffix_counts(train))
    scored = score_urls(parts, counts, *train_urls(train, counts))
    name, verdict = rule_of(F.col("host"), F.col("path"), rules)
    own = F.when(F.col("score") >= threshold, "block").otherwise("allow")
    return scored.select("page_id", "host", "path", name.alias("rule"), F.coalesce(verdict, own).alias("verdict"), "score")


def score_urls(parts: DataFrame, counts: DataFrame, overall: float, trees: BoostedTrees) -> DataFrame:
    """page_id, host, path and score of rows (page_id, url, host, path)."""
    rate = F.coalesce(smoothed(F.col("n"), F.col("bad"), overall), F.lit(overall))
    rows = with_suffix(parts, counts).select("page_id", "url", "host", "path", rate.alias("rate"), F.log1p(F.coalesce("n", F.lit(0))).alias("count"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            url, *others = (batch.column(k).to_pylist() for k in range(1, 6))
            x = np.array([lexical(*row) for row in zip(url, *others, strict=True)], float).reshape(len(url), len(FEATURES))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(trees.probability(x))], ["page_id", "host", "path", "score"])

    return rows.mapInArrow(run, f"page_id {dict(parts.dtypes)['page_id']}, host string, path string, score double")


def held_out_report(labelled: DataFrame, share: int = 4, threshold: float = 0.5) -> dict[str, float]:
    """How trees that never saw a host judge it: accuracy, area under the curve, share of bad urls and number of urls held out.

    ``labelled`` (url, host, path, label). One host in ``share``, by hash, is held out with all its urls, from the
    suffix counts too; scores are compared in ten thousand steps.
    """
    out = F.pmod(F.xxhash64("host", F.lit(5)), F.lit(share)) == 0
    seen = labelled.where(~out)
    counts = cut(suffix_counts(seen))
    held = labelled.where(out).select(F.monotonically_increasing_id().alias("page_id"), "url", "host", "path", "label")
    held = cut(held)
    scored = score_urls(held.drop("label"), counts, *train_urls(seen, counts)).join(held.select("page_id", "label"), "page_id")
    steps = scored.groupBy(F.round("score", 4).alias("s")).agg(F.sum("label").alias("bad"), F.count("*").alias("n")).collect()
    if not steps:
        return {"accuracy": float("nan"), "auc": float("nan"), "bad": float("nan"), "urls": 0.0}
    steps.sort(key=lambda r: r.s)
    bad, good = np.array([r.bad for r in steps], float), np.array([r.n - r.bad for r in steps], float)
    below = np.cumsum(good) - good
    pairs = bad.sum() * good.sum()
    right = sum(r.bad if r.s >= threshold else r.n - r.bad for r in steps)
    n = bad.sum() + good.sum()
    return {"accuracy": float(right / n), "auc": float((bad * (below + good / 2)).sum() / pairs) if pairs else float("nan"), "bad": float(bad.sum() / n), "urls": float(n)}
