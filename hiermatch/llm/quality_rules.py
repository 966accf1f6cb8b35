"""Line-first quality rules.

Each line is judged by itself: symbol noise, shouting, navigation bars, boilerplate
phrases and missing punctuation. Failing lines are removed, and a document that
loses too much of its text is rejected. Map-only: no row leaves its task.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Hashes, ngram_hashes, slices

#: Characters counted as symbols, separators of navigation bars, ends of sentences,
#: and phrases of boilerplate lines.
SYMBOLS = "#*$%&|<>"
NAVIGATION = "|»›·•>"
SENTENCE_ENDS = (".", "!", "?", '"', "'", ")", ":", ";", "…", "。", "”", "»")
BOILERPLATE = (
    "accept cookies", "cookie policy", "privacy policy", "terms of service", "terms of use", "all rights reserved",
    "subscribe to our newsletter", "sign up for", "log in", "click here", "enable javascript", "lorem ipsum",
)


@dataclass(frozen=True)
class LineRules:
    """Limits: shares of a line's words, and the share of word characters a document may lose."""

    symbol_share: float = 0.5
    upper_share: float = 0.6
    navigation_share: float = 0.2
    min_words_without_end: int = 3
    short_bare_share: float = 0.8
    max_lost: float = 0.5
    min_words: int = 50
    max_repeat_percent: int = 50


def line_fault(line: str, rules: LineRules = LineRules()) -> str | None:
    """The first rule that a line breaks, or None. A blank line breaks none."""
    words = line.split()
    n = len(words)
    if not n:
        return None
    bars = sum(line.count(c) for c in NAVIGATION)
    if bars >= 3 and bars >= rules.navigation_share * n:
        return "navigation"
    if n >= 3:
        marks = sum(line.count(c) for c in SYMBOLS)
        if marks >= rules.symbol_share * n and sum(any(c in SYMBOLS for c in w) for w in words) >= rules.symbol_share * n:
            return "symbols"
        if not line.islower():
            shouted = sum(w.isupper() for w in words)
            if n >= 4 and shouted >= rules.upper_share * n:
                return "shouting"
    if n <= 20:
        low = line.lower()
        if any(p in low for p in BOILERPLATE):
            return "boilerplate"
    if n < rules.min_words_without_end and not words[-1].endswith(SENTENCE_ENDS):
        return "unpunctuated"
    return None


def clean_text(text: str, rules: LineRules = LineRules()) -> tuple[str, int, int, Counter]:
    """Kept lines joined, word characters before and after, and the faults found.

    Fragments without an end mark go only if they make up most lines of the text (a list of
    labels); headings within prose stay.
    """
    lines = text.split("\n")
    faults = [line_fault(x, rules) for x in lines]
    found = Counter(f for f in faults if f)
    if found["unpunctuated"] < rules.short_bare_share * max(1, sum(1 for x in lines if x.strip())):
        faults = [None if f == "unpunctuated" else f for f in faults]
    size = [len(x) - sum(map(x.count, " \t\x0b\x0c\r")) for x in lines]
    kept = [x for x, f in zip(lines, faults, strict=True) if f is None]
    return "\n".join(kept), sum(size), sum(s for s, f in zip(size, faults, strict=True) if f is None), found


def repeated_words(hashes: np.ndarray, owner: np.ndarray, docs: int) -> np.ndarray:
    """Per document, words inside a 3-word window that occurs twice or more in that document."""
    if len(hashes) < 3:
        return np.zeros(docs, np.int64)
    window = ngram_hashes(hashes, 3)
    inside = owner[:-2] == owner[2:]
    window = (window ^ (owner[:-2].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))[inside]
    at = np.flatnonzero(inside)
    order = np.argsort(window, kind="stable")
    s = window[order]
    same = s[1:] == s[:-1]
    twice = np.zeros(len(s), bool)
    twice[1:] |= same
    twice[:-1] |= same
    starts = at[order[twice]]
    hit = np.zeros(len(hashes), bool)
    for j in range(3):
        hit[starts + j] = True
    return np.bincount(owner[hit], minlength=docs)


SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, kept boolean, lost_share double, clean_text string"
)


def judge_texts(docs: DataFrame, rules: LineRules = LineRules(), with_text: bool = True) -> DataFrame:
    """One row per row of ``docs`` (doc_id, text): base measures, verdict, and the cleaned text.

    A null or empty text has no words and so fails the base rules; a null doc_id is carried; equal
    rows get equal verdicts; an empty table gives an empty one.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), [t or "" for t in batch.column(1).to_pylist()]
            for a, b in slices(list(map(len, texts))):
                part = texts[a:b]
                words = [t.encode("utf-8", "surrogatepass").split() for t in part]
                n_words = np.array([len(w) for w in words], np.int64)
                owner = np.repeat(np.arange(len(part)), n_words)
                repeated = repeated_words(hashes.array([x for w in words for x in w]), owner, len(part))
                failed = (n_words < rules.min_words) | (100 * repeated > rules.max_repeat_percent * n_words)
                out: dict[str, list] = {k: [] for k in ("chars", "symbols", "dup", "kept", "lost", "text")}
                for t, bad in zip(part, failed, strict=True):
                    out["chars"].append(len(t) - sum(map(t.count, " \t\n\x0b\x0c\r")))
                    out["symbols"].append(sum(map(t.count, SYMBOLS)))
                    lines = [x for x in t.split("\n") if x.strip(" \t\x0b\x0c\r")]
                    out["dup"].append(len(lines) - len(set(lines)))
                    clean, before, after, _ = clean_text(t, rules)
                    lost = 1 - after / before if before else 0.0
                    out["lost"].append(lost)
                    out["kept"].append(not bad and lost <= rules.max_lost)
                    out["text"].append(clean if with_text else None)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(ids[a:b], pa.int64()), pa.array(n_words), pa.array(out["chars"], pa.int64()),
                        pa.array(out["symbols"], pa.int64()), pa.array(out["dup"], pa.int64()), pa.array(repeated.astype(np.int64)),
                        pa.array(failed), pa.array(out["kept"], pa.bool_()), pa.array(out["lost"], pa.float64()), pa.array(out["text"], pa.string()),
                    ],
                    names=[x.split()[0] for x in SCHEMA.split(", ")],
                )

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA)
