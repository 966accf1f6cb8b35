"""The pipeline and each of its stages on a small corpus against brute force."""

import random
import re
import zlib

import pytest

import corpus_pipeline as pipeline
from hiermatch.llm import packing, quality_model
from test_operators import WORDS, jaccard_brute, local_alignment

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _id string, rep long, gone int"
SHARED = "this very line stands in many of the documents"


def corpus():
    rng = random.Random(31)
    sentence = lambda n: " ".join(rng.choice(WORDS) for _ in range(n))
    item = sentence(30)
    edited = item.split()
    edited[6], edited[17] = "other", "thing"
    rows = []
    for k in range(150):
        text = "\n".join(sentence(12) for _ in range(4))
        if k % 5 == 0:
            text += "\n" + SHARED
        if k % 3 == 0 and k < 60:  # junk, which the labels mark
            text = " ".join(w + "%%%" for w in text.split())
        if 60 <= k < 80:
            text += " " + (" ".join(edited) if k % 2 else item)
        rows.append((k, text))
    base = [f"b{k}" for k in range(60)]
    for k in range(20):  # near copies, and texts that only come near to being some
        words = base.copy()
        for at in range(k % 4 * 4):
            words[at * 3] = f"n{k}x{at}"
        rows.append((200 + k, " ".join(words)))
    short = [f"s{k}" for k in range(9)]
    rows += [(300, " ".join(short)), (301, " ".join([*short[:-1], "last"])), (302, " ".join(short)), (303, "a b"), (304, "a b"), (305, None), (306, ""), (307, " \n ")]
    rows += [(400, rows[100][1]), (401, rows[100][1].upper()), (402, rows[101][1] + "\n" + SHARED.upper())]
    out = [(i, t, "en", f"s{i % 3}", len(t or ""), "x", i, 0) for i, t in rows]
    return out + [out[110], out[110], (None, "no id has this text " + sentence(20), "en", "s", 0, "x", 0, 0)], item


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    rows, item = corpus()
    place = str(tmp_path_factory.mktemp("corpus"))
    docs = spark.createDataFrame(rows, SCHEMA)
    docs.repartition(3).write.parquet(f"{place}/documents.parquet")
    labels = [(r[0], int("%%%" not in (r[1] or ""))) for r in rows if r[0] is not None and r[0] < 200]
    spark.createDataFrame(sorted(set(labels)), "doc_id long, quality int").write.parquet(f"{place}/labels.parquet")
    spark.createDataFrame([(1, item), (2, None), (3, " ".join(item.split()[::-1]))], "item_id long, text string").write.parquet(f"{place}/benchmark.parquet")
    return place


def rows_of(df):
    return sorted(((r.doc_id is None, r.doc_id or 0, r.text) for r in df.collect()), key=repr)


def brute_lines(rows):
    key = lambda x: re.sub("[A-Z]", lambda m: m[0].lower(), x.strip(" \t\n\x0b\x0c\r"))
    held: dict = {}
    for none, i, t in rows:
        if not none:
            for x in (t or "").split("\n"):
                held.setdefault(key(x), set()).add(i)
    out = []
    for none, i, t in rows:
        keep = [x for x in (t or "").split("\n") if none or len(key(x)) < 10 or len(held[key(x)]) < 2 or min(held[key(x)]) == i]
        out.append((none, i, t if t is None or len(keep) == len(t.split("\n")) else "\n".join(keep)))
    return sorted(out, key=repr)


def brute_copies(rows):
    of = jaccard_brute([(i, t) for none, i, t in rows if not none], 5, 80)
    kept = {(none, i, t) for none, i, t in rows if not none and of.get(i, i) == i}
    return sorted([*kept, *(r for r in rows if r[0])], key=repr)


def brute_benchmarks(rows, items):
    fold = lambda t: re.sub(r"[!-/:-@\[-`{-~]", " ", t).lower().split()

    def leaks(t):
        words = fold(t or "")
        for item in items:
            runs = {tuple(item[j : j + 4]) for j in range(len(item) - 3)}
            if any(tuple(words[j : j + 4]) in runs for j in range(len(words) - 3)) and local_alignment(item, words) >= len(item):
                return True
        return False

    return [r for r in rows if r[0] or not leaks(r[2])]


def test_pipeline_against_brute_force(spark, tables):
    rows, item = corpus()
    docs = spark.read.parquet(f"{tables}/documents.parquet")
    columns = docs.columns
    kept = pipeline.cut(pipeline.quality(spark, docs, tables))
    scores = {r.doc_id: r.predicted for r in quality_model.score_quality(docs, spark.read.parquet(f"{tables}/labels.parquet")).collect()}
    assert rows_of(kept) == sorted(((r[0] is None, r[0] or 0, r[1]) for r in rows if scores[r[0]] == 1), key=repr)
    held = [r for r in rows if r[0] is not None and r[0] < 150 and zlib.crc32(str(r[0]).encode()) % 3 == 1]
    assert sum(scores[r[0]] == int("%%%" not in r[1]) for r in held) >= 0.95 * len(held)
    clean = pipeline.cut(pipeline.lines(spark, kept, tables))
    assert rows_of(clean) == brute_lines(rows_of(kept))
    assert all(r.n_chars == (len(r.text) if r.text is not None else None) for r in clean.collect())
    single = pipeline.cut(pipeline.near_copies(spark, clean, tables))
    assert rows_of(single) == brute_copies(rows_of(clean))
    pure = pipeline.cut(pipeline.benchmarks(spark, single, tables))
    items = [item.split(), item.split()[::-1]]
    assert rows_of(pure) == sorted(brute_benchmarks(rows_of(single), items), key=repr) and pure.count() < single.count()
    assert kept.columns == clean.columns == single.columns == pure.columns == columns
    got = pipeline.sequences(spark, pure, tables)
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_str(packing.tokenizer_text())
    pieces: dict = {}
    for r in got.collect():
        pieces.setdefault(r.doc_id, []).append((r.start, list(r.ids)))
    want = {i if not none else None: tokenizer.encode(t or "", add_special_tokens=False).ids + [1] for none, i, t in rows_of(pure)}
    assert {i: [x for _, ids in sorted(p) for x in ids] for i, p in pieces.items()} == want


def test_run_applies_all_stages(spark, tables):
    out = pipeline.run(spark, tables)
    docs = spark.read.parquet(f"{tables}/documents.parquet")
    for _, stage in pipeline.STAGES[:-1]:
        docs = pipeline.cut(stage(spark, docs, tables))
    want = pipeline.STAGES[-1][1](spark, docs, tables)
    told = lambda df: sorted(((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in df.collect()), key=repr)
    assert told(out) == told(want) and [n for n, _ in pipeline.STAGES] == ["quality classifier", "line dedup", "n-gram Jaccard join", "benchmark decontamination", "packing"]


def test_stages_on_an_empty_table(spark, tables):
    docs = spark.createDataFrame([], SCHEMA)
    for name, stage in pipeline.STAGES:
        assert stage(spark, docs, tables).count() == 0, name
