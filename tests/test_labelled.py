"""Near pairs of trees that are one row each, against the joins of their indexes."""

import random

import pytest

from hiermatch.operators import index, join, labelled
from hiermatch.plans import queries
from hiermatch.sources import document_tree

LONG = "documents of many words that all are much the same but for one or two of them here"


def same(x, y):
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()


@pytest.fixture(scope="module")
def texts(spark, tmp_path_factory):
    draw = random.Random(7)
    near = [" ".join(draw.choice("xyz") if draw.random() < 0.1 else w for w in LONG.split()) for _ in range(20)]
    short = [" ".join(draw.choice("ab") for _ in range(draw.randint(1, 14))) for _ in range(20)]
    some = [None, "", "\n", " ", "a", "a", LONG, LONG, LONG + "\n", LONG + "\nend", LONG.replace(" ", "\n", 3), " ".join(reversed(LONG.split())), *near, *short]
    where = str(tmp_path_factory.mktemp("docs"))
    spark.createDataFrame(list(enumerate(some)), "doc_id long, text string").write.parquet(f"{where}/documents.parquet")
    return where


@pytest.mark.parametrize("group", (3, labelled.GROUP))
def test_documents_without_an_index(spark, texts, group, monkeypatch):
    """Copies, empty texts, and short ones that share no word: all pairs of the index, and no index is built."""
    want = join.self_join(index.build_index(document_tree(spark, texts)), 40, completed=False)
    assert want.where("dist > 0").count() > 50
    monkeypatch.setattr(labelled, "GROUP", group)
    monkeypatch.setattr(queries.index, "build_index", None)
    assert same(queries.docs_near_copies(spark, texts), want)


def test_customers_without_an_index(spark, monkeypatch):
    """Noisy copies made from rows are those of the nodes, and the join lists the pairs of their indexes."""
    where = "/root/testdata/sf0.001"
    a, b = queries.clean_and_noisy(spark, where, "customer")
    want = {tau: join.join(a, b, tau) for tau in (60, 150)}
    assert want[150].count() > 20
    monkeypatch.setattr(index, "build_index", None)
    for tau in (60, 150):
        assert same(queries.join_prefix(spark, where, tau), want[tau])
