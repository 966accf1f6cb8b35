"""The tables of queries and SQL twins, and what both are made of."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..operators import index, noise
from ..sources import customer_tree, dialogue_tree, document_tree, geo_tree, order_tree, part_tree, session_tree, supplier_tree, vector_tree
from ..spec import GramSpec
from ..storage import store
from . import sqltext as q

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
MD5 = GramSpec(code="md5")
FAST = GramSpec()
TREES = {
    "order": (order_tree, q.order_nodes), "supplier": (supplier_tree, q.supplier_nodes), "customer": (customer_tree, q.customer_nodes),
    "part": (part_tree, q.part_nodes), "geo": (geo_tree, q.geo_nodes), "session": (session_tree, q.session_nodes),
    "dialogue": (dialogue_tree, q.dialogue_nodes), "document": (document_tree, q.document_nodes), "vector": (vector_tree, q.vector_nodes),
}


def add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE[name] = sql


def nodes(recipe: str) -> Callable[[SparkSession, str], DataFrame]:
    return TREES[recipe][0]


def clean_and_noisy(s: SparkSession, d: str, recipe: str, rate: int = 20, spec: GramSpec = FAST, kept: bool = True) -> tuple[DataFrame, DataFrame]:
    """Stored indexes of a forest and its noisy copy: built once, read by every step of a query. ``kept`` False: not stored, for
    steps that take trees as rows where they can, and store indexes where they cannot."""
    own = nodes(recipe)(s, d)
    keep = store if kept else lambda idx: idx
    return keep(index.build_index(own, spec)), keep(index.build_index(noise.make_noisy(own, rate, rate)[0], spec))


def both_sql(recipe: str, rate: int = 20, kind: str = "window") -> list[str]:
    own = TREES[recipe][1]()
    return [*q.index("a", own, kind=kind), *q.index("b", q.noisy(own, rate, rate), kind=kind), *q.SIZES, q.OVER, q.ALL_PAIRS, q.MET]


def one_sql(recipe: str, body: str, **options) -> str:
    return q.query(q.index("a", TREES[recipe][1](), **options), body)


def pair_sql(recipe: str, body: str, rate: int = 20, more: list[str] | None = None) -> str:
    return q.query([*both_sql(recipe, rate), *(more or [])], body)
