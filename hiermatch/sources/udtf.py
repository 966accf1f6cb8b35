"""Table functions for SQL: html_nodes, xml_nodes, json_nodes and bracket_nodes (tid, text), and tree_grams (tree, p, q, w)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators.plain import bag_of
from ..spec import GramSpec
from . import NODE_SCHEMA, markup


def _nodes(parser: Callable) -> type:
    class Nodes:
        def eval(self, tid: int, text: str):
            try:
                tree = parser(text) if text else None
            except (markup.ET.ParseError, ValueError):
                tree = None
            if tree is not None:
                yield from markup.tree_rows(tid, tree)

    return Nodes


class TreeGrams:
    """Grams (readable) and counts of a tree in bracket text."""

    def eval(self, tree: str, p: int, q: int, w: int):
        parsed = markup.parse_bracket(tree) if tree else None
        if parsed is not None:
            rows = ((r[1], r[2], r[3]) for r in markup.tree_rows(0, parsed))
            yield from bag_of(rows, GramSpec(p, q, w)).items()


def register(spark: SparkSession) -> None:
    """Make the table functions known to a session's SQL. Nulls, empty and unreadable texts give no rows."""
    parsers = {"html": markup.parse_html, "xml": markup.parse_xml, "json": markup.parse_json, "bracket": markup.parse_bracket}
    for name, parser in parsers.items():
        spark.udtf.register(f"{name}_nodes", F.udtf(_nodes(parser), returnType=NODE_SCHEMA))
    spark.udtf.register("tree_grams", F.udtf(TreeGrams, returnType="gram string, cnt long"))
