"""Trees from HTML, XML, JSON and bracket text, parsed in batches."""

from __future__ import annotations

import json
import xml.etree.ElementTree as ET
from collections.abc import Callable, Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame

from . import NODE_SCHEMA

#: Elements without content, and those that an equal element closes.
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")
SELF_CLOSING = ("p", "b", "li", "tr", "td", "th", "option", "dt", "dd")
Tree = tuple[str, list]


class _Builder(HTMLParser):
    def __init__(self, words: bool):
        super().__init__(convert_charrefs=True)
        self.words, self.root = words, ("document", [])
        self.open: list[Tree] = [self.root]

    def handle_starttag(self, tag, attrs):
        if tag in SELF_CLOSING and self.open[-1][0] == tag:
            self.open.pop()
        node: Tree = (tag, [])
        self.open[-1][1].append(node)
        if tag not in VOID:
            self.open.append(node)

    def handle_endtag(self, tag):
        names = [n[0] for n in self.open]
        if tag in names[1:]:
            while self.open.pop()[0] != tag:
                pass

    def handle_data(self, data):
        if self.words and self.open[-1][0] not in ("script", "style"):
            self.open[-1][1].extend((w, []) for w in data.split())


def parse_html(text: str, words: bool = False) -> Tree | None:
    """The element tree; tags left open end with their parent, comments and script bodies are left out."""
    b = _Builder(words)
    b.feed(text)
    b.close()
    return b.root[1][0] if len(b.root[1]) == 1 else b.root


def parse_xml(text: str, words: bool = True) -> Tree | None:
    def walk(e) -> Tree:
        kids = [("@" + k, [(v, [])]) for k, v in e.attrib.items()]
        if words:
            kids += [(w, []) for w in (e.text or "").split()]
        for c in e:
            kids.append(walk(c))
            if words:
                kids += [(w, []) for w in (c.tail or "").split()]
        return e.tag, kids

    return walk(ET.fromstring(text)) if text.strip() else None


def parse_json(text: str, ordered: bool = False) -> Tree | None:
    def walk(x) -> list[Tree]:
        if isinstance(x, dict):
            return [(str(k), walk(v)) for k, v in x.items()]
        if isinstance(x, list):
            return [(f"[{k}]" if ordered else "[]", walk(v)) for k, v in enumerate(x)]
        return [(json.dumps(x) if not isinstance(x, str) else x, [])]

    return ("object", walk(json.loads(text))) if text.strip() else None


def parse_bracket(text: str) -> Tree | None:
    """{label{child}{child}}; a backslash keeps the next character."""
    stack: list[Tree] = [("", [])]
    label, at = "", 0
    while at < len(text):
        c = text[at]
        if c in "{}":
            if label or c == "}" and len(stack) > 1 and stack[-1][0] is None:
                stack[-1] = (label, stack[-1][1])
            if c == "{":
                stack.append((None, []))
            else:
                node = stack.pop()
                stack[-1][1].append((node[0] or "", node[1]))
            label = ""
        else:
            if c == "\\" and at + 1 < len(text):
                at += 1
                c = text[at]
            label += c
        at += 1
    return stack[0][1][0] if stack[0][1] else None


def to_bracket(tree: Tree) -> str:
    label = "".join("\\" + c if c in "{}\\" else c for c in tree[0])
    return "{" + label + "".join(map(to_bracket, tree[1])) + "}"


def tree_rows(tid: int, tree: Tree) -> Iterator[tuple]:
    todo = [("r", None, tree, 0, 0, [tree[0]])]
    while todo:
        nid, pid, (label, kids), depth, at, path = todo.pop()
        yield tid, nid, pid, label, depth, at, path
        todo += [(f"{nid}.{k}", nid, kid, depth + 1, k, [*path, kid[0]]) for k, kid in enumerate(kids)]


def parsed(df: DataFrame, tid: str, text: str, parser: Callable[[str], Tree | None]) -> DataFrame:
    """Nodes of a text column. Nulls, empty and unreadable texts give no tree."""
    schema = pa.schema([("tid", pa.int64()), ("nid", pa.string()), ("pid", pa.string()), ("label", pa.string()), ("depth", pa.int32()), ("ord", pa.int32()), ("path", pa.list_(pa.string()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for key, value in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                try:
                    tree = parser(value) if value else None
                except (ET.ParseError, ValueError):
                    tree = None
                if tree is not None:
                    rows += tree_rows(key, tree)
                if len(rows) > 50_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
                    rows = []
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return df.select(df[tid].cast("long"), text).mapInArrow(run, NODE_SCHEMA)


def page_tree(pages: DataFrame, words: bool = False) -> DataFrame:
    return parsed(pages, "page_id", "html", lambda t: parse_html(t, words))


def from_xml(df: DataFrame, tid: str, text: str) -> DataFrame:
    return parsed(df, tid, text, parse_xml)


def from_json(df: DataFrame, tid: str, text: str, ordered: bool = False) -> DataFrame:
    return parsed(df, tid, text, lambda t: parse_json(t, ordered))


def from_bracket(df: DataFrame, tid: str, text: str) -> DataFrame:
    return parsed(df, tid, text, parse_bracket)
