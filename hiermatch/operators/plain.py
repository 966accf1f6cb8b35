"""Bags of single trees in plain Python, for table functions and per-tree states: the spec's window strategy only."""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterable

from ..functions import BLANK, choices
from ..spec import GramSpec


def bag_of(nodes: Iterable[tuple[str, str | None, str]], spec: GramSpec) -> Counter:
    """Grams (readable) of one tree given as (nid, pid, label), with their counts. Nodes without their parent are left out."""
    if spec.base != "window" or spec.w == "local":
        raise ValueError("only windows of a fixed size")
    kids: dict[str | None, list[tuple[str, str]]] = {}
    for nid, pid, label in nodes:
        kids.setdefault(pid, []).append((label or "", nid))
    out: Counter = Counter()
    todo = [(nid, (label,)) for label, nid in kids.get(None, ())]
    picks = choices(spec.w, spec.q, spec.anchor)
    while todo:
        nid, path = todo.pop()
        stem = ".".join((BLANK,) * (spec.p - len(path)) + path[-spec.p :])
        below = sorted(kids.get(nid, ()))
        if not below:
            out[f"{stem}|{','.join([BLANK] * spec.q)}"] += 1
            continue
        slots = [label for label, _ in below] + [BLANK] * (spec.w - len(below))
        for start in range(len(slots)):
            for c in picks:
                out[f"{stem}|{','.join(slots[(start + d) % len(slots)] for d in c)}"] += 1
        todo += [(k, (*path, label)[-spec.p :]) for label, k in below]
    return out


def code_of_gram(gram: str) -> int:
    """The gram's 60 bits of md5, as the index has them."""
    return int(hashlib.md5(gram.encode()).hexdigest()[:15], 16)
