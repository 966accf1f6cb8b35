"""Parameters of gram sets."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class GramSpec:
    """Stems of ``p`` labels, bases of ``q`` labels from windows of ``w`` sorted siblings.

    ``base``: window, nowrap, nopad, single, consecutive, permutation or unsorted (windows over source
    order). ``anchor``: 'first' puts a window's start node first in its bases, 'any' at any place.
    ``code``: label (readable text), md5 (60 bits, same in other engines) or xx64. ``w`` may be 'local':
    each sibling set has the window of its own size.
    """

    p: int = 2
    q: int = 2
    w: int | str = 3
    base: str = "window"
    anchor: str = "first"
    code: str = "xx64"

    def __post_init__(self):
        if self.p < 1 or self.q < 1:
            raise ValueError("p and q must be at least 1")
        if self.base in ("window", "nowrap", "nopad", "unsorted") and self.w != "local" and self.w < self.q:
            raise ValueError("the window must hold a base: w >= q")
        if self.base not in ("window", "nowrap", "nopad", "single", "consecutive", "permutation", "unsorted"):
            raise ValueError(f"no base strategy {self.base}")
        if self.code not in ("label", "md5", "xx64") or self.anchor not in ("first", "any"):
            raise ValueError("unknown code or anchor")
