"""Exact evaluation of a profile tree on one document, under XPath or under ordered semantics."""

from __future__ import annotations

import numpy as np

from twigsieve.operators.encode import parents_of
from twigsieve.operators.profiles import Step


class Tree:
    """A document's arrays, with places of each label."""

    def __init__(self, labels: list[str], depths: list[int], attrs: list[dict] | None):
        self.labels, self.attrs = labels, attrs or [{}] * len(labels)
        self.depths = np.array(depths, np.int64)
        n = len(labels)
        self.parent = parents_of(self.depths)
        self.last = np.arange(n)
        for i in range(n - 1, 0, -1):
            p = self.parent[i]
            if self.last[i] > self.last[p]:
                self.last[p] = self.last[i]
        self.at: dict[str, list[int]] = {}
        for i, x in enumerate(labels):
            self.at.setdefault(x, []).append(i)
        self._kids: list[list[int]] | None = None

    def kids(self) -> list[list[int]]:
        if self._kids is None:
            self._kids = [[] for _ in self.labels]
            for i, p in enumerate(self.parent.tolist()):
                if p >= 0:
                    self._kids[p].append(i)
        return self._kids


def compare(have: str | None, op: str, want: str) -> bool:
    if have is None:
        return False
    if op in ("=", "!="):
        try:
            same = have == want or float(have) == float(want)
        except ValueError:
            same = have == want
        return same == (op == "=")
    try:
        a, b = float(have), float(want)
    except ValueError:
        a, b = have, want
    return {"<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]


def value_of(attrs: dict, name: str) -> str | None:
    return attrs.get("text" if name == "text()" else name)


def holds(s: Step, attrs: dict) -> bool:
    return all(value_of(attrs, name) is not None if not op else compare(value_of(attrs, name), op, value) for name, op, value in s.tests)


def satisfied(s: Step, t: Tree) -> np.ndarray:
    """Nodes at which s and everything below it holds."""
    n = len(t.labels)
    own = np.zeros(n, bool)
    at = range(n) if s.label == "*" else t.at.get(s.label, ())
    own[[i for i in at if not s.tests or holds(s, t.attrs[i])]] = True
    for c in s.children:
        if not own.any():
            break
        sub = np.flatnonzero(satisfied(c, t))
        if c.axis == "/":
            has = np.zeros(n, bool)
            up = t.parent[sub]
            has[up[up >= 0]] = True
        else:
            below = np.zeros(n + 1, np.int64)
            np.add.at(below, sub + 1, 1)
            below = np.cumsum(below)
            has = below[t.last + 1] - below[np.arange(n) + 1] > 0
        own &= has
    return own


def matches(root: Step, t: Tree) -> bool:
    own = satisfied(root, t)
    return bool(own[0]) if root.axis == "/" else bool(own.any())


def matches_ordered(root: Step, t: Tree) -> bool:
    """An embedding that keeps sibling order, uses a document node once, and keeps parent and child ('//' is free below
    the last step of a branch only in the sense of descendants, still in order and disjoint)."""
    kids = t.kids()

    def fits(s: Step, i: int) -> bool:
        if s.label not in ("*", t.labels[i]) or not holds(s, t.attrs[i]):
            return False
        at = 0
        options = kids[i]
        for c in s.children:
            while at < len(options) and not (fits(c, options[at]) if c.axis == "/" else any(fits(c, j) for j in range(options[at], int(t.last[options[at]]) + 1))):
                at += 1
            if at == len(options):
                return False
            at += 1
        return True

    return fits(root, 0) if root.axis == "/" else any(fits(root, i) for i in range(len(t.labels)))
