"""Exact answers for many (document, profile) candidates at once.

A profile whose tree branches at one step at most is a set of chains that share their first steps. Every chain of a
candidate is held against the root paths that end on its last label: the places on a path where a step can stand are
the bits of an integer, and a step up the chain is a shift ('/') or all bits below the highest ('//'). Conditions take
bits away. A single chain holds if a bit is left at its top; a branching profile holds if the places of its branching
step, named by their nodes, meet for all of its chains. All of it runs on arrays over the candidates of a batch, so the
work follows the candidates, not the profiles. Other profiles, and ordered semantics, are evaluated one by one.
"""

from __future__ import annotations

import numpy as np

from twigsieve.operators import profiles as pf
from twigsieve.operators.columns import DocBatch
from twigsieve.operators.verify import compare

PAD, ANY = -2, -1
ROWS = 400_000  # chain and path pairs at a time
TABLE = 20_000_000  # places of a table of (path, chain) pairs, else they are sorted


def ranges(first: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(owner, element) of all ranges first..first+n-1."""
    owner = np.repeat(np.arange(len(n)), n)
    return owner, np.repeat(first - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))


def branching(root: pf.Step) -> int | None:
    """-1 for a chain, the depth of the only branching step, or None if there are several."""
    depth, at, s = 0, -1, root
    while len(s.children) == 1:
        depth, s = depth + 1, s.children[0]
    if not s.children:
        return at
    below = list(s.children)
    while below:
        x = below.pop()
        if len(x.children) > 1:
            return None
        below += x.children
    return depth


def path_numbers(b: DocBatch, sym: np.ndarray) -> np.ndarray:
    """The same number for nodes whose root paths have the same symbols."""
    out, used, most = np.zeros(len(sym), np.int64), 0, int(sym.max(initial=0)) + 1
    for level in range(b.levels):
        rows = np.flatnonzero(b.depth == level)
        above = out[b.parent[rows]] if level else np.zeros(len(rows), np.int64)
        names, number = np.unique(above * most + sym[rows], return_inverse=True)
        out[rows] = number + used
        used += len(names)
    return out


class Settler:
    def __init__(self, trees: list[pf.Step]):
        self.vocab: dict[str, int] = {}
        chains: list[list[pf.Step]] = []
        self.first, self.count, self.branch = (np.zeros(len(trees), np.int64) for _ in range(3))
        self.alone = np.zeros(len(trees), bool)  # to be evaluated one by one
        for k, root in enumerate(trees):
            at = branching(root)
            self.alone[k], self.branch[k], self.first[k] = at is None, -1 if at is None else at, len(chains)
            if at is None:
                continue
            todo = [[root]]
            while todo:
                c = todo.pop()
                if c[-1].children:
                    todo += [[*c, x] for x in c[-1].children]
                else:
                    chains.append(c)
                    self.count[k] += 1
        steps = max(map(len, chains), default=1)
        shape = (len(chains), steps)
        self.length = np.array([len(c) for c in chains], np.int64)
        # from the last step up; equal chains go by one number, their first one's
        self.label, self.far, self.test = np.full(shape, PAD, np.int32), np.zeros(shape, bool), np.full(shape, -1, np.int32)
        same: dict[tuple, int] = {}
        self.alike = np.array([same.setdefault(tuple((s.axis, s.label, tuple(s.tests)) for s in c), i) for i, c in enumerate(chains)], np.int64)
        tests: dict[tuple, int] = {}
        for i, c in enumerate(chains):
            for t, s in enumerate(reversed(c)):
                self.label[i, t] = ANY if s.label == "*" else self.vocab.setdefault(s.label, len(self.vocab))
                self.far[i, t] = s.axis == "//"
                if s.tests:
                    self.test[i, t] = tests.setdefault(tuple(s.tests), len(tests))
        self.tests = list(tests)
        self.bare = (self.test < 0).all(axis=1)
        self.batch = None

    def read(self, b: DocBatch) -> None:
        """What is asked of a batch again and again."""
        self.batch, self.oks = b, {}
        sym = b.symbols(self.vocab.get, len(self.vocab)).astype(np.int32)
        width = next(w for w in (8, 16, 32, 64) if w >= b.levels)
        self.labels = np.full((len(sym), width), PAD - 1, np.int32)
        self.labels[:, : b.paths.shape[1]] = np.where(b.paths >= 0, sym[b.paths], PAD - 1)
        # nodes by document and label
        self.wide = len(self.vocab) + 1
        key = b.doc * self.wide + sym
        self.order = np.argsort(key, kind="stable")
        self.begins = np.concatenate([[0], np.cumsum(np.bincount(key, minlength=b.n * self.wide))])
        # label paths by number, for chains that ask for nothing else: each pair of chain and path is looked at once
        self.path_of = path_numbers(b, sym)

    def holds(self, b: DocBatch, doc: np.ndarray, profile: np.ndarray) -> np.ndarray:
        """Does each document satisfy its profile? For profiles that aren't `alone`; b.levels is below 64."""
        out = np.zeros(len(doc), bool)
        if not len(doc):
            return out
        if self.batch is not b:
            self.read(b)
        labels, paths, order, begins, wide = self.labels, b.paths, self.order, self.begins, self.wide
        owner, chain = ranges(self.first[profile], self.count[profile])
        last = self.label[chain, 0].astype(np.int64)
        whole = last == ANY
        low = doc[owner] * wide + np.where(whole, 0, last)
        begin = begins[low]
        n = begins[low + np.where(whole, wide, 1)] - begin
        single = self.branch[profile[owner]] < 0
        met: list[np.ndarray] = []
        cuts = np.searchsorted(np.cumsum(n), np.arange(0, int(n.sum()) + ROWS, ROWS)) if len(n) else np.zeros(1, np.int64)
        cuts = np.unique(np.concatenate([[0], cuts, [len(n)]]))
        for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
            part = np.arange(lo, hi)
            row, at = ranges(begin[part], n[part])
            node, row = order[at], part[row]
            alike = single[row] & self.bare[chain[row]]
            self._alike(b, labels, paths, node[alike], chain[row[alike]], owner[row[alike]], out)
            node, row = node[~alike], row[~alike]
            self._run(b, labels, paths, node, chain[row], owner[row], single[row], self.branch[profile[owner[row]]], out, met)
        if met:
            pair, no, node = np.concatenate(met, axis=1)
            which = pair * len(b.depth) + node
            kept = np.unique(np.stack([which, no]), axis=1)
            name, times = np.unique(kept[0], return_counts=True)
            pair = name // len(b.depth)
            out[pair[times == self.count[profile[pair]]]] = True
        return out

    def _alike(self, b, labels, paths, node, chain, owner, out) -> None:
        """Single chains without conditions: nodes of one label path have one answer."""
        if not len(node):
            return
        key = self.path_of[node].astype(np.int64) * len(self.label) + self.alike[chain]
        size = (int(self.path_of.max()) + 1) * len(self.label)
        if size <= TABLE:  # the last row of a key stands for all of them
            table = np.empty(size, np.int32)
            table[key] = np.arange(len(key), dtype=np.int32)
            of = table[key]
            lead = np.flatnonzero(of == np.arange(len(key)))
        else:
            _, lead, number = np.unique(key, return_index=True, return_inverse=True)
            of = lead[number]
        ok, found = np.zeros(len(lead), bool), np.zeros(len(key), bool)
        self._run(b, labels, paths, node[lead], chain[lead], np.arange(len(lead)), np.ones(len(lead), bool), np.full(len(lead), -1), ok, [])
        found[lead] = ok
        out[owner[found[of]]] = True

    def _mask(self, b, labels, paths, node, chain, t) -> np.ndarray:
        """Places on each node's path where step t (from the last) of its chain can stand."""
        want = self.label[chain, t]
        on = labels[node]
        hit = (on == want[:, None]) | ((want == ANY)[:, None] & (on > PAD))
        bits = np.packbits(hit, axis=1, bitorder="little")
        out = bits.view(f"<u{bits.shape[1]}").ravel().astype(np.uint64)
        test = self.test[chain, t]
        for x in np.unique(test[test >= 0]).tolist():
            rows = np.flatnonzero(test == x)
            ok = self._ok(b, x)
            p = paths[node[rows]]
            fine = np.zeros((len(rows), labels.shape[1]), bool)
            fine[:, : p.shape[1]] = ok[p] & (p >= 0)
            out[rows] &= np.packbits(fine, axis=1, bitorder="little").view(f"<u{bits.shape[1]}").ravel().astype(np.uint64)
        return out

    def _ok(self, b: DocBatch, x: int) -> np.ndarray:
        if x not in self.oks:
            ok = np.ones(len(b.depth), bool)
            for name, op, value in self.tests[x]:
                number, values = b.values.get("text" if name == "text()" else name, (np.full(len(b.depth), -1, np.int32), []))
                ok &= np.array([not op or compare(v, op, value) for v in values] + [False])[number]
            self.oks[x] = ok
        return self.oks[x]

    def _run(self, b, labels, paths, node, chain, owner, single, branch, out, met) -> None:
        one = np.uint64(1)
        at = one << b.depth[node].astype(np.uint64)
        t = 0
        while len(node):
            here = at & self._mask(b, labels, paths, node, chain, t)
            top = self.length[chain] - 1 - t
            fork = (top == branch) & ~single & (here > 0)
            if fork.any():
                f = np.flatnonzero(fork)
                inst = here[f] & self._above(b, labels, paths, node[f], chain[f], t)
                while inst.any():  # the nodes of the bits, the lowest first
                    f, inst = f[inst > 0], inst[inst > 0]
                    low = inst & (~inst + one)
                    place = np.log2(low.astype(np.float64)).astype(np.int64)
                    met.append(np.stack([owner[f], chain[f], paths[node[f], place].astype(np.int64)]))
                    inst = inst ^ low
            done = (top == 0) & single
            far = self.far[chain, t]
            won = done & np.where(far, here > 0, (here & one) > 0)
            out[owner[won]] = True
            below = here.copy()  # all places below the highest
            for k in (1, 2, 4, 8, 16, 32):
                below |= below >> np.uint64(k)
            at = np.where(far, below >> one, here >> one)
            keep = (at > 0) & (top > 0) & (single | (top > branch)) & ~(single & out[owner])
            node, chain, owner, single, branch, at = (v[keep] for v in (node, chain, owner, single, branch, at))
            t += 1

    def _above(self, b, labels, paths, node, chain, t: int) -> np.ndarray:
        """Places where the step at t can stand, from the root down."""
        one, full = np.uint64(1), ~np.uint64(0)
        length = self.length[chain]
        at = np.where(self.far[chain, length - 1], full, one)
        for up in range(int(length.max()) - 1, t - 1, -1):
            rows = np.flatnonzero(length - 1 >= up)
            here = at[rows] & self._mask(b, labels, paths, node[rows], chain[rows], up)
            if up > t:
                low = here & (~here + one)
                above = np.where(here > 0, ~((low << one) - one), np.uint64(0))
                here = np.where(self.far[chain[rows], up - 1], above, here << one)
            at[rows] = here
        return at
