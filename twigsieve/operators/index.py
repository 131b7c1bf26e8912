"""The height-balanced index of nested envelopes: dynamic insertion, splits, deletion, bulk packing, tables and arrays."""

from __future__ import annotations

import random
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from twigsieve.operators import envelope
from twigsieve.operators.envelope import Envelope

MAX_FILL, MIN_FILL = 16, 6


@dataclass(eq=False)
class Node:
    level: int  # 0: its entries are sequences
    box: Envelope | None = None
    entries: list = field(default_factory=list)  # Nodes, or (Envelope, reference)
    up: Node | None = None


def box_of(entry) -> Envelope:
    return entry.box if isinstance(entry, Node) else entry[0]


class EnvelopeTree:
    """Insertion into the child that holds the sequence already (fewest entries first), else into the one that grows
    least; a full node splits where the halves overlap least; deletion re-inserts what an underfull node held."""

    def __init__(self, max_fill: int = MAX_FILL, min_fill: int = MIN_FILL, split: str = "overlap", enlarge: str = "margin", seed: int = 1):
        if not 1 <= min_fill <= (max_fill + 1) // 2:
            raise ValueError("min_fill must be at most half of max_fill")
        self.max_fill, self.min_fill, self.split, self.enlarge = max_fill, min_fill, split, enlarge
        self.root, self.rng, self.count = Node(0), random.Random(seed), 0

    def insert(self, seq: list[int], ref) -> None:
        self.count += 1
        self._place((Envelope.of(seq), ref), 0)

    def _place(self, entry, level: int) -> None:
        node, box = self.root, box_of(entry)
        while node.level > level:
            node = self._choose(node, box)
        node.entries.append(entry)
        if isinstance(entry, Node):
            entry.up = node
        self._tighten(node)
        while node is not None and len(node.entries) > self.max_fill:
            node = self._divide(node)

    def _choose(self, node: Node, box: Envelope) -> Node:
        holding = [c for c in node.entries if c.box.contains(box)]
        if holding:
            return min(holding, key=lambda c: len(c.entries))
        size = Envelope.margin if self.enlarge == "margin" else Envelope.area
        return min(node.entries, key=lambda c: (size(Envelope.merge([c.box, box])) - size(c.box), len(c.entries)))

    def _tighten(self, node: Node | None) -> None:
        while node is not None:
            node.box = Envelope.merge([box_of(e) for e in node.entries]) if node.entries else None
            node = node.up

    def _halves(self, entries: list) -> tuple[list, list]:
        m = self.min_fill
        if self.split == "random":
            self.rng.shuffle(entries)
            return entries[: len(entries) // 2], entries[len(entries) // 2 :]
        if self.split == "linear":
            entries = sorted(entries, key=lambda e: (box_of(e).lo, box_of(e).hi))
            return entries[: len(entries) // 2], entries[len(entries) // 2 :]
        best_axis = None
        for axis in range(max(box_of(e).max_len for e in entries)):
            at = lambda x, axis=axis: x[axis] if axis < len(x) else -1
            for order in (sorted(entries, key=lambda e: (at(box_of(e).lo), at(box_of(e).hi))), sorted(entries, key=lambda e: (at(box_of(e).hi), at(box_of(e).lo)))):
                cuts = []
                for k in range(m, len(order) - m + 1):
                    a, b = Envelope.merge([box_of(e) for e in order[:k]]), Envelope.merge([box_of(e) for e in order[k:]])
                    cuts.append((a.overlap(b), a.margin() + b.margin(), k, order))
                total = sum(c[1] for c in cuts)
                if best_axis is None or total < best_axis[0]:
                    best_axis = (total, cuts)
        _, _, k, order = min(best_axis[1], key=lambda c: c[:3])
        return order[:k], order[k:]

    def _divide(self, node: Node) -> Node | None:
        a, b = self._halves(list(node.entries))
        if node.up is None:
            self.root = Node(node.level + 1, entries=[node])
            node.up = self.root
        other = Node(node.level, entries=b, up=node.up)
        node.entries = a
        for part in (node, other):
            part.box = Envelope.merge([box_of(e) for e in part.entries])
            for e in part.entries:
                if isinstance(e, Node):
                    e.up = part
        node.up.entries.append(other)
        self._tighten(node.up)
        return node.up

    def _find(self, node: Node, box: Envelope, ref) -> Node | None:
        if node.box is None or not node.box.contains(box):
            return None
        if node.level == 0:
            return node if any(r == ref and e.lo == box.lo for e, r in node.entries) else None
        return next((hit for c in node.entries if (hit := self._find(c, box, ref))), None)

    def delete(self, seq: list[int], ref) -> bool:
        box = Envelope.of(seq)
        leaf = self._find(self.root, box, ref)
        if leaf is None:
            return False
        self.count -= 1
        drop = next(e for e in leaf.entries if e[1] == ref and e[0].lo == box.lo)
        leaf.entries.remove(drop)
        orphans: list[tuple[int, object]] = []
        node = leaf
        while node.up is not None:
            up = node.up
            if len(node.entries) < self.min_fill:
                up.entries.remove(node)
                orphans += [(node.level, e) for e in node.entries]
            node.box = Envelope.merge([box_of(e) for e in node.entries]) if node.entries else None
            node = up
        self._tighten(self.root)
        while self.root.level and len(self.root.entries) == 1:
            self.root = self.root.entries[0]
            self.root.up = None
        for level, e in sorted(orphans, key=lambda x: -x[0]):
            if level <= self.root.level:
                self._place(e, level)
            else:  # the tree has become lower than the orphan: its entries go one by one
                for inner in self._leaves(e):
                    self._place(inner, 0)
        return True

    def update(self, old: list[int], new: list[int], ref) -> bool:
        return self.delete(old, ref) and (self.insert(new, ref) or True)

    def _leaves(self, node) -> list:
        return [node] if not isinstance(node, Node) else [x for e in node.entries for x in self._leaves(e)]

    def search(self, doc: list[int]) -> tuple[list, int]:
        """References whose sequence is a subsequence of doc, and how many envelopes were compared."""
        out, visits, todo = [], 0, [self.root] if self.count else []
        while todo:
            for e in todo.pop().entries:
                visits += 1
                if box_of(e).hits(doc):
                    todo.append(e) if isinstance(e, Node) else out.append(e[1])
        return out, visits

    def levels(self) -> list[list[Node]]:
        out, now = [], [self.root]
        while True:
            out.append(now)
            if now[0].level == 0:
                return out
            now = [c for n in now for c in n.entries]


def z_order(seq: list[int], places: int = 8, bits: int = 16) -> int:
    """The bits of the first places' symbols, highest first, one of each place in turn: neighbours agree in all places
    roughly rather than in the first ones exactly."""
    first = [*seq[:places], *[0] * (places - len(seq))]
    out = 0
    for b in range(bits - 1, -1, -1):
        for s in first:
            out = out << 1 | s >> b & 1
    return out


def packed_tree(seqs: list[list[int]], refs: list, max_fill: int = MAX_FILL, per_length: bool = False, along: str = "sequence") -> EnvelopeTree:
    """Bulk build in memory: sequences in order (by length first, if trees must be equal-length), packed full; along
    their symbols from the first, or along a z-order curve."""
    t = EnvelopeTree(max_fill, 1)
    at = z_order if along == "z" else lambda s: 0
    order = sorted(range(len(seqs)), key=lambda i: (len(seqs[i]) if per_length else 0, at(seqs[i]), seqs[i]))
    nodes = [(Envelope.of(seqs[i]), refs[i]) for i in order]
    level = 0
    while level == 0 or len(nodes) > 1:
        groups, now = [], []
        for e in nodes:
            if now and (len(now) == max_fill or per_length and level == 0 and box_of(now[0]).max_len != box_of(e).max_len):
                groups.append(now)
                now = []
            now.append(e)
        groups.append(now)
        nodes = []
        for g in groups:
            n = Node(level, Envelope.merge([box_of(e) for e in g]) if g else None, g)
            for e in g:
                if isinstance(e, Node):
                    e.up = n
            nodes.append(n)
        level += 1
    t.root, t.count = nodes[0], len(seqs)
    return t


class FlatIndex:
    """An EnvelopeTree as arrays by level, so that all envelopes of a frontier step through a document together."""

    def __init__(self, tree: EnvelopeTree):
        levels = tree.levels() if tree.count else []
        self.boxes, self.parents = [], []
        before = {id(levels[0][0]): 0} if levels else {}
        for nodes in levels[1:]:
            self.boxes.append(self._arrays([n.box for n in nodes]))
            self.parents.append(np.array([before[id(n.up)] for n in nodes]))
            before = {id(n): i for i, n in enumerate(nodes)}
        leaf = [(before[id(n)], e) for n in (levels[-1] if levels else []) for e in n.entries]
        self.entry_parent = np.array([p for p, _ in leaf], np.int64)
        self.entries = self._arrays([e[0] for _, e in leaf])
        self.refs = [e[1] for _, e in leaf]

    @staticmethod
    def _arrays(boxes: list[Envelope]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        width = max((b.max_len for b in boxes), default=0) + 1
        lo, hi = np.full((len(boxes), width), 1, np.int32), np.zeros((len(boxes), width), np.int32)  # empty beyond the end
        for i, b in enumerate(boxes):
            lo[i, : b.max_len], hi[i, : b.max_len] = b.lo, b.hi
        return lo, hi, np.array([b.min_len for b in boxes], np.int64)

    @staticmethod
    def step(lo: np.ndarray, hi: np.ndarray, need: np.ndarray, doc_lo: np.ndarray, doc_hi: np.ndarray) -> np.ndarray:
        """Which rows are passed? All cursors move over the document at once."""
        at, rows = np.zeros(len(need), np.int64), np.arange(len(need))
        for a, b in zip(doc_lo.tolist(), doc_hi.tolist()):
            at += (lo[rows, at] <= b) & (a <= hi[rows, at]) & (at < need)
        return at == need

    def search(self, doc_lo: np.ndarray, doc_hi: np.ndarray) -> tuple[np.ndarray, list[int]]:
        """Numbers of the entries that hit, and how many boxes were compared on each level."""
        alive, visits = np.ones(1, bool), []
        for (lo, hi, need), up in zip(self.boxes, self.parents):
            k = np.flatnonzero(alive[up])
            visits.append(len(k))
            ok = self.step(lo[k], hi[k], need[k], doc_lo, doc_hi)
            alive = np.zeros(len(up), bool)
            alive[k[ok]] = True
        k = np.flatnonzero(alive[self.entry_parent]) if len(self.entry_parent) else np.zeros(0, np.int64)
        visits.append(len(k))
        lo, hi, need = self.entries
        return k[self.step(lo[k], hi[k], need[k], doc_lo, doc_hi)] if len(k) else k, visits


class Occurrences:
    """Where the next place stands that can hold a symbol of a range, for documents or for envelopes of documents: a
    table by (row, place, symbol), and its minima over 2, 4, 8, ... neighbouring symbols, so that any range is two
    look-ups. lo and hi are rows x places; an empty range (lo above hi) holds nothing."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray, n_symbols: int, widest: int):
        n, self.places = lo.shape
        kind = np.uint8 if self.places < 254 else np.uint16 if self.places < 65_000 else np.uint32
        self.none = self.places + 1
        table = np.full((n, self.places + 2, n_symbols + 1), self.none, kind)
        rows, symbols, single = np.arange(n), np.arange(n_symbols + 1), bool((lo >= hi).all())
        for p in range(self.places - 1, -1, -1):
            table[:, p] = table[:, p + 1]
            if single:
                there = lo[:, p] == hi[:, p]
                table[rows[there], p, lo[there, p]] = p + 1
            else:
                table[:, p][(symbols >= lo[:, p, None]) & (symbols <= hi[:, p, None])] = p + 1
        self.levels, step = [table.ravel()], 1
        self.row, self.doc = n_symbols + 1, (self.places + 2) * (n_symbols + 1)
        while 2 * step <= widest:
            wide = table.copy()
            np.minimum(table[:, :, :-step], table[:, :, step:], out=wide[:, :, :-step])
            table, step = wide, 2 * step
            self.levels.append(table.ravel())
        self.flat = np.concatenate(self.levels) if len(self.levels) > 1 else self.levels[0]
        self.level = len(self.levels[0])

    def after(self, doc: np.ndarray, place: np.ndarray, lo: np.ndarray, hi: np.ndarray, level: np.ndarray) -> np.ndarray:
        base = level * self.level + doc * self.doc + place * self.row
        return np.minimum(self.flat[base + lo], self.flat[base + hi - (1 << level) + 1])


class DocOccurrences:
    """The same for documents, in their own symbols only: a table by (document, place, one of its symbols) and its
    minima over 2, 4, ... neighbours, and, for each symbol, how many of the document's come before it. A range of
    symbols is a range of the document's own."""

    def __init__(self, docs: list[np.ndarray], n_symbols: int):
        n = len(docs)
        sizes = np.array([len(d) for d in docs], np.int64)
        self.places = int(sizes.max(initial=0))
        self.none = self.places + 1
        flat, owner = np.concatenate(docs) if n else np.zeros(0, np.int64), np.repeat(np.arange(n), sizes)
        there = np.zeros((n, n_symbols + 2), bool)
        there[owner, flat] = True
        before = np.zeros((n, n_symbols + 3), np.int32)
        np.cumsum(there, axis=1, out=before[:, 1:])
        width = max(1, int(before[:, -1].max(initial=0)))
        kind = np.uint8 if self.places < 254 else np.uint16 if self.places < 65_000 else np.uint32
        own = np.full((n, self.places), -1, np.int64)
        own[owner, np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = before[owner, flat]
        table = np.full((self.places + 2, n, width), self.none, kind)
        rows = np.arange(n)
        for p in range(self.places - 1, -1, -1):
            table[p] = table[p + 1]
            here = own[:, p] >= 0
            table[p, rows[here], own[here, p]] = p + 1
        levels, step = [table], 1
        while 2 * step <= width:
            wide = levels[-1].copy()
            np.minimum(levels[-1][:, :, :-step], levels[-1][:, :, step:], out=wide[:, :, :-step])
            levels.append(wide)
            step *= 2
        self.flat = np.concatenate([x.ravel() for x in levels])
        self.level, self.place, self.row = table.size, n * width, width
        self.before, self.stride = before.ravel(), n_symbols + 3
        self.log = np.zeros(width + 2, np.int64)
        self.log[1:] = np.log2(np.arange(1, width + 2)).astype(np.int64)

    def after(self, doc: np.ndarray, place: np.ndarray, lo: np.ndarray, hi: np.ndarray, level: np.ndarray) -> np.ndarray:
        at = doc * self.stride
        a, b = self.before[at + lo], self.before[at + hi + 1]
        out, own = np.full(len(doc), self.none, self.flat.dtype), np.flatnonzero(b > a)  # the document has symbols of the range
        a, b = a[own], b[own]
        k = self.log[b - a]
        base = k * self.level + place[own] * self.place + doc[own] * self.row
        out[own] = np.minimum(self.flat[base + a], self.flat[base + b - (1 << k)])
        return out


class Documents:
    """Documents' sequences and, made when they are first asked for, their tables of occurrences: documents of like
    length share one. All searches of the same documents read the same tables."""

    TOGETHER = 400  # documents in a table

    def __init__(self, docs: list[np.ndarray], n_symbols: int):
        self.docs, self.n_symbols = docs, n_symbols
        order = np.array(sorted(range(len(docs)), key=lambda i: len(docs[i])), np.int64)
        self.parts = [order[at : at + self.TOGETHER] for at in range(0, len(order), self.TOGETHER)]
        self.part, self.row = np.zeros(len(docs), np.int64), np.zeros(len(docs), np.int64)
        for no, part in enumerate(self.parts):
            self.part[part], self.row[part] = no, np.arange(len(part))
        self._made: dict[int, DocOccurrences] = {}

    def table(self, no: int) -> DocOccurrences:
        if no not in self._made:
            self._made[no] = DocOccurrences([self.docs[i] for i in self.parts[no].tolist()], self.n_symbols)
        return self._made[no]


def documents(docs: list[np.ndarray] | Documents, n_symbols: int) -> Documents:
    return docs if isinstance(docs, Documents) else Documents(docs, n_symbols)


class DocLevels:
    """Documents' sequences in order, and envelopes of `fill` neighbours, of those again, up to one: (lo, hi) by level."""

    def __init__(self, docs: list[np.ndarray] | Documents, fill: int):
        self.tables = docs if isinstance(docs, Documents) else None
        docs = docs.docs if isinstance(docs, Documents) else docs
        self.order = sorted(range(len(docs)), key=lambda i: docs[i].tolist())
        self.docs, self.fill = docs, fill
        width = max(1, max(map(len, docs), default=0))
        lo, hi = np.ones((len(docs), width), np.int64), np.zeros((len(docs), width), np.int64)
        for row, i in enumerate(self.order):
            lo[row, : len(docs[i])] = hi[row, : len(docs[i])] = docs[i]
        self.levels = [(lo, hi)]
        while len(lo) > 1:
            at = np.arange(0, len(lo), fill)
            empty = lo > hi
            low = np.minimum.reduceat(np.where(empty, np.iinfo(np.int64).max, lo), at, axis=0)
            high = np.maximum.reduceat(np.where(empty, -1, hi), at, axis=0)
            lo, hi = np.where(high < 0, 1, low), np.where(high < 0, 0, high)
            self.levels.append((lo, hi))


class BatchIndex:
    """A FlatIndex searched for many documents at once: the frontier is an array of (document, node) pairs that shrinks
    with every position of the envelopes."""

    TOGETHER = 48  # envelopes in a table of occurrences, which then stays in the processor's cache

    def __init__(self, flat: FlatIndex, n_symbols: int):
        self.flat, self.n_symbols = flat, n_symbols
        self.steps = []
        ups = [*flat.parents, flat.entry_parent]
        for (lo, hi, need), up in zip([*flat.boxes, flat.entries], ups):
            order = np.argsort(up, kind="stable")
            count = np.bincount(up, minlength=int(up.max(initial=-1)) + 1)
            span = np.maximum(hi - lo + 1, 1)
            self.steps.append((lo.astype(np.int64), hi.astype(np.int64), need, np.log2(span).astype(np.int64), order, count, np.cumsum(count) - count))
        self.widest = max((int((hi - lo + 1).max(initial=1)) for lo, hi, *_ in self.steps), default=1)

    def _children(self, step: int, d: np.ndarray, k: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        *_, order, count, first = self.steps[step]
        inside = k < len(count)
        d, k = d[inside], k[inside]
        n = count[k]
        at = np.repeat(first[k] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        return np.repeat(d, n), order[at]

    def _pass(self, step: int, occ: Occurrences, d: np.ndarray, k: np.ndarray) -> np.ndarray:
        """Which of the pairs (row of occ, node of this step) pass?"""
        lo, hi, need, level, *_ = self.steps[step]
        out, rows = np.zeros(len(k), bool), np.arange(len(k))
        place, i = np.zeros(len(k), np.int64), 0
        while len(k):
            full = need[k] <= i
            if full.any():
                out[rows[full]] = True
                d, k, place, rows = d[~full], k[~full], place[~full], rows[~full]
                if not len(k):
                    break
            place = occ.after(d, place, lo[k, i], hi[k, i], level[k, i]).astype(np.int64)
            alive = place < occ.none
            d, k, place, rows = d[alive], k[alive], place[alive], rows[alive]
            i += 1
        return out

    def search(self, docs: list[np.ndarray] | Documents) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(document, entry) pairs that hit, and each document's comparisons with nodes and with entries. docs hold
        known symbols only; each goes down by itself."""
        held = documents(docs, self.n_symbols)
        found, visits, tests = [], np.zeros(len(held.docs), np.int64), np.zeros(len(held.docs), np.int64)
        for no, part in enumerate(held.parts):
            occ = held.table(no)
            d, k = np.arange(len(part)), np.zeros(len(part), np.int64)
            for step in range(len(self.steps)):
                d, k = self._children(step, d, k)
                (tests if step == len(self.steps) - 1 else visits)[part] += np.bincount(d, minlength=len(part))
                ok = self._pass(step, occ, d, k)
                d, k = d[ok], k[ok]
            found.append((part[d], k))
        d, k = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (zip(*found) if found else ((), ())))
        return d, k, visits, tests

    def paired(self, own: DocLevels) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The same pairs by going down both trees together: a frontier of (node of documents, node of profiles) pairs
        takes one level of each in a step; below the lower of the two roots only the other tree goes on. A shared
        comparison counts for the first document under its node."""
        fill, n = own.fill, len(own.order)
        held, back = own.tables or Documents(own.docs, self.n_symbols), np.array(own.order, np.int64)
        visits, tests = np.zeros(n, np.int64), np.zeros(n, np.int64)
        d, k, height, step = np.zeros(1, np.int64), np.zeros(1, np.int64), len(own.levels) - 1, 0
        while step < len(self.steps) or height > 0:
            left = len(self.steps) - step
            if height > 0:
                height -= 1
                d, k = np.repeat(d * fill, fill) + np.tile(np.arange(fill), len(d)), np.repeat(k, fill)
                there = d < len(own.levels[height][0])
                d, k = d[there], k[there]
                if step == 0 and height >= left - 1:
                    continue  # the documents' tree is the higher one: its root comes down first
            if left > 1 or left and height == 0:  # documents are to meet nodes before they meet entries
                d, k = self._children(step, d, k)
                step += 1
            order = np.argsort(d, kind="stable")
            d, k = d[order], k[order]
            span = fill**height
            leaf = step == len(self.steps) and height == 0
            (tests if leaf else visits)[:] += np.bincount(np.minimum(d * span, n - 1), minlength=n)
            ok = np.zeros(len(d), bool)
            if height == 0:
                at = back[d]
                for no in range(len(held.parts)):
                    of = np.flatnonzero(held.part[at] == no)
                    if len(of):
                        ok[of] = self._pass(step - 1, held.table(no), held.row[at[of]], k[of])
                d, k = d[ok], k[ok]
                continue
            lo, hi = own.levels[height]
            nodes, row = np.unique(d, return_inverse=True)
            for at in range(0, len(nodes), self.TOGETHER):
                part = nodes[at : at + self.TOGETHER]
                of = slice(*np.searchsorted(row, [at, at + len(part)]))
                used = max(1, int((lo[part] <= hi[part]).any(axis=0).nonzero()[0].max(initial=0)) + 1)
                occ = Occurrences(lo[part, :used], hi[part, :used], self.n_symbols, self.widest)
                ok[of] = self._pass(step - 1, occ, row[of] - at, k[of])
            d, k = d[ok], k[ok]
        out_v, out_t = np.zeros(n, np.int64), np.zeros(n, np.int64)
        out_v[back], out_t[back] = visits, tests
        return back[d], k, out_v, out_t


class Scan(BatchIndex):
    """No index: each sequence is tested on each document, TESTS pairs together."""

    TESTS = 500_000

    def __init__(self, boxes: list[Envelope], n_symbols: int):
        lo, hi, need = FlatIndex._arrays(boxes)
        self.steps, self.n_symbols = [(lo.astype(np.int64), hi.astype(np.int64), need, np.zeros(lo.shape, np.int64))], n_symbols

    def search(self, docs: list[np.ndarray] | Documents) -> tuple[np.ndarray, np.ndarray]:
        """(document, sequence) pairs that hit; docs hold known symbols only."""
        held, n, found = documents(docs, self.n_symbols), len(self.steps[0][2]), [(np.zeros(0, np.int64),) * 2]
        for no, part in enumerate(held.parts):
            each = max(1, self.TESTS // len(part))
            for first in range(0, n, each):
                own = np.arange(first, min(n, first + each))
                d, k = np.repeat(np.arange(len(part)), len(own)), np.tile(own, len(part))
                ok = self._pass(0, held.table(no), d, k)
                found.append((part[d[ok]], k[ok]))
        return tuple(np.concatenate(x) for x in zip(*found))


def bulk_tables(seqs: DataFrame, max_fill: int = MAX_FILL) -> tuple[DataFrame, DataFrame, int]:
    """index_nodes, index_entries and the height, by sorting and packing with DataFrames.

    seqs(entry_id, seq, ...). Places in the global order come from a range partitioning: row numbers inside each
    partition plus the sizes of those before it (one number per partition). Each level then is one aggregation.
    """
    n = seqs.count()
    ranged = seqs.repartitionByRange("seq", "entry_id").sortWithinPartitions("seq", "entry_id").withColumn("part", F.spark_partition_id())
    sizes = {r["part"]: r["n"] for r in ranged.groupBy("part").agg(F.count("*").alias("n")).collect()}
    before, at = [], 0
    for p in sorted(sizes):
        before += [F.lit(p), F.lit(at)]
        at += sizes[p]
    base = F.create_map(*before)[F.col("part")] if before else F.lit(0)
    inside = F.row_number().over(W.partitionBy("part").orderBy("seq", "entry_id")) - 1
    entries = ranged.withColumn("node_id", F.floor((base + inside) / max_fill).cast("long")).drop("part")
    height, level_nodes = 1, envelope.of_groups(entries, "node_id").withColumn("level", F.lit(0))
    tables = [level_nodes]
    width = -(-n // max_fill)
    while width > 1:
        level_nodes = envelope.of_groups(
            level_nodes.withColumn("up", F.floor(F.col("node_id") / max_fill).cast("long")), "up", lo="lo", hi="hi", low_len=F.col("min_len")
        ).withColumnRenamed("up", "node_id").withColumn("level", F.lit(height))
        tables.append(level_nodes)
        width = -(-width // max_fill)
        height += 1
    nodes = tables[0]
    for t in tables[1:]:
        nodes = nodes.unionByName(t)
    nodes = nodes.withColumn("parent_id", F.when(F.col("level") < height - 1, F.floor(F.col("node_id") / max_fill).cast("long")))
    return nodes, entries, height
