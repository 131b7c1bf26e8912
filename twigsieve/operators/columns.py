"""Packed trees of an Arrow batch as flat arrays: parents, subtrees, label sequences and root paths of all documents at once."""

from __future__ import annotations

from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


class DocBatch:
    """Nodes of all documents one after another, in document order. Depths are those of well-formed trees from 0."""

    def __init__(self, labels: pa.ListArray, depths: pa.ListArray, attrs: pa.ListArray | None = None):
        self._attrs = attrs
        self.sizes = pc.fill_null(pc.list_value_length(labels), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        self.n, self.starts = len(self.sizes), np.cumsum(self.sizes) - self.sizes
        coded = labels.flatten().dictionary_encode()
        self.names: list[str] = coded.dictionary.to_pylist()
        self.code = coded.indices.to_numpy().astype(np.int32)
        self.depth = depths.flatten().to_numpy().astype(np.int32)
        self.doc = np.repeat(np.arange(self.n), self.sizes)
        self.levels = int(self.depth.max(initial=-1)) + 1

    @cached_property
    def parent(self) -> np.ndarray:
        out, here = np.full(len(self.depth), -1, np.int64), np.arange(len(self.depth))
        for level in range(self.levels - 1):
            at = np.maximum.accumulate(np.where(self.depth == level, here, -1))
            below = self.depth == level + 1
            out[below] = at[below]
        return out

    @cached_property
    def last(self) -> np.ndarray:
        """The last node of each subtree."""
        n = len(self.depth)
        out, here = np.full(n, n - 1, np.int64), np.arange(n)
        for level in range(self.levels):
            stop = np.minimum.accumulate(np.where(self.depth <= level, here, n)[::-1])[::-1]
            own = np.flatnonzero(self.depth == level)
            out[own] = np.where(own + 1 < n, stop[np.minimum(own + 1, n - 1)], n) - 1
        return out

    def symbols(self, get, unknown: int = 0) -> np.ndarray:
        """A number for each node's label, by a look-up for each distinct label."""
        return np.array([get(x, unknown) for x in self.names] or [unknown], np.int64)[self.code]

    def sequences(self, sym: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Labelled sequences of all documents: symbols, and where each document's begin (and the end).

        In postorder a node gives itself if it is a leaf, then its parent; so its place is its number in postorder plus
        the leaves before it.
        """
        here = np.arange(len(sym))
        leaf = self.last == here
        post = self.last - self.depth  # documents follow each other in postorder, too
        by_post = np.empty(len(sym), np.int64)
        by_post[post] = here
        leaves = np.cumsum(leaf[by_post])
        root = self.depth == 0
        before = np.cumsum(root[by_post]) - root[by_post]  # roots give no parent
        at = post - before[post] + leaves[post]  # of the parent
        out = np.zeros(len(sym) - int(root.sum()) + int(leaf.sum()), np.int64)
        out[at[~root]] = sym[self.parent[~root]]
        out[at[leaf] - 1] = sym[leaf]
        lengths = np.bincount(self.doc, minlength=self.n) - np.bincount(self.doc[root], minlength=self.n) + np.bincount(self.doc[leaf], minlength=self.n)
        return out, np.concatenate([[0], np.cumsum(lengths)])

    @cached_property
    def paths(self) -> np.ndarray:
        """nodes x levels: the ancestors of each node by depth, itself last; -1 beyond."""
        out = np.full((len(self.depth), max(1, self.levels)), -1, np.int32)
        for level in range(self.levels):
            rows = np.flatnonzero(self.depth == level)
            if level:
                out[rows, :level] = out[self.parent[rows], :level]
            out[rows, level] = rows
        return out

    @cached_property
    def values(self) -> dict[str, tuple[np.ndarray, list[str]]]:
        """Attribute -> (number of each node's value, -1 if there is none; the values)."""
        if self._attrs is None:
            return {}
        maps = self._attrs.flatten()
        offsets = np.asarray(maps.offsets, np.int64)
        sizes = np.diff(offsets)
        if maps.null_count:
            sizes = np.where(maps.is_null().to_numpy(zero_copy_only=False), 0, sizes)
        owner = np.repeat(np.arange(len(maps)), sizes)
        keys, items = (x.slice(offsets[0], offsets[-1] - offsets[0]).dictionary_encode() for x in (maps.keys, maps.items))
        key, item = keys.indices.to_numpy(), items.indices.fill_null(-1).to_numpy()
        all_items, out = items.dictionary.to_pylist(), {}
        for i, name in enumerate(keys.dictionary.to_pylist()):
            at = np.flatnonzero((key == i) & (item >= 0))
            used, number = np.unique(item[at], return_inverse=True)
            of = np.full(len(maps), -1, np.int32)
            of[owner[at]] = number
            out[name] = of, [all_items[j] for j in used.tolist()]
        return out

    def bare_tree(self, i: int) -> tuple[list[str], list[int], None]:
        s = slice(int(self.starts[i]), int(self.starts[i] + self.sizes[i]))
        return [self.names[c] for c in self.code[s].tolist()], self.depth[s].tolist(), None

    def tree(self, i: int) -> tuple[list[str], list[int], list[dict]]:
        """Labels, depths and values of one document, for evaluation one at a time."""
        s = slice(int(self.starts[i]), int(self.starts[i] + self.sizes[i]))
        attrs = [dict(x) if x else {} for x in self._attrs[i].as_py() or []] if self._attrs is not None else [{}] * int(self.sizes[i])
        return [self.names[c] for c in self.code[s].tolist()], self.depth[s].tolist(), attrs
