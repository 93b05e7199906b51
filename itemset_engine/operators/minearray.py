"""The packed mine array: item-clustered (ditem, dpos, count) triples, and its column form.

``PackedArray`` holds variable-byte triples in one byte string with an item index; local positions
are byte offsets or ordinals inside a cluster. ``ColumnArray`` holds the same triples as narrow
integer columns, so that a whole cluster walks towards the root at once; mining uses it.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator

import numpy as np

from ..functions.codecs import unzigzag_int, varbyte_decode, varbyte_encode, zigzag_int
from .buildtree import TernaryTree


class PackedArray:
    """Static array of triples; ``position`` tells what local positions are: ``byte`` or ``ordinal``."""

    def __init__(self, items: list[int], starts: list[int], data: bytes | bytearray, position: str, offsets: dict[int, list[int]] | None = None):
        self.items, self.starts, self.data, self.position = items, starts, data, position
        self.at = dict(zip(items, starts))
        self.offsets = offsets  # ordinal positions need the byte place of each triple

    def item_at(self, byte: int) -> int:
        """Item of the triple at a global byte position: the one with the largest start not above it."""
        return self.items[bisect_right(self.starts, byte) - 1]

    def triple(self, item: int, pos: int) -> tuple[int, int, int]:
        k = self.at[item] + (pos if self.position == "byte" else self.offsets[item][pos])
        ditem, k = varbyte_decode(self.data, k)
        dpos, k = varbyte_decode(self.data, k)
        return ditem, unzigzag_int(dpos), varbyte_decode(self.data, k)[0]

    def step(self, item: int, pos: int) -> tuple[int, int]:
        """Item and position of the parent, (0, 0) at the root; the count is not decoded."""
        k = self.at[item] + (pos if self.position == "byte" else self.offsets[item][pos])
        ditem, k = varbyte_decode(self.data, k)
        if ditem == item:
            return 0, 0
        return item - ditem, pos - unzigzag_int(varbyte_decode(self.data, k)[0])

    def ancestors(self, item: int, pos: int) -> list[int]:
        """Ids on the way from the parent to the root."""
        out = []
        item, pos = self.step(item, pos)
        while item:
            out.append(item)
            item, pos = self.step(item, pos)
        return out

    def cluster(self, item: int) -> Iterator[tuple[int, int]]:
        """``(position, count)`` of all nodes of an item, side by side."""
        if item not in self.at:
            return
        k = self.items.index(item)
        start, end = self.starts[k], (self.starts[k + 1] if k + 1 < len(self.starts) else len(self.data))
        at, ordinal = start, 0
        while at < end:
            _, b = varbyte_decode(self.data, at)
            _, b = varbyte_decode(self.data, b)
            count, b = varbyte_decode(self.data, b)
            yield (at - start if self.position == "byte" else ordinal), count
            at, ordinal = b, ordinal + 1

    def rows(self) -> Iterator[tuple[int, int, int, int, int]]:
        """``(item, position, ditem, dpos, count)`` of every node."""
        for item in self.items:
            for pos, _ in self.cluster(item):
                yield (item, pos, *self.triple(item, pos))


def to_packed(tree: TernaryTree, position: str = "byte") -> PackedArray:
    """Convert a build tree in two depth-first passes.

    A node's position is fixed on entering it, its cumulative count is known on leaving it. As no node
    has a descendant of its own item, nodes of one item are left in the order they are entered, so
    sizes (first pass) and bytes (second) are both made on leaving.
    """
    if position not in ("byte", "ordinal"):
        raise ValueError(f"unknown position {position!r}")
    size: dict[int, int] = {}
    for item, raw in _leaving(tree, position):
        size[item] = size.get(item, 0) + len(raw)
    items = sorted(size)
    starts, total = [], 0
    for item in items:
        starts.append(total)
        total += size[item]
    data, fill, offsets = bytearray(total), dict(zip(items, starts)), {i: [] for i in items} if position == "ordinal" else None
    begin = dict(zip(items, starts))
    for item, raw in _leaving(tree, position):
        k = fill[item]
        if offsets is not None:
            offsets[item].append(k - begin[item])
        data[k : k + len(raw)] = raw
        fill[item] = k + len(raw)
    return PackedArray(items, starts, data, position, offsets)


def _leaving(tree: TernaryTree, position: str) -> Iterator[tuple[int, bytes]]:
    filled: dict[int, int] = {}
    stack: list[list[int]] = []
    for entering, item, pcount in tree.visit():
        if entering:
            stack.append([item, filled.get(item, 0), pcount])
            continue
        _, pos, count = stack.pop()
        parent, parent_pos = (stack[-1][0], stack[-1][1]) if stack else (0, pos)
        if stack:
            stack[-1][2] += count
        raw = varbyte_encode(item - parent) + varbyte_encode(zigzag_int(pos - parent_pos)) + varbyte_encode(count)
        filled[item] = pos + (len(raw) if position == "byte" else 1)
        yield item, raw


def narrow(x: np.ndarray) -> np.ndarray:
    """The smallest integer type that holds all values."""
    if not len(x):
        return x.astype(np.uint8)
    lo, hi = int(x.min()), int(x.max())
    for kind in (np.uint8, np.int8, np.uint16, np.int16, np.uint32, np.int32):
        if np.iinfo(kind).min <= lo and hi <= np.iinfo(kind).max:
            return x.astype(kind)
    return x.astype(np.int64)


class ColumnArray:
    """The triples as columns: ``start[item]`` bounds clusters; ditem, dpos and count are narrow integers."""

    def __init__(self, start: np.ndarray, ditem: np.ndarray, dpos: np.ndarray, count: np.ndarray):
        self.start, self.ditem, self.dpos, self.count = start, narrow(ditem), narrow(dpos), narrow(count)

    @property
    def nodes(self) -> int:
        return len(self.ditem)

    @property
    def nbytes(self) -> int:
        return self.ditem.nbytes + self.dpos.nbytes + self.count.nbytes + self.start.nbytes

    @classmethod
    def from_paths(cls, flat: np.ndarray, bounds: np.ndarray, weights: np.ndarray, top: int) -> "ColumnArray":
        """Bulk load of ascending id paths: the tree grows one level at a time for all paths together."""
        item, parent, count = trie_levels(flat, bounds, weights, top)
        order = preorder(item, parent)
        by = np.lexsort((order, item))
        place = np.empty(len(by), np.int64)
        place[by] = np.arange(len(by))
        start = np.searchsorted(item[by], np.arange(1, top + 2))
        start = np.concatenate([[0], start])  # start[i] .. start[i + 1] are the nodes of item i
        up = parent[by]
        own = item[by]
        above = np.where(up >= 0, item[up], 0)
        local = np.arange(len(by)) - start[own]
        parent_local = np.where(up >= 0, place[up] - start[above], local)
        return cls(start, own - above, local - parent_local, count[by])

    def parents(self, item: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Items and global places of the parents of nodes (item 0 for the root)."""
        above = item - self.ditem[at]
        place = self.start[above] + (at - self.start[item]) - self.dpos[at]
        return above, np.where(above > 0, place, 0)

    def base(self, item: int) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
        """All nodes of ``item`` walk to the root together: per step ``(columns, ids)``, and the counts."""
        at = np.arange(self.start[item], self.start[item + 1])
        count = self.count[at].astype(np.int64)
        who, own, steps = np.arange(len(at)), np.full(len(at), item, np.int64), []
        while len(at):
            own, at = self.parents(own, at)
            live = own > 0
            who, own, at = who[live], own[live], at[live]
            if len(at):
                steps.append((who, own))
        return steps, count


class ItemlessArray:
    """Variant without the item difference: the parent is named by its distance in the whole array.

    A node's item comes from a binary search of its place among the cluster starts, at every step.
    """

    def __init__(self, columns: ColumnArray):
        self.start = columns.start
        item = np.repeat(np.arange(len(columns.start) - 1), np.diff(columns.start))
        place = np.arange(columns.nodes)
        above, up = columns.parents(item, place)
        self.distance = np.where(above > 0, place - up, 0)
        self.count = columns.count.astype(np.int64)

    def item_at(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.start, place, side="right") - 1

    def ancestors(self, place: int) -> list[int]:
        out = []
        while self.distance[place]:
            place -= int(self.distance[place])
            out.append(int(self.item_at(np.array([place]))[0]))
        return out

    @property
    def nbytes(self) -> int:
        """Variable-byte size of distances and counts."""
        size = lambda v: int(sum((v >= 1 << 7 * k).sum() for k in range(1, 9))) + len(v)
        return size(self.distance) + size(self.count)


def trie_levels(flat: np.ndarray, bounds: np.ndarray, weights: np.ndarray, top: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(item, parent node or -1, count)`` of all tree nodes, level by level, siblings ascending."""
    flat = flat.astype(np.int64)
    at, end = bounds[:-1].astype(np.int64), bounds[1:].astype(np.int64)
    w = weights.astype(np.int64)
    node = np.full(len(at), -1, np.int64)
    items, parents, counts, made = [], [], [], 0
    while True:
        live = at < end
        at, end, w, node = at[live], end[live], w[live], node[live]
        if not len(at):
            break
        key = (node + 1) * (top + 1) + flat[at]
        uniq, inv = np.unique(key, return_inverse=True)
        items.append(uniq % (top + 1))
        parents.append(uniq // (top + 1) - 1)
        counts.append(_sums(inv, w, len(uniq)))
        node = inv + made
        made += len(uniq)
        at = at + 1
    cat = lambda x: np.concatenate(x) if x else np.zeros(0, np.int64)
    return cat(items), cat(parents), cat(counts)


def _sums(index: np.ndarray, w: np.ndarray, n: int) -> np.ndarray:
    """Exact integer sums by index."""
    if len(w) and int(w.max()) * len(w) < 1 << 52:
        return np.bincount(index, w, n).astype(np.int64)
    out = np.zeros(n, np.int64)
    np.add.at(out, index, w)
    return out


def preorder(item: np.ndarray, parent: np.ndarray) -> np.ndarray:
    """Depth-first number of each node of level-ordered columns, siblings ascending."""
    n = len(item)
    size = np.ones(n, np.int64)
    for k in _levels(parent)[::-1]:
        inner = k[parent[k] >= 0]
        np.add.at(size, parent[inner], size[inner])
    pre = np.zeros(n, np.int64)
    for k in _levels(parent):
        run = np.cumsum(size[k]) - size[k]
        first = np.concatenate([[True], parent[k][1:] != parent[k][:-1]])
        base = np.maximum.accumulate(np.where(first, run, 0))
        up = parent[k]
        pre[k] = np.where(up >= 0, pre[np.maximum(up, 0)] + 1, 0) + run - base
    return pre


def _levels(parent: np.ndarray) -> list[np.ndarray]:
    """Index runs of the levels: in level order, a level ends where the parent leaves the one before."""
    out, lo, n = [], 0, len(parent)
    low = -1
    while lo < n:
        hi = int(np.searchsorted(parent, lo, side="left")) if out else int(np.searchsorted(parent, 0, side="left"))
        hi = max(hi, lo + 1) if not out else hi
        out.append(np.arange(lo, hi))
        lo, low = hi, lo
    return out
