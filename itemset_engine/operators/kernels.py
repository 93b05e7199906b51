"""In-worker mining of one shard: every kernel maps weighted ascending id paths to frequent id sets.

A kernel is ``kernel(flat, bounds, weights, min_count, top, emit_from)``: it yields ``(ids
descending, support)`` of every frequent set whose largest id passes ``emit_from``, and fills
``stats`` with its node and byte counts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

from .buildtree import build
from .minearray import ColumnArray, PackedArray, to_packed, trie_levels

Found = Iterator[tuple[tuple[int, ...], int]]


class Stats(dict):
    """Counters of a kernel run: initial nodes and bytes, peak live bytes."""

    live = 0

    def hold(self, n: int) -> None:
        self.live += n
        self["peak_bytes"] = max(self.get("peak_bytes", 0), self.live)
        self["sum_bytes"] = self.get("sum_bytes", 0) + self.live
        self["samples"] = self.get("samples", 0) + 1

    def drop(self, n: int) -> None:
        self.live -= n

    def first(self, nodes: int, n_bytes: int) -> None:
        self.setdefault("nodes", nodes)
        self.setdefault("initial_bytes", n_bytes)


def _slices(flat: np.ndarray, bounds: np.ndarray) -> list[np.ndarray]:
    return [flat[a:b] for a, b in zip(bounds[:-1], bounds[1:])]


def _conditional(steps, count, item: int, min_count: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None:
    """Filtered base of ``item``: totals by id, and the flat paths, bounds and weights; None if nothing is frequent."""
    total = np.zeros(item, np.int64)
    for who, own in steps:
        total += np.bincount(own, count[who], item).astype(np.int64) if int(count.max()) * len(count) < 1 << 52 else _add(own, count[who], item)
    frequent = total >= min_count
    if not frequent.any():
        return None
    n = len(count)
    kept = [(who[frequent[own]], own[frequent[own]]) for who, own in steps]
    size = np.zeros(n, np.int64)
    for who, _ in kept:
        size[who] += 1
    bounds = np.concatenate([[0], np.cumsum(size)])
    flat = np.empty(int(bounds[-1]), np.int64)
    fill = bounds[1:].copy()
    for who, own in kept:  # steps lead upwards, so a path fills from its end
        fill[who] -= 1
        flat[fill[who]] = own
    some = size > 0
    return total, flat, np.concatenate([[0], np.cumsum(size[some])]), count[some]


def _add(own, w, n):
    out = np.zeros(n, np.int64)
    np.add.at(out, own, w)
    return out


def compact(flat, bounds, weights, min_count: int, top: int, emit_from: Callable[[int], bool], stats: Stats, max_size: int | None = None, single_path: bool = False, rerank: bool = False) -> Found:
    """Growth on column arrays: a cluster's nodes walk up together, twice, as the two passes over a database."""
    first = ColumnArray.from_paths(flat, bounds, weights, top)
    stats.first(first.nodes, first.nbytes)
    stats.hold(first.nbytes)
    stack = [(first, (), top, None)]
    while stack:
        array, suffix, item, names = stack.pop()
        while item and array.start[item] == array.start[item + 1]:
            item -= 1
        if not item:
            stats.drop(array.nbytes)
            continue
        stack.append((array, suffix, item - 1, names))
        real = int(names[item]) if names is not None else item
        if not suffix and not emit_from(real):
            continue
        support = int(array.count[array.start[item] : array.start[item + 1]].sum(dtype=np.int64))
        if support < min_count:
            continue
        found = (*suffix, real)
        yield found, support
        if max_size is not None and len(found) >= max_size:
            continue
        steps, count = array.base(item)
        if not steps:
            continue
        made = _conditional(steps, count, item, min_count)
        if made is None:
            continue
        total, flat_, bounds_, weights_ = made
        if single_path and len(bounds_) == 2:
            ids = [int(names[i]) if names is not None else int(i) for i in flat_]
            yield from _subsets(found, ids, int(weights_[0]), max_size)
            continue
        below = names
        high = item - 1
        if rerank:  # ids by conditional frequency; the largest id is then not the last mined
            live = np.flatnonzero(total >= min_count)
            order = live[np.lexsort((live, -total[live]))]
            rank = np.zeros(item, np.int64)
            rank[order] = np.arange(1, len(order) + 1)
            mapped = rank[flat_]
            path = np.repeat(np.arange(len(bounds_) - 1), np.diff(bounds_))
            flat_ = mapped[np.lexsort((mapped, path))]
            below = np.concatenate([[0], names[order] if names is not None else order])
            high = len(order)
        sub = ColumnArray.from_paths(flat_, bounds_, weights_, high)
        stats.hold(sub.nbytes)
        stack.append((sub, found, high, below))


def _subsets(found: tuple[int, ...], ids: list[int], support: int, max_size: int | None) -> Found:
    todo = [(found, len(ids))]
    while todo:
        base, k = todo.pop()
        if base != found:
            yield base, support
        if max_size is None or len(base) < max_size:
            todo += [((*base, ids[j]), j) for j in range(k)]


def compact_bytes(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, chain_max: int = 15, embed: bool = True, order: str = "lexicographic", position: str = "byte", max_size: int | None = None) -> Found:
    """Growth on the physical structures: every tree is a byte arena that is converted to a packed byte array."""

    def packed(paths, w) -> PackedArray:
        tree = build(paths, w, chain_max, embed, order)
        out = to_packed(tree, position)
        stats.first(tree.kinds()["nodes"], tree.arena.live)
        stats.hold(tree.arena.live + len(out.data))
        stats.drop(tree.arena.live)  # the tree goes before mining
        return out

    stack = [(packed(_slices(flat, bounds), weights), (), None)]
    while stack:
        array, suffix, todo = stack.pop()
        todo = list(array.items) if todo is None else todo
        if not todo:
            stats.drop(len(array.data))
            continue
        item = todo.pop()
        stack.append((array, suffix, todo))
        if not suffix and not emit_from(item):
            continue
        nodes = list(array.cluster(item))
        support = sum(c for _, c in nodes)
        if support < min_count:
            continue
        found = (*suffix, item)
        yield found, support
        if max_size is not None and len(found) >= max_size:
            continue
        total: dict[int, int] = {}
        for pos, c in nodes:
            for up in array.ancestors(item, pos):
                total[up] = total.get(up, 0) + c
        keep = {i for i, c in total.items() if c >= min_count}
        if not keep:
            continue
        base: dict[tuple[int, ...], int] = {}
        for pos, c in nodes:
            path = tuple(i for i in reversed(array.ancestors(item, pos)) if i in keep)
            if path:
                base[path] = base.get(path, 0) + c
        stack.append((packed(list(base), list(base.values())), found, None))


# --- the miners that compact growth is compared with -------------------------------------------------


def pointer_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, node_bytes: int = 40, max_size: int | None = None) -> Found:
    """Growth on linked tree nodes with parent links and node lists, 40 bytes a node by the usual layout."""

    def grow(paths: list, w: list) -> tuple[dict, int]:
        root: list = [0, 0, None, {}]
        lists: dict[int, list] = {}
        nodes = 0
        for path, c in zip(paths, w):
            at = root
            for i in path:
                nxt = at[3].get(i)
                if nxt is None:
                    nxt = at[3][i] = [i, 0, at, {}]
                    lists.setdefault(i, []).append(nxt)
                    nodes += 1
                nxt[1] += c
                at = nxt
        stats.hold(nodes * node_bytes)
        return lists, nodes

    lists, nodes = grow([p.tolist() for p in _slices(flat, bounds)], weights.tolist())
    stats.first(nodes, nodes * node_bytes)
    stack = [(lists, (), sorted(lists), nodes)]
    while stack:
        lists, suffix, todo, nodes = stack[-1]
        if not todo:
            stats.drop(nodes * node_bytes)
            stack.pop()
            continue
        item = todo.pop()
        if not suffix and not emit_from(item):
            continue
        support = sum(n[1] for n in lists[item])
        if support < min_count:
            continue
        found = (*suffix, item)
        yield found, support
        if max_size is not None and len(found) >= max_size:
            continue
        base, total = [], {}
        for n in lists[item]:
            path, up = [], n[2]
            while up[2] is not None:
                path.append(up[0])
                total[up[0]] = total.get(up[0], 0) + n[1]
                up = up[2]
            base.append((path[::-1], n[1]))
        keep = {i for i, c in total.items() if c >= min_count}
        if keep:
            sub, made = grow([[i for i in p if i in keep] for p, _ in base], [c for _, c in base])
            stack.append((sub, found, sorted(sub), made))


def tiny_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """One tree, no conditional ones: a set is a multiset of tree nodes, extended by walking up from them."""
    item, parent, count = trie_levels(flat, bounds, weights, top)
    stats.first(len(item), len(item) * 40)
    stats.hold(len(item) * 40)
    by = np.argsort(item, kind="stable")
    cut = np.searchsorted(item[by], np.arange(top + 2))
    stack = [((i,), by[cut[i] : cut[i + 1]], count[by[cut[i] : cut[i + 1]]]) for i in range(1, top + 1) if emit_from(i)]
    while stack:
        found, nodes, c = stack.pop()
        support = int(c.sum())
        if not len(nodes) or support < min_count:
            continue
        yield found, support
        if max_size is not None and len(found) >= max_size:
            continue
        ups, cs, at, w = [], [], parent[nodes], c
        while True:
            live = at >= 0
            at, w = at[live], w[live]
            if not len(at):
                break
            ups.append(at)
            cs.append(w)
            at = parent[at]
        if not ups:
            continue
        up, inv = np.unique(np.concatenate(ups), return_inverse=True)
        sums = _add(inv, np.concatenate(cs), len(up))
        owner = item[up]
        for i in np.unique(owner):
            mine = owner == i
            if int(sums[mine].sum()) >= min_count:
                stack.append(((*found, int(i)), up[mine], sums[mine]))


def ordered_nocond(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """One array tree in item order; each recursion fills a fresh counter of every node instead of a new tree."""
    item, parent, count = trie_levels(flat, bounds, weights, top)
    by = np.argsort(item, kind="stable")
    place = np.empty(len(by), np.int64)
    place[by] = np.arange(len(by))
    parent = np.where(parent[by] >= 0, place[np.maximum(parent[by], 0)], -1)
    count, own = count[by], item[by]
    cut = np.searchsorted(own, np.arange(top + 2))
    stats.first(len(own), len(own) * 16)
    stats.hold(len(own) * 24)
    stack = [((), count, top)]
    while stack:
        suffix, counter, i = stack.pop()
        if not i:
            if suffix:
                stats.drop(len(own) * 8)
            continue
        stack.append((suffix, counter, i - 1))
        if not suffix and not emit_from(i):
            continue
        nodes = np.arange(cut[i], cut[i + 1])
        nodes = nodes[counter[nodes] > 0]
        support = int(counter[nodes].sum())
        if support < min_count:
            continue
        found = (*suffix, i)
        yield found, support
        if max_size is not None and len(found) >= max_size:
            continue
        fresh, at, w = np.zeros(len(own), np.int64), parent[nodes], counter[nodes]
        while len(at):
            live = at >= 0
            at, w = at[live], w[live]
            np.add.at(fresh, at, w)
            at = parent[at]
        stats.hold(len(own) * 8)
        stack.append((found, fresh, i - 1))


def array_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """The data stay in memory as plain id arrays; each conditional database is a copied set of arrays."""
    stats.first(len(flat), flat.nbytes + bounds.nbytes + weights.nbytes)
    stats.hold(flat.nbytes + bounds.nbytes + weights.nbytes)
    stack = [((), flat.astype(np.int64), bounds.astype(np.int64), weights.astype(np.int64), top)]
    while stack:
        suffix, f, b, w, i = stack.pop()
        if not i or not len(f):
            stats.drop(f.nbytes + b.nbytes + w.nbytes)
            continue
        path = np.repeat(np.arange(len(b) - 1), np.diff(b))
        hit = np.flatnonzero(f == i)
        stack.append((suffix, f, b, w, i - 1))
        if not suffix and not emit_from(i):
            continue
        rows = path[hit]
        support = int(w[rows].sum())
        if support < min_count:
            continue
        found = (*suffix, i)
        yield found, support
        if max_size is not None and len(found) >= max_size:
            continue
        size = hit - b[rows]
        some = size > 0
        rows, size = rows[some], size[some]
        bounds_ = np.concatenate([[0], np.cumsum(size)])
        flat_ = f[np.repeat(b[rows] - bounds_[:-1], size) + np.arange(int(size.sum()))]
        stats.hold(flat_.nbytes + bounds_.nbytes + rows.nbytes)
        stack.append((found, flat_, bounds_, w[rows], i - 1))


def counttree_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """Partial counts of distinct paths; bottom-up, the last item's paths are projected, then handed on without it."""
    table: dict[tuple[int, ...], int] = {}
    for p, c in zip(_slices(flat, bounds), weights.tolist()):
        key = tuple(p.tolist())
        table[key] = table.get(key, 0) + c
    stats.first(len(table), sum(8 + 4 * len(p) for p in table))
    stack = [((), table)]
    stats.hold(sum(8 + 4 * len(p) for p in table))
    while stack:
        suffix, table = stack.pop()
        ends: dict[int, list[tuple[int, ...]]] = {}
        for p in table:
            if p:
                ends.setdefault(p[-1], []).append(p)
        while ends:
            i = max(ends)
            mine = ends.pop(i)
            local: dict[tuple[int, ...], int] = {}
            support = 0
            for p in mine:
                c = table.pop(p)
                support += c
                q = p[:-1]
                local[q] = local.get(q, 0) + c
            for q, c in local.items():
                if q:
                    if q not in table:
                        table[q] = 0
                        ends.setdefault(q[-1], []).append(q)
                    table[q] += c
            if support < min_count or (not suffix and not emit_from(i)):
                continue
            found = (*suffix, i)
            yield found, support
            if max_size is not None and len(found) >= max_size:
                continue
            total: dict[int, int] = {}
            for q, c in local.items():
                for x in q:
                    total[x] = total.get(x, 0) + c
            keep = {x for x, c in total.items() if c >= min_count}
            if keep:
                sub: dict[tuple[int, ...], int] = {}
                for q, c in local.items():
                    r = tuple(x for x in q if x in keep)
                    if r:
                        sub[r] = sub.get(r, 0) + c
                n = sum(8 + 4 * len(p) for p in sub)
                stats.hold(n)
                stats.drop(n)
                stack.append((found, sub))


def vertical_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """Occurrence lists of each item, intersected depth first; memory follows the number of paths."""
    path = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    by = np.lexsort((path, flat))
    f, p = flat[by], path[by]
    cut = np.searchsorted(f, np.arange(top + 2))
    lists = [p[cut[i] : cut[i + 1]] for i in range(top + 1)]
    w = weights.astype(np.int64)
    stats.first(len(flat), p.nbytes + w.nbytes)
    stats.hold(p.nbytes + w.nbytes)
    frequent = [i for i in range(1, top + 1) if int(w[lists[i]].sum()) >= min_count]
    stack = [((i,), lists[i], [j for j in frequent if j < i]) for i in frequent if emit_from(i)]
    while stack:
        found, rows, below = stack.pop()
        yield found, int(w[rows].sum())
        if max_size is not None and len(found) >= max_size:
            continue
        inside = np.zeros(len(w), bool)
        inside[rows] = True
        next_ = []
        for j in below:
            both = lists[j][inside[lists[j]]]
            if int(w[both].sum()) >= min_count:
                next_.append((j, both))
        for k, (j, both) in enumerate(next_):
            stack.append(((*found, j), both, [x for x, _ in next_[:k]]))


def ascending_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """Prefix tree with the rarest item first: a child of the root is that item's whole base, then its branches move up."""

    def insert(node: dict, path: list[int], c: int) -> int:
        made = 0
        for i in path:
            if i not in node:
                node[i] = [0, {}]
                made += 1
            node[i][0] += c
            node = node[i][1]
        return made

    root: dict = {}
    nodes = sum(insert(root, p[::-1].tolist(), c) for p, c in zip(_slices(flat, bounds), weights.tolist()))
    stats.first(nodes, nodes * 24)
    stats.hold(nodes * 24)

    def merge(into: dict, branch: dict) -> None:
        todo = [(into, branch)]
        while todo:
            a, b = todo.pop()
            for i, (c, kids) in b.items():
                if i in a:
                    a[i][0] += c
                    todo.append((a[i][1], kids))
                else:
                    a[i] = [c, _copy(kids)]

    stack = [((), root)]
    while stack:
        suffix, tree = stack[-1]
        if not tree:
            stack.pop()
            continue
        i = max(tree)
        support, kids = tree.pop(i)
        if support >= min_count and (suffix or emit_from(i)):
            found = (*suffix, i)
            yield found, support
            if max_size is None or len(found) < max_size:
                stack.append((found, _copy(kids)))
                merge(tree, kids)
                continue
        merge(tree, kids)


def _copy(tree: dict) -> dict:
    out: dict = {}
    todo = [(tree, out)]
    while todo:
        a, b = todo.pop()
        for i, (c, kids) in a.items():
            b[i] = [c, {}]
            todo.append((kids, b[i][1]))
    return out


def patricia_growth(flat, bounds, weights, min_count: int, top: int, emit_from, stats: Stats, max_size: int | None = None) -> Found:
    """Path-compressed trie: a node holds a run of ids with one count; bases are cut from its runs."""

    def insert(root: list, path: list[int], c: int) -> None:
        node, k = root, 0
        while k < len(path):
            kid = node[2].get(path[k])
            if kid is None:
                node[2][path[k]] = [path[k:], c, {}]
                return
            run, m = kid[0], 0
            while m < len(run) and k + m < len(path) and run[m] == path[k + m]:
                m += 1
            if m < len(run):
                kid[2] = {run[m]: [run[m:], kid[1], kid[2]]}
                kid[0] = run[:m]
            kid[1] += c
            node, k = kid, k + m

    def grow(paths, w) -> list:
        root: list = [[], 0, {}]
        for p, c in zip(paths, w):
            if p:
                insert(root, p, c)
        return root

    def size(root: list) -> tuple[int, int]:
        n = b = 0
        todo = list(root[2].values())
        while todo:
            run, _, kids = todo.pop()
            n, b = n + 1, b + 24 + 4 * len(run)
            todo += kids.values()
        return n, b

    root = grow([p.tolist() for p in _slices(flat, bounds)], weights.tolist())
    stats.first(*size(root))
    stack = [((), root)]
    while stack:
        suffix, root = stack.pop()
        stats.hold(n := size(root)[1])
        stats.drop(n)
        bases: dict[int, list[tuple[list[int], int]]] = {}
        todo: list[tuple[list[int], list]] = [([], k) for k in root[2].values()]
        while todo:
            above, (run, c, kids) = todo.pop()
            for k, i in enumerate(run):
                bases.setdefault(i, []).append((above + run[:k], c))
            todo += [(above + run, k) for k in kids.values()]
        for i, base in bases.items():
            support = sum(c for _, c in base)
            if support < min_count or (not suffix and not emit_from(i)):
                continue
            found = (*suffix, i)
            yield found, support
            if max_size is not None and len(found) >= max_size:
                continue
            total: dict[int, int] = {}
            for p, c in base:
                for x in p:
                    total[x] = total.get(x, 0) + c
            keep = {x for x, c in total.items() if c >= min_count}
            if keep:
                stack.append((found, grow([[x for x in p if x in keep] for p, _ in base], [c for _, c in base])))


KERNELS = {
    "compact": compact, "compact_bytes": compact_bytes, "pointer": pointer_growth, "tiny": tiny_growth, "ordered_nocond": ordered_nocond, "array": array_growth,
    "counttree": counttree_growth, "vertical": vertical_growth, "ascending": ascending_growth, "patricia": patricia_growth,
}
