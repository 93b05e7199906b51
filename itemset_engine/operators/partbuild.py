"""The build tree's byte arena and the packed byte array, made part by part of the sorted paths.

A part's arena holds the physical nodes that its paths add, with the bytes that lexicographic insertion leaves (``buildtree``). It
begins with a slot for each place where its nodes hang on nodes of earlier parts (one slot, the root's, in the first part); a
pointer to a node of a later part is 0. Conversion reads the arena's bytes level by level, for all nodes of a level at once.

In the packed array with byte positions a triple's size depends on its own place and its parent's, which depend on the sizes of all
triples before. Of the nodes of an item, the last one before a node is its ancestor, if it has one of that item, so a parent's place is that
of its item's last triple so far: two places an item are all that goes from part to part. One task walks through the parts
in their order with these, reading five bytes a node; then the parts write their triples side by side.
"""

from __future__ import annotations

import time
from collections import namedtuple
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import stored
from . import ordered
from .buildtree import EMBEDDED, LEFT, POINTER, RIGHT, SUFFIX
from .growth import flat_paths
from .minearray import ColumnArray, narrow
from .ordered import Part

#: Nodes that the walk holds as Python numbers at a time.
STEP = 100_000

Slot = namedtuple("Slot", "node depth")
Nodes = namedtuple("Nodes", "item above up count kinds")
SPANS = [f"{side}_{c}" for c in ("ditem", "dpos", "count") for side in ("lo", "hi")]
BUILT = f"tree int, part long, seconds double, item binary, above binary, count binary, fixed binary, metrics array<string>, amounts array<double>, n long, top long, array_without_item long, {', '.join(f'{c} long' for c in SPANS)}"
PACKED = "tree int, bytes long, seconds double"
PLACES = "tree int, part long, items array<int>, fill array<long>, place array<long>, seconds double"


def slots(p: Part, known: int) -> list[Slot]:
    """Nodes that hang on the first ``known`` nodes of the first path, those of earlier parts, depth first: ``(node, depth)``."""
    first = np.searchsorted(p.who[known:], p.end[:known])
    return [Slot(0, known + 1)] + [Slot(int(first[d - 1]), d) for d in range(known, 0, -1) if p.has_next[d - 1]]


def _put(data: np.ndarray, at: np.ndarray, value: np.ndarray, width: int) -> None:
    for k in range(width):
        data[at + (width - 1 - k)] = value >> 8 * k & 255


def arena(p: Part, known: int, extra: np.ndarray, more: np.ndarray, chain_max: int = 15, embed: bool = True) -> tuple[np.ndarray, list[int]]:
    """``(bytes, depths)`` of the nodes that a part adds: a slot for each of ``depths`` first, then the nodes depth first."""
    x, hang = ordered.physical(p, known, extra, more, chain_max, embed), slots(p, known)
    who, end, is_open = p.who[known:], p.end[known:], p.open[known:]
    n = len(who)
    chain = x.length > 1
    own = ~x.leaf & (~chain | (x.place == 0))
    if (x.pcount >= 1 << 48).any():
        raise ValueError("value too large for a node")
    b_ditem, b_pcount = np.maximum(1, ordered._bytes(x.ditem, 4)), ordered._bytes(x.pcount, 6)
    size = np.where(own, np.where(chain, 1 + x.length + POINTER, 1 + b_ditem + b_pcount + POINTER * (x.has_next.astype(np.int64) + x.has_child)), 0)
    at = POINTER * len(hang) + np.cumsum(size) - size
    data = np.zeros(POINTER * len(hang) + int(size.sum()), np.uint8)
    if len(data) >= EMBEDDED << 32:
        raise MemoryError("arena addresses are used up")
    field = np.append(np.where(x.leaf, EMBEDDED << 32 | x.ditem << 24 | x.pcount, at), 0)  # the last one leads to later parts
    # a node's first child follows it; its next sibling is the first node of the path that ends it
    child = np.where((p.depth[known:] < p.size[who]) | (~is_open & (end > who + 1)) | (is_open & (who < len(p.size) - 1)), np.arange(1, n + 1), n)
    beside = np.where(is_open, n, np.searchsorted(who, end))
    _put(data, POINTER * np.arange(len(hang)), field[[s.node for s in hang]], POINTER)

    single = np.flatnonzero(own & ~chain)
    to, d, c = at[single], b_ditem[single], b_pcount[single]
    suffix, right = x.has_child[single], x.has_next[single]
    data[to] = (4 - d) << 6 | np.where(c <= 4, 4 - c, c) << 3 | suffix.astype(np.int64) << 2 - SUFFIX | right.astype(np.int64) << 2 - RIGHT
    for width in range(1, 7):
        of = d == width
        _put(data, to[of] + 1, x.ditem[single[of]], width)
        of = c == width
        _put(data, to[of] + 1 + d[of], x.pcount[single[of]], width)
    to = to + 1 + d + c
    _put(data, to[suffix], field[child[single[suffix]]], POINTER)
    to = to + POINTER * suffix
    _put(data, to[right], field[beside[single[right]]], POINTER)

    head = np.flatnonzero(own & chain)
    m = x.length[head]
    data[at[head]] = m >> 3 << 6 | 7 << 3 | m & 7
    inside = np.flatnonzero(chain)
    data[np.repeat(at[head], m) + 1 + x.place[inside]] = x.ditem[inside]
    _put(data, at[head] + 1 + m, field[child[head + m - 1]], POINTER)
    return data, [s.depth for s in hang]


def decoded(data: np.ndarray, depths: list[int], spine: np.ndarray) -> Nodes:
    """Ids, parents' ids and places, and counts of an arena's nodes, depth first with siblings ascending, and its ``kinds`` as ``TernaryTree.kinds`` has them.

    ``spine`` has the ids of the nodes of earlier parts on which the first ``len(depths)`` fields hang, root first; a parent of that kind is
    given as -1 less its depth, so -1 is the root.
    """
    roots = len(depths)
    flat = np.concatenate([data, np.zeros(8, np.uint8)])
    word = np.lib.stride_tricks.as_strided(flat, (len(data), 8), (1, 1), writeable=False)
    read = lambda at: word[at].view(">u8")[:, 0].astype(np.uint64)
    before = np.concatenate([[0], np.cumsum(data, dtype=np.int64)])  # sums of the bytes before a place
    depth = np.array(depths, np.int64)
    above = np.concatenate([[0], spine]).astype(np.int64)[depth - 1]
    field, owner, way = (read(POINTER * np.arange(roots)) >> 24).astype(np.int64), np.full(roots, -1), np.full(roots, SUFFIX)
    got: dict[str, list[np.ndarray]] = {x: [] for x in ("at", "m", "above", "low", "pcount", "leaf", "chain", "links", "small")}
    children, rounds, made, pointers = [[], [], []], [], 0, 0
    while len(field):
        n = len(field)
        leaf = field >> 32 == EMBEDDED
        at = np.where(leaf, 0, field)
        mask = data[at].astype(np.int64)
        code = mask >> 3 & 7
        chain = ~leaf & (code == 7)
        single = ~leaf & ~chain
        m = np.where(chain, mask >> 6 << 3 | mask & 7, 1)
        d, c = 4 - (mask >> 6), np.where(code <= 4, 4 - code, code)
        ditem = (read(at + 1) >> (64 - 8 * d).astype(np.uint64)).astype(np.int64)
        pcount = np.where(single & (c > 0), (read(np.where(single, at + 1 + d, 0)) >> (64 - 8 * np.maximum(c, 1)).astype(np.uint64)).astype(np.int64), 0)
        pcount = np.where(leaf, field & 0xFFFFFF, pcount)
        ditem = np.where(leaf, field >> 24 & 255, np.where(chain, before[at + 1 + np.where(chain, m, 0)] - before[at + 1], ditem))
        low = above + ditem
        has = [single & (mask >> 2 - k & 1 > 0) for k in (LEFT, SUFFIX, RIGHT)]
        has[SUFFIX] |= chain
        place = at + 1 + np.where(chain, m, d + c)
        links = np.zeros(n, np.int64)
        nexts = []
        for k in (LEFT, SUFFIX, RIGHT):
            of = np.flatnonzero(has[k])
            to = (read(place[of]) >> 24).astype(np.int64)
            place = place + POINTER * has[k]
            links += has[k]
            here = to > 0
            nexts.append((of[here], to[here]))
        small = single & ~has[LEFT] & ~has[RIGHT] & has[SUFFIX] & (pcount == 0) & (ditem < 256)
        for x, v in (("at", at), ("m", m), ("above", above), ("low", low), ("pcount", pcount), ("leaf", leaf), ("chain", chain), ("links", links), ("small", small)):
            got[x].append(v)
        rounds.append((made, made + n))
        start, sizes = made + n, [len(of) for of, _ in nexts]
        for k, (of, _) in enumerate(nexts):
            link = np.full(n, -1)
            link[of] = start + np.arange(sizes[k])
            children[k].append(link)
            start += sizes[k]
        above = np.concatenate([above[nexts[LEFT][0]], low[nexts[SUFFIX][0]], above[nexts[RIGHT][0]]])
        field = np.concatenate([to for _, to in nexts])
        made += n
    at, m, above, low, pcount, leaf, chain, links, small = (np.concatenate(got[x]) for x in got)
    left, suffix, right = (np.concatenate(c) for c in children)
    # weights and numbers of nodes below, from the deepest round up; index -1 is none
    size, weight = np.zeros(made + 1, np.int64), np.zeros(made + 1, np.int64)
    for lo, hi in reversed(rounds):
        a, b, c = left[lo:hi], suffix[lo:hi], right[lo:hi]
        size[lo:hi] = m[lo:hi] + size[a] + size[b] + size[c]
        weight[lo:hi] = pcount[lo:hi] + weight[a] + weight[b] + weight[c]
    start, up, own = np.zeros(made + 1, np.int64), np.zeros(made + 1, np.int64), np.zeros(made, np.int64)
    start[:roots] = np.cumsum(size[:roots]) - size[:roots]
    up[:roots] = -depth
    for lo, hi in rounds:
        a, b, c = left[lo:hi], suffix[lo:hi], right[lo:hi]
        own[lo:hi] = start[lo:hi] + size[a]
        after = own[lo:hi] + m[lo:hi]
        start[a], start[b], start[c] = start[lo:hi], after, after + size[b]
        up[a], up[b], up[c] = up[lo:hi], after - 1, up[lo:hi]
    place = np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
    rep = np.repeat(np.arange(made), m)
    to = own[rep] + place
    item, parent, count = np.empty(len(to), np.int64), np.empty(len(to), np.int64), np.empty(len(to), np.int64)
    item[to] = np.where(chain[rep], above[rep] + before[at[rep] + 1 + np.where(chain[rep], place + 1, 0)] - before[at[rep] + 1], low[rep])
    parent[to] = np.where(place == 0, up[rep], to - 1)
    count[to] = (pcount + weight[suffix])[rep]
    lengths, many = np.unique(m[chain], return_counts=True)
    single = ~leaf & ~chain
    kinds = {"standard": int(single.sum()), "embedded": int(leaf.sum()), "chain": int(chain.sum()), "nodes": len(to), "pointers": int(links.sum()), "chainable": int(small.sum() + m[chain].sum()), "bytes": len(data) - POINTER * roots}
    ids = np.concatenate([[0], spine]).astype(np.int64)
    above = np.where(parent >= 0, item[np.maximum(parent, 0)], ids[np.where(parent >= 0, 0, -1 - parent)])
    return Nodes(item, above, parent, count, kinds | {f"chain_{k:02d}": v for k, v in zip(lengths.tolist(), many.tolist())})


def added(nodes: Nodes, size: int, extra: np.ndarray) -> Nodes:
    """``nodes`` with the weight that later parts add to those of the last path, which ends at the last node, ``size`` deep."""
    k, depth, count = len(nodes.item) - 1, size, nodes.count.copy()
    while k >= 0:
        count[k] += extra[depth - 1]
        k, depth = int(nodes.up[k]), depth - 1
    return nodes._replace(count=count)


def fixed_bytes(item: np.ndarray, above: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Bytes of each triple without the position difference."""
    return ordered._varbyte(item - above) + ordered._varbyte(count)


def walk(item: np.ndarray, above: np.ndarray, fixed: np.ndarray, fill: list[int], place: list[int], position: str) -> Iterator[list[int]]:
    """Differences to the parents' places of nodes depth first, ``STEP`` at a time; ``fill`` and ``place`` have, by item, the end of its cluster so far
    and its last triple's place, and move on."""
    ordinal = position == "ordinal"
    for lo in range(0, len(item), STEP):
        out = []
        put = out.append
        for i, up, size in zip(item[lo : lo + STEP].tolist(), above[lo : lo + STEP].tolist(), fixed[lo : lo + STEP].tolist()):
            at = fill[i]
            d = at - place[up] if up else 0
            put(d)
            place[i] = at
            if ordinal:
                fill[i] = at + 1
            elif -64 <= d < 64:
                fill[i] = at + size + 1
            elif -8192 <= d < 8192:
                fill[i] = at + size + 2
            elif -(1 << 20) <= d < 1 << 20:
                fill[i] = at + size + 3
            else:  # seven bits a byte of 2 d, or of -2 d - 1
                fill[i] = at + size + ((2 * d if d >= 0 else -2 * d - 1).bit_length() + 6) // 7
        yield out


def packed(item: np.ndarray, above: np.ndarray, count: np.ndarray, dpos: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The bytes of a part's triples item by item, the items, and how many bytes each has."""
    by = np.argsort(narrow(item), kind="stable")
    values = [(item - above)[by], np.where(dpos >= 0, 2 * dpos, -2 * dpos - 1)[by], count[by]]
    widths = [ordered._varbyte(v) for v in values]
    size = sum(widths)
    at = np.cumsum(size) - size
    data = np.empty(int(size.sum()), np.uint8)
    for value, width in zip(values, widths, strict=True):
        at = at + width
        for k in range(int(width.max(initial=0))):
            of = np.flatnonzero(width > k)
            data[at[of] - 1 - k] = value[of] >> 7 * k & 127 | (128 if k else 0)
    items, first = np.unique(item[by], return_index=True)
    return data, items, np.add.reduceat(size, first)


def piece(p: Part, known: int, extra: np.ndarray, triples: tuple[np.ndarray, ...]) -> ColumnArray:
    """The triples (ordinal places) that a part adds to the columns, side by side for each item."""
    count, ditem, dpos = triples[:3]
    item = p.item[known:]
    by = np.argsort(narrow(item), kind="stable")
    return ColumnArray(np.searchsorted(item[by], np.arange(int(item.max()) + 2)), ditem[by], dpos[by], count[by])


def _dump(v: np.ndarray) -> bytes:
    v = narrow(v)
    return v.dtype.str.encode() + v.tobytes()


def _load(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.dtype(raw[:3].decode()), offset=3).astype(np.int64)


def _table(row: dict, schema: pa.Schema) -> pa.Table:
    return pa.table({f.name: pa.array([row[f.name]], f.type) for f in schema}, schema)


_KINDS = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "binary": pa.binary(), "string": pa.string()}


def _schema(text: str) -> pa.Schema:
    kind = lambda t: pa.list_(_KINDS[t[6:-1]]) if t.startswith("array") else _KINDS[t]
    return pa.schema([(c, kind(t)) for c, t in (x.split() for x in text.split(", "))])


def built(paths: DataFrame, tree: int, chain_max: int, embed: bool, part_ids: int) -> DataFrame:
    """``BUILT`` of distinct ``paths``: each part's arena is built, converted to nodes and measured, and its columns are made."""
    rows, known = ordered.bordered(paths, part_ids)
    schema = _schema(BUILT)

    def run(key: tuple, table: pa.Table, about: pa.Table) -> pa.Table:
        one = {c: about.column(c)[0].as_py() for c in ("known", "extra", "more", "items", "before", "start")}
        old, extra, more = one["known"], np.array(one["extra"], np.int64), np.array(one["more"], bool)
        items, before, begin = (np.array(one[c], np.int64) for c in ("items", "before", "start"))
        flat, bounds, weights = flat_paths(table.take(np.argsort(table.column("at").to_numpy())))
        t0 = time.perf_counter()
        p = Part(flat, bounds, weights)
        t1 = time.perf_counter()
        data, depths = arena(p, old, extra, more, chain_max, embed)
        t2 = time.perf_counter()
        nodes = added(decoded(data, depths, flat[:old]), int(p.size[-1]), extra)
        fixed = fixed_bytes(nodes.item, nodes.above, nodes.count)
        t3 = time.perf_counter()
        triples = ordered._triples(p, old, extra, items, before, begin)
        columns = piece(p, old, extra, triples)
        bare = int((ordered._varbyte(triples[3]) + ordered._varbyte(triples[0])).sum())
        t4 = time.perf_counter()
        for a, b in zip(bounds[:-1], bounds[1:]):  # what reading the paths alone takes
            flat[a:b].tolist()
        t5 = time.perf_counter()
        amounts = {f"tree {k}": float(v) for k, v in nodes.kinds.items()}
        amounts |= {"tree build_seconds": t2 - t0, "columns build_seconds": t1 - t0 + t4 - t3, "paths scan_seconds": t5 - t4}
        spans = {f"{side}_{c}": int(pick(getattr(columns, c))) for c in ("ditem", "dpos", "count") for side, pick in (("lo", np.min), ("hi", np.max))}
        blobs = {"item": _dump(nodes.item), "above": _dump(nodes.above), "count": _dump(nodes.count), "fixed": _dump(fixed)}
        return _table(spans | blobs | {"tree": tree, "part": key[0].as_py(), "seconds": t3 - t2, "metrics": list(amounts), "amounts": list(amounts.values()), "n": len(nodes.item), "top": int(nodes.item.max()), "array_without_item": bare}, schema)

    return stored(rows.groupBy("part").cogroup(known.groupBy("part")).applyInArrow(run, BUILT), "built")


def _places(parts: DataFrame, trees: int, position: str) -> DataFrame:
    """``PLACES`` at which each part's triples begin, by item: a walk through each tree's parts in their order."""
    schema = _schema(PLACES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, fill, place = None, [], []
        for batch in batches:
            for k in range(batch.num_rows):
                row = {c: batch.column(c)[k] for c in ("tree", "part", "item", "above", "fixed")}
                t0 = time.perf_counter()
                if row["tree"].as_py() != tree:
                    tree, fill, place = row["tree"].as_py(), [], []
                item, above, fixed = (_load(row[c].as_py()) for c in ("item", "above", "fixed"))
                items = np.unique(np.concatenate([item, above]))
                more = [0] * (int(items[-1]) + 1 - len(fill))
                fill += more
                place += more
                out = {"tree": tree, "part": row["part"].as_py(), "items": items, "fill": [fill[i] for i in items.tolist()], "place": [place[i] for i in items.tolist()]}
                for _ in walk(item, above, fixed, fill, place, position):
                    pass
                yield from _table(out | {"seconds": time.perf_counter() - t0}, schema).to_batches()

    each = parts.select("tree", "part", "item", "above", "fixed").repartition(trees, "tree").sortWithinPartitions("tree", "part")
    return stored(each.mapInArrow(run, PLACES), "places")


def converted(parts: DataFrame, trees: int, position: str) -> DataFrame:
    """``(tree, bytes, seconds)``: the packed array's bytes, written part by part, and worker seconds of all steps of the conversion."""
    places = _places(parts, trees, position)
    schema = _schema(PACKED)

    def run(key: tuple, table: pa.Table, about: pa.Table) -> pa.Table:
        raw = {c: table.column(c)[0].as_py() for c in ("item", "above", "count", "fixed")}
        items, starts, last = (about.column(c)[0].as_py() for c in ("items", "fill", "place"))
        t0 = time.perf_counter()
        item, above, count, fixed = (_load(raw[c]) for c in ("item", "above", "count", "fixed"))
        fill, place = [0] * (items[-1] + 1), [0] * (items[-1] + 1)
        for i, a, b in zip(items, starts, last, strict=True):
            fill[i], place[i] = a, b
        dpos = np.concatenate([np.array(x, np.int64) for x in walk(item, above, fixed, fill, place, position)])
        data, _, _ = packed(item, above, count, dpos)
        return _table({"tree": key[0].as_py(), "bytes": len(data), "seconds": time.perf_counter() - t0}, schema)

    blobs = parts.select("tree", "part", "item", "above", "count", "fixed")
    written = stored(blobs.groupBy("tree", "part").cogroup(places.groupBy("tree", "part")).applyInArrow(run, PACKED), "packed")
    rest = parts.select("tree", "seconds").unionByName(places.select("tree", "seconds"))
    return written.unionByName(rest.select("tree", F.lit(0).cast("long").alias("bytes"), "seconds"))


def measured(each: list[DataFrame], chain_max: int = 15, embed: bool = True, position: str = "byte", part_ids: int | None = None) -> tuple[DataFrame, DataFrame]:
    """``(parts, packed)`` of several trees of distinct paths: ``BUILT``, and ``(tree, bytes, seconds)`` of converting them.

    Trees are built one after the other, so that the files of one sort can go before the next; their parts are converted together.
    """
    if position not in ("byte", "ordinal"):
        raise ValueError(f"unknown position {position!r}")
    parts = reduce(DataFrame.unionByName, [built(p, k, chain_max, embed, part_ids or ordered.PART_IDS) for k, p in enumerate(each)])
    return parts, converted(parts, len(each), position)
