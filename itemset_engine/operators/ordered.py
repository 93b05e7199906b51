"""Sizes of the prefix tree's layouts from the sorted paths, part by part, without a row a node.

In sorted order a path adds the nodes below what it shares with the path before it, and a node ends where a path shares less than
its depth. So each part of the order tells its nodes from its own paths, from what it shares with the part before, and from how
far its last path's nodes reach into the parts after. Ids ascend along a path, so of the nodes of one item before a node in
depth-first order the last one is its ancestor, if it has one of that item: ranks among the nodes of an item give parents' places.
"""

from __future__ import annotations

from collections import namedtuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..session import stored
from .buildtree import FlatPaths, insertion_order
from .growth import flat_paths
from .minearray import ColumnArray

#: Ids of a part, about: what one worker holds at a time.
PART_IDS = 1 << 19
#: Parts are bounded by the first ids of paths, so that the bounds' sample stays small on the driver.
LEAD_IDS = 64
#: How a node of a part's first path ends: not inside the part, before a path without a sibling of it, before a sibling.
OPEN, LAST, SIBLING = 0, 1, 2

BORDER = "part long, first array<int>, last array<int>, run array<long>, ends array<int>, items array<int>, counts array<long>"
SIZES = "kind string, length int, n long, p long, b long, plain long, array long, array_without_item long, top long, lo_ditem long, hi_ditem long, lo_dpos long, hi_dpos long, lo_count long, hi_count long"


def in_order(paths: DataFrame, part_ids: int) -> DataFrame:
    """``(path, weight, at, part)``: paths sorted over parts of about ``part_ids`` ids; ``at`` ascends with the path."""
    rows = paths.where(F.size("path") > 0).select("path", "weight")
    total = rows.agg(F.sum(F.size("path").cast("long")).alias("n")).first().n or 0
    rows = rows.repartitionByRange(max(1, -(-total // part_ids)), F.slice("path", 1, LEAD_IDS)).sortWithinPartitions("path")
    rows = stored(rows.withColumn("at", F.monotonically_increasing_id()), "ordered")
    return rows.withColumn("part", F.shiftright("at", 33))


def shared(flat: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """How many ids each path shares with the path before it; 0 for the first."""
    size = np.diff(bounds)
    most = np.minimum(size[1:], size[:-1])
    out = np.zeros(len(size), np.int64)
    if len(most):
        first = np.cumsum(most) - most
        step = np.arange(int(most.sum())) - np.repeat(first, most)
        same = flat[np.repeat(bounds[1:-1], most) + step] == flat[np.repeat(bounds[:-2], most) + step]
        out[1:] = np.minimum.reduceat(np.where(same, np.repeat(most, most), step), first)
    return out


def _depths(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``(k, depth)`` for each depth from ``low[k] + 1`` to ``high[k]``."""
    n = high - low
    return np.repeat(np.arange(len(n)), n), np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n - low, n) + 1


Border = namedtuple("Border", "part first last run ends")


class Part:
    """The nodes of a part in depth-first order: ``who`` is the path that adds a node, ``end`` the first path without it.

    The first path's nodes all count as added; those that the part before has come first and are the caller's to leave out.
    """

    def __init__(self, flat: np.ndarray, bounds: np.ndarray, weights: np.ndarray):
        self.flat, self.bounds, self.weights = flat, bounds, weights
        self.size = np.diff(self.bounds)
        low = shared(self.flat, self.bounds)
        self.who, self.depth = _depths(low, self.size)
        ends, depth = _depths(np.append(low[1:], 0), self.size)
        # at one depth nodes follow each other, so the k-th that begins is the k-th that ends
        short = np.uint16 if int(self.size.max()) < 1 << 16 else np.int64
        self.end = np.empty(len(self.who), np.int64)
        self.end[np.argsort(self.depth.astype(short), kind="stable")] = ends[np.argsort(depth.astype(short), kind="stable")] + 1
        self.open = self.end == len(self.size)
        self.has_next = ~self.open & (np.append(low, 0)[self.end] == self.depth - 1)
        total = np.concatenate([[0], np.cumsum(self.weights)])
        self.count = total[self.end] - total[self.who]
        self.item = self.flat[self.bounds[self.who] + self.depth - 1]
        self.above = np.where(self.depth > 1, self.flat[self.bounds[self.who] + np.maximum(self.depth, 2) - 2], 0)


def table_part(table: pa.Table) -> Part:
    return Part(*flat_paths(table.take(np.argsort(table.column("at").to_numpy()))))


def border(key: tuple, table: pa.Table) -> pa.Table:
    """What other parts need to know of one: its first and last path, how far the first one's nodes reach, and its nodes by item."""
    row = (key[0].as_py(), *_border(table_part(table)))
    kinds = (pa.int64(), *(pa.list_(t) for t in (pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int64())))
    names = ("part", "first", "last", "run", "ends", "items", "counts")
    return pa.table({c: pa.array([x], t) for c, x, t in zip(names, row, kinds, strict=True)})


def _border(p: Part) -> tuple:
    n = int(p.size[0])
    items, counts = np.unique(p.item, return_counts=True)
    ends = np.where(p.open[:n], OPEN, np.where(p.has_next[:n], SIBLING, LAST))
    return p.flat[:n], p.flat[p.bounds[-2] :], p.count[:n], ends, items, counts


def joined(borders: list) -> list[tuple[int, int, list[int], list[bool]]]:
    """``(part, known, extra, more)`` of each part: ids its first path shares with the part before, and, by depth of its last path,
    the weight that later parts add to the node and whether they hold a larger sibling."""
    borders = sorted(borders, key=lambda b: b.part)
    out, after, extra, more = [], None, np.zeros(0, np.int64), np.zeros(0, bool)
    for k in range(len(borders) - 1, -1, -1):
        b = borders[k]
        own, beside = np.zeros(len(b.last), np.int64), np.zeros(len(b.last), bool)
        if after is not None:
            c = common(b.last, after.first)
            ends, on = np.array(after.ends[:c], np.int64), np.zeros(c, bool)
            own[:c] = after.run[:c]
            on[: min(c, len(extra))] = True
            on &= ends == OPEN  # those reach the end of that part, so its last path has them
            own[:c][on] += extra[:c][on[: len(extra)]]
            beside[:c] = ends == SIBLING
            beside[:c][on] = more[:c][on[: len(more)]]
            beside[c : c + 1] = True
        known = common(borders[k - 1].last, b.first) if k else 0
        out.append((b.part, known, own.tolist(), beside.tolist()))
        after, extra, more = b, own, beside
    return out


def common(a: list[int], b: list[int]) -> int:
    n = min(len(a), len(b))
    differ = np.flatnonzero(np.array(a[:n]) != np.array(b[:n]))
    return int(differ[0]) if len(differ) else n


def _varbyte(v: np.ndarray) -> np.ndarray:
    return 1 + sum((v >= 1 << 7 * k).astype(np.int64) for k in range(1, 9))


def _bytes(v: np.ndarray, width: int) -> np.ndarray:
    return sum((v >= 1 << 8 * k).astype(np.int64) for k in range(width))


def _runs(*marks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place in its run of each row, and the run's length; a run ends where one of ``marks`` changes."""
    n = len(marks[0])
    cut = np.ones(n, bool)
    cut[1:] = np.logical_or.reduce([m[1:] != m[:-1] for m in marks])
    start = np.flatnonzero(cut)
    length = np.diff(np.append(start, n))
    return np.arange(n) - np.repeat(start, length), np.repeat(length, length)


def _triples(p: Part, known: int, extra: np.ndarray, items: np.ndarray, before: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, ...]:
    """``(count, ditem, dpos, distance, local)`` of the nodes that a part adds, ``local`` being their places among the nodes of their items."""
    who, depth, item, above = (x[known:] for x in (p.who, p.depth, p.item, p.above))
    is_open = p.open[known:]
    count = p.count[known:] + np.where(is_open, extra[np.where(is_open, depth - 1, 0)], 0)
    n = len(item)
    at = np.arange(n)
    by = np.argsort(item, kind="stable")
    rank = np.empty(n, np.int64)
    rank[by] = _runs(item[by])[0]
    base = np.searchsorted(items, item)
    local = before[base] + rank
    parent = np.concatenate([[0], local[:-1]])
    head = np.ones(n, bool)
    head[1:] = who[1:] != who[:-1]
    far = np.flatnonzero(head & (above > 0))  # the parent is an earlier path's node, the last of its item so far
    key = item[by] * n + at[by]
    earlier = np.searchsorted(key, above[far] * n + far) - np.searchsorted(key, above[far] * n)
    parent[far] = before[np.searchsorted(items, above[far])] + earlier - 1
    root = above == 0
    dpos = np.where(root, 0, local - parent)
    distance = np.where(root, 0, start[base] + local - start[np.searchsorted(items, np.where(root, item, above))] - parent)
    return count, item - above, dpos, distance, local


def columns(flat: np.ndarray, bounds: np.ndarray, weights: np.ndarray, part_ids: int = PART_IDS) -> tuple[ColumnArray, int]:
    """The column form of the array of distinct or repeated paths, filled part by part, and the bytes of the variant without items.

    Beside the columns a worker holds what a part of about ``part_ids`` ids needs, not several numbers a node of the whole tree.
    """
    paths = FlatPaths(flat, bounds)
    order = np.array(insertion_order(paths, weights, "lexicographic"), np.int64)
    size = np.diff(bounds)[order]
    order = order[size > 0]
    done = np.cumsum(size[size > 0])
    top, cuts = int(flat.max()), np.flatnonzero(np.diff(done // part_ids)) + 1
    runs = np.split(order, cuts)

    def part(run: np.ndarray) -> Part:
        own = np.concatenate([flat[bounds[k] : bounds[k + 1]] for k in run]).astype(np.int64)
        return Part(own, np.concatenate([[0], np.cumsum(bounds[run + 1] - bounds[run])]), weights[run])

    borders, held = [], np.zeros((len(runs), top + 1), np.int64)
    for k, run in enumerate(runs):
        first, last, reach, ends, items, counts = _border(part(run))
        borders.append(Border(k, first, last, reach, ends))
        held[k, items] = counts
    links = joined(borders)
    for k, known, _, _ in links:
        held[k, borders[k].first[:known]] -= 1
    total = held.sum(0)
    start = np.concatenate([[0], np.cumsum(total)])
    n, kind = int(start[-1]), np.int32 if int(weights.sum()) < 1 << 31 else np.int64
    ditem, dpos, count, bare = np.empty(n, np.int32), np.empty(n, np.int32 if n < 1 << 31 else np.int64), np.empty(n, kind), 0
    before, items = np.zeros(top + 1, np.int64), np.arange(top + 1)
    for k, known, extra, _ in sorted(links, key=lambda x: x[0]):
        p = part(runs[k])
        if known == len(p.who):  # repeated paths alone
            continue
        c, d, x, distance, local = _triples(p, known, np.array(extra, np.int64), items, before, start[:-1])
        place = start[p.item[known:]] + local
        ditem[place], dpos[place], count[place] = d, x, c
        bare += int((_varbyte(distance) + _varbyte(c)).sum())
        before += held[k]
    return ColumnArray(start, ditem, dpos, count), bare


Physical = namedtuple("Physical", "ditem pcount has_next has_child leaf length place")


def physical(p: Part, known: int, extra: np.ndarray, more: np.ndarray, chain_max: int, embed: bool) -> Physical:
    """How lexicographic insertion leaves the nodes that a part adds: embedded leaves, runs of ``length`` nodes in a chain (1 or 0: none), a node's
    ``place`` in its run."""
    who, depth, end = (x[known:] for x in (p.who, p.depth, p.end))
    is_open, final, ditem = p.open[known:], p.size[who], p.item[known:] - p.above[known:]
    reach = np.where(is_open, depth - 1, 0)  # an open node is one of the last path's
    has_next = np.where(is_open, more[reach], p.has_next[known:])
    has_child = (depth < final) | (end > who + 1) | is_open & (extra[reach] > 0)
    pcount = np.where(depth == final, p.weights[who], 0)
    small = (ditem < 256) & (depth < final) & (chain_max > 1)
    group = _runs(who, small)[0] // max(1, chain_max)
    plain = small & ~has_next
    place, length = _runs(who, small, group, plain)
    leaf = ~has_child & ~has_next & (ditem < 256) & (pcount < 1 << 24) & embed
    return Physical(ditem, pcount, has_next, has_child, leaf, np.where(plain, length, 0), place)


def part_sizes(table: pa.Table, known: int, extra: np.ndarray, more: np.ndarray, items: np.ndarray, before: np.ndarray, start: np.ndarray, chain_max: int, embed: bool) -> list[dict]:
    """Rows of ``SIZES`` of the nodes that a part adds; ``before`` and ``start`` go by ``items``: an item's nodes in the parts before, and its place."""
    p = table_part(table)
    item = p.item[known:]
    if not len(item):
        return []
    count, ditem, dpos, distance, _ = _triples(p, known, extra, items, before, start)
    n = len(item)
    b_count = _varbyte(count)
    array = int((_varbyte(ditem) + _varbyte(np.where(dpos >= 0, 2 * dpos, -2 * dpos - 1)) + b_count).sum())
    spans = {f"{side}_{c}": int(pick(v)) for c, v in (("ditem", ditem), ("dpos", dpos), ("count", count)) for side, pick in (("lo", np.min), ("hi", np.max))}
    out = [{"kind": "arrays", "n": n, "array": array, "array_without_item": int((_varbyte(distance) + b_count).sum()), "top": int(item.max()), **spans}]

    # physical nodes of the build tree
    x = physical(p, known, extra, more, chain_max, embed)
    pointers = x.has_next.astype(np.int64) + x.has_child
    size = 1 + np.maximum(1, _bytes(ditem, 4)) + _bytes(x.pcount, 6) + 5 * pointers
    chainable = ~x.has_next & x.has_child & (x.pcount == 0) & (ditem < 256)
    code = np.where(x.leaf, -1, np.where(x.length > 1, x.length, 0))
    for c in np.unique(code).tolist():
        of = code == c
        out.append({"kind": "embedded" if c < 0 else "chain" if c else "standard", "length": max(0, c), "n": int(of.sum()), "p": int(pointers[of].sum()), "b": int(size[of].sum()), "plain": int(chainable[of].sum())})
    return out


def bordered(paths: DataFrame, part_ids: int = PART_IDS) -> tuple[DataFrame, DataFrame]:
    """Sorted ``rows`` of distinct ``paths``, and what each part has to know of the others: ``(part, known, extra, more, items, before, start)``."""
    rows = in_order(paths, part_ids)
    spark = rows.sparkSession
    borders = stored(rows.groupBy("part").applyInArrow(border, BORDER), "borders")
    links = spark.createDataFrame(joined(borders.select("part", "first", "last", "run", "ends").collect()), "part long, known int, extra array<long>, more array<boolean>")
    nodes = borders.join(links.select("part", "known"), "part").select("part", F.slice("first", F.lit(1), F.col("known")).alias("old"), F.explode(F.arrays_zip("items", "counts")).alias("x"))
    nodes = nodes.select("part", "x.items", (F.col("x.counts") - F.array_contains("old", F.col("x.items")).cast("int")).alias("n"))
    nodes = stored(nodes.withColumn("before", F.sum("n").over(Window.partitionBy("items").orderBy("part")) - F.col("n")), "nodes-by-item")
    starts = nodes.groupBy("items").agg(F.sum("n").alias("n")).select("items", (F.sum("n").over(Window.orderBy("items")) - F.col("n")).alias("start"))
    places = nodes.join(starts, "items").groupBy("part").agg(F.sort_array(F.collect_list(F.struct("items", "before", "start"))).alias("x")).select("part", "x.items", "x.before", "x.start")
    return rows, stored(links.join(places, "part"), "part-borders")


def partial_sizes(paths: DataFrame, chain_max: int = 15, embed: bool = True, part_ids: int = PART_IDS) -> DataFrame:
    """``SIZES`` of distinct ``paths``: rows of each part, to be summed by kind and length.

    Paths are sorted once over parts; a first pass tells of each part's borders and its nodes by item, a second one measures. The
    driver sees two paths a part.
    """
    rows, known = bordered(paths, part_ids)
    schema = pa.schema([(c, pa.string() if t == "string" else pa.int32() if t == "int" else pa.int64()) for c, t in (x.split() for x in SIZES.split(", "))])

    def measure(table: pa.Table, about: pa.Table) -> pa.Table:
        one = {c: about.column(c)[0].as_py() for c in ("known", "extra", "more", "items", "before", "start")}
        kinds = {"extra": np.int64, "more": bool, "items": np.int64, "before": np.int64, "start": np.int64}
        return pa.Table.from_pylist(part_sizes(table, one["known"], *(np.array(one[c], t) for c, t in kinds.items()), chain_max, embed), schema)

    return stored(rows.groupBy("part").cogroup(known.groupBy("part")).applyInArrow(measure, SIZES), "sizes")
