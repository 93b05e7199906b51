"""N-gram Jaccard join by T-occurrence search (DivideSkip), distributed.

Two documents link when their shingle sets have Jaccard similarity of at least ``percent`` / 100. A
set of n shingles must share T = ceil(percent (n + m) / (100 + percent)) of them with a set of m.
DivideSkip merges a document's short inverted lists and only probes its long ones. Here:

* *Which lists are long* is known from occurrence counts in hash buckets, gathered from all documents
  into a table whose size is bounded (it orders the lists, so collisions cost work, never a link).
* *Short lists* are built by one shuffle on the shingle: each set sends its rarest shingles, as many
  as must contain one common shingle of any linked pair. Merging a list yields the pairs whose
  positions still allow T common shingles.
* *Candidates* meet their whole sets and go through ``DivideSkip``: short lists are merged by a heap
  that skips entries which can't reach T, long ones are probed by binary search.

Equal sets are searched once. A list of more than ``wide`` sets is not paired out at first: its
members are linked along the list, and only pairs that are still in different components afterwards
are verified, so large groups of near copies cost in proportion to their size and no component is torn.
Counting the links of each set needs more: in components that such a list touches, all pairs of sets
of similar size are compared, block by block (``link_counts``).
"""

from __future__ import annotations

import heapq
import zlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .common import slices, stored
from .components import connected_components
from .textkernel import U, set_key, shingle_sets

#: Entries of a slice of the bucket counts.
PART = 1 << 16
#: Log steps per doubling of a count, in the one-byte form of the table.
STEPS = 8


def need(n, m, percent: int):
    """Common shingles that sets of n and m need."""
    return -(-percent * (n + m) // (100 + percent))


class DivideSkip:
    """Sets that hold at least T of a query's elements, found through an inverted index of ``sets``."""

    def __init__(self, sets: list[np.ndarray]):
        self.sizes = [len(s) for s in sets]
        flat = np.concatenate([np.asarray(s, U) for s in sets]) if sets else np.zeros(0, U)
        owner = np.repeat(np.arange(len(sets)), self.sizes)
        order = np.lexsort((owner, flat))
        flat, owner = flat[order], owner[order]
        cut = np.flatnonzero(np.concatenate([[True], flat[1:] != flat[:-1]])) if len(flat) else np.zeros(0, np.int64)
        self.keys, self.begin = flat[cut], np.append(cut, len(flat))
        self.owner = owner

    def lists(self, query: np.ndarray) -> list[list[int]]:
        if not len(self.keys):
            return []
        at = np.minimum(np.searchsorted(self.keys, query), len(self.keys) - 1)
        at = at[self.keys[at] == query]
        return [self.owner[a:b].tolist() for a, b in zip(self.begin[at], self.begin[at + 1], strict=True)]

    def search(self, query: np.ndarray, least: int) -> dict[int, int]:
        """``{set: common elements}`` of all sets that have ``least`` (1 or more) elements of ``query``."""
        lists = sorted(self.lists(query), key=len)
        if len(lists) < least:
            return {}
        longest = len(lists[-1])
        n_long = min(least - 1, int(least / (0.01 * np.log2(max(longest, 2)) + 1)), len(lists))
        short, long = lists[: len(lists) - n_long], lists[len(lists) - n_long :]
        found = {}
        for entry, count in self._merge(short, least - n_long).items():
            left = len(long)
            for one in long:
                if count + left < least:
                    break
                left -= 1
                k = bisect_left(one, entry)
                count += k < len(one) and one[k] == entry
            if count >= least:
                found[entry] = count
        return found

    @staticmethod
    def _merge(lists: list[list[int]], least: int) -> dict[int, int]:
        """Entries in at least ``least`` lists: the heap jumps over those that too few lists can hold."""
        heap = [(one[0], i, 0) for i, one in enumerate(lists) if one]
        heapq.heapify(heap)
        found = {}
        while len(heap) >= least:
            top = heap[0][0]
            taken = []
            while heap and heap[0][0] == top:
                taken.append(heapq.heappop(heap))
            if len(taken) >= least:
                found[top] = len(taken)
                to = top + 1
            else:
                while heap and len(taken) < least - 1:
                    taken.append(heapq.heappop(heap))
                if not heap:
                    break
                to = max(heap[0][0], top + 1) if len(taken) >= least - 1 else top + 1
            for _, i, k in taken:
                k = bisect_left(lists[i], to, k)
                if k < len(lists[i]):
                    heapq.heappush(heap, (lists[i][k], i, k))
        return found


def document_sets(docs: DataFrame, width: int) -> DataFrame:
    """``(doc_id, n, key, sketch)`` of every row: size, key (0 if empty) and bit map of its shingle set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            sets = shingle_sets(data, offs, width)
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([set_key(s) for s in sets], pa.int64()), pa.array([sketch(s) for s in sets], pa.binary())], ["doc_id", "n", "key", "sketch"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n long, key long, sketch binary")


def sketch(s: np.ndarray) -> bytes:
    """Bit map of a set, with at least 4 bits for each element; maps of two sizes can be folded onto each other."""
    bits = max(4096, 1 << (4 * len(s) - 1).bit_length()) if len(s) else 8
    on = np.zeros(bits, bool)
    on[(s & U(bits - 1)).astype(np.int64)] = True
    return np.packbits(on).tobytes()


def most_common(n: int, a: bytes, m: int, b: bytes) -> int:
    """Upper bound of the elements that two sets share: each bit set in one map alone proves one apart."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    if len(x) > len(y):
        x = np.bitwise_or.reduce(x.reshape(-1, len(y)), 0)
    elif len(y) > len(x):
        y = np.bitwise_or.reduce(y.reshape(-1, len(x)), 0)
    both = int(np.bitwise_count(x & y).sum())
    return min(n - int(np.bitwise_count(x).sum()) + both, m - int(np.bitwise_count(y).sum()) + both)

def bucket_table(docs: DataFrame, width: int, buckets: int) -> np.ndarray:
    """One byte for each hash bucket: the logarithm of its shingle occurrences in all documents."""
    shift = U(64 - (buckets.bit_length() - 1))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(buckets, np.uint16)
        for _, data, offs in slices(batches, "text"):
            sets = shingle_sets(data, offs, width)
            at = np.concatenate(sets) if sets else np.zeros(0, U)
            if len(at):
                k, c = np.unique((at >> shift).astype(np.int64), return_counts=True)
                total[k] = np.minimum(total[k] + c, 65535)  # a task's share of a longer list counts as this
        if total.any():
            parts = total.reshape(-1, min(PART, buckets))
            yield pa.RecordBatch.from_arrays([pa.array(range(len(parts)), pa.int64()), pa.array([zlib.compress(p.tobytes(), 1) for p in parts], pa.binary())], ["part", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for k, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                one = np.frombuffer(zlib.decompress(blob), np.uint16).astype(np.int64)
                sums[k] = sums[k] + one if k in sums else one
        for k, v in sums.items():
            log = np.minimum(np.round(np.log2(v + 1) * STEPS), 255).astype(np.uint8)
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int64()), pa.array([log.tobytes()], pa.binary()), pa.array([int(v.sum())], pa.int64())], ["part", "log", "total"])

    parts = docs.select("text").mapInArrow(count, "part long, counts binary")
    rows = parts.repartition("part").mapInArrow(add, "part long, log binary, total long").collect()
    out = np.zeros(buckets, np.uint8)
    size = min(PART, buckets)
    for r in rows:
        out[r.part * size : (r.part + 1) * size] = np.frombuffer(r.log, np.uint8)
    mean = sum(r.total for r in rows) / buckets
    # what chance alone puts into a bucket says nothing about its shingles
    floor = np.log2(mean + 4 * np.sqrt(mean) + 4) * STEPS
    return np.where(out > floor, out, 0).astype(np.uint8)


def short_lists(docs: DataFrame, width: int, percent: int, order: np.ndarray) -> DataFrame:
    """``(token, key, n, pos)``: the rarest shingles of each set, one of which any linked pair shares."""
    shift = U(64 - (len(order).bit_length() - 1))
    shared = docs.sparkSession.sparkContext.broadcast(order)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, seen = shared.value, set()
        for _, data, offs in slices(batches, "text"):
            token, key, size, pos = [], [], [], []
            for s in shingle_sets(data, offs, width):
                n, k = len(s), set_key(s)
                if not n or k in seen:  # copies within a task send nothing again
                    continue
                seen.add(k)
                p = n - -(-percent * n // 100) + 1
                by = table[(s >> shift).astype(np.int64)]
                at = np.lexsort((s, by))[:p] if by.any() else slice(0, p)
                token.append(s[at])
                key.append(np.full(p, k, np.int64))
                size.append(np.full(p, n, np.int32))
                pos.append(np.arange(p, dtype=np.int32))
            if token:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in ([t.view(np.int64) for t in token], key, size, pos)], ["token", "key", "n", "pos"])

    return docs.select("text").mapInArrow(run, "token long, key long, n int, pos int")


def _fits(n1, p1, n2, p2, percent):
    """Whether sets whose first common shingle stands at these positions can still share enough."""
    return 1 + np.minimum(n1 - p1 - 1, n2 - p2 - 1) >= need(n1.astype(np.int64), n2, percent)


def _runs(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[dict[str, np.ndarray]]:
    """Columns of token-sorted batches, cut so that no token is torn apart."""
    held = None
    for b in batches:
        cols = {k: b.column(b.schema.get_field_index(k)).to_numpy(zero_copy_only=False) for k in names}
        if held is not None:
            cols = {k: np.concatenate([held[k], cols[k]]) for k in names}
        t = cols["token"]
        if not len(t):
            continue
        cut = int(np.searchsorted(t, t[-1]))
        held = {k: v[cut:] for k, v in cols.items()}
        if cut:
            yield {k: v[:cut] for k, v in cols.items()}
    if held is not None:
        yield held


def merge_lists(lists: DataFrame, percent: int, wide: int) -> DataFrame:
    """Rows ``(kind, a, b, token, n, pos)``: the pairs of each list (kind 0).

    Of a list over ``wide``, pairs along the list (kind 1) and its members (kind 2, ``a`` the set).
    """

    def pairs(cols: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
        t, key, n, pos = (cols[k] for k in ("token", "key", "n", "pos"))
        first = np.concatenate([[True], (t[1:] != t[:-1])])
        fresh = first | np.concatenate([[True], key[1:] != key[:-1]])  # a set that two tasks have sent counts once
        t, key, n, pos = t[fresh], key[fresh], n[fresh], pos[fresh]
        first = np.concatenate([[True], (t[1:] != t[:-1])])
        begin = np.append(np.flatnonzero(first), len(t))
        count = np.diff(begin)
        out = []
        small = np.flatnonzero((count > 1) & (count <= wide))
        rest = np.repeat(begin[small + 1], count[small])
        i = np.concatenate([np.arange(begin[g], begin[g + 1]) for g in small]) if len(small) else np.zeros(0, np.int64)
        for d in range(1, wide):
            i, rest = i[i + d < rest], rest[i + d < rest]
            if not len(i):
                break
            out.append((i, i + d, False))
        for g in np.flatnonzero(count > wide):
            at = np.arange(begin[g], begin[g + 1])
            at = at[np.lexsort((key[at], n[at]))]
            for d in (1, 2, 3, wide // 2):
                out.append((at[:-d], at[d:], True))
            for lead in at[:: max(1, len(at) // 3)][:4]:
                out.append((np.full(len(at), lead), at, True))
            out.append((at, at, None))
        for i, j, is_wide in out:
            ok = _fits(n[i], pos[i], n[j], pos[j], percent) & (key[i] != key[j]) if is_wide is not None else np.ones(len(i), bool)
            a, b = np.minimum(key[i], key[j])[ok], np.maximum(key[i], key[j])[ok]
            if len(a):
                kind = np.full(len(a), 2 if is_wide is None else int(is_wide), np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (kind, a, b, t[i][ok], n[i][ok], pos[i][ok])], ["kind", "a", "b", "token", "n", "pos"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cols in _runs(batches, ["token", "key", "n", "pos"]):
            yield from pairs(cols)

    return lists.repartition("token").sortWithinPartitions("token", "key").mapInArrow(run, "kind int, a long, b long, token long, n int, pos int")


def cross_pairs(members: DataFrame, percent: int) -> DataFrame:
    """``(a, b)`` of sets in one list but in different components (column ``label``) that may share enough.

    Positions and bit maps (column ``sketch``) are compared in the worker, one member against all later
    ones of similar size at a time, so that only pairs worth a look at the whole sets come out.
    """

    def one_list(key, n, pos, label, maps) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        order = np.lexsort((key, n))
        key, n, pos, label = key[order], n[order].astype(np.int64), pos[order], label[order]
        maps = [maps[k] for k in order]
        held: dict[int, np.ndarray] = {}  # maps of the current size window, as one matrix per size
        width = np.array([len(m) for m in maps])
        for w in np.unique(width):
            held[int(w)] = np.stack([np.frombuffer(maps[k], np.uint64) for k in np.flatnonzero(width == w)])
        place = np.empty(len(n), np.int64)
        for w in held:
            at = np.flatnonzero(width == w)
            place[at] = np.arange(len(at))
        ones = np.array([int(np.bitwise_count(held[int(w)][p]).sum()) for w, p in zip(width, place, strict=True)])
        for i in range(len(n) - 1):
            last = int(np.searchsorted(n, 100 * n[i] // percent, side="right"))
            j = np.arange(i + 1, last)
            j = j[(label[j] != label[i]) & _fits(n[i : i + 1], pos[i], n[j], pos[j], percent)]
            for w in np.unique(width[j]):
                k = j[width[j] == w]
                mine, theirs = held[int(width[i])][place[i]], held[int(w)][place[k]]
                own = ones[i]
                if w > width[i]:
                    theirs = np.bitwise_or.reduce(theirs.reshape(len(k), -1, len(mine)), 1)
                count = np.bitwise_count(theirs).sum(1, dtype=np.int64) if w > width[i] else ones[k]
                both = np.bitwise_count(theirs & mine).sum(1, dtype=np.int64)
                k = k[np.minimum(n[i] - own, n[k] - count) + both >= need(n[i], n[k], percent)]
                if len(k):
                    yield np.minimum(key[i], key[k]), np.maximum(key[i], key[k])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cols in _runs(batches, ["token", "key", "n", "pos", "label", "sketch"]):
            begin = np.append(np.flatnonzero(np.concatenate([[True], cols["token"][1:] != cols["token"][:-1]])), len(cols["token"]))
            for lo, hi in zip(begin[:-1], begin[1:], strict=True):
                if cols["label"][lo:hi].min() == cols["label"][lo:hi].max():
                    continue
                found = list(one_list(*(cols[k][lo:hi] for k in ("key", "n", "pos", "label", "sketch"))))
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([f[k] for f in found])) for k in (0, 1)], ["a", "b"])

    return members.repartition("token").sortWithinPartitions("token", "key").mapInArrow(run, "a long, b long")


def possible(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """Those of ``pairs(a, b)`` whose bit maps do not rule out that they share enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, na, nb, sa, sb = (c.to_pylist() for c in batch.columns)
            ok = [most_common(n, x, m, y) >= need(n, m, percent) for n, x, m, y in zip(na, sa, nb, sb, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(ok, pa.bool_())), batch.column(1).filter(pa.array(ok, pa.bool_()))], ["a", "b"])

    one = lambda k: reps.select(F.col("key").alias(k), F.col("n").alias(f"n_{k}"), F.col("sketch").alias(f"s_{k}"))
    return pairs.join(one("a"), "a").join(one("b"), "b").select("a", "b", "n_a", "n_b", "s_a", "s_b").mapInArrow(run, "a long, b long")


def whole_sets(wanted: DataFrame, docs: DataFrame, reps: DataFrame, width: int) -> DataFrame:
    """``(key, items)``: the shingles of each set in ``wanted(key)``, once."""
    wanted = wanted.join(reps.select("key", "rep"), "key").select(F.col("rep").alias("doc_id"), "key")

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            want = rows.column(rows.schema.get_field_index("key")).to_pylist()
            got = [(k, s) for k, s in zip(want, shingle_sets(data, offs, width), strict=True) if set_key(s) == k]
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in got], pa.int64()), pa.array([s.tobytes() for _, s in got], pa.binary())], ["key", "items"])

    sets = docs.select("doc_id", "text").join(wanted, "doc_id").mapInArrow(build, "key long, items binary")
    return stored(sets.dropDuplicates(["key"]), "sets")


def verified(pairs: DataFrame, docs: DataFrame, reps: DataFrame, width: int, percent: int) -> DataFrame:
    """Those of ``pairs(a, b)`` whose whole sets share enough, each with its ``common`` shingles."""
    pairs = stored(possible(pairs, reps, percent), "possible")
    wanted = pairs.select(F.col("a").alias("key")).unionByName(pairs.select(F.col("b").alias("key"))).distinct()
    sets = whole_sets(wanted, docs, reps, width)
    both = pairs.join(sets.select(F.col("key").alias("a"), F.col("items").alias("sa")), "a").join(sets.select(F.col("key").alias("b"), F.col("items").alias("sb")), "b")

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, sa, sb = (batch.column(batch.schema.get_field_index(k)).to_pylist() for k in ("a", "b", "sa", "sb"))
            lo, out = 0, []
            while lo < len(a):
                hi = lo
                while hi < len(a) and b[hi] == b[lo] and hi - lo < 256:
                    hi += 1
                query = np.frombuffer(sb[lo], U)
                sets = [np.frombuffer(x, U) for x in sa[lo:hi]]
                least = [need(len(query), len(s), percent) for s in sets]
                for k, c in DivideSkip(sets).search(query, max(1, min(least))).items():
                    if c >= least[k]:
                        out.append((a[lo + k], b[lo], c))
                lo = hi
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in range(3)], ["a", "b", "common"])

    return both.select("a", "b", "sa", "sb").mapInArrow(check, "a long, b long, common long")


def block_links(percent: int, mine: pa.Table, theirs: pa.Table | None) -> tuple[np.ndarray, np.ndarray]:
    """For two blocks (or one with itself) of ``(key, n, copies, items)``: the copies linked with each set, of either block."""
    other = mine if theirs is None else theirs
    index = DivideSkip([np.frombuffer(x, U) for x in other.column("items").to_pylist()])
    n, m = (t.column("n").to_numpy() for t in (mine, other))
    c, d = (t.column("copies").to_numpy() for t in (mine, other))
    left, right = np.zeros(len(n), np.int64), np.zeros(len(m), np.int64)
    for i, x in enumerate(mine.column("items").to_pylist()):
        query = np.frombuffer(x, U)
        at = np.minimum(np.searchsorted(index.keys, query), len(index.keys) - 1)
        at = at[index.keys[at] == query]
        owners = [index.owner[lo:hi] for lo, hi in zip(index.begin[at], index.begin[at + 1], strict=True)]
        common = np.bincount(np.concatenate(owners), minlength=len(m)) if owners else np.zeros(len(m), np.int64)
        on = common >= np.maximum(need(n[i], m, percent), 1)
        if theirs is None:
            on[i] = False
        left[i] = d[on].sum()
        right[on] += c[i]
    return left, right


def link_counts(docs: DataFrame, reps: DataFrame, links: DataFrame, label: DataFrame, members: DataFrame, width: int, percent: int, block: int) -> DataFrame:
    """``(key, linked)``: the rows with another set that each set with a link is linked to.

    ``links`` are all links of components without ``members`` (sets in wide lists). Of the others, the
    sets are sorted by size and cut into blocks, and blocks that can hold a link meet in one task each.
    """
    label = label.join(reps.select("key", "n", "copies"), "key")
    full = stored(members.select("key").distinct().join(label, "key").select("label").distinct(), "wide-components")
    known = label.join(full, "label", "left_anti").select("key", "copies")
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    few = both.join(known.withColumnRenamed("key", "b"), "b").groupBy(F.col("a").alias("key")).agg(F.sum("copies").alias("linked"))
    if not full.limit(1).count():
        return few
    place = F.row_number().over(Window.partitionBy("label").orderBy("n", "key")) - 1
    placed = stored(label.join(full, "label").withColumn("block", F.floor(place / block)), "blocks")
    span = placed.groupBy("label", "block").agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
    later = span.select("label", F.col("block").alias("other"), F.col("lo").alias("least"))
    meet = span.join(later, "label").where((F.col("other") >= F.col("block")) & (percent * F.col("least") <= 100 * F.col("hi"))).select("label", F.col("block").alias("i"), F.col("other").alias("j"))
    meet = stored(meet, "block-pairs")
    sided = meet.select("label", "i", "j", F.col("i").alias("block")).unionByName(meet.where("i <> j").select("label", "i", "j", F.col("j").alias("block")))
    items = placed.join(whole_sets(placed.select("key"), docs, reps, width), "key")

    def run(t: pa.Table) -> pa.Table:
        i, j = t.column("i")[0].as_py(), t.column("j")[0].as_py()
        mine, theirs = (t.filter(pc.equal(t.column("block"), k)) for k in (i, j))
        if not len(mine) or not len(theirs):
            return pa.table({"key": pa.array([], pa.int64()), "linked": pa.array([], pa.int64())})
        left, right = block_links(percent, mine, None if i == j else theirs)
        out = pa.table({"key": mine.column("key"), "linked": pa.array(left)})
        return out if i == j else pa.concat_tables([out, pa.table({"key": theirs.column("key"), "linked": pa.array(right)})])

    parts = items.join(sided, ["label", "block"]).select("label", "i", "j", "block", "key", "n", "copies", "items").groupBy("label", "i", "j").applyInArrow(run, "key long, linked long")
    return few.unionByName(parts.groupBy("key").agg(F.sum("linked").alias("linked")))


def ngram_jaccard_components(docs: DataFrame, width: int = 4, percent: int = 85, wide: int = 64, buckets: int | None = None, count_links: bool = False, block: int = 256) -> DataFrame:
    """``(doc_id, n_shingles, component_id, set_key)``, one row for each row of ``docs(doc_id, text, ...)``.

    A null or wordless text has an empty set and is linked with nothing: its component is its own
    ``doc_id``. Rows with a null ``doc_id`` keep their row; they join the component of rows with an
    equal set that have an id, and else have none (null). Repeated rows each keep a row, in one
    component. Columns other than ``doc_id`` and ``text`` are ignored; an empty table gives no rows.
    ``buckets`` (a power of two) bounds the broadcast table of list lengths; by default it is the
    number of rows times 16, at least 2**20 and at most 2**26 bytes.

    With ``count_links`` also ``n_links``: the number of other rows that a row is linked to, rows with an
    equal set included (0 for an empty set). Rows without an id count as such copies alone.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    if buckets is None:
        buckets = 1 << min(26, max(20, (16 * docs.count()).bit_length() - 1))
    rows = stored(document_sets(docs, width), "set-keys")
    reps = stored(rows.where("n > 0").groupBy("key").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("sketch").alias("sketch"), F.count("*").alias("copies")), "set-reps")
    order = bucket_table(docs, width, buckets)
    merged = stored(merge_lists(short_lists(docs, width, percent, order), percent, wide), "lists")
    pairs = merged.where("kind < 2").select("a", "b").distinct()
    links = stored(verified(pairs, docs, reps, width, percent), "links")
    label = stored(connected_components(links), "labels").withColumnRenamed("node", "key")
    members = merged.where("kind = 2").select("token", F.col("a").alias("key"), "n", "pos")
    if members.limit(1).count():
        members = members.join(label, "key", "left").withColumn("label", F.coalesce("label", "key"))
        members = members.join(reps.select("key", "sketch"), "key")
        more = stored(cross_pairs(members, percent).distinct().join(pairs, ["a", "b"], "left_anti"), "cross-pairs")
        if more.limit(1).count():
            more = stored(verified(more, docs, reps, width, percent), "links")
            if more.limit(1).count():
                label = connected_components(links.unionByName(more)).withColumnRenamed("node", "key")
                if count_links:
                    label = stored(label, "labels")
    named = reps.select("key", "rep").join(label, "key", "left").withColumn("label", F.coalesce("label", "key"))
    best = named.groupBy("label").agg(F.min("rep").alias("component_id"))
    where = stored(named.join(best, "label").select("key", "component_id"), "set-components")
    out = rows.select("doc_id", "n", "key").join(where, "key", "left")
    columns = ["doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), F.col("key").alias("set_key")]
    if not count_links:
        return out.select(*columns)
    linked = link_counts(docs, reps, links, label, members, width, percent, block)
    linked = reps.select("key", "copies").join(linked, "key", "left").select("key", (F.coalesce("linked", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    return out.join(linked, "key", "left").select(*columns, F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def with_key(docs: DataFrame, width: int) -> DataFrame:
    """``docs`` with the key of each row's shingle set as ``set_key``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            keys = pa.array([set_key(s) for s in shingle_sets(data, offs, width)], pa.int64())
            yield pa.RecordBatch.from_arrays([*rows.columns, keys], [*rows.schema.names, "set_key"])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField("set_key", LongType())]))


def deduplicated(docs: DataFrame, width: int = 4, **params) -> DataFrame:
    """``docs`` with one row of each component: the one whose ``doc_id`` names it (of repeated rows, one).

    Rows without an id stay if no row with an id has an equal set, one for each set; empty ones all stay.
    """
    found = stored(ngram_jaccard_components(docs, width, **params), "components")
    extra = found.where("component_id <> doc_id").select("doc_id").distinct()
    kept = docs.where("doc_id is not null").join(extra, "doc_id", "left_anti")
    repeated = found.where("doc_id = component_id").groupBy("doc_id").agg(F.count("*").alias("c")).where("c > 1").select("doc_id")
    if repeated.limit(1).count():
        again = kept.join(repeated, "doc_id", "left_semi").dropDuplicates(["doc_id"])
        kept = kept.join(repeated, "doc_id", "left_anti").unionByName(again)
    if found.where("doc_id is null").limit(1).count():
        nameless = with_key(docs.where("doc_id is null"), width)
        known = found.where("doc_id is not null and n_shingles > 0").select("set_key").distinct()
        apart = nameless.where("set_key <> 0").join(known, "set_key", "left_anti").dropDuplicates(["set_key"])
        kept = kept.unionByName(apart.drop("set_key")).unionByName(nameless.where("set_key = 0").drop("set_key"))
    return kept.select(docs.columns)


def run_query(spark: SparkSession, docs: DataFrame) -> DataFrame:
    return ngram_jaccard_components(docs).select("doc_id", "n_shingles", "component_id")


def run_links_query(spark: SparkSession, docs: DataFrame) -> DataFrame:
    return ngram_jaccard_components(docs, count_links=True).select("doc_id", "n_shingles", "component_id", "n_links")
