"""Sharding by minimax contiguous partition of ordered atomic groups (law ``bytes``).

Equal texts form an atomic group; groups are ordered by a hash of the text. The smallest feasible shard capacity
over the groups is found by binary search with a greedy check, and the ordered groups are cut there.

The driver never sees all groups. It sees cells (ranges of the hash with their number of groups, bytes and largest group), at most
``cells`` of them at a time. A search that may cut cells anywhere bounds the capacity from below, one that cuts at
their borders alone from above; only cells in which a cut can still lie are split further, down to single groups, until both agree.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import dropped, stored

#: Hashes are from 0 up to this.
HASHES = 1 << 63


def greedy_cuts(prefix: np.ndarray, capacity: int, shards: int) -> list[int] | None:
    """Starts of shards 1, 2, ... if ``shards`` shards of ``capacity`` hold all; else None. ``prefix[0]`` is 0."""
    cuts, at, n = [], 0, len(prefix) - 1
    for k in range(shards):
        at = int(np.searchsorted(prefix, prefix[at] + capacity, side="right")) - 1
        if at >= n:
            return cuts + [n] * (shards - 1 - k)
        if k < shards - 1:
            cuts.append(at)
    return None


def least_capacity(low: int, high: int, feasible) -> int:
    """The smallest of ``low`` to ``high`` (which is feasible) that is feasible."""
    while low < high:
        mid = (low + high) // 2
        if feasible(mid):
            high = mid
        else:
            low = mid + 1
    return low


def minimax_cuts(sizes: np.ndarray, shards: int) -> tuple[int, list[int]]:
    """Smallest capacity for which ``sizes``, in order, fit into ``shards`` runs, and where the runs begin."""
    prefix = np.concatenate([[0], np.cumsum(np.asarray(sizes, np.int64))])
    low = max(int(sizes.max()) if len(sizes) else 0, -(-int(prefix[-1]) // shards))
    high = max(low, int(prefix[-1]))
    best = least_capacity(low, high, lambda c: greedy_cuts(prefix, c, shards) is not None)
    return best, greedy_cuts(prefix, best, shards)


@dataclass
class Cells:
    """Ordered hash ranges ``begin`` to ``end`` (exclusive), each with its ``groups``, ``size`` and ``largest`` group."""

    begin: np.ndarray
    end: np.ndarray
    groups: np.ndarray
    size: np.ndarray
    largest: np.ndarray

    def loose(self, prefix: np.ndarray, capacity: int, shards: int) -> bool:
        """Whether ``shards`` of ``capacity`` can hold all if cells of several groups may be cut anywhere."""
        at = 0  # bytes
        for _ in range(shards):
            at += capacity
            if at >= prefix[-1]:
                return True
            k = int(np.searchsorted(prefix, at, side="right")) - 1
            if self.groups[k] == 1:
                at = int(prefix[k])
        return False

    def search(self, shards: int) -> tuple[int, int, list[int], np.ndarray]:
        """Bounds of the smallest capacity, the cuts of the upper one, and which cells a cut may have to split."""
        prefix = np.concatenate([[0], np.cumsum(self.size)])
        total = int(prefix[-1])
        low = max(int(self.largest.max()), -(-total // shards))
        low = least_capacity(low, max(low, total), lambda c: self.loose(prefix, c, shards))
        high, cuts = minimax_cuts(self.size, shards)
        split = np.zeros(len(self.size), bool)
        first = last = 0  # where the cut can lie, in bytes
        for _ in range(shards - 1):
            first, last = min(first + low, total), min(last + high, total)
            k = min(int(np.searchsorted(prefix, first, side="right")) - 1, len(self.size) - 1)
            j = min(int(np.searchsorted(prefix, last, side="right")) - 1, len(self.size) - 1)
            first = max(int(prefix[k]), first - int(self.largest[k]))
            last = int(prefix[j]) if self.groups[j] == 1 and last < total else last
            k = min(int(np.searchsorted(prefix, first, side="right")) - 1, len(self.size) - 1)
            split[k : j + 1] = True
        return low, high, cuts, split & (self.groups > 1)


def cells_of(groups: DataFrame, begin: np.ndarray, end: np.ndarray, parts: int) -> Cells:
    """Cells of ``groups(digest, size)`` in the ranges ``begin`` to ``end``, in order, each cut into ``parts`` equal ranges."""
    shared = groups.sparkSession.sparkContext.broadcast((begin, end, steps(begin, end, parts)))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin, end, step = shared.value
        for batch in batches:
            digest = batch.column(0).to_numpy().astype(np.uint64)
            k = np.maximum(np.searchsorted(begin, digest, side="right") - 1, 0)
            inside = (digest >= begin[k]) & (digest < end[k])
            k, digest = k[inside], digest[inside]
            first = begin[k] + (digest - begin[k]) // step[k] * step[k]
            yield pa.RecordBatch.from_arrays([pa.array(first.astype(np.int64)), pa.array(np.minimum(first + step[k], end[k]).astype(np.uint64).view(np.int64)), batch.column(1).filter(pa.array(inside))], ["begin", "end", "size"])

    wanted = groups.where(F.col("digest").between(int(begin[0]), int(end[-1]) - 1)).select("digest", "size")
    found = wanted.mapInArrow(place, "begin long, end long, size long")
    rows = found.groupBy("begin", "end").agg(F.count("*").alias("n"), F.sum("size").alias("size"), F.max("size").alias("largest")).toPandas().sort_values("begin")
    return Cells(*(rows[c].to_numpy().astype(t) for c, t in (("begin", np.uint64), ("end", np.uint64), ("n", np.int64), ("size", np.int64), ("largest", np.int64))))


def steps(begin: np.ndarray, end: np.ndarray, parts: int) -> np.ndarray:
    return np.maximum((end - begin + np.uint64(parts - 1)) // np.uint64(parts), np.uint64(1))


def shard_starts(groups: DataFrame, shards: int, cells: int = 1 << 15) -> tuple[int, list[int]]:
    """The smallest capacity over all ``groups(digest, size)``, and the first hash of shards 1, 2, ..."""
    now = cells_of(groups, np.array([0], np.uint64), np.array([HASHES], np.uint64), cells)
    if not len(now.size):
        return 0, [HASHES] * (shards - 1)
    for _ in range(64):  # a cell halves at least, so 63 rounds leave single hashes
        low, high, cuts, split = now.search(shards)
        if low == high or not split.any():
            return high, [int(now.begin[c]) if c < len(now.begin) else HASHES for c in cuts]
        finer = cells_of(groups, now.begin[split], now.end[split], max(2, cells // int(split.sum())))
        parts = [np.concatenate([getattr(now, x)[~split], getattr(finer, x)]) for x in ("begin", "end", "groups", "size", "largest")]
        order = np.argsort(parts[0], kind="stable")
        now = Cells(*(p[order] for p in parts))
    raise RuntimeError("the groups' hashes could not be told apart")


def _digest():
    """Hash of the text from 0 to ``HASHES``; a null text has one of its own."""
    text = F.col("text").cast("string")
    return F.xxhash64(F.coalesce(text, F.lit("")), F.col("text").isNull()).bitwiseAND(F.lit(HASHES - 1))


def _size():
    return F.coalesce(F.octet_length(F.col("text").cast("string")), F.lit(0)).cast("long") + 8


def numbered(staged: DataFrame, shards: int, cells: int, lanes: int) -> DataFrame:
    """A stored table with ``digest`` and ``size``, with ``shard`` and ``slot`` added.

    Rows are numbered inside ``shard x lane`` windows and moved by the counts of the lanes before. The lane comes from a row's
    place in the stored files, so that neither a group of copies nor a repeated id gathers in one window.
    """
    groups = stored(staged.groupBy("digest").agg(F.sum("size").alias("size")), "shard-groups")
    _, starts = shard_starts(groups, shards, cells)
    dropped(groups)
    shard = F.expr(f"cast(size(filter(array({','.join(f'{s}L' if s < HASHES else str(HASHES - 1) + 'L' for s in starts)}), s -> s <= digest)) as int)") if starts else F.lit(0)
    placed = staged.withColumns({"shard": shard, "stored file": F.col("_metadata.file_name"), "stored row": F.col("_metadata.row_index")})
    placed = placed.withColumn("lane", F.pmod(F.xxhash64("stored file", "stored row"), F.lit(lanes)).cast("int"))
    # one row for each shard and lane, a count bounded by parameters
    counts = placed.groupBy("shard", "lane").agg(F.count("*").alias("n"))
    before = counts.selectExpr("shard", "lane", "sum(n) over (partition by shard order by lane) - n as before")
    own = placed.selectExpr("*", "row_number() over (partition by shard, lane order by `stored file`, `stored row`) - 1 as own")
    return own.join(F.broadcast(before), ["shard", "lane"]).withColumn("slot", (F.col("own") + F.col("before")).cast("long")).drop("own", "before", "lane", "stored file", "stored row")


def shard_rows(docs: DataFrame, shards: int = 24, cells: int = 1 << 15, lanes: int = 512) -> DataFrame:
    """``(doc_id, size, text_crc32, shard, slot)`` of each row; equal texts share a shard.

    A null text has no bytes and forms a group of its own. Repeated rows and rows without an id each keep a
    row. An empty table gives no rows. Slots count from 0 without gaps in every shard, in no particular order.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary")
    staged = stored(docs.select("doc_id", _size().alias("size"), F.crc32(text).alias("text_crc32"), _digest().alias("digest")), "shard-rows")
    return numbered(staged, shards, cells, lanes).select("doc_id", "size", "text_crc32", "shard", "slot")


def write_shards(docs: DataFrame, path: str, shards: int = 24, cells: int = 1 << 15, lanes: int = 512, files: int | None = None) -> DataFrame:
    """Write all rows and columns of ``docs`` below ``path``, one folder a shard, in slot order; returns the table read back.

    A shard is written by several tasks, each with a run of its slots. Columns of ``docs`` named like the added
    ones (``shard``, ``slot``) are written as ``doc_shard`` and ``doc_slot``. Nothing is joined to the rows, so repeated rows, rows without
    an id and null texts each keep one row.
    """
    spark = docs.sparkSession
    taken = {c.lower() for c in docs.columns}
    clash = {c: next(x for x in (f"{'doc_' * k}{c}" for k in range(1, 99)) if x.lower() not in taken) for c in docs.columns if c.lower() in ("shard", "slot")}
    inner = {c: f"own column {k}" for k, c in enumerate(docs.columns)}
    staged = stored(docs.select(*(F.col(f"`{c}`").alias(inner[c]) for c in docs.columns), _size().alias("size"), _digest().alias("digest")), "shard-documents")
    placed = numbered(staged, shards, cells, lanes).select(*(F.col(f"`{inner[c]}`").alias(clash.get(c, c)) for c in docs.columns), "shard", "slot")
    n = files or max(shards, int(spark.conf.get("spark.sql.shuffle.partitions")))
    placed.repartitionByRange(n, "shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
    dropped(staged)
    return spark.read.parquet(path)


def run_query(spark: SparkSession, docs: DataFrame) -> DataFrame:
    out = shard_rows(docs)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
