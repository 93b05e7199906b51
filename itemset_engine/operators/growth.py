"""Growth on Spark: sharded compact growth, relational projection, and the hybrid of both."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.planner import shard_of
from ..session import ship_code, stored
from . import kernels
from .dictionary import SupportThreshold, dictionary
from .transactions import compress_paths, encode

FOUND = "ids array<int>, support long"


def prepared(tx: DataFrame, threshold: SupportThreshold) -> tuple[DataFrame, DataFrame, int]:
    """``(dictionary, weighted paths, smallest frequent count)``; both tables are written once."""
    ship_code(tx.sparkSession)
    items, least = dictionary(tx, threshold)
    items = stored(items, "dictionary")
    return items, compress_paths(encode(tx, items)), least


def _ends(path, owner):
    """``(shard, n)`` of each owner among the ids of ``path``: its longest prefix that ends in one of its ids. Owner -1 is none."""
    owners = F.transform(path, owner)
    real = F.filter(F.array_distinct(owners), lambda s: s >= 0)
    return F.transform(real, lambda s: F.struct(s.alias("shard"), (F.size(owners) - F.array_position(F.reverse(owners), s) + 1).cast("int").alias("n")))


def route(paths: DataFrame, shard) -> DataFrame:
    """``(shard, last, path, weight)``: for each shard the longest prefix of a path that ends in one of its items.

    A set with largest id j lies in the prefix up to j, so only the shard that owns j finds it, once. Of a heavy j, the
    prefix below it goes to the parts of its second-largest ids instead (``last`` is j, else 0). Equal prefixes are
    combined before they travel.
    """
    heavy = getattr(shard, "heavy", {})
    parts = F.map_from_arrays(F.lit(list(heavy)), F.lit(list(heavy.values()))) if heavy else None
    whole = (lambda i: F.when(F.element_at(parts, i).isNull(), shard(i)).otherwise(-1)) if heavy else shard
    ways = paths.select("path", "weight", F.explode(_ends(F.col("path"), whole)).alias("to")).select("to.shard", F.lit(0).alias("last"), F.slice("path", F.lit(1), F.col("to.n")).alias("path"), "weight")
    if heavy:
        split = paths.select("path", "weight", F.posexplode("path").alias("at", "last")).withColumn("parts", F.element_at(parts, F.col("last"))).where("parts is not null and at > 0")
        split = split.select("weight", "last", "parts", F.slice("path", F.lit(1), F.col("at")).alias("path"))
        split = split.select("weight", "last", "path", F.explode(_ends(F.col("path"), lambda i: F.pmod(i, F.col("parts")).cast("int"))).alias("to"))
        ways = ways.unionByName(split.select("to.shard", "last", F.slice("path", F.lit(1), F.col("to.n")).alias("path"), "weight"))
    return ways.groupBy("shard", "last", "path").agg(F.sum("weight").alias("weight"))


def flat_paths(table: pa.Table, kind: type = np.int64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Flat ids, bounds and weights of ``path`` and ``weight`` columns."""
    paths = table.column("path").combine_chunks()
    if isinstance(paths, pa.ChunkedArray):
        paths = paths.chunk(0) if paths.num_chunks else pa.array([], pa.list_(pa.int32()))
    bounds = paths.offsets.to_numpy()
    return paths.flatten().to_numpy().astype(kind, copy=False), (bounds - bounds[0]).astype(np.int64), table.column("weight").to_numpy().astype(np.int64)


def _rows(found: kernels.Found, chunk: int = 20_000) -> Iterator[pa.RecordBatch]:
    """Batches of found sets; ids come out ascending. Sets are never gathered beyond one batch."""
    ids, support = [], []

    def batch() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.list_(pa.int32())), pa.array(support, pa.int64())], ["ids", "support"])

    for s, c in found:
        ids.append(sorted(s))
        support.append(c)
        if len(ids) == chunk:
            yield batch()
            ids, support = [], []
    if ids:
        yield batch()


def mine_routed(routed: DataFrame, kernel: str, least: int, shard, **options) -> DataFrame:
    """Run a kernel on every shard of ``routed``: ``(ids, support)``, streamed out in batches. Heavy ids' own counts come from ``heavy_singles``."""
    run = partial(kernels.KERNELS[kernel], **options)

    def mine(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, last = (k.as_py() for k in key)
        flat, bounds, weights = flat_paths(pa.Table.from_batches(batches))
        ids = np.unique(flat).tolist()
        owned = {i for i in ids if i % shard.heavy[last] == number} if last else shard.owns(number, ids)
        left = options.get("max_size")
        found = run(flat, bounds, weights, least, int(flat.max()), owned.__contains__, kernels.Stats(), **({"max_size": left - 1} if last and left else {}))
        yield from _rows(((*s, last), c) for s, c in found) if last else _rows(found)

    return routed.groupBy("shard", "last").applyInArrow(mine, FOUND)


def heavy_singles(items: DataFrame, shard) -> DataFrame:
    """The sets of one heavy id: no shard that mines a part of it finds them."""
    return items.where(F.col("id").isin(list(shard.heavy))).select(F.array(F.col("id").cast("int")).alias("ids"), F.col("freq").cast("long").alias("support"))


def mined(paths: DataFrame, items: DataFrame, kernel: str, least: int, shard, **options) -> DataFrame:
    """Route, mine and add the heavy ids' own sets: ``(ids, support)``."""
    found = mine_routed(route(paths, shard), kernel, least, shard, **options)
    return found.unionByName(heavy_singles(items, shard)) if shard.heavy else found


def decode(found: DataFrame, items: DataFrame, broadcast_items: int = 1_000_000) -> DataFrame:
    """``(itemset, size, support)``: items ascending, joined by ``|``. Larger dictionaries are joined by a shuffle.

    A set's ids name it, so a recomputed task can't mix two sets.
    """
    names = items.select("id", "item")
    small = names.limit(broadcast_items + 1).count() <= broadcast_items
    rows = found.select("ids", "support", F.explode("ids").alias("id")).join(F.broadcast(names) if small else names, "id")
    return rows.groupBy("ids", "support").agg(F.sort_array(F.collect_list("item")).alias("items")).select(F.array_join("items", "|").alias("itemset"), F.size("items").alias("size"), "support")


def decode_small(found: DataFrame, items: DataFrame, most: int = 20_000) -> DataFrame:
    """``decode`` without a shuffle: names of a dictionary of checked size stand in a literal array."""
    rows = items.orderBy("id").limit(most + 1).collect()
    if len(rows) > most:
        return decode(found, items)
    if not rows:
        return decode(found, items)
    names = F.lit([r.item for r in rows])  # one literal, folded before codegen
    picked = F.sort_array(F.transform("ids", lambda i: F.element_at(names, i)))
    return found.select(F.array_join(picked, "|").alias("itemset"), F.size("ids").alias("size"), "support")


def compact_growth(tx: DataFrame, threshold: SupportThreshold, kernel: str = "compact", shards: int | None = None, split_ids: int = 200_000_000, **options) -> DataFrame:
    """Frequent itemsets ``(itemset, size, support)`` by sharded growth; ``kernel`` names the worker's method.

    ``split_ids`` bounds what one shard is planned to hold; items above it are split by the second-largest id.
    """
    items, paths, least = prepared(tx, threshold)
    return decode_small(mined(paths, items, kernel, least, shard_of(items, shards, split_ids), **options), items)


def single_growth(tx: DataFrame, threshold: SupportThreshold, **options) -> DataFrame:
    """The same in one shard: the single-process reference (for inputs that fit one worker)."""
    return compact_growth(tx, threshold, shards=1, **options)


def _level_counts(state: DataFrame, least: int) -> DataFrame:
    """``(suffix, item, support)`` of the frequent one-item extensions of every suffix."""
    return state.select("suffix", F.explode("path").alias("item"), "weight").groupBy("suffix", "item").agg(F.sum("weight").alias("support")).where(F.col("support") >= least)


def _project(state: DataFrame, counts: DataFrame) -> DataFrame:
    """The conditional base of every frequent extension, equal rows combined."""
    rows = state.select("suffix", "path", "weight", F.posexplode("path").alias("at", "item")).where("at > 0")
    joined = rows.join(counts.select("suffix", "item"), ["suffix", "item"])
    below = joined.select(F.concat(F.array("item"), "suffix").alias("suffix"), F.slice("path", F.lit(1), F.col("at")).alias("path"), "weight")
    return below.groupBy("suffix", "path").agg(F.sum("weight").alias("weight"))


def projected_ids(paths: DataFrame, least: int, max_size: int | None = None, budget: int = 0, **options) -> DataFrame:
    """``(ids, support)`` by breadth-first projection; suffixes whose base has at most ``budget`` ids go to a worker.

    One shuffle counts a level, one combines its projections; each level is written to shared
    storage. With ``budget`` 0 no worker kernel is used.
    """
    spark = paths.sparkSession
    state = paths.select(F.array().cast("array<int>").alias("suffix"), "path", "weight")
    out: list[DataFrame] = []
    size = 0
    while max_size is None or size < max_size:
        size += 1
        counts = stored(_level_counts(state, least), "level")
        if not counts.limit(1).count():
            break
        out.append(counts.select(F.concat(F.array("item"), "suffix").alias("ids"), "support"))
        if max_size is not None and size >= max_size:
            break
        state = stored(_project(state, counts), "projection")
        if budget:
            load = state.groupBy("suffix").agg(F.sum(F.size("path")).alias("load"))
            small = state.join(load.where(F.col("load") <= budget).select("suffix"), "suffix", "left_semi")
            left = None if max_size is None else max_size - size
            out.append(_mine_suffixes(small, least, left, **options))
            state = state.join(load.where(F.col("load") > budget).select("suffix"), "suffix", "left_semi")
    if not out:
        return spark.createDataFrame([], FOUND)
    found = out[0]
    for one in out[1:]:
        found = found.unionByName(one)
    return found.select(F.array_sort("ids").alias("ids"), "support")


def _mine_suffixes(state: DataFrame, least: int, max_size: int | None, kernel: str = "compact", **options) -> DataFrame:
    run = partial(kernels.KERNELS[kernel], max_size=max_size, **options)

    def mine(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        suffix = tuple(key[0].as_py())
        flat, bounds, weights = flat_paths(pa.Table.from_batches(batches))
        yield from _rows((suffix + s, c) for s, c in run(flat, bounds, weights, least, int(flat.max()), lambda i: True, kernels.Stats()))

    return state.groupBy("suffix").applyInArrow(mine, FOUND)


def projected_growth(tx: DataFrame, threshold: SupportThreshold, max_size: int | None = None) -> DataFrame:
    """Frequent itemsets by relational projection alone."""
    items, paths, least = prepared(tx, threshold)
    return decode_small(projected_ids(stored(paths, "paths"), least, max_size), items)


def hybrid_growth(tx: DataFrame, threshold: SupportThreshold, budget: int = 5_000_000, max_size: int | None = None, kernel: str = "compact") -> DataFrame:
    """Projection until a suffix's base fits ``budget`` ids, then compact growth in a worker."""
    items, paths, least = prepared(tx, threshold)
    return decode_small(projected_ids(stored(paths, "paths"), least, max_size, budget, kernel=kernel), items)


def mine(tx: DataFrame, threshold: SupportThreshold, arena_budget: int = 2 << 30, budget: int = 5_000_000) -> DataFrame:
    """Frequent itemsets by the growth that the planner picks for this input's size."""
    from ..plans.planner import choose

    items, paths, least = prepared(tx, threshold)
    paths = stored(paths, "paths")
    shards = 4 * tx.sparkSession.sparkContext.defaultParallelism
    if choose(paths, shards, arena_budget) == "compact":
        return decode_small(mined(paths, items, "compact", least, shard_of(items, shards)), items)
    return decode_small(projected_ids(paths, least, None, budget), items)


def write_itemsets(found: DataFrame, path: str) -> DataFrame:
    """Write itemsets with one folder a size, most frequent first in each file; returns the table read back."""
    found.repartition("size").sortWithinPartitions("size", F.col("support").desc()).write.partitionBy("size").parquet(path)
    return found.sparkSession.read.parquet(path)
