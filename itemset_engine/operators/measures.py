"""Size, time and memory measures of the structures and miners."""

from __future__ import annotations

import gc
import time
import tracemalloc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codecs
from ..plans.planner import shard_of
from . import layouts, ordered, partbuild, prefixes
from .buildtree import FlatPaths, build
from .growth import flat_paths, prepared, route
from .kernels import KERNELS, Stats
from .minearray import to_packed, trie_levels
from .dictionary import SupportThreshold

MEASURE = "structure string, metric string, value double"


def tree_nodes(paths: DataFrame) -> DataFrame:
    """``(nodes)``: distinct prefixes."""
    return prefixes.prefix_relation(paths).agg(F.count("*").alias("nodes"))


def leading_zero_profile(nodes: DataFrame, structure: str = "pointer") -> DataFrame:
    """``(field, zeros, nodes, share)``: how many nodes have 0 to 4 leading zero bytes in a 32-bit field.

    ``pointer`` profiles item and count, ``cbt`` ditem and pcount.
    """
    fields = ("item", "count") if structure == "pointer" else ("ditem", "pcount")
    rows = prefixes.delta_items(nodes)
    rows = rows.select(F.explode(F.array(*[F.struct(F.lit(f).alias("field"), codecs.leading_zero_bytes(F.col(f).cast("long")).alias("zeros")) for f in fields])).alias("x")).select("x.*")
    counts = rows.groupBy("field", "zeros").agg(F.count("*").alias("nodes"))
    total = nodes.agg(F.count("*").alias("n"))
    return counts.join(F.broadcast(total)).select("field", "zeros", "nodes", F.round(F.col("nodes") / F.col("n"), 6).alias("share"))


def data_bytes(v: np.ndarray) -> np.ndarray:
    return np.sum(v[:, None] >= (1 << (8 * np.arange(4)))[None, :], 1)


def pointer_fields(flat, bounds, weights) -> dict[str, np.ndarray]:
    from .minearray import preorder, trie_levels

    item, parent, count = trie_levels(flat, bounds, weights, int(flat.max()))
    n = len(item)
    pre = preorder(item, parent) + 1
    by = np.argsort(pre)
    at = np.empty(n, np.int64)
    at[by] = np.arange(n)
    up = np.where(parent >= 0, pre[np.maximum(parent, 0)], 0)
    same = np.zeros(n, np.int64)
    order = np.lexsort((pre, item))
    twin = item[order][1:] == item[order][:-1]
    same[order[:-1][twin]] = pre[order[1:][twin]]
    right, suffix = np.zeros(n, np.int64), np.zeros(n, np.int64)
    sib = np.lexsort((item, parent))
    next_ = parent[sib][1:] == parent[sib][:-1]
    right[sib[:-1][next_]] = pre[sib[1:][next_]]
    first = np.concatenate([[True], ~next_]) if n else np.zeros(0, bool)
    heads = sib[first]
    inner = heads[parent[heads] >= 0]
    suffix[parent[inner]] = pre[inner]
    return {"item": item, "count": count, "nodelink": same, "parent": up, "suffix": suffix, "left": np.zeros(n, np.int64), "right": right}


def zero_byte_share(profile: DataFrame) -> DataFrame:
    """Share of leading zero bytes among all bytes of the profiled 32-bit fields."""
    return profile.agg(F.round(F.sum(F.col("zeros") * F.col("nodes")) / (4 * F.sum("nodes")), 6).alias("zero_byte_share"))


def pcount_profile(nodes: DataFrame) -> DataFrame:
    """``(nodes, mean_pcount, zero_share, total)`` of the partial counts."""
    return nodes.agg(F.count("*").alias("nodes"), F.round(F.avg("pcount"), 6).alias("mean_pcount"), F.round(F.avg(F.when(F.col("pcount") == 0, 1.0).otherwise(0.0)), 6).alias("zero_share"), F.sum("pcount").alias("total"))


def count_delta_study(nodes: DataFrame) -> DataFrame:
    """How a count compares with the difference to its parent's: shares of nodes where the difference is larger, and where counts are equal."""
    above = nodes.select(F.col("prefix").alias("parent"), F.col("count").alias("above"))
    both = nodes.where(F.size("prefix") > 1).join(above, "parent")
    part = lambda c: F.round(F.avg(F.when(c, 1.0).otherwise(0.0)), 6)
    return both.agg(F.count("*").alias("nodes"), part(F.col("above") - F.col("count") > F.col("count")).alias("delta_larger"), part(F.col("above") == F.col("count")).alias("equal"))


def codec_study(nodes: DataFrame) -> DataFrame:
    """``(field, codec, total_bytes)``: bytes of each data field under each codec, masks included (rounded up)."""
    rows = prefixes.delta_items(nodes).select(F.explode(F.array(*[F.struct(F.lit(f).alias("field"), F.col(f).cast("long").alias("v")) for f in ("item", "count", "ditem", "pcount")])).alias("x")).select("x.*")
    sizes = {"fixed4": F.lit(32), "zbs3": codecs.zbs_bits("v", 3), "zbs2": codecs.zbs_bits("v", 2), "varbyte": 8 * codecs.varbyte_size("v"), "presence": 1 + F.when(F.col("v") > 0, 32).otherwise(0)}
    bits = rows.select("field", F.explode(F.array(*[F.struct(F.lit(k).alias("codec"), v.cast("long").alias("bits")) for k, v in sizes.items()])).alias("y")).select("field", "y.*")
    return bits.groupBy("field", "codec").agg(F.ceil(F.sum("bits") / 8).cast("long").alias("total_bytes"))


def entropy_bound(nodes: DataFrame) -> DataFrame:
    """``(field, bits)``: empirical entropy of each data field, the bound for codes of single values."""
    rows = prefixes.delta_items(nodes).select(F.explode(F.array(*[F.struct(F.lit(f).alias("field"), F.col(f).cast("long").alias("v")) for f in ("item", "count", "ditem", "pcount")])).alias("x")).select("x.*")
    per = rows.groupBy("field", "v").agg(F.count("*").alias("c"))
    # H = log2 N - sum(c log2 c) / N needs no second pass
    return per.groupBy("field").agg(F.round(F.log2(F.sum("c").cast("double")) - F.sum(F.col("c") * F.log2(F.col("c").cast("double"))) / F.sum("c"), 6).alias("bits"))


def pma_node_size(nodes: DataFrame) -> DataFrame:
    """``(nodes, ditem_bytes, dpos_bytes, count_bytes, bytes_per_node, reduction)`` of the packed array, ordinal positions."""
    sized = prefixes.triple_bytes(prefixes.packed_triples(nodes))
    s = sized.agg(F.count("*").alias("nodes"), F.sum("b_ditem").alias("a"), F.sum("b_dpos").alias("b"), F.sum("b_count").alias("c"))
    per = lambda c: F.round(c / F.col("nodes"), 6)
    return s.select("nodes", per(F.col("a")).alias("ditem_bytes"), per(F.col("b")).alias("dpos_bytes"), per(F.col("c")).alias("count_bytes"), per(F.col("a") + F.col("b") + F.col("c")).alias("bytes_per_node"), F.round(40 * F.col("nodes") / (F.col("a") + F.col("b") + F.col("c")), 4).alias("reduction"))


def structure_sizes(paths: DataFrame, shard=None, position: str = "byte", **options) -> DataFrame:
    """``(structure, metric, value)`` of byte arenas and packed byte arrays, summed over shards.

    Sizes are per node of the pointer tree (chains merge physical nodes, the divisor stays). Times are
    worker seconds. Without ``shard`` there is one tree of distinct ``paths``. By lexicographic insertion it is built and converted part
    by part of the sorted paths (``structure_sizes_of``); other orders are one worker's, as in the single-machine setting.
    """
    if shard is None and options.get("order", "lexicographic") == "lexicographic":
        return structure_sizes_of([paths], position, **options).drop("tree")
    routed = route(paths, shard) if shard is not None else paths.withColumn("shard", F.lit(0)).select("shard", "path", "weight")

    def run(key: tuple, table: pa.Table) -> pa.Table:
        flat, bounds, weights = flat_paths(table, np.int32)
        t0 = time.perf_counter()
        tree = build(FlatPaths(flat, bounds), weights, **options)
        t1 = time.perf_counter()
        packed = to_packed(tree, position)
        t2 = time.perf_counter()
        kinds, packed_bytes = tree.kinds(), float(len(packed.data))
        del tree, packed
        t2b = time.perf_counter()
        columns, bare = ordered.columns(flat, bounds, weights)
        t3 = time.perf_counter()
        for a, b in zip(bounds[:-1], bounds[1:]):  # what reading the paths alone takes
            flat[a:b].tolist()
        t4 = time.perf_counter()
        out = [("tree", k, float(v)) for k, v in kinds.items()]
        out += [("tree", "build_seconds", t1 - t0), ("array", "convert_seconds", t2 - t1), ("array", "bytes", packed_bytes), ("columns", "bytes", float(columns.nbytes)), ("array_without_item", "bytes", float(bare)), ("columns", "build_seconds", t3 - t2b), ("paths", "scan_seconds", t4 - t3)]
        return pa.table({"structure": [o[0] for o in out], "metric": [o[1] for o in out], "value": [o[2] for o in out]})

    return _per_node(routed.groupBy("shard").applyInArrow(run, MEASURE).groupBy("structure", "metric").agg(F.sum("value").alias("value")))


def _per_node(rows: DataFrame, *by: str) -> DataFrame:
    """``rows`` with bytes a node and the reduction against 40 bytes."""
    nodes = rows.where("structure = 'tree' and metric = 'nodes'").select(*by, F.col("value").alias("n"))
    sizes = rows.where("metric = 'bytes'")
    both = sizes.join(F.broadcast(nodes), list(by)) if by else sizes.join(F.broadcast(nodes))
    per = both.select(*by, "structure", F.explode(F.array(F.struct(F.lit("bytes_per_node").alias("metric"), (F.col("value") / F.col("n")).alias("value")), F.struct(F.lit("reduction").alias("metric"), (40 * F.col("n") / F.col("value")).alias("value")))).alias("x")).select(*by, "structure", "x.*")
    return rows.unionByName(per)


def structure_sizes_of(each: list[DataFrame], position: str = "byte", chain_max: int = 15, embed: bool = True, order: str = "lexicographic") -> DataFrame:
    """``structure_sizes`` of each of several sets of distinct paths in one tree each, told apart by ``tree``, their place in the list.

    Trees are built and converted part by part (``partbuild``), with the bytes that one worker's would have. Seconds are summed over the parts;
    sorting the paths is not in them.
    """
    if order != "lexicographic":
        raise ValueError(f"unknown order {order!r}")
    parts, packed = partbuild.measured(each, chain_max, embed, position)
    rows = parts.select("tree", F.explode(F.arrays_zip("metrics", "amounts")).alias("x")).groupBy("tree", "x.metrics").agg(F.sum("x.amounts").alias("value"))
    name = F.split("metrics", " ")
    rows = rows.select("tree", name[0].alias("structure"), name[1].alias("metric"), "value")
    spans = [x for c in ("ditem", "dpos", "count") for x in (F.min(f"lo_{c}").alias(f"lo_{c}"), F.max(f"hi_{c}").alias(f"hi_{c}"))]
    arrays = parts.groupBy("tree").agg(F.sum("n").alias("n"), F.max("top").alias("top"), F.sum("array_without_item").alias("array_without_item"), *spans)
    arrays = layouts.array_bytes(arrays.join(F.broadcast(packed.groupBy("tree").agg(F.sum("bytes").alias("array"), F.sum("seconds").alias("seconds"))), "tree"))
    value = lambda structure, metric, c: F.struct(F.lit(structure).alias("structure"), F.lit(metric).alias("metric"), F.col(c).alias("value"))
    more = F.array(*[value(x, "bytes", x) for x in layouts.ARRAYS], value("array", "convert_seconds", "seconds"))
    return _per_node(rows.unionByName(arrays.select("tree", F.explode(more).alias("x")).select("tree", "x.*")), "tree")


def pointer_stats(sizes: DataFrame) -> DataFrame:
    """``(nodes, pointers, share)`` from ``structure_sizes`` without chains and embedding: one pointer a node but the root's."""
    v = lambda m: F.max(F.when(F.col("metric") == m, F.col("value")))
    return sizes.where("structure = 'tree'").agg(v("nodes").alias("nodes"), v("pointers").alias("pointers")).withColumn("share", F.col("pointers") / (3 * F.col("nodes")))


class Traced(Stats):
    """Stats that also ask the allocator for the live bytes whenever a structure is made."""

    def hold(self, n: int) -> None:
        super().hold(n)
        now = tracemalloc.get_traced_memory()[0]
        self["traced"] = self.get("traced", 0) + now
        self["asked"] = self.get("asked", 0) + 1


def mining_profile(tx: DataFrame, threshold: SupportThreshold, kernel: str, shards: int | None = 1, traced: bool = False, **options) -> DataFrame:
    """``(structure, metric, value)`` of a mining run: nodes, sets found, worker seconds, bytes.

    ``nodes`` counts the nodes of the prefix tree of the shard, whatever the kernel builds, so that kernels compare at
    one N; ``own_nodes`` what it builds at first. ``model_peak_bytes`` adds up the sizes that the kernel
    states for its structures (40 bytes a node for the pointer tree). With ``traced``, ``peak_bytes`` and ``mean_bytes`` are live bytes that Python's
    allocator (which numpy uses, too) counts over the run, temporaries included, the input left out; tracing slows a run, so its seconds are not given.
    """
    items, paths, least = prepared(tx, threshold)
    owners = shard_of(items, shards, 1 << 62)
    routed = route(paths, owners)
    run = KERNELS[kernel]

    def mine(key: tuple, table: pa.Table) -> pa.Table:
        flat, bounds, weights = flat_paths(table)
        owned, stats = owners.owns(key[0].as_py(), np.unique(flat).tolist()), Traced() if traced else Stats()
        nodes = len(trie_levels(flat, bounds, weights, int(flat.max()))[0])
        if traced:
            gc.collect()
            tracemalloc.start()
        t0 = time.perf_counter()
        found = sum(1 for _ in run(flat, bounds, weights, least, int(flat.max()), owned.__contains__, stats, **options))
        out = {"itemsets": found, "nodes": nodes, "own_nodes": stats.get("nodes", 0), "initial_bytes": stats.get("initial_bytes", 0), "model_peak_bytes": stats.get("peak_bytes", 0)}
        if traced:
            out |= {"peak_bytes": tracemalloc.get_traced_memory()[1], "mean_bytes": stats.get("traced", 0) / max(1, stats.get("asked", 0))}
            tracemalloc.stop()
        else:
            out |= {"seconds": time.perf_counter() - t0, "model_mean_bytes": stats.get("sum_bytes", 0) / max(1, stats.get("samples", 0))}
        return pa.table({"structure": [kernel] * len(out), "metric": list(out), "value": [float(x) for x in out.values()]})

    return routed.groupBy("shard").applyInArrow(mine, MEASURE).groupBy("structure", "metric").agg(F.sum("value").alias("value"))


def dataset_profile(tx: DataFrame) -> DataFrame:
    """``(transactions, mean_length, max_length, items, top_freq, text_bytes_per_item)`` of an encoding."""
    per = tx.groupBy("tid").agg(F.count("*").alias("n"), F.sum(F.length("item") + 1).alias("b"))
    one = per.agg(F.count("*").alias("transactions"), F.round(F.avg("n"), 4).alias("mean_length"), F.max("n").alias("max_length"), F.round(F.sum("b") / F.sum("n"), 4).alias("text_bytes_per_item"))
    two = tx.groupBy("item").agg(F.count("*").alias("f")).agg(F.count("*").alias("items"), F.max("f").alias("top_freq"))
    return one.join(F.broadcast(two)).select("transactions", "mean_length", "max_length", "items", "top_freq", "text_bytes_per_item")


def level_profile(found: DataFrame) -> DataFrame:
    """``(size, itemsets)``."""
    return found.groupBy("size").agg(F.count("*").alias("itemsets"))


def timed(label: str, action: Callable[[], object]) -> tuple[str, float, object]:
    t0 = time.perf_counter()
    out = action()
    return label, time.perf_counter() - t0, out


def compare_runs(a: dict[str, float], b: dict[str, float]) -> dict[str, float]:
    """Ratios b / a of the metrics that both runs have: speed-up, memory and capacity ratios."""
    return {k: b[k] / a[k] for k in a if k in b and a[k]}


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that one of two itemset tables has and the other lacks; empty if the miners agree."""
    return a.exceptAll(b).withColumn("side", F.lit("first")).unionByName(b.exceptAll(a).withColumn("side", F.lit("second")))


