"""Miners in DataFrame operations alone: level-wise, top-down, brute force, and the platform's own."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import stored
from .dictionary import SupportThreshold, transaction_count
from .growth import FOUND, decode_small, prepared


def _union(found: list[DataFrame], spark) -> DataFrame:
    out = spark.createDataFrame([], FOUND)
    for one in found:
        out = out.unionByName(one)
    return out


#: Tables of at most this many sets are broadcast; beyond, joins sort and shuffle. Their files' sizes say too little of them to choose by.
BROADCAST_SETS = 100_000


def _met(rows: DataFrame, sets: DataFrame, on, n: int, how: str = "inner") -> DataFrame:
    """``rows`` joined with ``n`` counted ``sets``, which alone may be broadcast."""
    return rows.join(F.broadcast(sets) if n <= BROADCAST_SETS else sets.hint("merge"), on, how)


def apriori(tx: DataFrame, threshold: SupportThreshold, max_size: int | None = None) -> DataFrame:
    """Level-wise: join frequent sets that share all but the last id, prune by subsets, count against the paths.

    Counting joins a candidate to the paths that hold its two largest ids, then tests the rest. The pairs of the paths, which are
    many more than the bytes of the paths tell, stay where they are while the candidates are few enough to be broadcast.
    """
    items, paths, least = prepared(tx, threshold)
    paths = stored(paths, "paths")
    level = stored(paths.select(F.explode("path").alias("id"), "weight").groupBy("id").agg(F.sum("weight").alias("support")).where(F.col("support") >= least).select(F.array("id").alias("ids"), "support"), "level")
    found, k = [level], 1
    pairs = paths.select("path", "weight", F.posexplode("path").alias("p", "high")).where("p > 0").select("path", "weight", "high", F.explode(F.slice("path", F.lit(1), F.col("p"))).alias("low"))
    while (max_size is None or k < max_size) and (n := level.count()):
        a = level.select(F.slice("ids", 1, k - 1).alias("head"), F.element_at("ids", -1).alias("x"))
        b = a.select("head", F.col("x").alias("y"))
        cand = _met(a, b, "head", n).where("x < y").select(F.concat("head", F.array("x", "y")).alias("ids"))
        if k > 1:  # every subset without one of the first k - 1 ids must be frequent as well
            parts = cand.select("ids", F.explode(F.sequence(F.lit(1), F.lit(k - 1))).alias("drop"))
            parts = parts.select("ids", F.concat(F.slice("ids", F.lit(1), F.col("drop") - 1), F.slice("ids", F.col("drop") + 1, F.lit(k + 1))).alias("sub"))
            lost = _met(parts, level.select(F.col("ids").alias("sub")), "sub", n, "left_anti").select("ids")
            cand = cand.join(lost.hint("merge"), "ids", "left_anti")
        cand = cand.select("ids", F.element_at("ids", -1).alias("high"), F.element_at("ids", -2).alias("low"))
        if k == 1:  # all pairs of frequent ids are candidates: they are counted where they stand, without the paths
            counted = pairs.groupBy("low", "high").agg(F.sum("weight").alias("support")).select(F.array("low", "high").alias("ids"), "support")
        else:
            cand = stored(cand, "candidates")
            counted = _met(pairs, cand, ["high", "low"], cand.count()).where("size(array_except(ids, path)) = 0").groupBy("ids").agg(F.sum("weight").alias("support"))
        level = stored(counted.where(F.col("support") >= least), "level")
        found.append(level)
        k += 1
    return decode_small(_union(found, tx.sparkSession), items)


def topdown(tx: DataFrame, threshold: SupportThreshold) -> DataFrame:
    """From the longest sets down: each level is the paths of its length and the level above without one id.

    Every path hands its weight to each of its subsets once, so it is for narrow encodings.
    """
    items, paths, least = prepared(tx, threshold)
    paths = stored(paths, "paths")
    k = paths.agg(F.max(F.size("path")).alias("n")).first().n or 0
    found: list[DataFrame] = []
    # rows keep the path they come from, so that a path counts once for a set that many ways lead to
    level = None
    while k:
        own = paths.where(F.size("path") == k).select("path", F.col("path").alias("ids"), "weight")
        if level is not None:
            less = level.select("path", "weight", F.explode(F.transform("ids", lambda i: F.array_remove("ids", i))).alias("ids")).distinct()
            own = own.unionByName(less.select("path", "ids", "weight"))
        level = stored(own, "subsets")
        found.append(level.groupBy("ids").agg(F.sum("weight").alias("support")).where(F.col("support") >= least))
        k -= 1
    return decode_small(_union(found, tx.sparkSession), items)


def brute_force(tx: DataFrame, threshold: SupportThreshold, max_size: int = 3) -> DataFrame:
    """All subsets of up to ``max_size`` ids of every path."""
    items, paths, least = prepared(tx, threshold)
    found, level = [], paths.select("path", "weight", F.array().cast("array<int>").alias("ids"), F.lit(0).alias("at"))
    for _ in range(max_size):
        nxt = level.where(F.col("at") < F.size("path")).select("path", "weight", "ids", F.explode(F.expr("sequence(at + 1, size(path))")).alias("at"))
        level = nxt.select("path", "weight", F.concat("ids", F.array(F.element_at("path", F.col("at")))).alias("ids"), "at")
        found.append(level.groupBy("ids").agg(F.sum("weight").alias("support")).where(F.col("support") >= least))
    return decode_small(_union(found, tx.sparkSession), items)


def brute_force_local(transactions: list[set[str]], min_count: int, max_size: int) -> dict[str, int]:
    """The same on plain sets, for tests."""
    out: dict[str, int] = {}
    for t in transactions:
        for k in range(1, max_size + 1):
            for s in combinations(sorted(t), k):
                out["|".join(s)] = out.get("|".join(s), 0) + 1
    return {s: c for s, c in out.items() if c >= min_count}


def mllib_growth(tx: DataFrame, threshold: SupportThreshold) -> DataFrame:
    """The platform's FP-growth; its share of rows is set half a transaction below the smallest frequent count."""
    from pyspark.ml.fpm import FPGrowth

    n = transaction_count(tx)
    least = threshold.min_count(n)
    baskets = tx.groupBy("tid").agg(F.collect_list("item").alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, min(1.0, (least - 0.5) / max(1, n)))).fit(baskets)
    return model.freqItemsets.select(F.array_join(F.sort_array("items"), "|").alias("itemset"), F.size("items").alias("size"), F.col("freq").alias("support"))


def partitioned_growth(tx: DataFrame, threshold: SupportThreshold, parts: int | None = None, **options) -> DataFrame:
    """Paths are sorted into range partitions, a tree is built for each, and their bases are combined by item."""
    import numpy as np
    import pyarrow as pa

    from ..plans.planner import Owners  # a shard a base: every id owns itself
    from .growth import flat_paths, mine_routed
    from .minearray import ColumnArray

    items, paths, least = prepared(tx, threshold)
    parts = parts or int(tx.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def bases(batches):
        table = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        if table is None or not table.num_rows:
            return
        flat, bounds, weights = flat_paths(table)
        top = int(flat.max())
        tree = ColumnArray.from_paths(flat, bounds, weights, top)
        for item in range(1, top + 1):
            if tree.start[item] == tree.start[item + 1]:
                continue
            steps, count = tree.base(item)
            size = np.ones(len(count), np.int64)
            for who, _ in steps:
                size[who] += 1
            ends = np.cumsum(size)
            out = np.empty(int(ends[-1]), np.int32)
            fill = ends - 1
            out[fill] = item
            for who, own in steps:
                fill[who] -= 1
                out[fill[who]] = own
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(out))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(count), item, np.int32)), lists, pa.array(count)], ["shard", "path", "weight"])

    pieces = paths.repartitionByRange(parts, "path").mapInArrow(bases, "shard int, path array<int>, weight long")
    combined = pieces.withColumn("last", F.lit(0)).groupBy("shard", "last", "path").agg(F.sum("weight").alias("weight"))
    return decode_small(mine_routed(combined, options.pop("kernel", "pointer"), least, Owners(1 << 31), **options), items)


def interval_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, bin_size: float) -> DataFrame:
    """Pairs of ``points`` and ``spans`` with ``low <= at < high``, by an equality join on bins that each span is laid over.

    ``bin_size`` should be near the usual span's width: a span is repeated once a bin it touches, a point meets the spans of its bin
    alone. Empty spans (``high <= low``) and nulls pair with nothing.
    """
    bins = F.sequence(F.floor(F.col(low) / bin_size), F.floor(F.col(high) / bin_size))
    laid = spans.where(F.col(low) < F.col(high)).withColumn("interval bin", F.explode(bins))
    asked = points.where(F.col(at).isNotNull()).withColumn("interval bin", F.floor(F.col(at) / bin_size))
    return asked.join(laid, "interval bin").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("interval bin")
