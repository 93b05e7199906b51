"""Shards of items, and which growth to run."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Dictionaries of at most this many items get a balanced plan; larger ones are dealt by id.
PLANNED_ITEMS = 2_000


def plan_shards(freq: list[int], shards: int) -> list[int]:
    """Shard of each id (1, 2, ...): heaviest first onto the lightest shard; an item weighs frequency times rank."""
    load = [(0, s) for s in range(shards)]
    heapq.heapify(load)
    out = [0] * len(freq)
    for weight, k in sorted(((f * (k + 1), k) for k, f in enumerate(freq)), reverse=True):
        total, s = heapq.heappop(load)
        out[k] = s
        heapq.heappush(load, (total + weight, s))
    return out


class Owners:
    """Which shard mines the sets whose largest id is ``id``: from a balanced plan of all ids, or by id modulo the shards.

    ``heavy`` maps ids whose own prefixes would not fit a worker to a number of parts: their sets are split by the
    second-largest id, modulo the parts.
    """

    def __init__(self, shards: int, plan: list[int] | None = None, heavy: dict[int, int] | None = None):
        self.shards, self.plan, self.heavy = shards, plan, heavy or {}

    def __call__(self, c):
        return F.element_at(F.lit(self.plan), c) if self.plan else F.pmod(c, F.lit(self.shards)).cast("int")

    def owns(self, shard: int, ids: list[int]) -> set[int]:
        """Those of ``ids`` that ``shard`` mines whole."""
        return {i for i in ids if i not in self.heavy and (self.plan[i - 1] if self.plan else i % self.shards) == shard}


def shard_of(items: DataFrame, shards: int | None = None, split_ids: int = 200_000_000) -> Owners:
    """Owners of the ids of a dictionary; ids whose prefixes may hold more than ``split_ids`` ids (frequency times rank) are split."""
    spark = items.sparkSession
    k = shards or 4 * max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    heavy = {r.id: min(r.id - 1, -(-r.load // split_ids)) for r in items.select("id", (F.col("freq") * F.col("id")).alias("load")).where((F.col("load") > split_ids) & (F.col("id") > 2)).collect()} if k > 1 else {}
    rows = items.select("id", "freq").orderBy("id").limit(PLANNED_ITEMS + 1).collect() if k > 1 else []
    if not rows or len(rows) > PLANNED_ITEMS:
        return Owners(k, None, heavy)
    return Owners(k, plan_shards([r.freq for r in rows], min(k, len(rows))), heavy)


def estimate(paths: DataFrame, fraction: float = 0.01, seed: int = 1) -> dict[str, float]:
    """Rows, mean length and an upper bound of tree nodes, from a sample; it steers plans, never results."""
    r = paths.sample(fraction, seed).agg(F.count("*").alias("n"), F.avg(F.size("path")).alias("len")).first()
    return {"paths": r.n / fraction, "mean_length": r.len or 0.0, "nodes_at_most": r.n / fraction * (r.len or 0.0)}


def choose(paths: DataFrame, shards: int, arena_budget: int = 2 << 30, node_bytes: float = 6.0, fraction: float = 0.01) -> str:
    """``compact`` if an even shard's tree fits the worker's budget, else ``hybrid``."""
    return "compact" if estimate(paths, fraction)["nodes_at_most"] * node_bytes / max(1, shards) <= arena_budget else "hybrid"


def explain_plan(paths: DataFrame, shards: int, **options) -> str:
    e = estimate(paths, options.get("fraction", 0.01))
    return f"{choose(paths, shards, **options)} growth over {shards} shards: about {e['paths']:.0f} paths of {e['mean_length']:.1f} ids, at most {e['nodes_at_most']:.0f} nodes"
