"""What follows from itemsets: association rules, closed and maximal sets, top lists, constraints."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def _items():
    return F.split("itemset", r"\|")


def association_rules(found: DataFrame, n: int, min_confidence: float = 0.5) -> DataFrame:
    """``(antecedent, consequent, support, confidence, lift, leverage)`` with one consequent item."""
    rows = found.where("size > 1").select("itemset", "support", F.explode(_items()).alias("consequent"))
    rows = rows.withColumn("antecedent", F.array_join(F.array_remove(_items(), F.col("consequent")), "|"))
    of = lambda c, s: found.select(F.col("itemset").alias(c), F.col("support").alias(s))
    both = rows.join(of("antecedent", "sa"), "antecedent").join(of("consequent", "sc"), "consequent")
    conf = F.col("support") / F.col("sa")
    out = both.select("antecedent", "consequent", "support", F.round(conf, 6).alias("confidence"), F.round(conf * n / F.col("sc"), 6).alias("lift"), F.round(F.col("support") / n - F.col("sa") * F.col("sc") / (float(n) * n), 6).alias("leverage"), conf.alias("raw"))
    return out.where(F.col("raw") >= min_confidence).drop("raw")


def also_bought(found: DataFrame, item: str, top: int = 10) -> DataFrame:
    """``(other, support)``: the items most often together with ``item``."""
    pairs = found.where("size = 2").where(F.array_contains(_items(), item))
    return pairs.select(F.array_remove(_items(), F.lit(item))[0].alias("other"), "support").orderBy(F.col("support").desc(), "other").limit(top)


def _covered(found: DataFrame, same_support: bool) -> DataFrame:
    """Sets that a set with one more item covers."""
    up = found.where("size > 1").select(F.explode(_items()).alias("x"), "itemset", F.col("support").alias("s")).select(F.array_join(F.array_remove(_items(), F.col("x")), "|").alias("sub"), "s")
    if same_support:
        return up.select(F.col("sub").alias("itemset"), F.col("s").alias("support")).distinct()
    return up.select(F.col("sub").alias("itemset")).distinct()


def maximal(found: DataFrame) -> DataFrame:
    """Frequent sets of which no larger frequent set exists."""
    return found.join(_covered(found, False), "itemset", "left_anti").select("itemset", "size", "support")


def closed(found: DataFrame) -> DataFrame:
    """Frequent sets of which no larger set has the same support."""
    return found.join(_covered(found, True), ["itemset", "support"], "left_anti").select("itemset", "size", "support")


def top_k(found: DataFrame, k: int = 10) -> DataFrame:
    """The ``k`` most frequent sets of each size, ties by name."""
    w = Window.partitionBy("size").orderBy(F.col("support").desc(), "itemset")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("itemset", "size", "support", "rank")


def constrained(found: DataFrame, must: list[str] = (), never: list[str] = (), least: int = 1, most: int | None = None) -> DataFrame:
    """Sets of ``least`` to ``most`` items with all of ``must`` and none of ``never``."""
    out = found.where(F.col("size") >= least)
    if most is not None:
        out = out.where(F.col("size") <= most)
    for m in must:
        out = out.where(F.array_contains(_items(), m))
    if never:
        out = out.where(~F.arrays_overlap(_items(), F.array(*map(F.lit, never))))
    return out
