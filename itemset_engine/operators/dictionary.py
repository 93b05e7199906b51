"""Pass 1: thresholds, item counts, and the dictionary of frequent items."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


@dataclass(frozen=True)
class SupportThreshold:
    """Minimum support: an absolute count or a share of the transactions.

    ``exceeds`` (the default) asks for more than the value, ``at_least`` for no less.
    """

    value: float | int | str
    relative: bool = False
    rule: str = "exceeds"

    def min_count(self, n: int) -> int:
        """Smallest count that is frequent among ``n`` transactions, in exact arithmetic."""
        if self.rule not in ("exceeds", "at_least"):
            raise ValueError(f"unknown rule {self.rule!r}")
        bound = Fraction(Decimal(str(self.value))) * (n if self.relative else 1)
        floor = bound.numerator // bound.denominator
        if self.rule == "exceeds":
            return max(1, floor + 1)
        return max(1, floor if floor == bound else floor + 1)


def transaction_count(tx: DataFrame) -> int:
    return tx.agg(F.countDistinct("tid").alias("n")).first().n


def item_frequencies(tx: DataFrame, min_count: int = 1) -> DataFrame:
    """``(item, freq)`` of items in at least ``min_count`` transactions of ``tx(tid, item)``."""
    return tx.groupBy("item").agg(F.count("*").alias("freq")).where(F.col("freq") >= min_count)


def build_dictionary(freq: DataFrame, lead: int = 3) -> DataFrame:
    """``(item, id, freq)``: id k for the k-th most frequent item, ties by item.

    Ranks come from counts per frequency, counts per first ``lead`` characters inside it, and a numbering inside these, so no
    task sorts all items, nor all those of the least frequency, which most sparse items share.
    """
    rows = freq.withColumn("lead", F.substring("item", 1, lead))
    small = rows.groupBy("freq", "lead").agg(F.count("*").alias("n"))
    inside = small.withColumn("inside", F.sum("n").over(Window.partitionBy("freq").orderBy("lead")) - F.col("n")).select("freq", "lead", "inside")
    per = small.groupBy("freq").agg(F.sum("n").alias("n"))
    above = per.select("freq", (F.sum("n").over(Window.orderBy(F.col("freq").desc())) - F.col("n")).alias("before"))
    own = F.row_number().over(Window.partitionBy("freq", "lead").orderBy("item"))
    placed = rows.withColumn("own", own).join(inside, ["freq", "lead"]).join(above, "freq")
    return placed.select("item", (F.col("before") + F.col("inside") + F.col("own")).cast("int").alias("id"), "freq")


def dictionary(tx: DataFrame, threshold: SupportThreshold, n: int | None = None) -> tuple[DataFrame, int]:
    """The dictionary of ``tx`` and the smallest frequent count."""
    least = threshold.min_count(n if n is not None else (transaction_count(tx) if threshold.relative else 0))
    return build_dictionary(item_frequencies(tx, least)), least
