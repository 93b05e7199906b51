"""Synthetic market baskets: transactions are filled from weighted patterns, of which items drop out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def quest(spark: SparkSession, transactions: int, items: int = 20_000, mean_length: int = 100, patterns: int = 2_000, mean_pattern: int = 10, corruption: float = 0.25, seed: int = 7, partitions: int | None = None) -> DataFrame:
    """``(tid, item)``, a function of the parameters alone: every draw is a hash of seed, row and place.

    A transaction takes patterns (low numbers are likelier) until its length is reached; a pattern's
    items come from a skewed item distribution, half of them shared with the pattern before it.
    """

    def u(*cols):
        return (F.pmod(F.xxhash64(F.lit(seed), *cols), F.lit(1 << 30)) + 0.5) / float(1 << 30)

    base = spark.range(transactions, numPartitions=partitions).withColumnRenamed("id", "tid")
    takes = max(1, round(mean_length / (mean_pattern * (1 - corruption))))
    size = F.greatest(F.lit(1), F.round(F.lit(takes) * (0.5 + u(F.lit("n"), F.col("tid"))))).cast("int")
    picked = base.select("tid", F.explode(F.sequence(F.lit(1), size)).alias("k"))
    pattern = F.floor(F.lit(patterns) * F.pow(u(F.lit("p"), F.col("tid"), F.col("k")), F.lit(2.0))).cast("long")
    rows = picked.select("tid", "k", pattern.alias("pattern"))
    length = F.greatest(F.lit(1), F.round(F.lit(mean_pattern) * (0.5 + u(F.lit("l"), F.col("pattern"))))).cast("int")
    rows = rows.select("tid", "k", "pattern", F.explode(F.sequence(F.lit(1), length)).alias("j"))
    source = F.when(u(F.lit("c"), F.col("pattern"), F.col("j")) < 0.5, F.greatest(F.col("pattern") - 1, F.lit(0))).otherwise(F.col("pattern"))
    item = F.floor(F.lit(items) * F.pow(u(F.lit("i"), source, F.col("j")), F.lit(3.0))).cast("long")
    kept = rows.where(u(F.lit("d"), F.col("tid"), F.col("k"), F.col("j")) >= corruption)
    return kept.select("tid", item.cast("string").alias("item")).distinct()
