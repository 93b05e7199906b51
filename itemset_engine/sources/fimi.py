"""Text files of transactions: one a line, items separated by spaces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_text(tx: DataFrame, path: str, compression: str = "none") -> None:
    lines = tx.groupBy("tid").agg(F.array_join(F.sort_array(F.collect_list("item")), " ").alias("value"))
    lines.select("value").write.option("compression", compression).text(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """``(tid, item)``; a line's content has no id, so lines are numbered by file, partition and place."""
    lines = spark.read.text(path).withColumn("tid", F.monotonically_increasing_id())
    return lines.select("tid", F.explode(F.array_distinct(F.split(F.trim("value"), r"\s+"))).alias("item")).where("item <> ''")


def read_long(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """``(tid, item)`` rows of csv or json files."""
    return spark.read.schema("tid string, item string").format(kind).load(path).where("tid is not null and item is not null").distinct()
