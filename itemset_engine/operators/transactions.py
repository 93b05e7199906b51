"""Pass 2: transactions as ascending id paths, equal paths combined into weights."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Dictionaries of at most this many items are broadcast; beyond, the join shuffles.
BROADCAST_ITEMS = 1_000_000


def from_table(df: DataFrame, tid, item) -> DataFrame:
    """Distinct ``(tid, item)`` rows of a table; rows without item or transaction are left out."""
    t, i = (F.col(x) if isinstance(x, str) else x for x in (tid, item))
    return df.select(t.alias("tid"), i.cast("string").alias("item")).where("tid is not null and item is not null").distinct()


def from_wide(df: DataFrame, tid: str, items: str) -> DataFrame:
    """The same from an array column."""
    return df.where(F.col(tid).isNotNull()).select(F.col(tid).alias("tid"), F.explode(F.array_distinct(F.col(items).cast("array<string>"))).alias("item")).where("item is not null")


def encode(tx: DataFrame, items: DataFrame, small: bool | None = None) -> DataFrame:
    """``(path, weight 1)`` of every transaction that keeps an item; ids ascend, so support descends."""
    ids = items.select("item", "id")
    if small is None:
        small = items.limit(BROADCAST_ITEMS + 1).count() <= BROADCAST_ITEMS
    joined = tx.join(F.broadcast(ids) if small else ids, "item")
    return joined.groupBy("tid").agg(F.sort_array(F.collect_list("id")).alias("path")).select("path", F.lit(1).cast("long").alias("weight"))


def compress_paths(encoded: DataFrame) -> DataFrame:
    """One row for each distinct path, with the number of transactions that have it."""
    return encoded.groupBy("path").agg(F.sum("weight").alias("weight"))


def filter_items(tx: DataFrame, keep: DataFrame) -> DataFrame:
    """Only the rows of items in ``keep(item)``."""
    return tx.join(keep.select("item"), "item", "left_semi")


def with_item(tx: DataFrame, item: str) -> DataFrame:
    """Only the transactions that contain ``item``."""
    return tx.join(tx.where(F.col("item") == item).select("tid"), "tid", "left_semi")


def twice(tx: DataFrame) -> DataFrame:
    """Every transaction two times, under different ids."""
    return tx.select(F.concat(F.col("tid").cast("string"), F.lit("/1")).alias("tid"), "item").unionByName(tx.select(F.concat(F.col("tid").cast("string"), F.lit("/2")).alias("tid"), "item"))
