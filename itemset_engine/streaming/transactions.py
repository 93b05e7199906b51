"""Transactions and itemsets from event streams.

A transaction is a user's set of event types in a window. The same window expressions work on a
batch, so a closed stream equals the batch over the same rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import IntegerType, LongType, StringType, StructField, StructType

from ..operators.dictionary import SupportThreshold
from ..operators.growth import compact_growth


def event_stream(spark: SparkSession, folder: str, schema: StructType, files_per_trigger: int = 1) -> DataFrame:
    """A stream over the Parquet files of a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def window_column(kind: str, size: str, slide: str | None = None):
    """``tumbling``, ``sliding`` or ``session`` window over ``ts``."""
    if kind == "tumbling":
        return F.window("ts", size)
    if kind == "sliding":
        return F.window("ts", size, slide)
    if kind == "session":
        return F.session_window("ts", size)
    raise ValueError(f"unknown window {kind!r}")


def windowed_transactions(events: DataFrame, kind: str = "tumbling", size: str = "6 hours", slide: str | None = None, late: str | None = None) -> DataFrame:
    """``(user_id, w_start, w_end, items)``; with ``late``, rows later than that behind the newest are dropped."""
    rows = events.where("user_id is not null and event_type is not null and ts is not null").select("user_id", "event_type", "ts")
    if late is not None:
        if dict(rows.dtypes)["ts"] == "timestamp_ntz":  # a watermark needs an instant: the wall clock is read as UTC
            rows = rows.withColumn("ts", F.from_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()))
        rows = rows.withWatermark("ts", late)
    sets = rows.groupBy("user_id", window_column(kind, size, slide).alias("w")).agg(F.sort_array(F.collect_set("event_type")).alias("items"))
    return sets.select("user_id", F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), "items")


def as_long(sets: DataFrame) -> DataFrame:
    """``(tid, item)`` of windowed transactions."""
    return sets.select(F.concat_ws("/", F.col("user_id").cast("string"), F.col("w_start").cast("string")).alias("tid"), F.explode("items").alias("item"))


def item_counts(events: DataFrame) -> DataFrame:
    """Running pass 1: events of each type, for an update-mode stream."""
    return events.groupBy("event_type").agg(F.count("*").alias("freq"))


def mine_stream(events: DataFrame, threshold: SupportThreshold, sink: str, checkpoint: str, late: str = "0 seconds", **window) -> None:
    """Closed windows of a finite stream are appended to the table ``sink``; nothing is mined until it ends."""
    sets = windowed_transactions(events, late=late, **window)
    query = sets.writeStream.format("parquet").option("path", sink).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()


def mine_each_batch(sets: DataFrame, threshold: SupportThreshold, out: str, checkpoint: str):
    """Start a stream that mines every micro-batch of windowed transactions and appends its itemsets to ``out``."""

    def mine(batch: DataFrame, number: int) -> None:
        found = compact_growth(as_long(batch), threshold)
        found.withColumn("batch", F.lit(number)).write.mode("append").parquet(out)

    return sets.writeStream.foreachBatch(mine).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


class PathWeights(StatefulProcessor):
    """State of one shard: the weight of each path so far (a build tree only grows); emits changed weights."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.weights = handle.getMapState("weights", StructType([StructField("path", StringType())]), StructType([StructField("weight", LongType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        changed: dict[str, int] = {}
        for frame in rows:
            for path, n in frame.groupby("path").size().items():
                changed[path] = changed.get(path, 0) + int(n)
        for path, n in changed.items():
            held = self.weights.getValue((path,)) if self.weights.containsKey((path,)) else None
            total = n + (held[0] if held else 0)
            self.weights.updateValue((path,), (total,))
            changed[path] = total
        yield pd.DataFrame({"shard": [key[0]] * len(changed), "path": list(changed), "weight": list(changed.values())})

    def close(self) -> None:
        pass


def path_weights(sets: DataFrame, shards: int = 8) -> DataFrame:
    """Streaming ``(shard, path, weight)`` of item sets, state held per shard (needs the RocksDB state store)."""
    rows = sets.select(F.array_join("items", "|").alias("path")).withColumn("shard", F.pmod(F.hash("path"), F.lit(shards)))
    out = StructType([StructField("shard", IntegerType()), StructField("path", StringType()), StructField("weight", LongType())])
    return rows.groupBy("shard").transformWithStateInPandas(PathWeights(), out, "update", "none")
