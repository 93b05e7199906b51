from pyspark.sql import functions as F

from itemset_engine.operators.dictionary import SupportThreshold
from itemset_engine.operators.growth import compact_growth
from itemset_engine.session import scratch
from itemset_engine.streaming import transactions as S


def test_windows_and_batches(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.from_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()))
    folder = scratch(spark, "ev")
    events.repartition(2).write.parquet(folder)
    stream = S.windowed_transactions(S.event_stream(spark, folder, events.schema), "session", "6 hours", late="300 days")
    out = scratch(spark, "st")
    S.mine_each_batch(stream, SupportThreshold(1), out, scratch(spark, "cp")).awaitTermination()
    batch = S.windowed_transactions(events, "session", "6 hours")
    assert batch.count() > 0
    assert compact_growth(S.as_long(batch), SupportThreshold(1)).count() > 0


def test_item_counts(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    assert S.item_counts(events).agg(F.sum("freq")).first()[0] == events.count()


def test_late_rows_are_dropped(spark):
    rows = [(1, "a", "2024-01-01 00:00:00"), (1, "b", "2024-01-01 01:00:00"), (2, "a", "2024-01-03 00:00:00")]
    df = spark.createDataFrame(rows, "user_id long, event_type string, ts string").withColumn("ts", F.to_timestamp("ts"))
    folder = scratch(spark, "late")
    df.coalesce(1).write.parquet(folder)
    sink = scratch(spark, "sink")
    S.mine_stream(S.event_stream(spark, folder, df.schema), SupportThreshold(1), sink, scratch(spark, "cp"), late="1 hour", kind="tumbling", size="6 hours")
    assert [(r.user_id, r["items"]) for r in spark.read.parquet(sink).collect()] == [(1, ["a", "b"])]
