"""Transactions ``(tid, item)`` from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.transactions import from_table


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def basket_part(spark, d):
    return from_table(_t(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def _basket(spark, d, column):
    part = _t(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), column)
    return from_table(_t(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(part, "l_partkey"), "l_orderkey", column)


def basket_brand(spark, d):
    return _basket(spark, d, "p_brand")


def basket_type(spark, d):
    return _basket(spark, d, "p_type")


def _customer(spark, d, column):
    orders = _t(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    lines = _t(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(orders, "l_orderkey")
    if column == "p_brand":
        lines = lines.join(_t(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand"), "l_partkey")
    return from_table(lines, "o_custkey", column)


def cust_brand(spark, d):
    return _customer(spark, d, "p_brand")


def cust_supp(spark, d):
    return _customer(spark, d, "l_suppkey")


def orders_attr(spark, d):
    customer = _t(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment", "c_nationkey")
    o = _t(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", "o_orderdate", "o_totalprice").join(customer, "o_custkey")
    tag = lambda p, c: F.concat(F.lit(f"{p}="), c.cast("string"))
    items = F.array(
        tag("st", F.col("o_orderstatus")), tag("pr", F.col("o_orderpriority")), tag("yr", F.year("o_orderdate")),
        tag("pb", F.floor(F.col("o_totalprice") / 100000).cast("long")), tag("sg", F.col("c_mktsegment")), tag("nt", F.col("c_nationkey")),
    )
    return from_table(o.select("o_orderkey", F.explode(items).alias("item")), "o_orderkey", "item")


def user_hour(spark, d):
    e = _t(spark, d, "events").select("user_id", F.concat_ws(":", "event_type", F.hour("ts").cast("string")).alias("item"))
    return from_table(e, "user_id", "item")


def user_session(spark, d, gap_hours: int = 6):
    """Sessions of a user end where no event follows for ``gap_hours``."""
    e = _t(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    cut = f"case when ts - lag(ts) over (partition by user_id order by ts, event_id) > interval {gap_hours} hours then 1 else 0 end"
    e = e.selectExpr("*", f"{cut} as cut").selectExpr("*", "sum(cut) over (partition by user_id order by ts, event_id rows unbounded preceding) as session")
    return from_table(e, F.concat_ws("/", "user_id", "session"), "event_type")


def words(df: DataFrame, tid: str, text: str = "text") -> DataFrame:
    """Distinct ``[a-z]+`` words of lower-cased texts; a text's words are made distinct before they travel."""
    found = F.array_distinct(F.regexp_extract_all(F.lower(F.col(text)), F.lit("([a-z]+)"), 1))
    return from_table(df.select(tid, F.explode(found).alias("item")), tid, "item")


def doc_words(spark, d, lang: str | None = None, quality: int | None = None):
    docs = _t(spark, d, "documents")
    if lang is not None:
        docs = docs.where(F.col("lang") == lang)
    if quality is not None:
        docs = docs.join(_t(spark, d, "labels").where(F.col("quality") == quality).select("doc_id"), "doc_id", "left_semi")
    return words(docs, "doc_id")


def page_words(spark, d):
    return words(_t(spark, d, "pages"), "page_id", "html")


def bench_words(spark, d):
    return words(_t(spark, d, "benchmark"), "item_id")


def conv_words(spark, d):
    return words(_t(spark, d, "conversations"), "conv_id")


ENCODINGS = {f.__name__: f for f in (basket_part, basket_brand, basket_type, cust_brand, cust_supp, orders_attr, user_hour, user_session, doc_words, page_words, bench_words, conv_words)}
