"""Connected components of a link table, by alternating star contraction on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropped, stored


def connected_components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """``links(a, b)`` (longs, any order) -> ``(node, label)``, label = smallest node reachable.

    Each round hooks all larger neighbours of a node to its smallest one, then all smaller ones, so
    paths shrink geometrically. Only the aggregated minimum travels, and joins put no row pairs out:
    a hub costs rows in proportion to its own links. Every round is written to shared storage. Links that
    have not settled after ``rounds`` (paths shrink by a factor a round, so 60 are far more than any table needs) raise an error.
    """
    norm = links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    edges = stored(norm, "edges")
    seen = None
    for _ in range(rounds):
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        hung = large.join(low, "u")
        small = hung.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        new = stored(small, "edges")
        mark = new.agg(F.count("*").alias("n"), F.expr("bit_xor(xxhash64(u, v))").alias("x")).first()
        dropped(edges)
        edges = new
        if (mark.n, mark.x) == seen:
            break
        seen = (mark.n, mark.x)
    else:
        raise RuntimeError(f"links did not settle in {rounds} rounds")
    labels = edges.groupBy("u").agg(F.min("v").alias("label")).withColumnRenamed("u", "node")
    roots = edges.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("label"))
    return labels.unionByName(roots).groupBy("node").agg(F.min("label").alias("label"))
