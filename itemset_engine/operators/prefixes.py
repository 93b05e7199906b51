"""The prefix tree and its packed array as relations, all in DataFrame expressions.

A node is a distinct prefix of the encoded transactions. Prefixes are arrays of ids; their natural
order is the depth-first order of the tree with ascending children.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import codecs


def prefix_relation(paths: DataFrame) -> DataFrame:
    """``(prefix, item, parent, count, pcount)``, one row a node, from ``paths(path, weight)``.

    The partial count belongs to the final node of a path alone. Equal prefixes meet in one
    aggregation with map-side combining; rows before it are the summed path lengths.
    """
    node = F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda k: F.struct(F.slice("path", 1, k).alias("prefix"), (k == F.size("path")).alias("final"))))
    rows = paths.where(F.size("path") > 0).select("weight", node.alias("n")).select("n.prefix", "n.final", "weight")
    nodes = rows.groupBy("prefix").agg(F.sum("weight").alias("count"), F.sum(F.when(F.col("final"), F.col("weight")).otherwise(0)).alias("pcount"))
    return nodes.select("prefix", F.element_at("prefix", -1).alias("item"), F.slice("prefix", 1, F.size("prefix") - 1).alias("parent"), "count", "pcount")


def delta_items(nodes: DataFrame) -> DataFrame:
    """``nodes`` with ``ditem``: the id less the parent's id (0 for the root)."""
    return nodes.withColumn("ditem", F.col("item") - F.when(F.size("prefix") > 1, F.element_at("prefix", -2)).otherwise(0))


def cumulative_from_partial(nodes: DataFrame) -> DataFrame:
    """``(prefix, count)``: each node's count as the sum of the partial counts of itself and all descendants."""
    up = nodes.where("pcount > 0").select("pcount", F.explode(F.transform(F.sequence(F.lit(1), F.size("prefix")), lambda k: F.slice("prefix", 1, k))).alias("prefix"))
    return up.groupBy("prefix").agg(F.sum("pcount").alias("count"))


def assign_positions(nodes: DataFrame) -> DataFrame:
    """``nodes`` with ``local_pos``: the place of a node among those of its item, in prefix order."""
    return nodes.withColumn("local_pos", (F.row_number().over(Window.partitionBy("item").orderBy("prefix")) - 1).cast("long"))


def packed_triples(nodes: DataFrame) -> DataFrame:
    """``(item, local_pos, ditem, dpos, count)`` of the packed array, positions in ordinals."""
    placed = delta_items(assign_positions(nodes))
    above = placed.select(F.col("prefix").alias("parent"), F.col("local_pos").alias("parent_pos"))
    joined = placed.join(above, "parent", "left")
    dpos = F.coalesce(F.col("local_pos") - F.col("parent_pos"), F.lit(0)).cast("long")
    return joined.select("item", "local_pos", "ditem", dpos.alias("dpos"), "count")


def triple_bytes(triples: DataFrame) -> DataFrame:
    """``triples`` with the variable-byte sizes ``b_ditem, b_dpos, b_count``."""
    return triples.withColumns({"b_ditem": codecs.varbyte_size("ditem"), "b_dpos": codecs.varbyte_size(codecs.zigzag("dpos")), "b_count": codecs.varbyte_size("count")})


def item_index(triples: DataFrame) -> DataFrame:
    """``(item, start, n_nodes)``: the first position of each item's cluster."""
    per = triples.groupBy("item").agg(F.count("*").alias("n_nodes"))
    return per.select("item", (F.sum("n_nodes").over(Window.orderBy("item")) - F.col("n_nodes")).alias("start"), "n_nodes")


def item_at(index: DataFrame, positions: DataFrame, bin_size: int = 1 << 16) -> DataFrame:
    """``(position, item)``: the item with the largest start that is no larger than the position.

    Clusters are laid over bins of positions, so that the range condition joins on equal bins.
    """
    bins = F.explode(F.sequence(F.floor(F.col("start") / bin_size), F.floor((F.col("start") + F.col("n_nodes") - 1) / bin_size)))
    spans = index.select("item", "start", (F.col("start") + F.col("n_nodes")).alias("stop"), bins.alias("bin"))
    asked = positions.select("position", F.floor(F.col("position") / bin_size).alias("bin"))
    return asked.join(spans, "bin").where("position >= start and position < stop").select("position", "item")


def support_of(nodes: DataFrame, itemsets: DataFrame) -> DataFrame:
    """``(ids, support)`` of ``itemsets(ids)``: counts of the nodes of the least frequent item that hold all ids."""
    asked = itemsets.select(F.array_sort("ids").alias("ids"), F.array_max("ids").alias("item"))
    hit = asked.join(nodes.select("item", "prefix", "count"), "item", "left").where("prefix is null or size(array_except(ids, prefix)) = 0")
    found = hit.groupBy("ids").agg(F.coalesce(F.sum("count"), F.lit(0)).alias("support"))
    return asked.select("ids").join(found, "ids", "left").select("ids", F.coalesce("support", F.lit(0)).alias("support"))


def write_packed(triples: DataFrame, path: str) -> DataFrame:
    """The packed array as a table with one folder an item: the item index is partition pruning."""
    triples.repartition("item").sortWithinPartitions("item", "local_pos").write.partitionBy("item").parquet(path)
    return triples.sparkSession.read.parquet(path)
