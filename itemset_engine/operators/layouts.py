"""Physical layouts as relations: which node kinds and bytes a build tree has, without building it in one worker.

Under lexicographic insertion the final layout of the byte arena follows from the logical tree alone: siblings form a
chain of right links; the nodes that a path adds (its *tail*) are laid out in chains, which later branches split. The tests
hold these figures against the arena of ``buildtree`` itself.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import codecs
from . import ordered, prefixes


def tree_links(paths: DataFrame) -> DataFrame:
    """The prefix tree with its links: ``(prefix, item, parent, count, pcount, ditem, first, tail, final, has_next, has_child)``.

    ``first`` is the number of the path that adds the node (a hash of the least path through it) and ``final`` the depth where that
    path ends; ``has_next`` and ``has_child`` tell of a larger sibling and of a child.
    """
    node = F.explode(F.sequence(F.lit(1), F.size("path")))
    rows = paths.where(F.size("path") > 0).select("path", "weight", node.alias("depth"))
    own = F.struct("path", F.size("path").alias("n"))
    nodes = rows.groupBy(F.slice("path", F.lit(1), F.col("depth")).alias("prefix")).agg(F.sum("weight").alias("count"), F.sum(F.when(F.size("path") == F.col("depth"), F.col("weight")).otherwise(0)).alias("pcount"), F.min(own).alias("least"), F.max(F.size("path")).alias("deepest"))
    nodes = nodes.select("prefix", F.element_at("prefix", -1).alias("item"), F.slice("prefix", 1, F.size("prefix") - 1).alias("parent"), "count", "pcount", F.xxhash64("least.path").alias("first"), F.col("least.n").alias("final"), (F.col("deepest") > F.size("prefix")).alias("has_child"))
    last = nodes.groupBy("parent").agg(F.max("item").alias("last"))
    return prefixes.delta_items(nodes.join(last, "parent").withColumn("has_next", F.col("item") < F.col("last")).drop("last"))


def node_kinds(links: DataFrame, chain_max: int = 15, embed: bool = True) -> DataFrame:
    """``links`` with ``kind`` (``embedded``, ``chain`` or ``standard``) and, for chains, ``piece`` that names the physical node."""
    small = (F.col("ditem") < 256) & (F.size("prefix") < F.col("final")) & F.lit(chain_max > 1)
    rows = links.withColumns({"depth": F.size("prefix"), "small": small})
    along = Window.partitionBy("first", "small").orderBy("depth")
    rows = rows.withColumn("run", F.col("depth") - F.row_number().over(along))
    place = F.row_number().over(Window.partitionBy("first", "small", "run").orderBy("depth")) - 1
    rows = rows.withColumn("group", F.floor(place / max(1, chain_max))).withColumn("plain", F.col("small") & ~F.col("has_next"))
    rows = rows.withColumn("piece", F.col("depth") - F.row_number().over(Window.partitionBy("first", "run", "group", "plain").orderBy("depth")))
    many = F.count("*").over(Window.partitionBy("first", "run", "group", "plain", "piece"))
    leaf = ~F.col("has_child") & ~F.col("has_next") & (F.col("ditem") < 256) & (F.col("pcount") < 1 << 24) & F.lit(embed)
    return rows.withColumn("length", F.when(F.col("plain"), many).otherwise(0)).withColumn("kind", F.when(leaf, "embedded").when(F.col("length") > 1, "chain").otherwise("standard"))


def build_tree_sizes(links: DataFrame, chain_max: int = 15, embed: bool = True) -> DataFrame:
    """``(structure, metric, value)`` of the build tree: physical nodes by kind, chains by length, tree nodes, pointers and bytes."""
    rows = node_kinds(links, chain_max, embed)
    pointers = F.col("has_next").cast("int") + F.col("has_child").cast("int")
    kind = lambda k: F.col("kind") == k
    size = 1 + F.greatest(F.lit(1), codecs.data_bytes("ditem", 4)) + codecs.data_bytes("pcount", 6) + 5 * pointers
    each = rows.groupBy("kind", F.when(kind("chain"), F.col("length")).otherwise(0).alias("length")).agg(F.count("*").alias("n"), F.sum(pointers).alias("p"), F.sum(size).alias("b"), F.sum((~F.col("has_next") & F.col("has_child") & (F.col("pcount") == 0) & (F.col("ditem") < 256)).cast("int")).alias("plain"))
    return tree_totals(each)


def tree_sums() -> list[Column]:
    """The build tree's sums over rows ``(kind, length, n, p, b, plain)``, one a kind and length: nodes, pointers, bytes as standard nodes, chainable ones."""
    kind = lambda k: F.col("kind") == k
    whole = F.try_divide(F.lit(1), F.col("length"))  # each node's share of its chain
    n = lambda c, x: F.coalesce(F.sum(F.when(c, x)), F.lit(0)).cast("double")
    return [
        n(kind("standard"), F.col("n")).alias("standard"), n(kind("embedded"), F.col("n")).alias("embedded"), n(kind("chain"), F.col("n") * whole).alias("chain"), n(~kind("arrays"), F.col("n")).alias("nodes"),
        (n(kind("standard"), F.col("p")) + n(kind("chain"), F.col("n") * whole)).alias("pointers"), (n(kind("standard"), F.col("plain")) + n(kind("chain"), F.col("n"))).alias("chainable"),
        (n(kind("standard"), F.col("b")) + n(kind("chain"), F.col("n") * whole * (6 + F.col("length")))).alias("bytes"),
        F.collect_list(F.when(kind("chain"), F.struct("length", "n"))).alias("chains"),
    ]


def _value(structure: str, metric, value: Column) -> Column:
    return F.struct(F.lit(structure).alias("structure"), (F.lit(metric) if isinstance(metric, str) else metric).alias("metric"), value.alias("value"))


def tree_values() -> Column:
    """The values that ``tree_sums`` give, as an array."""
    names = ("standard", "embedded", "chain", "nodes", "pointers", "chainable", "bytes")
    chains = F.transform("chains", lambda c: _value("tree", F.format_string("chain_%02d", c["length"]), F.round(c["n"] / c["length"], 0)))
    return F.concat(F.array(*[_value("tree", x, F.round(F.col(x), 0)) for x in names]), chains)


def _rows(one: DataFrame, values: Column, *by: str) -> DataFrame:
    return one.select(*by, F.explode(values).alias("x")).select(*by, "x.*")


def tree_totals(each: DataFrame) -> DataFrame:
    """The build tree's ``(structure, metric, value)`` from ``each(kind, length, n, p, b, plain)``."""
    return _rows(each.agg(*tree_sums()), tree_values())


def array_sizes(nodes: DataFrame) -> DataFrame:
    """``(structure, metric, value)``: bytes of the packed array (ordinal positions), of its columns, and of the variant without items."""
    triples = prefixes.triple_bytes(prefixes.packed_triples(nodes))
    index = prefixes.item_index(triples)
    spans = [x for c in ("ditem", "dpos", "count") for x in (F.min(c).alias(f"lo_{c}"), F.max(c).alias(f"hi_{c}"))]
    one = triples.agg(F.sum(F.col("b_ditem") + F.col("b_dpos") + F.col("b_count")).alias("array"), F.count("*").alias("n"), F.max("item").alias("top"), *spans)
    # the place of a node and of its parent in the whole array, from the clusters' starts
    start = index.select("item", "start")
    placed = triples.join(start, "item").withColumn("above", F.col("item") - F.col("ditem"))
    up = placed.join(start.select(F.col("item").alias("above"), F.col("start").alias("up")), "above", "left")
    distance = F.when(F.col("above") > 0, F.col("start") + F.col("local_pos") - F.col("up") - (F.col("local_pos") - F.col("dpos"))).otherwise(0)
    two = up.agg(F.sum(codecs.varbyte_size(distance) + F.col("b_count")).alias("array_without_item"))
    return array_totals(one.crossJoin(two))  # two single rows


ARRAYS = ("array", "columns", "array_without_item")


def array_bytes(one: DataFrame) -> DataFrame:
    """``one`` with the bytes of ``ARRAYS``, from nodes, largest item, summed bytes and the least and largest value of each column."""
    width = lambda lo, hi: F.when((lo >= 0) & (hi < 1 << 8), 1).when((lo >= -(1 << 7)) & (hi < 1 << 7), 1).when((lo >= 0) & (hi < 1 << 16), 2).when((lo >= -(1 << 15)) & (hi < 1 << 15), 2).when((lo >= 0) & (hi < 1 << 32), 4).when((lo >= -(1 << 31)) & (hi < 1 << 31), 4).otherwise(8)
    cols = sum((width(F.col(f"lo_{c}"), F.col(f"hi_{c}")) for c in ("ditem", "dpos", "count")), F.lit(0))
    return one.withColumns({"array": F.col("array").cast("double"), "columns": (F.col("n") * cols + 8 * (F.col("top") + 2)).cast("double"), "array_without_item": F.col("array_without_item").cast("double")})


def array_totals(one: DataFrame) -> DataFrame:
    """The arrays' ``(structure, metric, value)`` from one such row."""
    return _rows(array_bytes(one), F.array(*[_value(x, "bytes", F.col(x)) for x in ARRAYS]))


def sizes(paths: DataFrame, chain_max: int = 15, embed: bool = True) -> DataFrame:
    """What ``build_tree_sizes`` and ``array_sizes`` say of distinct ``paths``, with bytes a node and the reduction against 40 bytes.

    The figures come from the sorted paths, part by part (``ordered``): no row holds a node's prefix, and no join meets all nodes.
    """
    return sizes_of([paths], chain_max, embed).drop("tree")


def sizes_of(each: list[DataFrame], chain_max: int = 15, embed: bool = True) -> DataFrame:
    """``sizes`` of each of several sets of paths, told apart by ``tree``, their place in the list.

    Trees are sorted one after the other, so that the files of one sort can go before the next, and one pass over the sums gives all
    values: a plan each, with its unions and joins of single rows, cost the driver more than the sums are worth.
    """
    found = reduce(DataFrame.unionByName, [ordered.partial_sizes(p, chain_max, embed).withColumn("tree", F.lit(k)) for k, p in enumerate(each)])
    every = found.sparkSession.range(0, len(each), numPartitions=1).select(F.col("id").cast("int").alias("tree"))  # trees without nodes have sizes as well
    spans = [x for c in ("ditem", "dpos", "count") for x in (F.min(f"lo_{c}").alias(f"lo_{c}"), F.max(f"hi_{c}").alias(f"hi_{c}"))]
    sums = lambda *names: [F.sum(c).alias(c) for c in names]
    by = found.unionByName(every, allowMissingColumns=True).groupBy("tree", "kind", "length").agg(*sums("n", "p", "b", "plain", "array", "array_without_item"), F.max("top").alias("top"), *spans)
    arrays = F.coalesce(F.sum(F.when(F.col("kind") == "arrays", F.col("n"))), F.lit(0)).alias("n")
    one = array_bytes(by.groupBy("tree").agg(*tree_sums(), *sums("array", "array_without_item"), arrays, F.max("top").alias("top"), *spans))
    # without nodes 0 / 0 is no number, as in SQL on doubles; an error in ANSI mode
    ratio = lambda a, b: F.round(F.when(b == 0, F.when(a == 0, F.lit(float("nan")))).otherwise(a / b), 6)
    n, size = F.round("nodes", 0), {"tree": F.round("bytes", 0)} | {x: F.col(x) for x in ARRAYS}
    per = [v for x, b in size.items() for v in (_value(x, "bytes_per_node", ratio(b, n)), _value(x, "reduction", ratio(40 * n, b)))]
    return _rows(one, F.concat(tree_values(), F.array(*[_value(x, "bytes", F.col(x)) for x in ARRAYS], *per)), "tree")


def links_relation(nodes: DataFrame) -> DataFrame:
    """The pointer tree's links as a relation of depth-first numbers: ``(place, item, count, up, down, next, same)``.

    ``place`` counts nodes depth first from 1; ``up`` is the parent, ``down`` the first child, ``next`` the next larger sibling, ``same``
    the next node of the same item; 0 stands for none. Places come from range-sorted counts, not from one window over all nodes.
    """
    first = F.element_at("prefix", 1)
    # nodes under one first item follow each other, so places are numbered inside it and moved by the nodes before
    before = nodes.groupBy(first.alias("head")).agg(F.count("*").alias("n")).withColumn("before", F.sum("n").over(Window.orderBy("head")) - F.col("n")).select("head", "before")
    own = nodes.withColumn("head", first).withColumn("own", F.row_number().over(Window.partitionBy("head").orderBy("prefix")))
    placed = own.join(before, "head").select("prefix", "item", "parent", "count", (F.col("own") + F.col("before")).cast("long").alias("place"))
    up = placed.select(F.col("prefix").alias("parent"), F.col("place").alias("up"))
    down = placed.groupBy("parent").agg(F.min("place").alias("down")).withColumnRenamed("parent", "prefix")
    same = F.lead("place").over(Window.partitionBy("item").orderBy("place"))
    following = F.lead("place").over(Window.partitionBy("parent").orderBy("item"))
    zero = F.lit(0).cast("long")
    out = placed.withColumns({"same": same, "next": following}).join(up, "parent", "left").join(down, "prefix", "left")
    return out.select("place", "item", "count", *(F.coalesce(c, zero).alias(c) for c in ("up", "down", "next", "same")))


def pointer_profile(nodes: DataFrame) -> DataFrame:
    """``(field, zeros, nodes, share)``: leading zero bytes of the seven 32-bit fields of a ternary pointer tree, sorted insertion."""
    links = links_relation(nodes)
    fields = {"item": F.col("item").cast("long"), "count": F.col("count"), "nodelink": F.col("same"), "parent": F.col("up"), "suffix": F.col("down"), "left": F.lit(0).cast("long"), "right": F.col("next")}
    rows = links.select(F.explode(F.array(*[F.struct(F.lit(k).alias("field"), codecs.leading_zero_bytes(v).alias("zeros")) for k, v in fields.items()])).alias("x")).select("x.*")
    total = nodes.agg(F.count("*").alias("n"))
    return rows.groupBy("field", "zeros").agg(F.count("*").alias("nodes")).crossJoin(F.broadcast(total)).select("field", "zeros", "nodes", F.round(F.col("nodes") / F.col("n"), 6).alias("share"))
