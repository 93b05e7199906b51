"""Queries of the itemset engine by name, and the same in SQL for DuckDB."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines
from .operators import growth, layouts, measures, prefixes, rules
from .operators.dictionary import SupportThreshold, dictionary, item_frequencies, transaction_count
from .operators.relational import interval_join
from .operators.transactions import compress_paths, twice
from .session import scratch, ship_code, stored
from .sources import encodings, fimi
from .sources.quest import quest
from .streaming import transactions as streaming

Query = Callable[[SparkSession, str], DataFrame]
#: Relative minimum support of each encoding, as (numerator, denominator).
XI = {
    "basket_brand": (2, 1000), "basket_type": (1, 100), "basket_part": (2, 10_000), "cust_brand": (50, 100), "cust_supp": (15, 100), "orders_attr": (2, 100),
    "user_session": (5, 100), "user_hour": (30, 100), "doc_words": (45, 100), "page_words": (60, 100), "bench_words": (15, 100), "conv_words": (50, 100),
}
ENCODED = encodings.ENCODINGS


def _xi(name: str, share: tuple[int, int] | None = None) -> SupportThreshold:
    a, b = share or XI[name]
    return SupportThreshold(f"{a / b:.6f}", relative=True)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return growth.compact_growth(encodings.basket_brand(ship_code(spark), sf_dir), _xi("basket_brand", (5, 1000)))


# --- SQL: transactions --------------------------------------------------------------------------------

_WORDS = "select distinct {tid} as tid, unnest(list_distinct(regexp_extract_all(lower({text}), '[a-z]+'))) as item from {table}"
TX_SQL = {
    "basket_part": "select distinct l_orderkey as tid, cast(l_partkey as varchar) as item from lineitem",
    "basket_brand": "select distinct l_orderkey as tid, p_brand as item from lineitem join part on p_partkey = l_partkey",
    "basket_type": "select distinct l_orderkey as tid, p_type as item from lineitem join part on p_partkey = l_partkey",
    "cust_brand": "select distinct o_custkey as tid, p_brand as item from lineitem join orders on o_orderkey = l_orderkey join part on p_partkey = l_partkey",
    "cust_supp": "select distinct o_custkey as tid, cast(l_suppkey as varchar) as item from lineitem join orders on o_orderkey = l_orderkey",
    "orders_attr": "select distinct o_orderkey as tid, unnest(['st=' || o_orderstatus, 'pr=' || o_orderpriority, 'yr=' || year(o_orderdate), 'pb=' || cast(floor(o_totalprice / 100000) as bigint), 'sg=' || c_mktsegment, 'nt=' || c_nationkey]) as item from orders join customer on c_custkey = o_custkey",
    "user_hour": "select distinct user_id as tid, event_type || ':' || hour(ts) as item from events",
    "user_session": "select distinct user_id || '/' || session as tid, event_type as item from (select *, sum(cut) over (partition by user_id order by ts, event_id rows unbounded preceding) as session from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) > interval 6 hours then 1 else 0 end as cut from events))",
    "doc_words": _WORDS.format(tid="doc_id", text="text", table="documents"),
    "page_words": _WORDS.format(tid="page_id", text="html", table="pages"),
    "bench_words": _WORDS.format(tid="item_id", text="text", table="benchmark"),
    "conv_words": _WORDS.format(tid="conv_id", text="text", table="conversations"),
}


def _head(name: str, share: tuple[int, int] | None = None, tx: str | None = None) -> str:
    a, b = share or XI[name]
    return f"""with recursive tx as materialized ({tx or TX_SQL[name]}), cnt as (select count(distinct tid) as n from tx),
fr as materialized (select item, count(*) as freq from tx group by item having count(*) * {b} > {a} * (select n from cnt)),
di as materialized (select item, cast(row_number() over (order by freq desc, item) as integer) as id, freq from fr),
pa as materialized (select path, count(*) as weight from (select list(id order by id) as path from tx join di using (item) group by tid) group by path),
nd as materialized (select path[1:k] as prefix, sum(weight) as count, sum(case when k = len(path) then weight else 0 end) as pcount
  from (select path, weight, unnest(range(1, len(path) + 1)) as k from pa) group by 1),
nx as materialized (select prefix, prefix[-1] as item, prefix[1:-2] as parent, cast(count as bigint) as count, cast(pcount as bigint) as pcount,
  prefix[-1] - coalesce(prefix[-2], 0) as ditem, row_number() over (partition by prefix[-1] order by prefix) - 1 as local_pos from nd),
tr as materialized (select a.item, a.local_pos, a.ditem, coalesce(a.local_pos - b.local_pos, 0) as dpos, a.count
  from nx a left join nx b on b.prefix = a.parent)"""


def _sets(name: str, share: tuple[int, int] | None = None, tx: str | None = None, max_size: int = 99) -> str:
    a, b = share or XI[name]
    return f"""with recursive tx as materialized ({tx or TX_SQL[name]}), cnt as (select count(distinct tid) as n from tx),
fr as materialized (select item, list(tid) as t from tx group by item having count(*) * {b} > {a} * (select n from cnt)),
rs as (select item as itemset, item as last, t, 1 as size from fr union all
  select itemset || '|' || item, item, both_, size + 1 from (select rs.itemset, fr.item, rs.size, list_intersect(rs.t, fr.t) as both_
  from rs join fr on fr.item > rs.last where rs.size < {max_size}) where len(both_) * {b} > {a} * (select n from cnt)),
found as (select itemset, cast(size as integer) as size, cast(len(t) as bigint) as support from rs)
"""


_VB = "case when {0} < 128 then 1 when {0} < 16384 then 2 when {0} < 2097152 then 3 when {0} < 268435456 then 4 else 5 end"
_DB = "case when {0} >= 16777216 then 4 when {0} >= 65536 then 3 when {0} >= 256 then 2 when {0} >= 1 then 1 else 0 end"
_ZZ = "(case when dpos >= 0 then 2 * dpos else -2 * dpos - 1 end)"
_FIELDS = "fl as (select unnest([{'f': 'item', 'v': cast(item as bigint)}, {'f': 'count', 'v': count}, {'f': 'ditem', 'v': cast(ditem as bigint)}, {'f': 'pcount', 'v': pcount}]) as z from nx)"


# --- queries ------------------------------------------------------------------------------------------


def _tx(name: str, spark: SparkSession, d: str) -> DataFrame:
    return ENCODED[name](ship_code(spark), d)


def _mined(miner, name: str, share=None, **options) -> Query:
    return lambda spark, d: miner(_tx(name, spark, d), _xi(name, share), **options)


def _found(name: str, spark: SparkSession, d: str, share=None) -> DataFrame:
    return stored(growth.compact_growth(_tx(name, spark, d), _xi(name, share)), "itemsets")


def _nodes(name: str, spark: SparkSession, d: str, share=None) -> DataFrame:
    _, paths, _ = growth.prepared(_tx(name, spark, d), _xi(name, share))
    return prefixes.prefix_relation(paths)


def _paths(name: str, spark: SparkSession, d: str, share=None) -> DataFrame:
    return growth.prepared(_tx(name, spark, d), _xi(name, share))[1]


def _join(c):
    return F.array_join(F.transform(c, lambda x: x.cast("string")), " ")


def _item_freq(name, spark, d):
    tx = _tx(name, spark, d)
    return item_frequencies(tx, _xi(name).min_count(transaction_count(tx)))


def _dictionary(name, spark, d):
    return dictionary(_tx(name, spark, d), _xi(name))[0]


def _encoded(name, spark, d):
    return _paths(name, spark, d).select(_join("path").alias("path"), "weight")


def _prefix_tree(name, spark, d, share=None):
    return prefixes.delta_items(_nodes(name, spark, d, share)).select(_join("prefix").alias("prefix"), "item", "ditem", "count", "pcount")


def _cumulative(name, spark, d):
    return prefixes.cumulative_from_partial(_nodes(name, spark, d)).select(_join("prefix").alias("prefix"), "count")


def _packed(name, spark, d, share=None):
    return prefixes.packed_triples(_nodes(name, spark, d, share))


def _packed_from_arena(name, spark, d):
    """Triples of byte arrays that a worker has converted from a byte arena, read back."""
    import pyarrow as pa

    from .operators.buildtree import build
    from .operators.minearray import to_packed

    def run(key: tuple, table: pa.Table) -> pa.Table:
        flat, bounds, weights = growth.flat_paths(table)
        rows = list(to_packed(build([flat[a:b].tolist() for a, b in zip(bounds[:-1], bounds[1:])], weights.tolist()), "ordinal").rows())
        kinds = (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64())
        return pa.table({c: pa.array([r[k] for r in rows], t) for k, (c, t) in enumerate(zip(("item", "local_pos", "ditem", "dpos", "count"), kinds, strict=True))})

    paths = _paths(name, spark, d).withColumn("shard", F.lit(0))
    return paths.groupBy("shard").applyInArrow(run, "item int, local_pos long, ditem int, dpos long, count long")


def _item_index(name, spark, d):
    return prefixes.item_index(_packed(name, spark, d))


def _item_at(name, spark, d):
    triples = stored(_packed(name, spark, d), "triples")
    n = triples.count()
    return prefixes.item_at(prefixes.item_index(triples), spark.range(n).withColumnRenamed("id", "position"))


def _support_lookup(name, spark, d):
    """Support of the sets of ids {1, 2}, {2, 5}, {1, 3, 7} and one that is nowhere."""
    asked = spark.createDataFrame([([1, 2],), ([2, 5],), ([1, 3, 7],), ([1, 100000],)], "ids array<int>")
    return prefixes.support_of(_nodes(name, spark, d), asked).select(_join("ids").alias("ids"), "support")


def _rules(name, spark, d, confidence=0.25, share=None):
    tx = _tx(name, spark, d)
    return rules.association_rules(_found(name, spark, d, share), transaction_count(tx), confidence)


def _levels(name, spark, d, share=None):
    return measures.level_profile(_found(name, spark, d, share)).select("size", "itemsets")


def _doubled(name, spark, d):
    tx = _tx(name, spark, d)
    return growth.compact_growth(twice(tx), _xi(name))


def _rollup(kind, spark, d):
    """How often brands stand in a customer's orders, by market segment and order year, with subtotals."""
    t = lambda n: spark.read.parquet(f"{d}/{n}.parquet")
    rows = t("lineitem").select("l_orderkey", "l_partkey").join(t("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", F.year("o_orderdate").alias("yr")), "l_orderkey")
    rows = rows.join(t("part").select(F.col("p_partkey").alias("l_partkey"), "p_brand"), "l_partkey").join(t("customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment"), "o_custkey")
    rows = rows.select("o_custkey", "p_brand", "c_mktsegment", "yr").distinct()
    by = rows.rollup("c_mktsegment", "yr") if kind == "rollup" else rows.cube("c_mktsegment", "yr")
    return by.agg(F.count("*").alias("pairs"), F.countDistinct("o_custkey").alias("customers"))


def _fimi(name, spark, d):
    """Item counts after writing the transactions as text and reading them back."""
    path = scratch(spark, "fimi")
    fimi.write_text(_tx(name, spark, d), path, "gzip")
    return fimi.read_text(spark, path).groupBy("item").agg(F.count("*").alias("freq"))


def _windows(kind, spark, d):
    events = spark.read.parquet(f"{d}/events.parquet")
    sets = streaming.windowed_transactions(events, kind, "6 hours", "3 hours" if kind == "sliding" else None)
    fmt = "yyyy-MM-dd HH:mm:ss"
    return sets.select("user_id", F.date_format("w_start", fmt).alias("w_start"), F.array_join("items", "|").alias("items"))


def _stream_itemsets(spark, d):
    """Itemsets of tumbling windows, collected by a stream into shared storage and mined when it has ended."""
    ship_code(spark)
    source = spark.read.parquet(f"{d}/events.parquet")
    folder, mark = scratch(spark, "events"), scratch(spark, "stream")
    source.select("user_id", "event_type", "ts").repartition(2).write.parquet(folder)
    rows = spark.readStream.schema(spark.read.parquet(folder).schema).parquet(folder)
    sets = streaming.windowed_transactions(rows, "tumbling", "6 hours", late="400 days")
    out = scratch(spark, "windows")
    query = sets.writeStream.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(out)).option("checkpointLocation", mark).outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    tx = streaming.as_long(spark.read.parquet(out))
    return growth.compact_growth(tx, SupportThreshold("0.05", relative=True))


_T6 = "select distinct user_id || '/' || cast(time_bucket(interval 6 hours, ts, timestamp '1970-01-01') as varchar) as tid, event_type as item from events where user_id is not null and event_type is not null and ts is not null"

GRID = {"basket_part": (7, 10_000), "cust_brand": (31, 10_000), "orders_attr": (31, 10_000), "user_hour": (100, 1000), "doc_words": (10, 100)}


def _sizes(name, share, spark, d, **options):
    """Sizes of build tree, packed array, columns and the array without items."""
    # the transactions are counted, their items counted and their paths joined from one table, not made anew each time
    paths = growth.prepared(stored(_tx(name, spark, d), "transactions"), _xi(name, share))[1]
    return layouts.sizes(stored(paths, "paths"), **options).withColumn("dataset", F.lit(name))


def _built_sizes(name, share, spark, d, **options):
    """The same measured on byte arenas built in a worker (insertion orders and byte positions change physical bytes)."""
    out = measures.structure_sizes(_paths(name, spark, d, share), **options)
    return out.where(~F.col("metric").endswith("seconds")).withColumn("dataset", F.lit(name))


def _quest_tx(spark, d, share=None):
    """Generated baskets of 20,000 items and mean length 100, one for each 500 line items of the tables."""
    rows = spark.read.parquet(f"{d}/lineitem.parquet").count()
    return quest(ship_code(spark), max(100, rows // 500))


def _quest_sizes(copies, share, spark, d):
    tx = _quest_tx(spark, d)
    paths = growth.prepared(twice(tx) if copies == 2 else tx, SupportThreshold(share, relative=True))[1]
    return layouts.sizes(stored(paths, "paths"))


def _mine_counts(kernel, spark, d):
    """Sets that a miner finds, and the nodes of the prefix tree it starts from."""
    tx, xi = stored(_tx("cust_brand", spark, d), "mined"), _xi("cust_brand", (60, 100))
    found = growth.compact_growth(tx, xi, kernel=kernel)
    nodes = prefixes.prefix_relation(growth.prepared(tx, xi)[1])
    per = found.groupBy(F.concat(F.lit("sets_"), F.format_string("%02d", "size")).alias("metric")).agg(F.count("*").cast("double").alias("value"))
    total = nodes.agg(F.count("*").cast("double").alias("value")).select(F.lit("nodes").alias("metric"), "value")
    return per.unionByName(total)


def _mine_memory(spark, d):
    """Live bytes of whole mining runs as Python's allocator counts them, all kernels, one tree; peak and mean."""
    tx = stored(_tx("cust_brand", spark, d), "mined")
    return _stack([("cust_brand", "70/100", measures.mining_profile(tx, _xi("cust_brand", (70, 100)), k, traced=True).where("metric in ('itemsets', 'nodes', 'peak_bytes', 'mean_bytes', 'model_peak_bytes')")) for k in MEMORY_KERNELS])


MEMORY_KERNELS = ("compact", "compact_bytes", "pointer", "tiny", "array", "ordered_nocond", "vertical", "ascending", "patricia", "counttree")


def _stack(rows: list[tuple[str, str, DataFrame]]) -> DataFrame:
    out = None
    for dataset, xi, df in rows:
        one = df.select(F.lit(dataset).alias("dataset"), F.lit(xi).alias("xi"), "structure", "metric", "value")
        out = one if out is None else out.unionByName(one)
    return out


def _tree_sizes(name, spark, d):
    """Sizes of build tree, packed array and variants at minimum supports of 0.31, 0.07 and 0.01 %."""
    paths = _paths_by_share(stored(_tx(name, spark, d), "transactions"), [_xi(name, x) for x in TREE_SHARES])
    own = list({id(p): p for p in paths}.values())  # shares that keep the same items have one tree
    label = [F.when(F.col("tree") == own.index(p), F.lit(f"{a}/{b}")) for (a, b), p in zip(TREE_SHARES, paths, strict=True)]
    return layouts.sizes_of(own).select(F.lit(name).alias("dataset"), F.explode(F.array_compact(F.array(*label))).alias("xi"), "structure", "metric", "value")


def _paths_by_share(tx, shares):
    """Stored paths at each of ``shares``, from one encoding at the least: ids go by descending count, so those that a larger share keeps come first."""
    n = transaction_count(tx)
    least = [x.min_count(n) for x in shares]
    items, paths, _ = growth.prepared(tx, SupportThreshold(min(least), rule="at_least"))
    every, out = stored(paths, "paths"), {}
    tops = items.agg(*(F.count(F.when(F.col("freq") >= x, 1)).alias(str(x)) for x in set(least))).first()
    for x in set(least):
        top = tops[str(x)]
        if top not in out:
            cut = every.select(F.filter("path", lambda i: i <= top).alias("path"), "weight").where(F.size("path") > 0)
            out[top] = every if top == tops[str(min(least))] else stored(compress_paths(cut), "paths")
    return [out[tops[str(x)]] for x in least]


TREE_SHARES = ((31, 10_000), (7, 10_000), (1, 10_000))


def _sweep_build(name, shares, spark, d):
    """Worker seconds and bytes of building and converting, by number of nodes."""
    paths = _paths_by_share(stored(_tx(name, spark, d), "transactions"), [_xi(name, x) for x in shares])
    sizes = measures.structure_sizes_of(paths).where("metric in ('nodes', 'bytes', 'build_seconds', 'convert_seconds')")
    xi = F.element_at(F.array(*[F.lit(f"{a}/{b}") for a, b in shares]), F.col("tree") + 1)
    return sizes.select(F.lit(name).alias("dataset"), xi.alias("xi"), "structure", "metric", "value")


def _sweep_mine(name, shares, kernels, spark, d):
    """Worker seconds, live bytes and nodes of whole mining runs, by minimum support and kernel."""
    tx = stored(_tx(name, spark, d), "sweep")
    return _stack([(name, f"{a}/{b}", measures.mining_profile(tx, _xi(name, (a, b)), k)) for a, b in shares for k in kernels])


def _doubled_miners(name, share, kernels, spark, d):
    """The same runs on the data and on the data twice: nodes and itemsets stay, occurrence lists double."""
    tx = stored(_tx(name, spark, d), "once")
    both = stored(twice(tx), "doubled")
    return _stack([(f"{name}_{label}", f"{share[0]}/{share[1]}", measures.mining_profile(data, _xi(name, share), k)) for label, data in (("1x", tx), ("2x", both)) for k in kernels])


def _sweep_build_quest(spark, d):
    tx = stored(_quest_tx(spark, d), "quest")
    return _stack([("quest", x, measures.structure_sizes(growth.prepared(tx, SupportThreshold(x, relative=True))[1], order="balanced").where("metric in ('nodes', 'bytes', 'build_seconds', 'convert_seconds', 'scan_seconds')")) for x in ("0.08", "0.06", "0.04", "0.02")])


#: Options of the build tree whose effect follows from the logical tree.
ABLATIONS = {"none": {}, "no_embed": {"embed": False}, "no_chain": {"chain_max": 0}, "chain_31": {"chain_max": 31}}


def _ablation(label, spark, d):
    """Build tree bytes without item differences, with cumulative counts, in other insertion orders; array bytes with byte positions."""
    if label in ("no_delta", "cumulative"):
        links = layouts.tree_links(stored(_paths("cust_brand", spark, d, (60, 100)), "paths"))
        links = links.withColumn("ditem", F.col("item")) if label == "no_delta" else links.withColumn("pcount", F.col("count"))
        # a cumulative count is never 0, so no node can stand in a chain
        return layouts.build_tree_sizes(links, 0 if label == "cumulative" else 15).withColumn("dataset", F.lit("cust_brand"))
    return _built_sizes("cust_brand", (60, 100), spark, d, **({"position": "byte"} if label == "byte_positions" else {"order": label}))


def _prices_within(spark, d):
    """Parts by the price span that each order's total, a thousandth of it, falls into: an interval join, counted by brand."""
    parts = spark.read.parquet(f"{d}/part.parquet").select("p_brand", F.col("p_retailprice").cast("double").alias("low"), (F.col("p_retailprice").cast("double") + 1).alias("high"))
    asked = spark.read.parquet(f"{d}/orders.parquet").select((F.col("o_totalprice").cast("double") / 100).alias("at"))
    return interval_join(asked, parts, "at", "low", "high", bin_size=8.0).groupBy("p_brand").agg(F.count("*").alias("pairs"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for name in ENCODED:
        out[f"profile_{name}"] = lambda s, d, n=name: measures.dataset_profile(_tx(n, s, d))
    for name in ("basket_brand", "doc_words"):
        out[f"item_freq_{name}"] = partial(_item_freq, name)
        out[f"dictionary_{name}"] = partial(_dictionary, name)
    for name in ("basket_brand", "cust_brand"):
        out[f"encoded_paths_{name}"] = partial(_encoded, name)
        out[f"packed_triples_{name}"] = partial(_packed, name)
    for name in ("basket_brand", "cust_brand", "doc_words"):
        out[f"prefix_tree_{name}"] = partial(_prefix_tree, name)
    out["cumulative_from_partial_cust_brand"] = partial(_cumulative, "cust_brand")
    out["packed_from_arena_basket_brand"] = partial(_packed_from_arena, "basket_brand")
    out["packed_item_index_basket_brand"] = partial(_item_index, "basket_brand")
    out["packed_item_at_basket_type"] = partial(_item_at, "basket_type")
    out["support_lookup"] = partial(_support_lookup, "basket_brand")
    for kind in ("pointer", "cbt"):
        out[f"leading_zero_{kind}"] = lambda s, d, k=kind: measures.leading_zero_profile(_nodes("doc_words", s, d, (10, 100)), k).select("field", "zeros", "nodes", "share")
    out["pointer_profile"] = lambda s, d: layouts.pointer_profile(_nodes("doc_words", s, d, (10, 100)))
    out["zero_byte_share"] = lambda s, d: measures.zero_byte_share(layouts.pointer_profile(_nodes("doc_words", s, d, (10, 100))))
    out["tree_links_basket_brand"] = lambda s, d: layouts.links_relation(_nodes("basket_brand", s, d))
    for name in ("cust_brand", "doc_words"):
        out[f"pcount_profile_{name}"] = lambda s, d, n=name: measures.pcount_profile(_nodes(n, s, d))
        out[f"count_delta_study_{name}"] = lambda s, d, n=name: measures.count_delta_study(_nodes(n, s, d))
    out["codec_study"] = lambda s, d: measures.codec_study(_nodes("cust_brand", s, d))
    out["entropy_bound"] = lambda s, d: measures.entropy_bound(_nodes("cust_brand", s, d))
    for name in ("basket_brand", "cust_brand"):
        out[f"pma_node_size_{name}"] = lambda s, d, n=name: measures.pma_node_size(_nodes(n, s, d))
    for name in ("basket_brand", "basket_type", "basket_part", "cust_brand", "orders_attr", "user_session", "doc_words", "bench_words"):
        out[f"compact_growth_{name}"] = _mined(growth.compact_growth, name)
    for name in ("basket_brand", "basket_type", "cust_brand", "doc_words"):
        out[f"projected_growth_{name}"] = _mined(growth.projected_growth, name)
        out[f"hybrid_growth_{name}"] = _mined(growth.hybrid_growth, name, budget=2_000)
    for miner, run in baselines.MINERS.items():
        if f"{miner}_basket_type" not in out:
            out[f"{miner}_basket_type"] = _mined(run, "basket_type")
        if miner not in ("topdown", "brute_force"):
            if f"{miner}_basket_brand" not in out:
                out[f"{miner}_basket_brand"] = _mined(run, "basket_brand")
            out[f"{miner}_cust_brand_60"] = _mined(run, "cust_brand", (60, 100))
    out["itemset_levels_doc_words"] = partial(_levels, "doc_words", share=(40, 100))
    out["topk_itemsets_basket_brand"] = lambda s, d: rules.top_k(_found("basket_brand", s, d), 10)
    out["maximal_basket_brand"] = lambda s, d: rules.maximal(_found("basket_brand", s, d))
    out["closed_basket_brand"] = lambda s, d: rules.closed(_found("basket_brand", s, d))
    out["constrained_basket_type"] = lambda s, d: rules.constrained(_found("basket_type", s, d), least=2, most=3)
    for name in ("basket_brand", "basket_type"):
        out[f"rules_{name}"] = partial(_rules, name, confidence=0.1)
    out["also_bought"] = lambda s, d: rules.also_bought(_found("basket_brand", s, d), "Brand#11")
    out["doubled_data_basket_type"] = partial(_doubled, "basket_type")
    out["support_rollup"] = partial(_rollup, "rollup")
    out["support_cube"] = partial(_rollup, "cube")
    out["fimi_roundtrip"] = partial(_fimi, "basket_part")
    for kind in ("tumbling", "sliding"):
        out[f"{kind}_transactions"] = partial(_windows, kind)
    out["stream_itemsets"] = _stream_itemsets
    for name, share in GRID.items():
        out[f"cbt_node_size_{name}"] = partial(_sizes, name, share)
    for name in ("basket_part", "cust_brand", "orders_attr", "user_hour", "doc_words", "cust_supp"):
        out[f"tree_sizes_{name}"] = partial(_tree_sizes, name)
    for name, shares in {"cust_supp": ((40, 100), (30, 100), (20, 100), (10, 100)), "doc_words": ((40, 100), (20, 100), (10, 100), (25, 1000))}.items():
        out[f"sweep_build_{name}"] = partial(_sweep_build, name, shares)
    out["sweep_build_quest"] = _sweep_build_quest
    out["sweep_mine_cust_brand"] = partial(_sweep_mine, "cust_brand", ((70, 100), (60, 100), (55, 100), (50, 100)), ("compact", "compact_bytes", "pointer"))
    out["compare_miners_cust_brand"] = partial(_sweep_mine, "cust_brand", ((80, 100), (70, 100), (65, 100), (60, 100)), ("compact", "pointer", "tiny", "counttree", "array", "ordered_nocond", "vertical", "ascending", "patricia"))
    out["doubled_miners_cust_brand"] = partial(_doubled_miners, "cust_brand", (60, 100), ("compact", "array", "vertical", "ascending"))
    for copies in (1, 2):
        out[f"cbt_node_size_quest_{copies}x"] = partial(_quest_sizes, copies, "0.02")
    for label, options in ABLATIONS.items():
        out[f"ablation_{label}"] = partial(_sizes, "cust_brand", (60, 100), **options)
    for label in ("no_delta", "cumulative", "balanced", "count_desc", "byte_positions"):
        out[f"ablation_{label}"] = partial(_ablation, label)
    for kernel in MEMORY_KERNELS:
        out[f"mine_counts_{kernel}"] = partial(_mine_counts, kernel)
    out["mine_memory"] = _mine_memory
    out["prices_within"] = _prices_within
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for name, tx in TX_SQL.items():
        out[f"profile_{name}"] = f"""with tx as ({tx}), per as (select tid, count(*) as n, sum(length(item) + 1) as b from tx group by tid), fq as (select item, count(*) as f from tx group by item)
select (select count(*) from per) as transactions, (select round(avg(n), 4) from per) as mean_length, (select max(n) from per) as max_length,
(select count(*) from fq) as items, (select max(f) from fq) as top_freq, (select round(sum(b) / sum(n), 4) from per) as text_bytes_per_item"""
    for name in ("basket_brand", "doc_words"):
        out[f"item_freq_{name}"] = _head(name) + " select item, freq from fr"
        out[f"dictionary_{name}"] = _head(name) + " select item, id, freq from di"
    for name in ("basket_brand", "cust_brand"):
        out[f"encoded_paths_{name}"] = _head(name) + " select array_to_string(path, ' ') as path, weight from pa"
        out[f"packed_triples_{name}"] = _head(name) + " select item, local_pos, ditem, dpos, count from tr"
    for name in ("basket_brand", "cust_brand", "doc_words"):
        out[f"prefix_tree_{name}"] = _head(name) + " select array_to_string(prefix, ' ') as prefix, item, ditem, count, pcount from nx"
    out["cumulative_from_partial_cust_brand"] = _head("cust_brand") + " select array_to_string(prefix, ' ') as prefix, count from nx"
    out["packed_from_arena_basket_brand"] = out["packed_triples_basket_brand"]
    index = ", ix as (select item, cast(sum(count(*)) over (order by item) - count(*) as bigint) as start, count(*) as n_nodes from tr group by item)"
    out["packed_item_index_basket_brand"] = _head("basket_brand") + index + " select item, start, n_nodes from ix"
    out["packed_item_at_basket_type"] = _head("basket_type") + index + " select unnest(range(start, start + n_nodes)) as position, item from ix"
    out["support_lookup"] = _head("basket_brand") + """ select s.ids, cast(count(t.tid) as bigint) as support from (values ('1 2', [1, 2]), ('2 5', [2, 5]), ('1 3 7', [1, 3, 7]), ('1 100000', [1, 100000])) s(ids, v)
left join (select tid, list(id) as path from tx join di using (item) group by tid) t on list_has_all(t.path, s.v) group by s.ids"""
    for kind, fields in {"pointer": ("item", "count"), "cbt": ("ditem", "pcount")}.items():
        names = ", ".join(f"'{f}'" for f in fields)
        out[f"leading_zero_{kind}"] = _head("doc_words", (10, 100)) + f""", {_FIELDS} select z.f as field, cast(4 - {_DB.format('z.v')} as integer) as zeros, count(*) as nodes, round(count(*) / (select count(*) from nx), 6) as share
from fl where z.f in ({names}) group by 1, 2"""
    for name in ("cust_brand", "doc_words"):
        out[f"pcount_profile_{name}"] = _head(name) + " select count(*) as nodes, round(avg(pcount), 6) as mean_pcount, round(avg(case when pcount = 0 then 1.0 else 0.0 end), 6) as zero_share, cast(sum(pcount) as bigint) as total from nx"
        out[f"count_delta_study_{name}"] = _head(name) + """ select count(*) as nodes, round(avg(case when b.count - a.count > a.count then 1.0 else 0.0 end), 6) as delta_larger, round(avg(case when b.count = a.count then 1.0 else 0.0 end), 6) as "equal"
from nx a join nx b on b.prefix = a.parent"""
    sizes = f"[{{'c': 'fixed4', 'b': 32}}, {{'c': 'zbs3', 'b': 3 + 8 * ({_DB.format('z.v')})}}, {{'c': 'zbs2', 'b': 2 + 8 * greatest(1, {_DB.format('z.v')})}}, {{'c': 'varbyte', 'b': 8 * ({_VB.format('z.v')})}}, {{'c': 'presence', 'b': case when z.v > 0 then 33 else 1 end}}]"
    out["codec_study"] = _head("cust_brand") + f", {_FIELDS}, sz as (select z.f as field, unnest({sizes}) as y from fl) select field, y.c as codec, cast(ceil(sum(y.b) / 8) as bigint) as total_bytes from sz group by 1, 2"
    out["entropy_bound"] = _head("cust_brand") + f", {_FIELDS}, pv as (select z.f as field, z.v, count(*) as c from fl group by 1, 2) select field, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) as bits from pv group by 1"
    for name in ("basket_brand", "cust_brand"):
        out[f"pma_node_size_{name}"] = _head(name) + f""", bz as (select {_VB.format('ditem')} as x, {_VB.format(_ZZ)} as y, {_VB.format('count')} as z from tr)
select count(*) as nodes, round(sum(x) / count(*), 6) as ditem_bytes, round(sum(y) / count(*), 6) as dpos_bytes, round(sum(z) / count(*), 6) as count_bytes, round(sum(x + y + z) / count(*), 6) as bytes_per_node, round(40 * count(*) / sum(x + y + z), 4) as reduction from bz"""
    for q in queries():
        for name in sorted(XI, key=len, reverse=True):
            share = None
            if q.endswith("_cust_brand_60"):
                name, share = "cust_brand", (60, 100)
            if q.endswith(f"_{name}") or share:
                miner = q.removesuffix("_60").removesuffix(f"_{name}")
                if miner in baselines.MINERS:
                    out[q] = _sets(name, share) + " select itemset, size, support from found"
                break
    sup = "(select unnest(string_split(itemset, '|')) as x, itemset, support from found where size > 1)"
    less = "array_to_string(list_filter(string_split(itemset, '|'), lambda y: y <> x), '|')"
    out["itemset_levels_doc_words"] = _sets("doc_words", (40, 100)) + " select size, count(*) as itemsets from found group by size"
    out["topk_itemsets_basket_brand"] = _sets("basket_brand") + " select * from (select itemset, size, support, cast(row_number() over (partition by size order by support desc, itemset) as integer) as rank from found) where rank <= 10"
    out["maximal_basket_brand"] = _sets("basket_brand") + f" select itemset, size, support from found where itemset not in (select {less} from {sup})"
    out["closed_basket_brand"] = _sets("basket_brand") + f" select itemset, size, support from found where (itemset, support) not in (select ({less}, support) from {sup})"
    out["constrained_basket_type"] = _sets("basket_type") + " select itemset, size, support from found where size between 2 and 3"
    for name in ("basket_brand", "basket_type"):
        out[f"rules_{name}"] = _sets(name) + f""", rl as (select {less} as antecedent, x as consequent, support from {sup})
select antecedent, consequent, rl.support, round(rl.support / a.support, 6) as confidence, round(rl.support / a.support * n / c.support, 6) as lift, round(rl.support / n - a.support * c.support / (cast(n as double) * n), 6) as leverage
from rl join found a on a.itemset = antecedent join found c on c.itemset = consequent, cnt where rl.support / a.support >= 0.1"""
    out["also_bought"] = _sets("basket_brand", max_size=2) + " select array_to_string(list_filter(string_split(itemset, '|'), lambda y: y <> 'Brand#11'), '|') as other, support from found where size = 2 and list_contains(string_split(itemset, '|'), 'Brand#11') order by support desc, other limit 10"
    tx = f"select tid || '/' || k as tid, item from ({TX_SQL['basket_type']}), range(1, 3) r(k)"
    out["doubled_data_basket_type"] = _sets("basket_type", tx=tx) + " select itemset, size, support from found"
    for kind in ("rollup", "cube"):
        out[f"support_{kind}"] = f"""select c_mktsegment, yr, count(*) as pairs, count(distinct o_custkey) as customers from (select distinct o_custkey, p_brand, c_mktsegment, cast(year(o_orderdate) as integer) as yr
from lineitem join orders on o_orderkey = l_orderkey join part on p_partkey = l_partkey join customer on c_custkey = o_custkey) group by {kind}(c_mktsegment, yr)"""
    out["fimi_roundtrip"] = f"select item, count(*) as freq from ({TX_SQL['basket_part']}) group by item"
    body = "select user_id, strftime({w}, '%Y-%m-%d %H:%M:%S') as w_start, array_to_string(list(distinct event_type order by event_type), '|') as items from {t} where user_id is not null and event_type is not null and ts is not null group by user_id, {w}"
    six = "time_bucket(interval {h} hours, ts, timestamp '1970-01-01')"
    out["tumbling_transactions"] = body.format(w=six.format(h=6), t="events")
    slid = f"(select user_id, event_type, ts, unnest([{six.format(h=3)}, {six.format(h=3)} - interval 3 hours]) as w from events)"
    out["sliding_transactions"] = body.format(w="w", t=slid)
    out["stream_itemsets"] = _sets("user_session", (5, 100), _T6) + " select itemset, size, support from found"
    profile = _head("doc_words", (10, 100)) + f""", {_LINKS}, pf as (select unnest([{{'f': 'item', 'v': cast(item as bigint)}}, {{'f': 'count', 'v': count}}, {{'f': 'nodelink', 'v': same}}, {{'f': 'parent', 'v': up}}, {{'f': 'suffix', 'v': down}},
  {{'f': 'left', 'v': 0}}, {{'f': 'right', 'v': next}}]) as z from lk),
pp as (select z.f as field, cast(4 - {_DB.format('z.v')} as integer) as zeros, count(*) as nodes from pf group by 1, 2)"""
    out["pointer_profile"] = profile + " select field, zeros, nodes, round(nodes / (select count(*) from nx), 6) as share from pp"
    out["zero_byte_share"] = profile + " select round(sum(zeros * nodes) / (4 * sum(nodes)), 6) as zero_byte_share from pp"
    out["tree_links_basket_brand"] = _head("basket_brand") + f", {_LINKS} select place, item, count, up, down, next, same from lk"
    for name, share in GRID.items():
        out[f"cbt_node_size_{name}"] = _sizes_sql(_head(name, share)) + f" select structure, metric, value, '{name}' as dataset from sz"
    for name in ("basket_part", "cust_brand", "orders_attr", "user_hour", "doc_words", "cust_supp"):
        rows = " union all ".join(f"select * from ({_sizes_sql(_head(name, x))} select '{name}' as dataset, '{x[0]}/{x[1]}' as xi, structure, metric, value from sz)" for x in TREE_SHARES)
        out[f"tree_sizes_{name}"] = rows
    for label, options in ABLATIONS.items():
        out[f"ablation_{label}"] = _sizes_sql(_head("cust_brand", (60, 100)), **options) + " select structure, metric, value, 'cust_brand' as dataset from sz"
    only = " select structure, metric, value, 'cust_brand' as dataset from sz where structure = 'tree' and metric not in ('bytes_per_node', 'reduction')"
    out["ablation_no_delta"] = _sizes_sql(_head("cust_brand", (60, 100)), ditem="item") + only
    out["ablation_cumulative"] = _sizes_sql(_head("cust_brand", (60, 100)), chain_max=0, pcount="count") + only
    for kernel in MEMORY_KERNELS:
        out[f"mine_counts_{kernel}"] = f"""select 'sets_' || lpad(cast(size as varchar), 2, '0') as metric, cast(count(*) as double) as value from ({_sets('cust_brand', (60, 100))} select * from found) group by size
union all select 'nodes', cast(count(*) as double) from ({_head('cust_brand', (60, 100))} select * from nx)"""
    out["prices_within"] = "select p_brand, count(*) as pairs from (select cast(o_totalprice as double) / 100 as x from orders) join part on x >= cast(p_retailprice as double) and x < cast(p_retailprice as double) + 1 group by p_brand"
    return out


#: Depth-first links of the pointer tree.
_LINKS = """pl as materialized (select *, row_number() over (order by prefix) as place from nx),
lk as materialized (select a.place, a.item, a.count, coalesce(b.place, 0) as up, coalesce((select min(c.place) from pl c where c.parent = a.prefix), 0) as down,
  coalesce(lead(a.place) over (partition by a.parent order by a.item), 0) as next, coalesce(lead(a.place) over (partition by a.item order by a.place), 0) as same from pl a left join pl b on b.prefix = a.parent)"""


def _sizes_sql(head: str, chain_max: int = 15, embed: bool = True, ditem: str = "ditem", pcount: str = "pcount") -> str:
    """SQL up to ``sz(structure, metric, value)``: what the arena holds after lexicographic insertion, and the arrays' bytes."""
    small = f"{ditem} < 256 and len(prefix) < len(least)" if chain_max > 1 else "false"
    return head + f""",
ft as materialized (select path[1:k] as prefix, min(path) as least, max(len(path)) as deepest from (select path, unnest(range(1, len(path) + 1)) as k from pa) group by 1),
kn as materialized (select nx.*, least, deepest > len(nx.prefix) as has_child, item < max(item) over (partition by parent) as has_next from nx join ft using (prefix)),
k1 as (select *, {small} as small, len(prefix) - row_number() over (partition by least, {small} order by len(prefix)) as run from kn),
k2 as (select *, (row_number() over (partition by least, small, run order by len(prefix)) - 1) // {max(1, chain_max)} as grp from k1),
k3 as (select *, small and not has_next as plain, len(prefix) - row_number() over (partition by least, run, grp, small and not has_next order by len(prefix)) as piece from k2),
k4 as (select *, case when plain then count(*) over (partition by least, run, grp, plain, piece) else 0 end as length from k3),
k5 as materialized (select *, case when not has_child and not has_next and {ditem} < 256 and {pcount} < 16777216 and {str(embed).lower()} then 'embedded' when length > 1 then 'chain' else 'standard' end as kind,
  cast(has_child as integer) + cast(has_next as integer) as ptr from k4),
tz as (select unnest([{{'m': 'standard', 'v': count(*) filter (kind = 'standard')}}, {{'m': 'embedded', 'v': count(*) filter (kind = 'embedded')}}, {{'m': 'chain', 'v': coalesce(sum(1 / length) filter (kind = 'chain'), 0)}}, {{'m': 'nodes', 'v': count(*)}},
  {{'m': 'pointers', 'v': coalesce(sum(ptr) filter (kind = 'standard'), 0) + coalesce(sum(1 / length) filter (kind = 'chain'), 0)}},
  {{'m': 'chainable', 'v': count(*) filter (kind = 'chain' or kind = 'standard' and not has_next and has_child and {pcount} = 0 and {ditem} < 256)}},
  {{'m': 'bytes', 'v': coalesce(sum(1 + greatest(1, {_DB.format(ditem)}) + {_DB.format(pcount)} + 5 * ptr) filter (kind = 'standard'), 0) + coalesce(sum((6 + length) / length) filter (kind = 'chain'), 0)}}]) as z from k5),
tg as (select *, cast(sum(c) over (order by item) - c as bigint) as start from (select item, count(*) as c from tr group by item)),
td as (select tr.*, case when tr.item = tr.ditem then 0 else g.start + local_pos - u.start - (local_pos - dpos) end as distance from tr join tg g on g.item = tr.item left join tg u on u.item = tr.item - tr.ditem),
wd as (select unnest([{{'lo': min(ditem), 'hi': max(ditem)}}, {{'lo': min(dpos), 'hi': max(dpos)}}, {{'lo': min(count), 'hi': max(count)}}]) as w from tr),
cw as (select sum(case when w.lo >= 0 and w.hi < 256 or w.lo >= -128 and w.hi < 128 then 1 when w.lo >= 0 and w.hi < 65536 or w.lo >= -32768 and w.hi < 32768 then 2 else 4 end) as w from wd),
bz as materialized (select structure, metric, cast(round(value) as double) as value from (select 'tree' as structure, z.m as metric, z.v as value from tz
  union all select 'tree', 'chain_' || lpad(cast(length as varchar), 2, '0'), count(*) / length from k5 where kind = 'chain' group by length
  union all select 'array', 'bytes', sum({_VB.format('ditem')} + {_VB.format(_ZZ)} + {_VB.format('count')}) from tr
  union all select 'columns', 'bytes', count(*) * (select w from cw) + 8 * (max(item) + 2) from tr
  union all select 'array_without_item', 'bytes', sum({_VB.format('distance')} + {_VB.format('count')}) from td)),
sz as (select * from bz union all select structure, 'bytes_per_node', round(value / (select value from bz where metric = 'nodes'), 6) from bz where metric = 'bytes'
  union all select structure, 'reduction', round(40 * (select value from bz where metric = 'nodes') / value, 6) from bz where metric = 'bytes')"""

