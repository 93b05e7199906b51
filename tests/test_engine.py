import pytest
from pyspark.sql import functions as F

from itemset_engine import baselines
from itemset_engine.operators import growth, measures, prefixes, rules
from itemset_engine.operators.dictionary import SupportThreshold, build_dictionary
from itemset_engine.operators.relational import brute_force_local
from itemset_engine.operators.transactions import filter_items, from_table, from_wide, twice, with_item
from itemset_engine.plans import planner
from itemset_engine.session import scratch
from itemset_engine.sources import encodings, fimi
from itemset_engine.sources.quest import quest


@pytest.fixture(scope="module")
def tx(spark):
    rows = [(t, f"i{i}") for t in range(60) for i in range(1, 8) if (t * 7 + i * i * 3) % (i + 2) < 2]
    rows += [(1, "i1"), (2, None), (None, "i1"), (99, "rare")]
    return from_table(spark.createDataFrame(rows, "t long, i string"), "t", "i").cache()


def sets(tx):
    out = {}
    for r in tx.collect():
        out.setdefault(r.tid, set()).add(r.item)
    return list(out.values())


def as_dict(df):
    rows = df.collect()
    out = {r.itemset: r.support for r in rows}
    assert len(out) == len(rows) and all(r.size == r.itemset.count("|") + 1 for r in rows)
    return out


def test_threshold():
    assert SupportThreshold(80000).min_count(0) == 80001
    assert SupportThreshold("0.1", relative=True).min_count(30) == 4
    assert SupportThreshold("0.1", relative=True, rule="at_least").min_count(30) == 3
    assert SupportThreshold("0.1", relative=True, rule="at_least").min_count(31) == 4
    assert SupportThreshold(0).min_count(0) == 1


@pytest.mark.parametrize("miner", list(baselines.MINERS))
@pytest.mark.parametrize("xi", [5, 1000])
def test_miners(tx, miner, xi):
    assert as_dict(baselines.MINERS[miner](tx, SupportThreshold(xi))) == brute_force_local(sets(tx), xi + 1, 7 if miner != "brute_force" else 6)


def test_empty_and_ties(spark, tx):
    none = tx.where("item = 'nothing'")
    for miner in ("compact_growth", "projected_growth", "hybrid_growth", "apriori"):
        assert not baselines.MINERS[miner](none, SupportThreshold(1)).collect()
    freq = spark.createDataFrame([("b", 3), ("a", 3), ("c", 9), ("d", 1)], "item string, freq long")
    assert {r.item: r.id for r in build_dictionary(freq).collect()} == {"c": 1, "a": 2, "b": 3, "d": 4}


def test_shards_and_options_do_not_matter(tx):
    want = as_dict(growth.single_growth(tx, SupportThreshold(5)))
    for k in (2, 3, 50):
        assert as_dict(growth.compact_growth(tx, SupportThreshold(5), shards=k)) == want
    for budget in (1, 20, 10**6):
        assert as_dict(growth.hybrid_growth(tx, SupportThreshold(5), budget=budget)) == want
    assert as_dict(growth.hybrid_growth(tx, SupportThreshold(5), budget=20, max_size=2)) == {s: c for s, c in want.items() if s.count("|") < 2}
    frequent = growth.prepared(tx, SupportThreshold(5))[0]
    assert as_dict(growth.compact_growth(filter_items(tx, frequent), SupportThreshold(5))) == want
    both = as_dict(growth.compact_growth(twice(tx), SupportThreshold(11)))
    assert both == {s: 2 * c for s, c in want.items()}


def test_relations(spark, tx):
    _, paths, _ = growth.prepared(tx, SupportThreshold(5))
    nodes = prefixes.prefix_relation(paths).cache()
    assert nodes.agg(F.sum("pcount")).first()[0] == paths.agg(F.sum("weight")).first()[0]
    assert not nodes.select("prefix", "count").exceptAll(prefixes.cumulative_from_partial(nodes)).count()
    assert measures.tree_nodes(paths).first().nodes == nodes.count()
    triples = prefixes.packed_triples(nodes)
    back = prefixes.write_packed(triples, scratch(spark, "packed"))
    assert back.count() == nodes.count()
    sizes = {(r.structure, r.metric): r.value for r in measures.structure_sizes(paths).collect()}
    assert sizes["tree", "nodes"] == nodes.count() and sizes["tree", "bytes_per_node"] < 40
    ordinal = {(r.structure, r.metric): r.value for r in measures.structure_sizes(paths, position="ordinal").collect()}
    per = measures.pma_node_size(nodes).first()
    assert abs(per.bytes_per_node * nodes.count() - ordinal["array", "bytes"]) < 1
    plain = measures.structure_sizes(paths, chain_max=0, embed=False)
    stats = measures.pointer_stats(plain).first()
    assert stats.pointers == stats.nodes - 1


def test_rules(tx):
    found = growth.compact_growth(tx, SupportThreshold(5)).cache()
    support = as_dict(found)
    n = len(sets(tx))
    for r in rules.association_rules(found, n, 0.3).collect():
        both = "|".join(sorted([*r.antecedent.split("|"), r.consequent]))
        assert r.support == support[both] and abs(r.confidence - support[both] / support[r.antecedent]) < 1e-6
    of = {frozenset(s.split("|")): c for s, c in support.items()}
    assert {r.itemset for r in rules.maximal(found).collect()} == {"|".join(sorted(s)) for s in of if not any(s < t for t in of)}
    assert {r.itemset for r in rules.closed(found).collect()} == {"|".join(sorted(s)) for s, c in of.items() if not any(s < t and c == d for t, d in of.items())}
    assert all(r.rank <= 2 for r in rules.top_k(found, 2).collect())
    assert all("i2" not in r.itemset and "i1" in r.itemset for r in rules.constrained(found, ["i1"], ["i2"]).collect())


def test_sources(spark, tx, sf):
    path = scratch(spark, "fimi")
    fimi.write_text(tx, path)
    back = sets(fimi.read_text(spark, path))
    assert sorted(map(sorted, back)) == sorted(map(sorted, sets(tx)))
    tx.select(F.col("tid").cast("string").alias("tid"), "item").write.csv(scratch_csv := scratch(spark, "csv"))
    assert fimi.read_long(spark, scratch_csv).count() == tx.count()
    wide = spark.createDataFrame([(1, ["a", "a", None, "b"]), (None, ["a"])], "t long, v array<string>")
    assert sorted(r.item for r in from_wide(wide, "t", "v").collect()) == ["a", "b"]
    assert {r.tid for r in with_item(tx, "rare").collect()} == {99}
    a, b = (sorted(map(tuple, quest(spark, 50, items=40, mean_length=8, patterns=9, mean_pattern=4, partitions=p).collect())) for p in (1, 3))
    assert a == b and len({t for t, _ in a}) > 40
    assert encodings.doc_words(spark, sf, lang="en", quality=1).count() > 0


def test_planner(spark, tx):
    plan = planner.plan_shards([100, 50, 40, 30, 20, 10], 3)
    load = [sum(f * (k + 1) for k, f in enumerate([100, 50, 40, 30, 20, 10]) if plan[k] == s) for s in range(3)]
    assert max(load) <= 2 * min(load)
    _, paths, _ = growth.prepared(tx, SupportThreshold(5))
    assert planner.choose(paths, 4, fraction=1.0) == "compact" and planner.choose(paths, 1, arena_budget=10, fraction=1.0) == "hybrid"
    assert "growth over 4 shards" in planner.explain_plan(paths, 4, fraction=1.0)


def test_plans_push_down(spark, sf):
    plan = encodings.basket_brand(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in plan and "ReadSchema: struct<p_partkey:bigint,p_brand:string>" in plan


def test_planned_mining_and_sink(spark, tx):
    want = as_dict(growth.compact_growth(tx, SupportThreshold(5)))
    assert as_dict(growth.mine(tx, SupportThreshold(5))) == want
    assert as_dict(growth.mine(tx, SupportThreshold(5), arena_budget=0, budget=30)) == want
    assert growth.write_itemsets(growth.compact_growth(tx, SupportThreshold(5)), scratch(spark, "sets")).count() == len(want)
