"""Sizes from sorted parts against the byte arena and the relations of nodes; empty input; no relation of all nodes."""

import random
import tracemalloc

import duckdb
import numpy as np
import pytest

from itemset_engine import workloads
from itemset_engine.operators import growth, layouts, ordered
from itemset_engine.operators.buildtree import FlatPaths, build, insertion_order
from itemset_engine.operators.dictionary import SupportThreshold
from itemset_engine.operators.minearray import ColumnArray, ItemlessArray, to_packed


def random_paths(seed, n, top, most):
    r = random.Random(seed)
    out = {}
    for _ in range(n):
        path = tuple(sorted({min(top, int(r.paretovariate(0.6))) for _ in range(r.randint(1, most))}))
        out[path] = out.get(path, 0) + r.choice((1, 2, 70_000))
    return out


def frame(spark, paths):
    return spark.createDataFrame([(list(p), w) for p, w in paths.items()], "path array<int>, weight long")


@pytest.mark.parametrize(("seed", "part_ids", "chain_max", "top"), [(1, 1, 15, 30), (2, 40, 4, 900), (3, 20, 0, 12)])
def test_sizes_over_many_parts(spark, monkeypatch, seed, part_ids, chain_max, top):
    paths = random_paths(seed, 60, top, 14)
    df = frame(spark, paths)
    whole = ordered.partial_sizes
    monkeypatch.setattr(ordered, "partial_sizes", lambda *a: whole(*a, part_ids=part_ids))
    got = {(r.structure, r.metric): r.value for r in layouts.sizes(df, chain_max).collect()}
    assert ordered.in_order(df, part_ids).select("part").distinct().count() > 3
    kinds = build(list(paths), list(paths.values()), chain_max).kinds()
    assert {k: v for (s, k), v in got.items() if s == "tree" and k not in ("bytes_per_node", "reduction")} == {k: float(v) for k, v in kinds.items()}
    nodes = layouts.tree_links(df)
    for rows in (layouts.array_sizes(nodes), layouts.build_tree_sizes(nodes, chain_max)):
        assert all(got[r.structure, r.metric] == r.value for r in rows.collect())


def test_sizes_hold_no_relation_of_nodes(spark, monkeypatch):
    """Relations of prefixes have as many ids as the squared path lengths, and their joins went to the driver as broadcasts."""
    def gone(*_):
        raise AssertionError("a relation of all nodes")

    monkeypatch.setattr(layouts, "tree_links", gone)
    monkeypatch.setattr(layouts.prefixes, "packed_triples", gone)
    got = {(r.structure, r.metric): r.value for r in layouts.sizes(frame(spark, {tuple(range(1, 5001)): 2, tuple(range(1, 5000)): 1})).collect()}
    assert got["tree", "nodes"] == 5000 and got["columns", "bytes"] == 5000 * 3 + 8 * 5002


def test_sizes_of_nothing_are_those_of_sql(spark):
    """No item is frequent: 0 / 0 is no number, not an error."""
    head = workloads._head("basket_part", tx="select 1 as tid, 'x' as item where false")
    want = duckdb.sql(workloads._sizes_sql(head) + " select structure, metric, value from sz").fetchall()
    got = [tuple(r) for r in layouts.sizes(spark.createDataFrame([], "path array<int>, weight long")).collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))  # nan is not equal to itself


def test_one_encoding_serves_all_shares(spark, sf, monkeypatch):
    """Each share joined and counted the transactions anew, three times over."""
    tx = workloads._tx("basket_brand", spark, sf)
    shares = [SupportThreshold(x, relative=True) for x in ("0.13", "0.19", "0.055", "0.9")]
    encoded, prepared = [], growth.prepared
    monkeypatch.setattr(growth, "prepared", lambda *a: encoded.append(a) or prepared(*a))
    got = [sorted((tuple(r.path), r.weight) for r in p.collect()) for p in workloads._paths_by_share(tx, shares)]
    assert len(encoded) == 1
    assert got == [sorted((tuple(r.path), r.weight) for r in prepared(tx, x)[1].collect()) for x in shares]
    assert got[0] and not got[3] and len({len(x) for x in got}) > 2
    workloads._tree_sizes("orders_attr", spark, sf)
    assert len(encoded) == 2


@pytest.mark.parametrize("query", ["tree_sizes_doc_words", "cbt_node_size_doc_words"])
def test_transactions_are_made_once(spark, sf, monkeypatch, query):
    """Words of all texts were cut and made distinct three times, with as many copies of them in shuffle files."""
    whole, made = workloads.stored, []

    def noted(df, name):
        made.append((name, df._jdf.queryExecution().optimizedPlan().toString().count("regexp_extract_all")))
        return whole(df, name)

    for module in (workloads, growth, ordered):
        monkeypatch.setattr(module, "stored", noted)
    counted = []
    for module in (workloads, growth.dictionary.__globals__):
        (monkeypatch.setattr if module is workloads else monkeypatch.setitem)(module, "transaction_count", lambda tx: counted.append(tx._jdf.queryExecution().optimizedPlan().toString()) or tx.select("tid").distinct().count())
    workloads.queries()[query](spark, sf)
    assert [n for n, k in made if k] == ["transactions"] and len(made) > 4
    assert counted and not any("regexp_extract_all" in p for p in counted)


def flat_frame(paths):
    return np.concatenate([np.array(p, np.int32) for p in paths]), np.concatenate([[0], np.cumsum([len(p) for p in paths])])


@pytest.mark.parametrize(("seed", "part_ids", "top", "most"), [(1, 1, 30, 14), (2, 40, 900, 30), (3, 20, 12, 8), (4, 1 << 19, 100, 20)])
def test_columns_by_parts(seed, part_ids, top, most):
    paths = random_paths(seed, 200, top, most)
    rows = [*paths.items(), *list(paths.items())[:50]]  # some paths twice
    random.Random(seed).shuffle(rows)
    flat, bounds = flat_frame([p for p, _ in rows])
    weights = np.array([w for _, w in rows])
    want = ColumnArray.from_paths(flat, bounds, weights, int(flat.max()))
    got, bare = ordered.columns(flat, bounds, weights, part_ids)
    for c in ("start", "ditem", "dpos", "count"):
        assert getattr(got, c).dtype == getattr(want, c).dtype and (getattr(got, c) == getattr(want, c)).all()
    assert bare == ItemlessArray(want).nbytes
    for order in ("lexicographic", "balanced", "count_desc", "arrival"):
        assert insertion_order(FlatPaths(flat, bounds), weights, order) == insertion_order([p for p, _ in rows], weights.tolist(), order)


def test_no_numbers_a_node_beside_the_bytes():
    """Places of all triples, lists of all paths and the columns' many numbers a node filled an executor."""
    r = random.Random(5)
    paths = [tuple(sorted(r.sample(range(1, 2000), 60))) for _ in range(1500)]
    flat, bounds = flat_frame(paths)
    weights = np.ones(len(paths), np.int64)
    tracemalloc.start()
    try:
        tree = build(FlatPaths(flat, bounds), weights)
        built = tracemalloc.get_traced_memory()[1]
        tracemalloc.reset_peak()
        to_packed(tree)
        packed = tracemalloc.get_traced_memory()[1]
        nodes = tree.kinds()["nodes"]
    finally:
        tracemalloc.stop()
    assert built < 20 * nodes and packed < 20 * nodes


def test_values_of_all_trees_take_one_pass(spark, monkeypatch):
    """The result was a plan of unions and joins over 27 scans, which filled the driver."""
    each = [frame(spark, random_paths(seed, n, top, 9)) for seed, n, top in ((1, 70, 30), (2, 50, 400))] + [spark.createDataFrame([], "path array<int>, weight long")]
    alone = [{(r.structure, r.metric): str(r.value) for r in layouts.sizes(p, 4).collect()} for p in each]
    measured = ordered.partial_sizes
    monkeypatch.setattr(ordered, "partial_sizes", lambda *a: measured(*a, part_ids=60))
    rows = layouts.sizes_of(each, 4)
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and plan.count("Relation [") == len(each)
    together = [{} for _ in each]
    for r in rows.collect():
        together[r.tree][r.structure, r.metric] = str(r.value)  # nan is not equal to itself
    assert together == alone and len(together[2]) == 18


def test_shares_that_keep_the_same_items_have_one_tree(spark, sf, monkeypatch):
    """The same paths were sorted and measured once for each of the three shares."""
    given, whole = [], ordered.partial_sizes
    monkeypatch.setattr(ordered, "partial_sizes", lambda *a: given.append(a) or whole(*a))
    rows = workloads._tree_sizes("orders_attr", spark, sf).collect()
    assert len(given) == 1
    of = lambda x: {(r.structure, r.metric, r.value) for r in rows if r.xi == x}
    assert of("31/10000") == of("7/10000") == of("1/10000") and len(rows) == 3 * len(of("1/10000"))
