"""Relational layouts against the byte structures themselves; interval join; measured memory."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from itemset_engine.operators import layouts, measures, prefixes
from itemset_engine.operators.buildtree import build
from itemset_engine.operators.dictionary import SupportThreshold
from itemset_engine.operators.minearray import ColumnArray, ItemlessArray, to_packed
from itemset_engine.operators.relational import interval_join


def random_paths(seed, n=300, top=900):
    r = random.Random(seed)
    out = {}
    for _ in range(n):
        ids = {min(top, int(r.paretovariate(0.5))) for _ in range(r.randint(1, 25))}
        start = r.randint(0, 3)
        path = tuple(sorted(ids | set(range(start + 1, start + 1 + r.randint(0, 20)))))
        out[path] = out.get(path, 0) + r.choice((1, 1, 3, 300, 70_000))
    return out


@pytest.mark.parametrize(("seed", "chain_max", "embed"), [(1, 15, True), (2, 4, True), (3, 0, True), (4, 31, False)])
def test_layout_of_the_arena(spark, seed, chain_max, embed):
    paths = random_paths(seed)
    df = spark.createDataFrame([(list(p), w) for p, w in paths.items()], "path array<int>, weight long")
    got = {(r.structure, r.metric): r.value for r in layouts.sizes(df, chain_max, embed).collect()}
    tree = build(list(paths), list(paths.values()), chain_max, embed)
    assert {k: v for (s, k), v in got.items() if s == "tree" and k not in ("bytes_per_node", "reduction")} == {k: float(v) for k, v in tree.kinds().items()}
    flat, bounds = np.concatenate([np.array(p) for p in paths]), np.concatenate([[0], np.cumsum([len(p) for p in paths])])
    columns = ColumnArray.from_paths(flat, bounds, np.array(list(paths.values())), int(flat.max()))
    assert got["array", "bytes"] == len(to_packed(tree, "ordinal").data)
    assert got["columns", "bytes"] == columns.nbytes and got["array_without_item", "bytes"] == ItemlessArray(columns).nbytes


def test_links_relation(spark):
    paths = random_paths(9, 60)
    df = spark.createDataFrame([(list(p), w) for p, w in paths.items()], "path array<int>, weight long")
    rows = {r.place: r for r in layouts.links_relation(prefixes.prefix_relation(df)).collect()}
    nodes = sorted({p[:k] for p in paths for k in range(1, len(p) + 1)})
    place = {p: k + 1 for k, p in enumerate(nodes)}
    for p, k in place.items():
        r = rows[k]
        below = [q for q in nodes if q[:-1] == p]
        beside = [q for q in nodes if q[:-1] == p[:-1] and q > p]
        alike = [q for q in nodes if q[-1] == p[-1] and q > p]
        assert (r.item, r.up, r.down, r.next, r.same) == (p[-1], place.get(p[:-1], 0), place[below[0]] if below else 0, place[beside[0]] if beside else 0, place[alike[0]] if alike else 0)
    fields = measures.pointer_fields(*_flat(paths))
    assert sorted(fields["parent"].tolist()) == sorted(r.up for r in rows.values()) and sorted(fields["right"].tolist()) == sorted(r.next for r in rows.values())


def _flat(paths):
    return np.concatenate([np.array(p) for p in paths]), np.concatenate([[0], np.cumsum([len(p) for p in paths])]), np.array(list(paths.values()))


def test_interval_join(spark):
    r = random.Random(1)
    spans = [(k, r.uniform(-20, 20), r.uniform(-20, 20)) for k in range(80)] + [(90, 1.0, 1.0), (91, None, 3.0), (92, 2.0, 4.0), (92, 2.0, 4.0)]
    points = [(k, r.uniform(-25, 25)) for k in range(120)] + [(200, 2.0), (201, 4.0), (202, None)]
    a, b = spark.createDataFrame(points, "p int, at double"), spark.createDataFrame(spans, "s int, low double, high double")
    got = sorted((x.p, x.s) for x in interval_join(a, b, "at", "low", "high", 3.0).collect())
    assert got == sorted((p, s) for p, at in points for s, low, high in spans if None not in (at, low) and low <= at < high)


def test_measured_memory(spark):
    r = random.Random(3)
    tx = spark.createDataFrame([(t, f"i{i}") for t in range(400) for i in r.sample(range(30), 12)], "tid int, item string").select("tid", F.col("item"))
    for kernel in ("compact_bytes", "pointer"):
        got = {x.metric: x.value for x in measures.mining_profile(tx, SupportThreshold(40), kernel, traced=True).collect()}
        assert got["peak_bytes"] >= got["mean_bytes"] > 0 and got["itemsets"] > 30 and got["nodes"] > 1000
