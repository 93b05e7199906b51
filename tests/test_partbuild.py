"""Byte arenas and packed arrays made part by part against those of one worker."""

import random

import numpy as np
import pytest

from itemset_engine import workloads
from itemset_engine.operators import measures, ordered, partbuild
from itemset_engine.operators.buildtree import build
from itemset_engine.operators.minearray import to_packed
from tests.test_ordered import frame, random_paths


def parts(paths, cuts):
    """``(Part, known, extra, more)`` of the sorted paths, cut before the given ones."""
    keys = sorted(paths)
    out = []
    for a, b in zip([0, *cuts], [*cuts, len(keys)]):
        run = keys[a:b]
        bounds = np.concatenate([[0], np.cumsum([len(k) for k in run])])
        out.append(ordered.Part(np.concatenate([np.array(k, np.int64) for k in run]), bounds, np.array([paths[k] for k in run], np.int64)))
    links = sorted(ordered.joined([ordered.Border(k, *ordered._border(p)[:4]) for k, p in enumerate(out)]))
    return [(p, known, np.array(extra, np.int64), np.array(more, bool)) for p, (_, known, extra, more) in zip(out, links, strict=True)]


@pytest.mark.parametrize("position", ["byte", "ordinal"])
@pytest.mark.parametrize(("seed", "n", "top", "most", "chain_max", "embed"), [(1, 300, 30, 14, 15, True), (2, 300, 900, 60, 31, False), (3, 300, 70_000, 30, 4, True), (4, 40, 5, 3, 0, True)])
def test_bytes_of_parts_are_those_of_one_tree(seed, n, top, most, chain_max, embed, position):
    paths = random_paths(seed, n, top, most) | {(1, 2, 3): 1 << 24}
    tree = build(list(paths), list(paths.values()), chain_max, embed)
    for many in (0, 1, 15):
        cuts = sorted(random.Random(seed).sample(range(1, len(paths)), min(many, len(paths) - 1)))
        kinds, clusters, fill, place = {}, {}, [0] * (top + 1), [0] * (top + 1)
        for p, known, extra, more in parts(paths, cuts):
            data, depths = partbuild.arena(p, known, extra, more, chain_max, embed)
            nodes = partbuild.added(partbuild.decoded(data, depths, p.flat[:known]), int(p.size[-1]), extra)
            fixed = partbuild.fixed_bytes(nodes.item, nodes.above, nodes.count)
            dpos = np.concatenate([np.array(x) for x in partbuild.walk(nodes.item, nodes.above, fixed, fill, place, position)])
            raw, items, size = partbuild.packed(nodes.item, nodes.above, nodes.count, dpos)
            for i, x in zip(items.tolist(), np.split(raw, np.cumsum(size)[:-1]), strict=True):
                clusters[i] = clusters.get(i, b"") + x.tobytes()
            kinds = {k: kinds.get(k, 0) + nodes.kinds.get(k, 0) for k in kinds | nodes.kinds}
        assert kinds == tree.kinds()
        assert b"".join(clusters[i] for i in sorted(clusters)) == bytes(to_packed(tree, position).data)


@pytest.mark.parametrize("order", ["lexicographic", "balanced", "arrival", "count_desc"])
def test_arenas_are_read_whatever_the_insertion(order):
    paths = random_paths(6, 200, 400, 20)
    tree = build(list(paths), list(paths.values()), order=order)
    nodes = partbuild.decoded(np.frombuffer(bytes(tree.arena.data), np.uint8), [1], np.zeros(0, np.int64))
    assert nodes.item.tolist() == [i for entering, i, _ in tree.visit() if entering]
    free = sum(size * len(spare) for size, spare in tree.arena.free.items())
    assert nodes.kinds | {"bytes": nodes.kinds["bytes"] - free} == tree.kinds()


def test_far_places_take_more_bytes():
    """Place differences of all widths, as a plain sum of variable bytes."""
    for d in (0, 63, 64, -64, -65, 8191, 8192, -8192, -8193, (1 << 20) - 1, 1 << 20, -(1 << 20), -(1 << 20) - 1, 1 << 27, -(1 << 27) - 1, 1 << 40):
        fill, place = [0, 0, max(d, 0)], [0, max(-d, 0), 0]
        (got,) = partbuild.walk(np.array([2]), np.array([1]), np.array([2]), fill, place, "byte")
        raw = partbuild.packed(np.array([2]), np.array([1]), np.array([1]), np.array(got))[0]
        assert got == [d] and fill[2] - max(d, 0) == len(raw)


def whole(paths):
    """What one worker's arena, packed array and columns take."""
    rows, weights = list(paths), list(paths.values())
    tree = build(rows, weights)
    bounds = np.concatenate([[0], np.cumsum([len(p) for p in rows])])
    columns, bare = ordered.columns(np.concatenate([np.array(p) for p in rows]), bounds, np.array(weights))
    sizes = {("array", "bytes"): len(to_packed(tree).data), ("columns", "bytes"): columns.nbytes, ("array_without_item", "bytes"): bare}
    return {("tree", k): float(v) for k, v in tree.kinds().items()} | {k: float(v) for k, v in sizes.items()}


def test_structures_are_built_by_parts(spark, monkeypatch):
    """One worker inserted all paths of a tree one by one, for each support, while the others had nothing to do."""
    each = [random_paths(1, 200, 900, 30), random_paths(2, 120, 60, 14)]
    monkeypatch.setattr(ordered, "PART_IDS", 100)
    made = []
    inner = partbuild.built
    monkeypatch.setattr(partbuild, "built", lambda *a: made.append(inner(*a)) or made[-1])
    rows = measures.structure_sizes_of([frame(spark, p) for p in each]).collect()
    assert [len({r.part for r in x.select("part").collect()}) > 2 for x in made] == [True, True]
    for k, paths in enumerate(each):
        got = {(r.structure, r.metric): r.value for r in rows if r.tree == k}
        want = whole(paths)
        assert {x: v for x, v in got.items() if x in want} == want
        assert got["tree", "build_seconds"] > 0 and got["array", "convert_seconds"] > 0
        assert got["array", "bytes_per_node"] == want["array", "bytes"] / want["tree", "nodes"]


def test_sweep_makes_its_words_once(spark, sf, monkeypatch):
    """Each of the four supports cut the words of all texts anew, several times."""
    made, inner = [], workloads.stored
    monkeypatch.setattr(workloads, "stored", lambda df, name: made.append(name) or inner(df, name))
    rows = workloads.queries()["sweep_build_doc_words"](spark, sf)
    assert made.count("transactions") == 1 and "regexp_extract_all" not in rows._jdf.queryExecution().optimizedPlan().toString()
    assert len(rows.collect()) == 32


def test_supports_that_keep_no_item_have_no_rows(spark):
    """As before: a tree without paths is not built, others beside it are."""
    empty = spark.createDataFrame([], "path array<int>, weight long")
    assert measures.structure_sizes(empty).count() == 0
    rows = measures.structure_sizes_of([empty, frame(spark, {(1, 2): 3, (2,): 1})]).collect()
    assert {r.tree for r in rows} == {1} and {r.value for r in rows if (r.structure, r.metric) == ("tree", "nodes")} == {3.0}
