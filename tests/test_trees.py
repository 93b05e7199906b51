import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from itemset_engine.operators.buildtree import TernaryTree, build, decode, encode_chain, encode_leaf, encode_standard
from itemset_engine.operators.kernels import KERNELS, Stats
from itemset_engine.operators.minearray import ColumnArray, ItemlessArray, PackedArray, to_packed

#: A small tree: prefix -> weight of the transactions that end there.
TOY = {
    (1,): 131732, (1, 2): 41648, (2,): 9688, (1, 2, 3): 27250, (1, 3): 51000, (2, 3): 2201, (3,): 9229, (1, 2, 3, 4): 12520,
    (1, 2, 4): 13490, (1, 3, 4): 9000, (1, 4): 22016, (2, 3, 4): 1491, (2, 4): 7814, (3, 4): 3000, (4,): 20000,
}


def columns(paths, weights):
    flat = np.concatenate([np.array(p) for p in paths])
    return flat, np.concatenate([[0], np.cumsum([len(p) for p in paths])]), np.array(weights)


def test_node_layout():
    raw = encode_standard(3, 0, [None, b"\0\0\0\0\x09", None])
    assert raw[0] == 0b11100010 and len(raw) == 7
    assert len(encode_chain([1] * 6, b"\0" * 5)) == 12
    assert len(encode_leaf(200, 2**24 - 1)) == 5
    for ditem, pcount in itertools.product((1, 255, 256, 65536, 2**24), (0, 1, 255, 256, 65535, 2**24, 2**32, 2**40, 2**47)):
        for mask in range(8):
            pointers = [bytes([k] * 5) if mask >> k & 1 else None for k in range(3)]
            raw = encode_standard(ditem, pcount, pointers)
            kind, d, p, got, _, size = decode(raw, 0)
            assert (kind, d, p, got, size) == ("node", ditem, pcount, pointers, len(raw)) and len(raw) <= 26


def test_toy_tree():
    tree = build(list(TOY), list(TOY.values()))
    assert sum(w for _, _, w in tree.visit() if w) == 362079
    array = to_packed(tree, "byte")
    assert [b - a for a, b in zip(array.starts, [*array.starts[1:], len(array.data)])] == [5, 10, 18, 34]
    ordinal = to_packed(tree, "ordinal")
    rows = {(i, p): (d, dp, c) for i, p, d, dp, c in ordinal.rows()}
    assert rows[(3, 2)] == (1, 1, 3692)  # its own place 2, its parent's 1
    assert rows[(2, 0)] == (1, 0, 94908)
    assert {i: sum(c for _, c in ordinal.cluster(i)) for i in ordinal.items} == {1: 308656, 2: 116102, 3: 115691, 4: 89331}
    assert sum(c for p, c in ordinal.cluster(4) if 3 in ordinal.ancestors(4, p)) == 26011
    found = {tuple(sorted(s)): c for s, c in KERNELS["compact_bytes"](*columns(list(TOY), list(TOY.values())), 80001, 4, lambda i: True, Stats())}
    assert found == {(1,): 308656, (2,): 116102, (3,): 115691, (4,): 89331, (1, 2): 94908, (1, 3): 99770}


def test_negative_position_delta():
    rows = list(to_packed(build([(1, 2), (2, 3)], [1, 1]), "ordinal").rows())
    assert (3, 0, 1, -1, 1) in rows


@pytest.mark.parametrize("n", [1, 2, 15, 16, 17, 31, 32])
def test_chains(n):
    for chain_max in (0, 2, 15, 31):
        base = list(range(1, n + 1))
        for k in range(1, n + 1):
            tree = TernaryTree(chain_max)
            tree.insert(base, 3)
            tree.insert(base[:k], 2)
            tree.insert([*base[: k - 1], 500 + k], 1)
            tree.insert([*base, n + 300], 1)
            check(tree, [base, base[:k], [*base[: k - 1], 500 + k], [*base, n + 300]], [3, 2, 1, 1])


def check(tree, paths, weights):
    flat, bounds, w = columns(paths, weights)
    want = ColumnArray.from_paths(flat, bounds, w, int(flat.max()))
    got = list(to_packed(tree, "ordinal").rows())
    assert got == [(i, int(x - want.start[i]), int(want.ditem[x]), int(want.dpos[x]), int(want.count[x])) for i in range(1, int(flat.max()) + 1) for x in range(want.start[i], want.start[i + 1])]


def test_embedded_leaves_overflow():
    for path in ([255], [256], [1, 256]):
        tree = TernaryTree()
        tree.insert(path, 2**24 - 1)
        tree.insert(path, 1)
        tree.insert([*path, 900], 5)
        tree.insert([path[0] + 1], 1)
        check(tree, [path, [*path, 900], [path[0] + 1]], [2**24, 5, 1])


def test_pointer_count():
    paths = [sorted(random.Random(k).sample(range(1, 40), 6)) for k in range(200)]
    kinds = build(paths, [1] * 200, chain_max=0, embed=False).kinds()
    assert kinds["pointers"] == kinds["nodes"] - 1


sets = st.lists(st.tuples(st.sets(st.integers(1, 9), min_size=1).map(sorted), st.integers(1, 3)), min_size=1, max_size=25)


@settings(max_examples=40, deadline=None)
@given(sets, st.integers(1, 8), st.sampled_from(["arrival", "lexicographic", "count_desc", "balanced"]), st.booleans(), st.sampled_from([0, 3, 15]))
def test_all_kernels_agree(rows, least, order, embed, chain_max):
    paths, weights = [p for p, _ in rows], [w for _, w in rows]
    check(build(paths, weights, chain_max, embed, order), paths, weights)
    support = {}
    for p, w in rows:
        for k in range(1, len(p) + 1):
            for s in itertools.combinations(p, k):
                support[s] = support.get(s, 0) + w
    want = {s: c for s, c in support.items() if c >= least}
    for name, kernel in KERNELS.items():
        found = [(tuple(sorted(s)), c) for s, c in kernel(*columns(paths, weights), least, 9, lambda i: True, Stats())]
        assert len(found) == len(want) and dict(found) == want, name
        for k in (1, 2):
            assert {tuple(sorted(s)) for s, _ in kernel(*columns(paths, weights), least, 9, lambda i: True, Stats(), max_size=k)} == {s for s in want if len(s) <= k}, name
    for options in ({"single_path": True}, {"rerank": True}):
        assert {tuple(sorted(s)): c for s, c in KERNELS["compact"](*columns(paths, weights), least, 9, lambda i: True, Stats(), **options)} == want


def test_item_at():
    array: PackedArray = to_packed(build(list(TOY), list(TOY.values())))
    assert [array.item_at(k) for k in (0, 4, 5, 14, 15, 33, 66)] == [1, 1, 2, 2, 3, 4, 4]


def test_array_without_items():
    flat, bounds, weights = columns(list(TOY), list(TOY.values()))
    full = ColumnArray.from_paths(flat, bounds, weights, 4)
    bare = ItemlessArray(full)
    packed = to_packed(build(list(TOY), list(TOY.values())), "ordinal")
    for place in range(full.nodes):
        item = int(bare.item_at(np.array([place]))[0])
        assert bare.ancestors(place) == packed.ancestors(item, place - int(full.start[item]))
