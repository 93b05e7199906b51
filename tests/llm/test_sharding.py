"""Sharding: the capacity over cells equals that over all groups; shards on disk hold every row once."""

from bisect import bisect_right
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from itemset_engine.llm import sharding


class Groups:
    """``cells_of`` on plain lists, in place of a table."""

    def __init__(self, monkeypatch, digest, size):
        self.rounds, self.most = 0, 0

        def cells(_, begin, end, parts):
            self.rounds += 1
            got = defaultdict(list)
            step = sharding.steps(begin, end, parts).tolist()
            begin, end = begin.tolist(), end.tolist()
            for d, s in zip(digest, size, strict=True):
                k = bisect_right(begin, d) - 1
                if k >= 0 and d < end[k]:
                    first = begin[k] + (d - begin[k]) // step[k] * step[k]
                    got[first, min(first + step[k], end[k])].append(s)
            keys = sorted(got)
            self.most = max(self.most, len(keys))
            return sharding.Cells(*(np.array([k[i] for k in keys], np.uint64) for i in (0, 1)), *(np.array([f(got[k]) for k in keys], np.int64) for f in (len, sum, max)))

        monkeypatch.setattr(sharding, "cells_of", cells)


@settings(max_examples=120, deadline=None)
@given(st.integers(0, 10**9), st.integers(1, 400), st.integers(1, 9), st.sampled_from([4, 16, 64]), st.booleans())
def test_cells_give_the_capacity_of_groups(seed, n, shards, cells, heavy):
    r = np.random.default_rng(seed)
    digest = sorted(set(r.integers(0, sharding.HASHES - 1, n).tolist()))
    size = r.integers(8, 200, len(digest))
    if heavy:
        size[r.integers(0, len(size))] = 5000
    want, _ = sharding.minimax_cuts(size, shards)
    with pytest.MonkeyPatch.context() as m:
        Groups(m, digest, size.tolist())
        got, starts = sharding.shard_starts(None, shards, cells)
    assert got == want and len(starts) == shards - 1
    load = Counter()
    for d, s in zip(digest, size.tolist(), strict=True):
        load[sum(x <= d for x in starts)] += s
    assert max(load.values()) <= want


def test_many_groups_few_cells():
    r = np.random.default_rng(3)
    digest, size = sorted(r.integers(0, sharding.HASHES - 1, 60_000).tolist()), r.integers(8, 5000, 60_000)
    with pytest.MonkeyPatch.context() as m:
        seen = Groups(m, digest, size.tolist())
        got, _ = sharding.shard_starts(None, 24, 1 << 11)
    assert got == sharding.minimax_cuts(size, 24)[0]
    assert seen.most <= 2 << 11 and seen.rounds <= 8


def test_query_and_written_shards(spark, tmp_path):
    texts = [None, "", "a", "a" * 3000, *(f"text {k} " * (k % 40) for k in range(300))]
    rows = [(k, t, 5, "x") for k, t in enumerate(texts)] + [(900, "copy " * 50, 5, "y")] * 70 + [(None, "no id", 5, "z")] * 30 + [(7, None, 6, "w")] * 2
    docs = spark.createDataFrame(rows, "doc_id long, text string, slot int, Shard string")
    got = sharding.shard_rows(docs, shards=6, cells=32, lanes=8).collect()
    load, slots, of = Counter(), defaultdict(list), defaultdict(set)
    for r in got:
        load[r.shard] += r.size
        slots[r.shard].append(r.slot)
        of[r.text_crc32, r.size].add(r.shard)
    assert len(got) == len(rows) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert Counter((r.doc_id, r.size) for r in got) == Counter((i, len((t or "").encode()) + 8) for i, t, *_ in rows)
    assert len(of[max(of, key=lambda k: k[1])]) == 1
    # the least capacity, from all groups in the order of their hash
    groups = docs.select(sharding._digest().alias("d"), sharding._size().alias("s")).groupBy("d").sum("s").orderBy("d").collect()
    assert max(load.values()) == sharding.minimax_cuts(np.array([g[1] for g in groups]), 6)[0]
    back = sharding.write_shards(docs, str(tmp_path / "shards"), shards=6, cells=32, lanes=8, files=12)
    found = back.collect()
    assert Counter((r.doc_id, r.text, r.doc_slot, r.doc_Shard) for r in found) == Counter(rows)
    by = defaultdict(list)
    for r in found:
        by[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in by.values()) and {s: len(x) for s, x in by.items()} == {s: len(x) for s, x in slots.items()}
    assert sharding.run_query(spark, docs.where("false")).collect() == []
