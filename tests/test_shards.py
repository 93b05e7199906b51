"""Shards: items that always stand together, heavy items split by the second-largest one, large outputs."""

import random
from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from itemset_engine.operators import growth
from itemset_engine.operators.dictionary import SupportThreshold
from itemset_engine.operators.relational import apriori, partitioned_growth
from itemset_engine.plans.planner import shard_of


def brute(rows, least, most=9):
    out = Counter()
    for r in rows:
        for n in range(1, min(most, len(r)) + 1):
            out.update("|".join(c) for c in combinations(sorted(r), n))
    return {k: v for k, v in out.items() if v >= least}


def table(spark, rows):
    return spark.createDataFrame([(t, i) for t, r in enumerate(rows) for i in sorted(r)], "tid int, item string")


def found(df):
    return {r.itemset: r.support for r in df.collect()}


def test_items_that_stand_together(spark):
    rows = [{"a", "b", "c"}] * 5 + [{"a", "b"}] * 2
    want = brute(rows, 3)
    for shards in (1, 2, None):
        assert found(growth.compact_growth(table(spark, rows), SupportThreshold(2), shards=shards)) == want


@pytest.mark.parametrize("kernel", ["compact", "compact_bytes", "pointer"])
def test_heavy_items_are_split(spark, kernel):
    r = random.Random(8)
    names = [f"i{k:02d}" for k in range(14)]
    rows = [set(r.sample(names, r.randint(1, 8))) | ({"hot"} if r.random() < 0.9 else set()) for _ in range(300)]
    tx, want = table(spark, rows), brute(rows, 26)
    items, _, _ = growth.prepared(tx, SupportThreshold(25))
    owners = shard_of(items, 4, 300)
    assert len(owners.heavy) > 5 and max(owners.heavy.values()) > 2
    assert found(growth.compact_growth(tx, SupportThreshold(25), kernel, 4, split_ids=300)) == want
    assert found(growth.compact_growth(tx, SupportThreshold(25), kernel, 4, split_ids=300, max_size=2)) == {k: v for k, v in want.items() if k.count("|") < 2}


def test_wide_output_and_large_dictionary(spark):
    rows = [{f"x{k:02d}" for k in range(15)}] * 2
    assert growth.compact_growth(table(spark, rows), SupportThreshold(1)).count() == 2**15 - 1
    tx = table(spark, [{"a", "b"}, {"a", "c"}, {"a", "b"}])
    items, paths, least = growth.prepared(tx, SupportThreshold(1))
    ids = growth.mined(paths, items, "compact", least, shard_of(items, 2))
    assert found(growth.decode(ids, items, broadcast_items=0)) == found(growth.decode(ids, items)) == {"a": 3, "b": 2, "a|b": 2}


def test_other_miners_agree(spark):
    r = random.Random(2)
    rows = [set(r.sample("abcdefgh", r.randint(1, 6))) for _ in range(80)]
    tx, want = table(spark, rows), brute(rows, 9)
    assert found(apriori(tx, SupportThreshold(8))) == want
    assert found(partitioned_growth(tx, SupportThreshold(8), parts=3)) == want
    assert found(growth.mine(tx.withColumn("tid", F.col("tid")), SupportThreshold(8))) == want
