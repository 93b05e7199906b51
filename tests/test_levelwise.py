"""Level-wise mining: which tables its joins may broadcast, and the same sets when none may be."""

import random

import pytest

from itemset_engine.operators import relational
from itemset_engine.operators.dictionary import SupportThreshold


@pytest.mark.parametrize("most", [100_000, -1])
def test_pairs_of_paths_are_never_broadcast(spark, monkeypatch, most):
    r = random.Random(5)
    baskets = [set(r.sample("abcdefghijkl", r.randint(3, 9))) for _ in range(60)]
    tx = spark.createDataFrame([(t, i) for t, b in enumerate(baskets) for i in b], "tid int, item string")
    plans, whole = [], relational.stored
    monkeypatch.setattr(relational, "BROADCAST_SETS", most)
    monkeypatch.setattr(relational, "stored", lambda df, name: (plans.append(df._jdf.queryExecution().optimizedPlan().toString() + df._jdf.queryExecution().sparkPlan().toString()), whole(df, name))[1])
    found = {x.itemset: x.support for x in relational.apriori(tx, SupportThreshold(6)).collect()}
    assert found == {s: c for s, c in relational.brute_force_local(baskets, 7, 9).items()}
    counting = [p for p in plans if "Generate posexplode" in p and "Join" in p]
    assert counting and all(("BroadcastHashJoin" in p) == (most > 0) and "BuildLeft" not in p for p in counting)
