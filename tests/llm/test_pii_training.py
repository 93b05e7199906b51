"""Trees and thresholds of personal data come from the candidates of all documents, wherever they are summed."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from itemset_engine.llm import pii


@pytest.fixture(scope="module")
def late(spark):
    """45,000 documents, of which those among the 20,000 with the lowest hash of the id have no candidates; and how many are labelled."""
    ids = spark.range(45_000).select("id", (F.pmod(F.xxhash64("id"), F.lit(1 << 40)) < F.lit(int(20_000 / 45_000 * (1 << 40)))).alias("low")).collect()
    r = random.Random(3)
    hexa = lambda: "".join(r.choice("0123456789abcdef") for _ in range(40))
    word = lambda: "".join(r.choice("etaoinshr") for _ in range(r.randint(4, 9)))
    rows = [(x.id, "nothing" if x.low or k % 6 else f"token = {hexa()}" if k % 12 else "see 7 " + "-".join(word() for _ in range(5))) for k, x in enumerate(ids)]
    return spark.createDataFrame(rows, "doc_id long, text string").repartition(8), rows


def test_thresholds_from_all_documents(late):
    docs, rows = late
    held = sum(pii.zlib.crc32(str(k).encode()) % 5 == 0 for k, t in rows for c in pii.candidates(t) if pii.weak_label(t, *c) is not None)
    n, precision, recall = pii.train(docs=docs).report[pii.KINDS.index("secret")]
    assert n == held > 700 and precision >= 0.98 and recall >= 0.95


def test_same_trees_on_driver_and_in_tasks(late, monkeypatch):
    docs, _ = late
    here = pii.train(docs=docs, rounds=4)
    monkeypatch.setattr(pii, "LOCAL_ROWS", 0)
    there = pii.train(docs=docs.repartition(3), rounds=4)
    for name in ("feature", "cut", "step", "leaf"):
        assert (getattr(here, name) == getattr(there, name)).all()
    assert here.base == there.base and here.thresholds == there.thresholds and here.report == there.report


def test_heavy_kinds_leave_light_ones_their_weight(late, monkeypatch):
    """All candidates count, but those of one kind and label weigh no more than the limit together."""
    docs, _ = late
    monkeypatch.setattr(pii, "KIND_WEIGHT", 100)
    seen, grow = [], pii.Boosted.grow
    monkeypatch.setattr(pii.Boosted, "grow", lambda self, total: (seen.append(total(lambda bins, y, w: np.array([len(y), w.sum() / pii.GRAIN]))), grow(self, total))[1])
    pii.train(docs=docs, rounds=1)
    assert seen[0][0] > 3000 and seen[0][1] < 100 * 2 + 5 * 800 + 1


def test_bins_and_values_agree():
    model = pii.Boosted(rounds=20).fit(*pii._examples(3, 200))
    x, _ = pii._examples(7, 100)
    units = pii._reached(model.depth, model.base, model.feature, model.step, model.leaf, model.binned(x))
    assert (pii._stepped(units) == model.units(x)).all() and (model.leaf != 0).any()
