"""Personal data: linear scans equal to the plain patterns, and trees fitted on the documents' own candidates."""

import random
import time

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from itemset_engine.llm import pii


def plain_spans(text):
    """Base spans straight from the patterns of the contract."""
    out = [(m.start(), 0, m.end()) for m in pii.BASE["email"].finditer(text)]
    out += [(m.start(), 1, m.end()) for m in pii.BASE["ip"].finditer(text) if all(len(p.lstrip("0")) < 4 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in pii.BASE["card"].finditer(text):
        digits = [int(c) for c in m[0] if c.isdigit()]
        double = [d if (len(digits) - k) % 2 else sum(divmod(2 * d, 10)) for k, d in enumerate(digits)]
        if 14 <= len(digits) <= 19 and sum(double) % 10 == 0:
            out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in pii.BASE["phone"].finditer(text) if 10 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out)


pieces = st.sampled_from(["a", "b.c", "@", ".", "-", "1", "255", "256", "007", "1.2.3.4", "+1 (555) 010", "+", " ", "é", "x@y.z", "4111111111111111", "4111 1111-1111 1111", "(", ")", "%", "_", "\n"])


@settings(max_examples=400, deadline=None)
@given(st.lists(pieces, max_size=25).map("".join))
def test_base_spans_equal_plain_patterns(text):
    assert pii.base_spans(text) == plain_spans(text)


@pytest.mark.parametrize("text", ["@" + "x" * 1_000_000, "." + "7" * 1_000_000, "dot at" + "q" * 1_000_000, "a@" * 500_000, "1." * 500_000, "+1" * 500_000, "+1" + "(" * 1_000_000, "a at b" * 160_000 + "dot", "x" * 1_000_000 + "@", "0123456789abcdef" * 62_500, "1 " * 500_000, "AB12 " * 200_000])
def test_very_long_runs(text):
    model = pii.Boosted().fit(*pii._examples(3, 60)).calibrate(*pii._examples(4, 60))
    start = time.process_time()
    pii.find_spans(text, model)
    assert time.process_time() - start < 20  # candidates that do exist are scored one by one
    start = time.process_time()
    pii.base_spans(text)
    assert time.process_time() - start < 2


def test_trees_from_documents(spark, sf, tmp_path):
    r = random.Random(5)
    hexa = lambda n: "".join(r.choice("0123456789abcdef") for _ in range(n))
    word = lambda: "".join(r.choice("etaoinshr") for _ in range(r.randint(3, 9)))
    rows = []
    for k in range(1500):
        good = k % 2
        item = hexa(40) if good else r.choice((lambda: "-".join(word() for _ in range(5)), lambda: str(r.randint(10**17, 10**18)), lambda: "/".join(word() for _ in range(4))))()
        rows.append((k, f"{word()} {word()} {'token = ' if good else ''}{item} {word()}"))
    rows += [(None, "x"), (5, None), (7, ""), *[(9, rows[9][1])] * 50]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    x, y, held = pii.corpus_examples(docs)
    assert 0.15 < held.mean() < 0.25 and 0.6 < y.mean() < 0.85 and x.shape[1] == pii.N_FEATURES
    assert len(x) <= 1500  # repeated rows count once
    few, _, _ = pii.corpus_examples(docs, per_kind=50)
    assert 50 < len(few) < 350
    model = pii.train(docs=docs)
    secret = pii.KINDS.index("secret")
    n, precision, recall = model.report[secret]
    assert n > 200 and precision >= 0.98 and recall >= 0.95
    assert 0 < model.thresholds[secret] < 1
    again = pii.train(docs=docs.repartition(5))
    assert again.thresholds == model.thresholds
    got = {r.doc_id: r for r in pii.personal_data(docs.where("doc_id between 10 and 400"), model).collect()}
    assert np.mean([(got[k].n_spans > 0) == (k % 2 == 1) for k in got]) > 0.95
    assert pii.personal_data(docs.where("false")).collect() == []
