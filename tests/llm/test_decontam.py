"""Decontamination: one broadcast index and several tables give the same rows, equal to a plain search."""

import random
import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from itemset_engine.llm import decontaminate as dc


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))


def plain(text, items, width):
    w, hit, found = words(text), set(), set()
    for name, x in items:
        v = words(x)
        m = min(width, len(v))
        for a in range(len(v) - m + 1 if m else 0):
            for b in range(len(w) - m + 1):
                if v[a : a + m] == w[b : b + m]:
                    hit |= set(range(b, b + m))
                    found.add(name)
    return hit, found


phrase = st.lists(st.sampled_from(["a", "B", "cc", "a", "é", "1"]), max_size=14).map(" ".join)


@settings(max_examples=200, deadline=None)
@given(st.lists(phrase, max_size=6), st.lists(phrase, min_size=1, max_size=5), st.integers(1, 5))
def test_index_equals_plain_search(items, texts, width):
    rows = [(f"i{k % 4}", t) for k, t in enumerate(items)]
    index = dc.Index(rows, width)
    raw = [t.encode() for t in texts]
    text = dc.Words(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64))
    hit, doc, item = index.search(text)
    for k, t in enumerate(texts):
        want, found = plain(t, rows, width)
        assert set(np.flatnonzero(hit[text.first[k] : text.first[k + 1]]).tolist()) == want
        assert {index.items[i] for i in item[doc == k].tolist()} == found


def test_tables_of_a_large_benchmark(spark):
    r = random.Random(4)
    vocab = [f"w{k}" for k in range(60)]
    items = [(k % 37, " ".join(r.choice(vocab) for _ in range(r.randint(0, 25)))) for k in range(50)] + [(None, "w1 w2"), (3, None)]
    texts = [f"{' '.join(r.choice(vocab) for _ in range(30))} {r.choice(items)[1]} {r.choice(items)[1] or ''}" for _ in range(60)] + [None, "", "w1"]
    rows = [(k, t, 9) for k, t in enumerate(texts)] + [(None, texts[0], 9), (None, None, 9), (5, texts[5], 9), (5, texts[6], 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_hit int")
    bench = spark.createDataFrame(items, "item_id int, text string")
    one = sorted(map(str, dc.contamination(docs, bench).collect()))
    many = sorted(map(str, dc.contamination(docs, bench, table_bytes=1500).collect()))
    assert one == many and len(one) == len(rows)
    kept = [sorted(map(str, dc.decontaminated(docs, bench, table_bytes=n).collect())) for n in (1 << 20, 1500)]
    assert kept[0] == kept[1] and 2 <= len(kept[0]) < len(rows)
    known = [(str(a), t) for a, t in items if a is not None]
    for r_ in dc.contamination(docs.where("doc_id < 40 and doc_id <> 5"), bench).collect():
        hit, found = plain(texts[r_.doc_id], known, 10)
        assert (r_.n_hit, r_.n_items) == (len(hit), len(found))
