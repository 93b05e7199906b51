"""The quality and redaction stages of the pipeline against plain versions, and their awkward rows."""

import corpus_pipeline
import numpy as np
import pytest
from pyspark.sql import functions as F

from itemset_engine.llm import pii, quality_fm

from .test_pii import plain_spans

ODD = [None, "", " \n", "é" * 50_000, "word " * 60_000, "mail a.b@c.org or +1 (555) 010 9999", "same text", "same text"]


@pytest.fixture(scope="module")
def odd(spark, sf):
    """Rows of ``documents`` with odd texts, a null id, repeated rows and a column of a kernel's own name."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = [c for c in docs.columns if c not in ("doc_id", "text")]
    kept = [f for f in docs.schema.fields if f.name in ("doc_id", "text")]
    base = spark.createDataFrame([(None if k == 2 else 10**9 + k // 2, t) for k, t in enumerate(ODD)], f"doc_id {kept[0].dataType.simpleString()}, text string")
    rows = base.select("*", *[F.lit(None).cast(docs.schema[c].dataType).alias(c) for c in columns]).select(docs.columns)
    return docs.unionByName(rows).withColumn("score", F.lit("x")).withColumn("spans", F.lit(7))


def plain_score(model, text):
    """The machine's score with every pair of features multiplied out."""
    raw = np.frombuffer((text or "").encode(), np.uint8)
    ids, weights, bounds, stats = quality_fm.features(raw, np.array([0, len(raw)]))
    i, x, _ = model._rows(ids, weights, bounds, stats)
    v = model.v[i].astype(float) * x[:, None]
    pairs = np.triu(v @ v.T, 1).sum()
    z = model.bias + float((model.w[i].astype(float) * x).sum()) + pairs
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def key(row):
    return tuple((v is not None, str(v)) for v in row)


def test_quality_stage(spark, sf, odd):
    model = quality_fm.train(odd, spark.read.parquet(f"{sf}/labels.parquet"))
    kept = corpus_pipeline.quality(spark, odd, sf)
    assert kept.columns == odd.columns
    scored = [(r, plain_score(model, r.text)) for r in odd.collect()]
    clear = [(r, s) for r, s in scored if abs(s - 0.3) > 1e-4]
    assert len(clear) > 0.99 * len(scored) and any(s < 0.3 for _, s in clear)
    doubtful = {key(r) for r, s in scored if abs(s - 0.3) <= 1e-4}
    assert sorted(k for r in kept.collect() if (k := key(r)) not in doubtful) == sorted(k for r, s in clear if s >= 0.3 and (k := key(r)) not in doubtful)


def masked(text, spans):
    """``text`` by characters: a run of touched spans that overlap is named by its first."""
    owner = [None] * len(text)
    for a, kind, b in sorted(spans):
        first = owner[a] if owner[a] is not None else (a, kind)
        for k in range(a, b):
            owner[k] = owner[k] or first
    return "".join(c if o is None else f"[{pii.KINDS[o[1]].upper()}]" if k == o[0] else "" for k, (c, o) in enumerate(zip(text, owner, strict=True)))


def test_redaction_stage(spark, sf, odd):
    model = pii.train(docs=odd)
    got = corpus_pipeline.personal_data(spark, odd, sf)
    assert got.columns == odd.columns
    want, altered = [], 0
    for r in odd.collect():
        d = r.asDict()
        if r.text is not None:
            base, every = pii.find_spans(r.text, model)
            if len(r.text) < 10_000:
                assert base == plain_spans(r.text)
            assert set(base) <= set(every)
            d["text"] = masked(r.text, every)
            altered += d["text"] != r.text
            assert (d["text"] != r.text) == bool(every)
        if "n_chars" in d:
            d["n_chars"] = None if d["text"] is None else len(d["text"])
        want.append(key(d[c] for c in odd.columns))
    assert altered and sorted(key(r) for r in got.collect()) == sorted(want)


def test_empty_tables(spark, sf, odd):
    none = odd.limit(0)
    assert corpus_pipeline.quality(spark, none, sf).count() == 0
    assert corpus_pipeline.personal_data(spark, none, sf).count() == 0
