"""The pipeline against a plain version of its stages, and the operators' queries against their SQL."""

import zlib

import corpus_pipeline
import duckdb
import numpy as np
import pytest

from itemset_engine.llm import queries as corpus

from .test_corpus import PIECES, brute_components, low

TABLES = ("documents", "benchmark", "labels", "pages", "conversations")


def test_stages(spark, sf):
    import re

    import sentencepiece

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    grams = {tuple(v[k : k + 10]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect() for v in [words(r.text)] for k in range(len(v) - 9)}
    one = corpus_pipeline.quality(spark, docs, sf)
    assert one.columns == docs.columns and 0.7 * docs.count() < one.count() <= docs.count()
    two = corpus_pipeline.near_duplicates(spark, one, sf)
    rows = [(r.doc_id, r.text) for r in one.collect()]
    assert sorted(r.doc_id for r in two.collect()) == sorted({c for _, _, c in brute_components(rows, 5, 80)})
    three = corpus_pipeline.decontamination(spark, two, sf)
    clean = [r for r in two.collect() if not any(tuple(v[k : k + 10]) in grams for v in [words(r.text)] for k in range(len(v) - 9))]
    assert sorted(r.doc_id for r in three.collect()) == sorted(r.doc_id for r in clean)
    four = corpus_pipeline.personal_data(spark, three, sf)
    assert four.columns == docs.columns and four.count() == three.count()
    text = {r.doc_id: r.text for r in four.collect()}
    got = {r.doc_id: (r.n_tokens, r.ids_crc32) for r in corpus_pipeline.run(spark, sf).collect()}
    assert got == {i: (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())) for i, t in text.items() for ids in [model.encode(t or "")]}


def test_stage_list():
    assert len(corpus_pipeline.STAGES) == 5 and corpus_pipeline.ORACLE_SQL is None


@pytest.mark.parametrize("name", list(corpus.oracle_sql()))
def test_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = corpus.queries()[name](spark, sf)
    cur = con.execute(corpus.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(tuple(map(str, (r[c] for c in names))) for r in df.collect()) == sorted(tuple(map(str, r)) for r in cur.fetchall())
