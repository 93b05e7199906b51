"""Corpus pipeline: quality filter, near-duplicate removal, decontamination, redaction, piece encoding.

Each stage takes ``(spark, docs, sf_dir)`` and works on all rows its predecessor kept; every stage
but the last returns the columns of ``documents``. ``run`` writes each result as Parquet to shared
storage and rereads it, so a lost executor costs one stage at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from itemset_engine.llm import decontaminate, ngram_jaccard, pii, quality_fm, sentencepiece_sa
from itemset_engine.llm.common import stored, table
from itemset_engine.session import ship_code


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: documents scored under 0.3 go."""
    model = quality_fm.train(docs, table(ship_code(spark), sf_dir, "labels"))
    return quality_fm.score_rows(docs, model, keep_from=0.3)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 1 on five-word shingles at a similarity of 0.8: one document of each group stays."""
    ship_code(spark)
    return ngram_jaccard.deduplicated(docs, width=5, percent=80)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3: documents that hold a benchmark window go."""
    return decontaminate.decontaminated(docs, table(ship_code(spark), sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9: personal data is replaced by the name of its kind."""
    ship_code(spark)
    return pii.redacted(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 8: piece ids of each text."""
    ship_code(spark)
    return sentencepiece_sa.encoded(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("personal_data", personal_data), ("encode_pieces", encode_pieces)]
#: SQL can't express the classifier or the piece encoder; the tests hold ``run`` against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(ship_code(spark), sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    name, stage = STAGES[-1]
    return stage(spark, docs, sf_dir)
