import __spark_entry__ as E
import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SMALL = ["compact_growth_basket_type", "packed_triples_basket_brand", "packed_from_arena_basket_brand", "rules_basket_type", "support_lookup", "codec_study", "topdown_basket_type", "closed_basket_brand", "user_session_profile"]


def test_entry(spark):
    assert E.entry(spark).count() > 0


def test_oracles_belong_to_queries():
    assert set(E.oracle_sql()) <= set(E.queries())


@pytest.mark.parametrize("name", [n for n in SMALL if n in E.queries()])
def test_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = E.queries()[name](spark, sf)
    cols = sorted(df.columns)
    cur = con.execute(E.oracle_sql()[name])
    at = [[d[0] for d in cur.description].index(c) for c in cols]
    got = sorted(tuple(map(str, (float(v) if isinstance(v, float) else v for v in (r[c] for c in cols)))) for r in df.collect())
    assert got == sorted(tuple(map(str, (r[k] for k in at))) for r in cur.fetchall())
