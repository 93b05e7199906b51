from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from itemset_engine.functions import codecs as C


def test_worked_values():
    assert C.zbs_encode(0x90, 3) == "01110010000"
    assert C.zbs_encode(0x90, 2) == "1110010000"
    assert C.varbyte_encode(0x90) == bytes([0b10000001, 0b00010000])
    assert C.zbs_encode(0, 3) == "100" and C.zbs_encode(0, 2) == "1100000000"


@given(st.integers(0, 2**40))
def test_varbyte_round_trip(v):
    assert C.varbyte_decode(b"\x81" + b"\0" + C.varbyte_encode(v), 2) == (v, 2 + len(C.varbyte_encode(v)))


@given(st.integers(-(2**40), 2**40))
def test_zigzag_round_trip(v):
    assert C.unzigzag_int(C.zigzag_int(v)) == v


@given(st.integers(0, 2**32 - 1), st.sampled_from([2, 3]))
def test_zbs_round_trip(v, mask):
    assert C.zbs_decode(C.zbs_encode(v, mask), mask) == v


def test_column_sizes(spark):
    values = [0, 1, 127, 128, 255, 256, 16383, 16384, 65535, 65536, 2**24 - 1, 2**24, 2**28, 2**31]
    rows = spark.createDataFrame([(v,) for v in values], "v long").select("v", C.varbyte_size("v").alias("vb"), C.data_bytes("v").alias("d"), C.zbs_bits("v", 3).alias("z3"), C.zbs_bits("v", 2).alias("z2")).collect()
    for r in rows:
        assert r.vb == len(C.varbyte_encode(r.v))
        assert r.d == (r.v.bit_length() + 7) // 8
        assert (r.z3, r.z2) == (len(C.zbs_encode(r.v, 3)), len(C.zbs_encode(r.v, 2)))
    signed = spark.createDataFrame([(v,) for v in (-300, -1, 0, 1, 300)], "v long").select("v", C.zigzag(F.col("v")).alias("z")).collect()
    assert all(r.z == C.zigzag_int(r.v) for r in signed)


def test_functions_in_sql(spark):
    from itemset_engine.functions import udfs

    udfs.register(spark)
    assert bytes(spark.sql("select varbyte_encode(144L) as x").first().x) == b"\x81\x10"
    assert spark.sql("select varbyte_decode(varbyte_encode(70000L)) as x").first().x == 70000
    assert spark.sql("select * from path_subsets(array(1, 2, 3), 2)").count() == 6
    raw = b"".join(C.varbyte_encode(x) for x in (3, C.zigzag_int(-2), 500, 1, 0, 7))
    rows = spark.sql(f"select * from packed_triples(unhex('{raw.hex()}'))").collect()
    assert [tuple(r) for r in rows] == [(3, -2, 500), (1, 0, 7)]
