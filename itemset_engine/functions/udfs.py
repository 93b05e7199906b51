"""Functions for sessions: codecs as Arrow functions, subsets and packed arrays as table functions."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf, udtf

from . import codecs


@arrow_udf("binary")
def varbyte_encode(v: pa.Array) -> pa.Array:
    return pa.array([None if x is None else codecs.varbyte_encode(x) for x in v.to_pylist()], pa.binary())


@arrow_udf("long")
def varbyte_decode(v: pa.Array) -> pa.Array:
    return pa.array([None if x is None else codecs.varbyte_decode(x)[0] for x in v.to_pylist()], pa.int64())


@arrow_udf("string")
def zbs_encode(v: pa.Array) -> pa.Array:
    return pa.array([None if x is None else codecs.zbs_encode(x) for x in v.to_pylist()])


@udtf(returnType="subset array<int>")
class Subsets:
    """All subsets of up to ``max_size`` ids of a path."""

    def eval(self, path: list[int], max_size: int) -> Iterator[tuple[list[int]]]:
        for k in range(1, min(len(path), max_size) + 1):
            for s in combinations(path, k):
                yield (list(s),)


@udtf(returnType="ditem int, dpos long, count long")
class PackedTriples:
    """The triples of one item's packed bytes."""

    def eval(self, data: bytes) -> Iterator[tuple[int, int, int]]:
        at = 0
        while at < len(data):
            ditem, at = codecs.varbyte_decode(data, at)
            dpos, at = codecs.varbyte_decode(data, at)
            count, at = codecs.varbyte_decode(data, at)
            yield ditem, codecs.unzigzag_int(dpos), count


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    for name, f in (("varbyte_encode", varbyte_encode), ("varbyte_decode", varbyte_decode), ("zbs_encode", zbs_encode)):
        spark.udf.register(name, f)
    spark.udtf.register("path_subsets", Subsets)
    spark.udtf.register("packed_triples", PackedTriples)


def itemset_view(spark: SparkSession, found, name: str = "frequent_itemsets") -> None:
    """A view ``(itemset, size, support, items)`` for SQL."""
    found.withColumn("items", F.split("itemset", r"\|")).createOrReplaceTempView(name)
