"""Shared plumbing of the corpus operators: tables, scratch storage, Arrow batches."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Text bytes that a kernel handles at once; a longer text makes a slice of its own.
SLICE_BYTES = 1 << 20
#: Scratch root of sessions that name no ``spark.checkpoint.dir`` (single-machine tests).
LOCAL_SCRATCH = "/tmp/checkpoints"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh folder below the storage that driver and executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name storage that driver and executors share")
        base = LOCAL_SCRATCH
    return f"{base.rstrip('/')}/corpus/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to shared storage and read it back: cuts lineage, survives lost executors."""
    spark, path = df.sparkSession, scratch(df.sparkSession, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def few_files(df: DataFrame) -> DataFrame:
    """``df`` in at most four tasks a core, one after another what were more partitions.

    Where Hadoop has no native library, as on local disks, each file that a task writes has its JVM start a ``chmod``, which at that moment
    counts as another process of the JVM's size.
    """
    return df.coalesce(4 * df.sparkSession.sparkContext.defaultParallelism)


def dropped(df: DataFrame) -> None:
    """Delete the files behind a ``stored`` frame that is needed no more."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for parent in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(parent)
        path.getFileSystem(conf).delete(path, True)


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Yield ``(rows, utf8 bytes, offsets)`` with at most ``limit`` text bytes each; null texts are empty."""
    for batch in batches:
        at = batch.schema.get_field_index(text)
        col = batch.column(at).cast(pa.large_string()).fill_null("")
        n = len(col)
        if not n:
            continue
        offs = np.frombuffer(col.buffers()[1], np.int64, n + 1, col.offset * 8)
        data = np.frombuffer(col.buffers()[2] or b"", np.uint8)
        lo = 0
        while lo < n:
            hi = int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1
            hi = min(max(hi, lo + 1), n)
            yield batch.slice(lo, hi - lo), data[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
            lo = hi


def arrow_map(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    return df.mapInArrow(fn, schema)
