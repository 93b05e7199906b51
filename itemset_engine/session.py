"""Session helpers: make the package importable on executors, find shared storage, start local sessions."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

#: Scratch root of sessions that name no ``spark.checkpoint.dir`` (single-machine tests).
LOCAL_SCRATCH = "/tmp/checkpoints"


def local_session(cores: int | str = "*", partitions: int = 8) -> SparkSession:
    """A local session for tests and the bench."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )


def ship_code(spark: SparkSession) -> SparkSession:
    """Send this package to the executors of ``spark``, once per context."""
    sc = spark.sparkContext
    if not getattr(sc, "_itemset_engine_shipped", False):
        here = Path(__file__).resolve().parent
        target = os.path.join(tempfile.mkdtemp(prefix="itemset-engine-"), "itemset_engine.zip")
        with zipfile.ZipFile(target, "w") as z:
            for f in sorted(here.rglob("*.py")):
                z.write(f, f.relative_to(here.parent))
        sc.addPyFile(target)
        sc._itemset_engine_shipped = True
    return spark


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh folder below the storage that driver and executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None) or LOCAL_SCRATCH
    return f"{base.rstrip('/')}/itemsets/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to shared storage and read it back: cuts lineage, survives lost executors."""
    spark, path = df.sparkSession, scratch(df.sparkSession, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
