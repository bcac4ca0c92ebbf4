"""Folders that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_local: list[str] = []


def scratch(spark: SparkSession, name: str) -> str:
    """A new path below spark.checkpoint.dir, or below a temporary folder where that is unset (tests on one machine)."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _local:
            _local.append("file://" + tempfile.mkdtemp(prefix="slicemm-"))
        base = _local[0]
    path = f"{base.rstrip('/')}/slicemm-{name}-{uuid.uuid4().hex}"
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jpath)
    return path


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def let_go(spark: SparkSession) -> Iterator[None]:
    """Queries that end in here let their shuffle files go, by Spark's own setting: for those whose result nothing computes again from them."""
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)


def kept(df: DataFrame, name: str) -> DataFrame:
    """df written once to a scratch folder: what reads it does not compute it again, nor does a lost executor matter."""
    spark = df.sparkSession
    path = scratch(spark, name)
    with let_go(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
