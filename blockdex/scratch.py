"""Intermediate tables in the folder that the driver and all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Bytes of one Arrow batch between the JVM and Python while a table is written: both sides hold a few of them.
BATCH_BYTES = "8m"


def root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session.  A folder of our own is made only where that is
    unset and all runs on one machine (tests); on a cluster it must be set."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().getOrElse(None)
    if at:
        return at.rstrip("/")
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    at = tempfile.mkdtemp(prefix="blockdex-scratch-")
    spark.sparkContext.setCheckpointDir(at)
    return at


def path(spark: SparkSession, tag: str) -> str:
    return f"{root(spark)}/blockdex-{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"


def clear(spark: SparkSession) -> None:
    """Delete all intermediate tables of this session; frames that read them can't be used any more."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{root(spark)}/blockdex-{spark.sparkContext.applicationId}")
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def setting(spark: SparkSession, key: str, value: str) -> Iterator[None]:
    """A runtime setting for the plans that are run inside; the session's own one comes back after."""
    was = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        spark.conf.set(key, was) if was is not None else spark.conf.unset(key)


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` as Parquet and read it back: lineage is cut and nothing lives on executors."""
    spark = df.sparkSession
    at = path(spark, tag)
    with setting(spark, "spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES):
        df.write.parquet(at)
    return spark.read.schema(df.schema).parquet(at)


def running_total(df: DataFrame, order: list[str], value: str, name: str = "cum") -> DataFrame:
    """``df`` with the inclusive running sum of ``value`` in the order of ``order``.

    No window over all rows: rows go to key ranges, each range is summed by itself, and
    the sums of the ranges before it (one row a range) are added."""
    ranged = materialise(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranges")
    totals = ranged.groupBy("_range").agg(F.sum(value).alias("_total"))
    before = totals.select("_range", (F.sum("_total").over(Window.orderBy("_range")) - F.col("_total")).alias("_before"))
    own = Window.partitionBy("_range").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return ranged.withColumn("_own", F.sum(value).over(own)).join(F.broadcast(before), "_range").withColumn(name, F.col("_own") + F.col("_before")).drop("_range", "_own", "_before")
