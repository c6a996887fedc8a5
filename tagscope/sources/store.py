"""Tables kept between the steps of a job, in the folder that every executor can reach."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

_OWN_ROOT: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names; where none is set, a temporary one if driver and executors are one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if not _OWN_ROOT:
        _OWN_ROOT.append("file://" + tempfile.mkdtemp(prefix="tagscope-"))
    return _OWN_ROOT[0]


def new_path(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that goes when the driver ends."""
    path = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
    handle = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    handle.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(handle)
    return path


def cut(frame: DataFrame, label: str) -> DataFrame:
    """Write a table and read it back: what follows does not depend on how it was made."""
    path = new_path(frame.sparkSession, label)
    frame.write.parquet(path)
    return frame.sparkSession.read.schema(frame.schema).parquet(path)


def prefix_sums(frame: DataFrame, keys: list[str], order: list[str], value: Column, name: str = "before") -> DataFrame:
    """Adds the sum of ``value`` over the rows that come before in ``order`` among those of equal ``keys``.

    Sums at two levels: rows are dealt out by ranges, each range is summed by itself, and
    what is added up in one place is a row for each range, so no key is too large for a
    task. ``keys`` have no nulls; rows that agree in keys and order come in any order.
    """
    dealt = cut(frame.repartitionByRange(*keys, *order).withColumn("_part", F.spark_partition_id()), "prefix-sums")
    earlier = Window.unboundedPreceding, -1
    inside = Window.partitionBy("_part", *keys).orderBy(*order).rowsBetween(*earlier)
    totals = dealt.groupBy("_part", *keys).agg(F.sum(value).alias("_sum"))
    offsets = totals.select("_part", *keys, F.coalesce(F.sum("_sum").over(Window.partitionBy(*keys).orderBy("_part").rowsBetween(*earlier)), F.lit(0)).alias("_offset"))
    summed = dealt.withColumn(name, F.coalesce(F.sum(value).over(inside), F.lit(0))).join(offsets, ["_part", *keys])
    return summed.withColumn(name, F.col(name) + F.col("_offset")).drop("_part", "_offset")
