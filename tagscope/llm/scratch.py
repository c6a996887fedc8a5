"""Tables written in the middle of a job.

A cut table ends the lineage of a plan: it is Parquet in the folder that the
session names in ``spark.checkpoint.dir``, which every executor can reach, so a
lost executor costs a reread and nothing else.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from tagscope.sources.store import shared_folder


class Scratch:
    """Names, writes, rereads and deletes the cut tables of one run of an operator."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.base = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
        self._count = 0
        self._paths: dict[int, str] = {}

    def _path(self, path: str):
        jvm = self.spark.sparkContext._jvm
        handle = jvm.org.apache.hadoop.fs.Path(path)
        return handle, handle.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def cut(self, frame: DataFrame) -> DataFrame:
        """Write ``frame`` and read it back; the files go when the driver ends."""
        self._count += 1
        path = f"{self.base}/{self._count}"
        frame.write.parquet(path)
        handle, system = self._path(path)
        system.deleteOnExit(handle)
        table = self.spark.read.schema(frame.schema).parquet(path)
        self._paths[id(table)] = path
        self.__dict__.setdefault("_alive", []).append(table)
        return table

    def drop(self, *tables: DataFrame) -> None:
        """Delete cut tables that nothing will read again."""
        for table in tables:
            path = self._paths.pop(id(table), None)
            if path:
                handle, system = self._path(path)
                system.delete(handle, True)
