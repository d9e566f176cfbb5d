"""Reliable cut points: intermediate tables written where every executor can read them.

A long or iterative job writes what it needs again as Parquet in the folder that the
session names in ``spark.checkpoint.dir``. Such tables survive the loss of executors and
let Spark know the size of what it reads. Where the setting is missing, a local session
(tests) gets a temporary folder and a cluster the warehouse folder. Results read staged
tables lazily, so these stay until the folder is cleaned; loops drop those they replace.
"""

from __future__ import annotations

import atexit
import functools
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkmesh.shipping import ship


@functools.lru_cache(maxsize=None)
def _local_folder() -> str:
    folder = tempfile.mkdtemp(prefix="linkmesh-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    return folder


def stage_dir(spark: SparkSession) -> str:
    """Folder for staged tables, as a URI or path that Spark can write to."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
        return "file://" + _local_folder()
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_staged"


def few(df: DataFrame, most: int) -> DataFrame:
    """``df``, marked for broadcast if it has at most so many rows; else the planner joins by shuffle."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


class Stage:
    """A family of staged tables of one job; ``drop`` removes those no longer needed."""

    def __init__(self, spark: SparkSession, job: str):
        ship(spark)
        self.spark = spark
        self.root = f"{stage_dir(spark)}/{job}-{uuid.uuid4().hex[:12]}"
        self._n = 0

    def put(self, df: DataFrame, name: str, by: str | None = None) -> DataFrame:
        """Write ``df`` and return it as a scan of what was written; ``by``: a column whose values get folders of their own."""
        self._n += 1
        path = f"{self.root}/{self._n:03d}-{name}"
        writer = df.write.mode("overwrite")
        (writer.partitionBy(by) if by else writer).parquet(path)
        back = self.spark.read.schema(df.schema).parquet(path)
        back._staged_at = path
        return back

    def drop(self, *frames: DataFrame) -> None:
        """Delete staged tables; they must not be read again."""
        jvm = self.spark.sparkContext._jvm
        for df in frames:
            path = jvm.org.apache.hadoop.fs.Path(df._staged_at)
            fs = path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
            fs.delete(path, True)
