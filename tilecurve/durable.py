"""Intermediate results that survive lost executors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir, or the one set before; a temporary one only for a local session without."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="tilecurve-"))
    return context.getCheckpointDir()


def checkpointed(df: DataFrame) -> DataFrame:
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


class BlockStore:
    """Named tables in the shared folder: a name that is put again, or dropped, frees what it held."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.top = f"{ensure_checkpoint_dir(spark).rstrip('/')}/blocks-{uuid.uuid4().hex}"
        self.sizes: dict[str, int] = {}
        self.paths: dict[str, str] = {}
        self.peak = 0

    def _path(self, path: str):  # noqa: ANN202
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p, p.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def put(self, name: str, df: DataFrame) -> DataFrame:
        path = f"{self.top}/{name}-{uuid.uuid4().hex}"
        df.write.parquet(path)
        p, fs = self._path(path)
        size = fs.getContentSummary(p).getLength()
        self.peak = max(self.peak, sum(self.sizes.values()) + size)  # the old table is there until the new one is
        self.drop(name)
        self.sizes[name], self.paths[name] = size, path
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        if name in self.paths:
            p, fs = self._path(self.paths.pop(name))
            fs.delete(p, True)
            del self.sizes[name]
