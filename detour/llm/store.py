"""Cutting lineage through tables in the folder all executors share."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL_DEFAULT = "/tmp/checkpoints"


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; a local default only where it is unset."""
    return (spark.conf.get("spark.checkpoint.dir", None) or _LOCAL_DEFAULT).rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


class Scratch:
    """Tables written under the shared folder, removed on ``drop`` or at exit."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/detour/{name}-{uuid.uuid4().hex}"
        self.n = 0
        atexit.register(self._at_exit)

    def _at_exit(self) -> None:
        try:
            _delete(self.spark, self.root)
        except Exception:  # the session is gone: the cluster clears its checkpoint folder
            pass

    def write(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{self.n}"
        self.n += 1
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, df: DataFrame) -> None:
        path = getattr(df, "_scratch_path", None)
        if path:
            _delete(self.spark, path)
