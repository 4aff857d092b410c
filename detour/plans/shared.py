"""Tables that cut lineage between rounds, in the folder all executors share."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


class Rounds:
    """Writes each round's table under ``spark.checkpoint.dir`` and reads it back."""

    def __init__(self, spark: SparkSession):
        self.spark, self.n = spark, 0
        self.root = f"{(spark.conf.get('spark.checkpoint.dir', None) or '/tmp/checkpoints').rstrip('/')}/detour/rounds-{uuid.uuid4().hex}"
        atexit.register(self._at_exit)

    def _at_exit(self) -> None:
        try:
            _delete(self.spark, self.root)
        except Exception:  # the session is gone: the cluster clears its checkpoint folder
            pass

    def keep(self, df: DataFrame, **options) -> DataFrame:
        self.n += 1
        df.write.options(**options).parquet(f"{self.root}/{self.n}")
        return self.spark.read.schema(df.schema).parquet(f"{self.root}/{self.n}")
