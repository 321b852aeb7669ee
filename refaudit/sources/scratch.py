"""Intermediate tables in the shared folder that the session names in ``spark.checkpoint.dir``.

A table written there cuts the lineage: executors lost later re-read files that every machine sees.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The session's checkpoint folder; a temporary one only for a local master that names none."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().getOrElse(None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    made = tempfile.mkdtemp(prefix="refaudit-")
    spark.conf.set("spark.checkpoint.dir", made)
    return made


class Scratch:
    """Tables of one operator run; `drop` removes one, the rest go when the driver ends."""

    def __init__(self, spark: SparkSession, tag: str):
        self.spark = spark
        self.root = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
        self.n = 0
        atexit.register(self.close)

    def keep(self, df: DataFrame) -> DataFrame:
        """`df` written as Parquet and read again."""
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    @staticmethod
    def stand_in(table: DataFrame, kept: DataFrame) -> DataFrame:
        """`table`, which reads the files of `kept` and from now on owns them."""
        table._scratch_path, kept._scratch_path = kept._scratch_path, None
        return table

    def drop(self, *tables: DataFrame) -> None:
        for table in tables:
            if path := getattr(table, "_scratch_path", None):
                table._scratch_path = None
                self._delete(path)

    def close(self) -> None:
        try:
            self._delete(self.root)
        except Exception:  # the JVM may already be gone when the interpreter ends
            pass

    def _delete(self, path: str) -> None:
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)
