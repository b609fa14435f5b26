"""Tables on the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; only a local session that names none gets a temporary one."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="twigstat-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


class Tables:
    """Tables that an operator writes on its way; ``drop`` deletes them all.

    A written table ends the lineage: later steps read it instead of working it out again, and a
    lost executor takes nothing with it.
    """

    def __init__(self, spark: SparkSession, label: str):
        self._spark = spark
        self.path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"

    def add(self, df: DataFrame, name: str) -> DataFrame:
        schema = df.schema
        df.write.parquet(f"{self.path}/{name}")
        return self._spark.read.schema(schema).parquet(f"{self.path}/{name}")

    def drop(self) -> None:
        folder = self._spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        folder.getFileSystem(self._spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)
