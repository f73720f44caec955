"""Tables written to the shared folder of a session, which cut the lineage of iterative jobs."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it.

    Only where none is set and Spark runs in one process, a temporary folder serves.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="dualmix-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    if jvm is None:
        return
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


class Stored:
    """A folder of written tables; ``drop`` removes those no longer read, the end of the process the rest."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        atexit.register(self._at_exit)

    def put(self, name: str, df: DataFrame, at_once: int | None = None) -> DataFrame:
        """Write a table and read it back; of long rows a reader holds ``at_once`` at a time."""
        path = f"{self.root}/{name}"
        (df.write if at_once is None else df.write.option("parquet.block.row.count.limit", at_once)).parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        delete(self.spark, f"{self.root}/{name}")

    def settle(self) -> None:
        """Let Spark's cleaner remove shuffle files whose stages are done, as their results are written."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()

    def _at_exit(self) -> None:
        try:
            delete(self.spark, self.root)
        except Exception:  # the session may have ended already
            pass
