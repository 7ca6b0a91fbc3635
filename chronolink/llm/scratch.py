"""Tables written between the jobs of one operator, in the folder that every executor shares.

The folder is the cluster's ``spark.checkpoint.dir``. Only on one machine, as in tests, may that setting be missing; a
temporary folder stands in then. A written table cuts the lineage: a lost
executor costs the tasks it ran, never the jobs before.
"""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


class Scratch:
    """A private folder below the shared one; ``save`` writes and rereads a table."""

    def __init__(self, spark: SparkSession, what: str):
        root = spark.conf.get("spark.checkpoint.dir", None)
        if not root:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            root = tempfile.mkdtemp(prefix="chronolink-")
        self.spark, self.root = spark, f"{root.rstrip('/')}/{what}-{uuid.uuid4().hex}"

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Deletes tables that no later job reads."""
        jvm = self.spark._jvm
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    def tidy(self) -> None:
        """Lets Spark remove the shuffle files of jobs that are over; it does so when the driver collects garbage."""
        for _ in range(3):  # the driver's Python lets go first, then the JVM's plans, then what these held
            gc.collect()
            self.spark._jvm.System.gc()
            time.sleep(0.25)


def require(df: DataFrame, *columns: str) -> DataFrame:
    """The named columns only: extra ones, whatever their names, can't clash with an operator's own."""
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"columns {missing} are missing from {df.columns}")
    return df.select(*[df[f"`{c}`"] for c in columns])
