"""Shared scratch storage: the only place where cutwatch cuts lineage.

Intermediate tables go to the folder that the session names in ``spark.checkpoint.dir``, which every
executor can reach, so a lost executor never takes an intermediate result with it.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share.

    Taken from ``spark.checkpoint.dir``, else from a directory set on the context. Where neither is set, a
    local session gets a temporary folder and a cluster falls back to its warehouse, never to a local disk.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if sc.master.startswith("local") and not sc.master.startswith("local-cluster"):
        made = "file://" + tempfile.mkdtemp(prefix="cutwatch-")
    else:
        made = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_cutwatch"
    sc.setCheckpointDir(made)
    return made


def checkpoint(df: DataFrame) -> DataFrame:
    """Reliable checkpoint of ``df`` in the shared folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


class Scratch:
    """Parquet tables of one job, under the shared folder; removed when the application ends.

    ``save`` writes and rereads a frame (columns stay prunable and sizes known to the optimizer, unlike a
    checkpointed RDD); ``drop`` removes one early, for loops that replace their state.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/cutwatch-{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex[:12]}"
        self._path(self.root, lambda fs, p: fs.deleteOnExit(p))

    def _path(self, path: str, act):
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return act(p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), p)

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        self._path(f"{self.root}/{name}", lambda fs, p: fs.delete(p, True))
