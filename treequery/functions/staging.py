"""Writes frames once into the folder that all executors share, and reads them back."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared folder. Only where spark.checkpoint.dir is unset, as in tests, a local one is made."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        folder = tempfile.mkdtemp(prefix="treequery-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


_made: set[str] = set()


def _remove(spark: SparkSession, folder: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    except Exception:  # the session may be gone at exit; the folder then stays for the cluster's cleaner
        pass


def fresh_folder(spark: SparkSession) -> str:
    """A new path in the shared folder, removed when the program ends."""
    root = f"{shared_folder(spark)}/treequery-{spark.sparkContext.applicationId}"
    if root not in _made:
        _made.add(root)
        atexit.register(_remove, spark, root)
    return f"{root}/{uuid.uuid4().hex}"


def stage(df: DataFrame, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Written once and read again: cuts lineage, survives lost executors."""
    path = fresh_folder(df.sparkSession)
    writer = df.write
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
