"""Durable copies: where iterations cut their lineage, and where results go."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share, from ``spark.checkpoint.dir``. Where it is unset, a local one, but only on a local master."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="peerplan-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


_made: set[str] = set()


def own_folder(spark: SparkSession) -> str:
    """This application's folder in the shared one; it goes when the application ends."""
    path = f"{shared_folder(spark)}/peerplan-{spark.sparkContext.applicationId}-kept"
    if path not in _made:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        files = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        files.mkdirs(at)
        files.deleteOnExit(at)
        _made.add(path)
    return path


def checkpointed(df: DataFrame) -> DataFrame:
    """Write and read back: the plan starts anew from files that survive any executor."""
    path = f"{own_folder(df.sparkSession)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_parts(df: DataFrame, path: str, part: str = "part_id") -> None:
    """Parquet, one folder a part."""
    df.repartition(part).write.mode("overwrite").partitionBy(part).parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table whose rows of a key lie together, so that joins on the key need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
