"""What the operators of this subpackage share: input shaping and durable intermediate tables."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager, suppress

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``. Where it is unset, a local one, but only on a local master."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith(("local[", "local")) or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="peerplan-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


#: Parquet looks at a page's size at its hundredth row first. Rows here can be megabytes, and the compression's buffers, which are
#: outside the heap and stay with the executor, grow to the largest page.
_PAGES = {"parquet.page.size.row.check.min": "1", "parquet.page.size.row.check.max": "100"}

_made: set[str] = set()


def own_dir(spark: SparkSession) -> str:
    """This application's folder in the shared one; it goes when the application ends."""
    path = f"{shared_dir(spark)}/peerplan-{spark.sparkContext.applicationId}"
    if path not in _made:
        files, at = _files(spark, path)
        files.mkdirs(at)
        files.deleteOnExit(at)
        _made.add(path)
    return path


def _files(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Within it, rows go to Python workers and back in batches of so many at most: rows here are whole texts."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def stash(df: DataFrame, name: str, batch_rows: int = 1000) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back.

    Cuts the lineage with files that outlive any executor, so a lost executor never costs the work before it.
    """
    path = f"{own_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    with small_batches(df.sparkSession, batch_rows):
        df.write.options(**_PAGES).parquet(path)
    kept = df.sparkSession.read.schema(df.schema).parquet(path)
    kept._stashed = path
    return kept


def discard(*kept: DataFrame) -> None:
    """Delete stashed tables that nothing reads any more; loops leave one behind, not one a round."""
    for df in kept:
        files, at = _files(df.sparkSession, df._stashed)
        files.delete(at, True)


def settled(df: DataFrame, name: str) -> DataFrame:
    """``df`` with rows that come in the same order however often a task is run.

    Rows read from files do; behind an exchange they come as they arrive, and are stored first.
    """
    plan = df._jdf.queryExecution().executedPlan().toString()
    return stash(df, name) if "Exchange" in plan else df


def give_back() -> None:
    """Return a Python worker's freed memory to the system: workers outlive their tasks, and keep what the largest one took."""
    pa.default_memory_pool().release_unused()
    with suppress(OSError, AttributeError):  # only the GNU library has it
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z alone, leaving every other character as it is."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def join_small(left: DataFrame, right: DataFrame, on: Column, how: str, max_bytes: int = 32 << 20) -> DataFrame:
    """A join that sends ``right`` to all tasks if its rows, written out, are few bytes; else it meets them by key (skew is left to AQE)."""
    size = right.agg(F.sum(F.octet_length(F.to_json(F.struct(*right.columns))) + 16)).first()[0] or 0
    return left.join(F.broadcast(right) if size <= max_bytes else right, on, how)
