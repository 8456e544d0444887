"""Tables that cut lineage: written once to the shared folder, then read back.

The folder is the one that the cluster names in ``spark.checkpoint.dir``; where it is unset (tests, a laptop)
the session gets one of its own under the system's temporary folder. Spark's commit protocol makes a table
appear whole or not at all, so a lost executor only costs the tasks that it ran.

A result that has not been read yet may stand on such a table, so operators free only what none of theirs reads any
more; clear() frees the rest when the caller is done.
"""

from __future__ import annotations

import os
import tempfile
import time
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


GC_SECONDS, _collected = 3.0, 0.0
_WRITTEN: dict[str, list[str]] = {}  # paths by application, for clear()


def shared_dir(spark: SparkSession) -> str:
    """The shared folder; set for local sessions only when the cluster has named none."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    own = os.path.join(tempfile.gettempdir(), f"nestpath-{os.getuid()}", spark.sparkContext.applicationId)
    return f"file://{own}"


def fresh_path(spark: SparkSession, label: str) -> str:
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    _WRITTEN.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


@contextmanager
def batches_of(spark: SparkSession, size: int):
    """Python batches of about so many bytes while something runs (0: as they are): a task's JVM holds one off its heap, its worker another."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    if size:
        spark.conf.set(key, str(size))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def materialize(df: DataFrame, label: str, codec: str = "zstd", group_rows: int = 0, group_bytes: int = 0, batch_bytes: int = 0) -> DataFrame:
    """Write df as Parquet under the shared folder and return a frame that reads it.

    Readers decode up to 4096 rows of a row group at once, whatever their size: tables of long rows need short groups,
    of so many rows or of about so many encoded bytes. batch_bytes: of Python batches that df is made from.
    """
    spark = df.sparkSession
    path = fresh_path(spark, label)
    writer = df.write.option("compression", codec)
    if group_rows:
        writer = writer.option("parquet.block.row.count.limit", group_rows)
    if group_bytes:
        writer = writer.option("parquet.block.size", group_bytes).option("parquet.page.size.row.check.min", 16)
    with batches_of(spark, batch_bytes):
        writer.parquet(path)
    _forget_shuffles(spark)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def _forget_shuffles(spark: SparkSession) -> None:
    """Let Spark delete shuffle files that no plan refers to any more.

    It does so when the driver's JVM collects the plans, by itself every half hour; a chain of big exchanges would
    fill disks before. Asked for at most every GC_SECONDS, and only where the driver's JVM is at hand.
    """
    global _collected
    if time.monotonic() - _collected > GC_SECONDS and getattr(spark, "_jvm", None) is not None:
        spark._jvm.System.gc()
        _collected = time.monotonic()


def release(*tables: DataFrame) -> None:
    """Delete tables of materialize() that no later frame reads; other frames are left alone."""
    for table in tables:
        path = getattr(table, "scratch_path", None)
        if isinstance(path, str):
            drop(table.sparkSession, path)


def drop(spark: SparkSession, path: str) -> None:
    """Delete a scratch table when no frame needs it any more."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def clear(spark: SparkSession) -> None:
    """Delete every scratch table that this session has written; frames that read one are void then."""
    for path in _WRITTEN.pop(spark.sparkContext.applicationId, []):
        drop(spark, path)


def ship_package(spark: SparkSession) -> None:
    """Let Python workers of a local session import this package even when PYTHONPATH lacks it."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)
