"""Session helpers: code shipping, shared folders, materialised intermediate results.

Nothing here changes a setting that is fixed when a session starts; the one optional
change (a checkpoint folder) is made only when the session has none.
"""

from __future__ import annotations

import ctypes
import gc
import os
import re
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_PACKAGE = os.path.dirname(os.path.abspath(__file__))
_SHIPPED: set[str] = set()
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application (they may not share the driver's disk)."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    target = os.path.join(tempfile.mkdtemp(prefix="sitegraph-"), "sitegraph_src.zip")
    with zipfile.ZipFile(target, "w") as z:
        for folder, _, names in os.walk(_PACKAGE):
            for n in sorted(names):
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.join("sitegraph", os.path.relpath(full, _PACKAGE)))
    spark.sparkContext.addPyFile(target)
    _SHIPPED.add(app)


def shared_root(spark: SparkSession) -> str:
    """URI of the folder every executor shares: the session's checkpoint folder, or a local one in tests (local masters only)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = spark.sparkContext.getCheckpointDir()
    if not root:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir is not set: executors need a folder that they share")
        root = "file://" + tempfile.mkdtemp(prefix="sitegraph-shared-")
        spark.sparkContext.setCheckpointDir(root)
    elif spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def work_dir(spark: SparkSession, name: str) -> str:
    """A fresh folder name below the shared root."""
    return f"{shared_root(spark)}/sitegraph/{name}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and return a frame that reads it.

    Cuts lineage in a way that survives lost executors (unlike a local checkpoint)."""
    spark = df.sparkSession
    path = work_dir(spark, name)
    df.write.mode("overwrite").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._kept_at = path
    return out


def discard(*frames: DataFrame | None) -> None:
    """Delete the tables that ``materialize`` wrote for ``frames``; call it once everything that reads them is written itself."""
    for df in frames:
        path = getattr(df, "_kept_at", None) if df is not None else None
        if path:
            remove(df.sparkSession, path)
            df._kept_at = None


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of finished steps now, not whenever the driver happens to collect its garbage."""
    give_back()
    spark.sparkContext._jvm.System.gc()


@contextmanager
def small_batches(spark: SparkSession, most: int = 2 << 20) -> Iterator[None]:
    """Rows go to Python in Arrow batches of about ``most`` bytes (or one row) for whatever is executed within.

    A batch stands several times in a task's memory: Arrow's vectors, the stream's buffer and its next size up, Python's copy."""
    old = spark.conf.get(_BATCH, None)
    if old is not None and 0 < spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(old) <= most:
        yield
        return
    spark.conf.set(_BATCH, str(most))
    try:
        yield
    finally:
        spark.conf.unset(_BATCH) if old is None else spark.conf.set(_BATCH, old)


def tidy(run: Callable) -> Callable:
    """``run`` (a function of an iterator of batches) that gives freed memory back when its task ends: the worker lives on."""

    def tidied(batches):
        try:
            yield from run(batches)
        finally:
            _trim()

    return tidied


def give_back() -> None:
    """Return what this Python process has freed to the system: the driver's JVM shares its memory."""
    gc.collect()
    _trim()


def _trim() -> None:
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):  # glibc
        libc.malloc_trim(0)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder below the shared root through Hadoop's file system API."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
