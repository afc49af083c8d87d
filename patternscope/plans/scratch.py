"""Tables in the session's shared folder, which cut the lineage of iterative plans and survive lost executors."""

from __future__ import annotations

import tempfile
import threading
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_fallback: dict[str, str] = {}
_scope = threading.local()


def scratch_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, or the directory set by ``setCheckpointDir``; a private temporary folder only where neither is
    named and driver and executors are one process. On a cluster that is an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = found.get() if found.isDefined() else None
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return _fallback.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="patternscope-"))


@contextmanager
def passing():
    """Tables that :func:`cut` writes within are removed at the end, so that a long session does not fill the disk. For work that
    returns values, as no DataFrame that reads those tables may leave the block."""
    outer = getattr(_scope, "tables", None)
    _scope.tables = []
    try:
        yield
    finally:
        mine, _scope.tables = _scope.tables, outer
        for files, target in mine:
            files.delete(target, True)


@contextmanager
def _clearing(spark: SparkSession):
    """Executions that end within leave no shuffle files, which otherwise stay until the driver happens to collect garbage."""
    was = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANUP) if was is None else spark.conf.set(CLEANUP, was)


def cut(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` below the shared folder and read it back. It goes at the end of the :func:`passing` block, or else Hadoop
    removes it when the application ends. The shuffle files of the write go at once."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    files = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    files.deleteOnExit(target)
    if getattr(_scope, "tables", None) is not None:
        _scope.tables.append((files, target))
    with _clearing(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
