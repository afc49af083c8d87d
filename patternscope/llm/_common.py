"""Shared plumbing of the corpus operators: scratch tables in the cluster's shared folder, table readers, defaults.

Everything that outlives a job is written below ``spark.checkpoint.dir`` by Spark's own writers, so that it survives the
loss of an executor and is visible to all of them.
"""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_fallback: dict[str, str] = {}
_resident: dict = {}


def release() -> None:
    """Give freed memory back to the system: workers live on, idle, beside later stages that need the room."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def resident(key, build: Callable):
    """The one large model that a worker holds; one of another key takes its place."""
    if key not in _resident:
        _resident.clear()
        _resident[key] = build()
    return _resident[key]


def tidy(run: Callable[[Iterable], Iterator], holds_model: bool = True) -> Callable[[Iterable], Iterator]:
    """``run`` over Arrow batches, then :func:`release`. Without a model of its own it first drops the one that is held."""

    def whole(batches):
        if not holds_model:
            _resident.clear()
        gc.disable()  # nothing here makes cycles that grow; passes over large tables cost a tenth of the time
        try:
            yield from run(batches)
        finally:
            gc.enable()
            release()

    return whole


def spans(texts: list[str], most: int = 1_000_000):
    """Runs of texts of at most ``most`` characters (or one longer text), so that memory does not follow the batch."""
    at = 0
    while at < len(texts):
        upto, chars = at, 0
        while upto < len(texts) and (upto == at or chars + len(texts[upto]) <= most):
            chars += len(texts[upto])
            upto += 1
        yield at, upto
        at = upto


def scratch_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, or the directory set by ``setCheckpointDir``. A private temporary folder only where neither is
    named and driver and executors are one process (tests); on a cluster that is an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = found.get() if found.isDefined() else None
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return _fallback.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="corpus-scratch-"))


def fresh_path(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder that Hadoop removes when the application ends."""
    path = f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write ``df`` as Parquet to the shared folder and read it back."""
    spark = df.sparkSession
    path = fresh_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def held_out(doc_id: str):
    """True for the fold that no model may learn from: crc32 of the id as text, modulo 3, is 1. A null id counts as ''."""
    return F.pmod(F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit(""))), F.lit(3)) == 1
