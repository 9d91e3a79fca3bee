"""What the operators share: the shared folder, table loading, column checks."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import os
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

Kernel = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]
#: A word is a run of bytes that are not ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Bytes after which a batch goes to a Python worker, unless the session says otherwise; rows alone (10,000) do not bound it.
BATCH_BYTES = 1 << 22
BATCH_CONF = "spark.sql.execution.arrow.maxBytesPerBatch"
#: What a worker keeps from task to task, by the module of the kernel that it is for.
KEPT: dict[str, dict] = {}


def importable(spark: SparkSession) -> None:
    """Let Python workers that start beside this package import it, whatever the session's folder, and bound their batches.

    On a cluster the package is installed or given by --py-files.  Call it before any
    kernel is planned: executors start other workers beside the old ones when it comes later.
    """
    if spark.conf.get(BATCH_CONF, None) is None:
        spark.conf.set(BATCH_CONF, str(BATCH_BYTES))
    root, env = str(Path(__file__).resolve().parents[2]), spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(filter(None, [root, env.get("PYTHONPATH", "")]))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    importable(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``).

    Only a local master that names none gets a temporary one; a cluster must name its own.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="llm-shared-"))
    return sc.getCheckpointDir().rstrip("/")


def materialise(df: DataFrame, what: str, codec: str = "snappy") -> DataFrame:
    """Write ``df`` once to the shared folder and read it back: lineage ends there."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path, compression=codec)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def release(spark: SparkSession) -> None:
    """Let go of the shuffle files of finished steps now, not when the driver happens to collect."""
    gc.collect()
    give_back()
    spark._jvm.System.gc()


def give_back() -> None:
    """Return what this process has freed to the system."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not glibc
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def take_over(module: str) -> None:
    """Let go of what the kernels of other modules keep in this worker."""
    for name, kept in KEPT.items():
        if name != module:
            kept.clear()


def lean(run: Kernel) -> Kernel:
    """A kernel of ``mapInArrow`` that returns memory when its task ends: workers outlive tasks and stages."""
    module = run.__module__

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        take_over(module)
        yield from run(batches)
        give_back()

    return task


def discard(df: DataFrame) -> None:
    """Remove what ``materialise`` wrote, once nothing reads it any more."""
    path = getattr(df, "_written_at", None)
    if path:
        jvm, sc = df.sparkSession._jvm, df.sparkSession._jsc
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(sc.hadoopConfiguration()).delete(p, True)


def texts(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id and text (null: empty) plus named columns; other columns are not read."""
    importable(docs.sparkSession)
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), *extra)


def bounded_sample(rows: DataFrame, key: str, bound: int, seed: int) -> DataFrame:
    """At most ``bound`` rows, those of the lowest keyed hash of ``key``.

    Reruns agree, and each task keeps only ``bound`` rows before anything moves.
    """
    return rows.orderBy(F.xxhash64(F.lit(seed), F.col(key)), key).limit(bound)
