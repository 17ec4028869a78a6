"""Where intermediate tables are cut off from their lineage."""

from __future__ import annotations

import atexit
import ctypes
import functools
import gc
import shutil
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


_OWN: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, or else the session's checkpoint folder; where neither is set, in local
    mode (tests) only, a temporary folder that goes with the process."""
    folder = spark.conf.get("spark.checkpoint.dir", "") or spark.sparkContext.getCheckpointDir() or ""
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not _OWN:
            _OWN.append(tempfile.mkdtemp(prefix="livejoin-"))
            atexit.register(shutil.rmtree, _OWN[0], True)
        folder = _OWN[0]
    return folder.rstrip("/")


def materialise(df: DataFrame) -> DataFrame:
    """Writes the rows as a table in the shared folder and reads it: later steps survive lost executors and
    read only the columns they use."""
    path = f"{shared_folder(df.sparkSession)}/livejoin/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def give_back() -> None:
    """This process's freed memory goes back to the system: Python's, numpy's and Arrow's."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # only glibc has it
        pass


def returning(work):
    """Batch work for a worker that gives its memory back after each task: workers are kept, and those that wait would
    otherwise hold what their largest task took."""

    @functools.wraps(work)
    def run(batches):
        yield from work(batches)
        give_back()

    return run


def tidy(spark: SparkSession) -> None:
    """Gives back what is no longer used, between steps of long jobs: dead plans, broadcasts and shuffles, and freed arrays
    of the driver's Python.  A JVM's heap would otherwise grow to its bound before it is looked through, and stay there
    when the memory is wanted by the Python workers beside it; the executors' are asked to by a task for each core."""
    give_back()
    spark.sparkContext._jvm.System.gc()
    cores = spark.sparkContext.defaultParallelism
    spark.range(0, cores, 1, cores).selectExpr("java_method('java.lang.System', 'gc') AS done").write.format("noop").mode("overwrite").save()
