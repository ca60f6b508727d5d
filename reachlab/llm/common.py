"""What several operators of this subpackage share: table access, the shared folder, input size."""

from __future__ import annotations

import ctypes
import gc
import tempfile

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors see (spark.checkpoint.dir); a temporary one only where it is unset in a local session (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        if (spark.sparkContext.master or "").split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="reachlab-checkpoint-")
        spark.sparkContext.setCheckpointDir(found)
    elif not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(found)
    return found


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and cut the lineage, so that a lost executor costs no more than a reread."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def text_or_empty(col: str) -> Column:
    return F.coalesce(F.col(col), F.lit(""))


def text_bytes(df: DataFrame, col: str) -> int:
    """UTF-8 bytes in a text column, over all rows."""
    return df.agg(F.sum(F.octet_length(F.col(col)))).first()[0] or 0


#: Rows of an Arrow batch. Texts may be long; 10,000 of them (the default) would bound nothing.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    """Lower the rows of an Arrow batch where the session allows more; a setting that may change at any time."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key, "10000")) > BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def release() -> None:
    """Give freed memory back to the system: a Python worker outlives its task and waits for the next one."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library; it keeps the memory for the next task
