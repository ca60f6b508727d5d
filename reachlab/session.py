"""Materialisation in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir where it is set; otherwise the checkpoint folder of the context, or, in a local session (tests)
    only, a temporary one."""
    context = spark.sparkContext
    set_already = context._jsc.sc().getCheckpointDir()
    folder = spark.conf.get("spark.checkpoint.dir", None) or (set_already.get() if set_already.isDefined() else None)
    if not folder:
        if not (context.master or "").split("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="reachlab-")
    if not set_already.isDefined():
        context.setCheckpointDir(folder)
    return folder


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame) -> DataFrame:
    """Written down once and read again: what a round of a loop leaves to the next. The plan starts anew, with the sizes
    of the files as statistics, and a lost executor costs no more than a reread."""
    path = fresh_path(df.sparkSession, "round")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Growing:
    """A relation that rounds only add to. Each part is written once, in a folder of its own, and nothing is written again."""

    def __init__(self, spark: SparkSession, name: str = "growing"):
        self.spark, self.path = spark, fresh_path(spark, name)
        self.parts: list[str] = []
        self.schema = None

    def add(self, df: DataFrame) -> DataFrame:
        """The part, as read again; all parts have the columns of the first one."""
        df = df if self.schema is None else df.select(*self.schema.names)
        self.schema = df.schema if self.schema is None else self.schema
        path = f"{self.path}/part={len(self.parts)}"
        df.write.parquet(path)
        self.parts.append(path)
        return self.spark.read.schema(self.schema).parquet(self.parts[-1])

    def all(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(*self.parts)
