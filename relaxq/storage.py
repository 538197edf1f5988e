"""Intermediate results in the session's shared folder."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from .session import shared_dir

_open: list[str] = []


def cut(df: DataFrame) -> DataFrame:
    """Write and read back: ends the lineage, survives lost executors, and gives the planner exact sizes."""
    spark = df.sparkSession
    path = f"{_open[-1] if _open else shared_dir(spark)}/{uuid.uuid4().hex}.parquet"
    schema = df.schema
    df.write.parquet(path)
    out = spark.read.schema(schema).parquet(path)
    out._cut_path = path
    return out


def remove(spark: SparkSession, path: str) -> None:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def drop_cut(df: DataFrame) -> None:
    """Delete the files of an intermediate made by `cut` that nothing reads any more."""
    remove(df.sparkSession, df._cut_path)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[str]:
    """Intermediates that are made inside go to one folder, which is deleted at the end: write or collect results before it."""
    path = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
    _open.append(path)
    try:
        yield path
    finally:
        _open.remove(path)
        remove(spark, path)
