"""Helpers that every operator of this package uses: tables, the shared folder, stages."""

from __future__ import annotations

import ctypes
from collections.abc import Callable
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import storage
from ..storage import fresh_path, release, shared_dir

__all__ = ["BATCH", "batches_of", "crc_of_id", "fresh_path", "partitions", "release", "shared_dir", "slim", "stage", "table", "whole_text"]

#: Rows that a Python worker is sent at once where a stage of a memory-bound job reads whole texts.
BATCH = 1000


@contextmanager
def batches_of(spark: SparkSession, rows: int):
    """Within it Python workers are sent at most so many rows at once."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def stage(df: DataFrame, label: str, batch: int | None = None, group_bytes: int | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: it is computed once, later uses share it, lineage ends here and lost executors cost nothing. batch: most rows that a Python worker is sent at once. group_bytes: as in storage."""
    if batch is None:
        return storage.stage(df, label, group_bytes)
    with batches_of(df.sparkSession, batch):
        return storage.stage(df, label, group_bytes)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def crc_of_id(column: str = "doc_id"):
    """crc32 of the id written as text; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary"))


def whole_text(column: str = "text"):
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def slim(run: Callable, forget: Callable | None = None) -> Callable:
    """run, a function over Arrow batches, with what it no longer needs given back to the system at a task's end: idle Python workers live on beside those of later stages. forget: clears what run keeps between tasks."""

    def over(batches):
        try:
            yield from run(batches)
        finally:
            if forget is not None:
                forget()
            pa.default_memory_pool().release_unused()
            # only the C library of Linux has it
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim is not None:
                trim(0)

    return over
