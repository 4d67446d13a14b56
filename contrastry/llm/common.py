"""Shared helpers of the training-data operators: given tables, rows named by their places, batches for long texts."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.shared import new_folder, ship, written

#: Words are runs of anything but space and the ASCII controls tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"

work_dir, materialise = new_folder, written
__all__ = ["WORD", "learnable", "materialise", "released", "ship", "small_batches", "table", "text_mark", "text_or_empty", "with_places", "work_dir"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; only Spark's reader touches the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def text_mark(name: str = "text") -> Column:
    """64 bits that tell texts of one doc_id apart; null is the empty text."""
    return F.xxhash64(text_or_empty(name))


def with_places(rows: DataFrame, label: str) -> DataFrame:
    """rows with place_file and place_row, which name each row for good: its place in the Parquet file it is read from; rows of another origin are written first."""
    place = [F.col("_metadata.file_name").alias("place_file"), F.col("_metadata.row_index").alias("place_row")]
    if "_metadata" not in rows.columns:
        try:
            return rows.select("*", *place)
        except AnalysisException:
            pass  # not read from files
    return materialise(rows.drop("_metadata"), label).select("*", *place)


def learnable(doc_id: str = "doc_id") -> Column:
    """Whether a row may be learnt from: crc32 of the id as text, modulo 4, is not 2."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 4 != 2, F.lit(True))


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000, size: str = "16m"):
    """Arrow batches small enough for very long texts, for the jobs that run inside the block."""
    wanted = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(rows), "spark.sql.execution.arrow.maxBytesPerBatch": size}
    before = {k: spark.conf.get(k, None) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v) if v is not None else spark.conf.unset(k)


def give_back() -> None:
    """Free memory that the allocators hold goes back to the system."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc only
        trim(0)


def released(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """run, after whose last batch the worker gives its free memory back: it is kept for later tasks, beside a JVM that needs the room."""

    def wrapped(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            give_back()

    return wrapped
