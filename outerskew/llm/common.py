"""Shared helpers of the training-data operators: reading tables, lineage cuts, word columns."""

from __future__ import annotations

import ctypes
import functools

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from outerskew.sources.tables import fits_broadcast, fresh_dir, lookup, remove_dir  # noqa: F401
from outerskew.sources.tables import stage as cut  # noqa: F401

#: ASCII white space: what separates words in every operator but the licence scan.
SPACE = r"[\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stored(df: DataFrame) -> DataFrame:
    """df written as a compressed table in the shared folder and read back: cut() for what is large."""
    path = fresh_dir(df.sparkSession, "stored")
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def n_words(text: Column) -> Column:
    """Number of space-separated words as long; null text has none."""
    return F.size(F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE), "")).cast("long")


def bytes_of(s) -> bytes:
    """UTF-8 of one Arrow or pandas cell; null is empty."""
    return b"" if s is None else s.encode("utf-8", "surrogatepass")


def give_back() -> None:
    """Return freed memory to the system; allocators keep it otherwise, and workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc has it
    if trim:
        trim(0)


def trimmed(run):
    """run, a generator over the batches of a task, after which its worker keeps no freed memory."""

    @functools.wraps(run)
    def then_trimmed(batches):
        yield from run(batches)
        give_back()

    return then_trimmed
