"""Scans, sinks and lineage cuts."""

from __future__ import annotations

import os
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str, columns=None) -> DataFrame:
    """A table's Parquet files; columns prunes the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def load_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("header", True).csv(path)


def load_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def load_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def with_file_location(df: DataFrame) -> DataFrame:
    """df of a file scan, with the block that each row lies in."""
    return df.select("*", F.col("_metadata.file_path").alias("file_path"), F.col("_metadata.file_block_start").alias("file_block_start"))


def write_placed(df: DataFrame, n: int, table: str, sort: list[str]) -> DataFrame:
    """Store df in n buckets by node, so that joins on (node, key) need not move it."""
    df.write.mode("overwrite").bucketBy(n, "node").sortBy(*sort).saveAsTable(table)
    return df.sparkSession.table(table)


def write_parquet(df: DataFrame, path: str, partition_by: list[str] | None = None) -> None:
    w = df.write.mode("overwrite")
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def measure(df: DataFrame) -> float:
    """Seconds to make all rows of df, without output."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.  A local session, as in tests, may do without it."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (at or os.path.join(tempfile.gettempdir(), "outerskew-checkpoints")).rstrip("/")


def fresh_dir(spark: SparkSession, name: str) -> str:
    """A new path under the shared folder; the writer creates it."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def remove_dir(spark: SparkSession, path: str) -> None:
    """Delete a path that fresh_dir() has named, once nothing reads it any more."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def stage(df: DataFrame) -> DataFrame:
    """Materialise df in the shared folder, so that a lost executor costs no recomputation of what is above."""
    sc = df.sparkSession.sparkContext
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint(eager=True)


#: Rows and bytes up to which a side may be broadcast.
BROADCAST_ROWS, BROADCAST_BYTES = 2_000_000, 256 << 20
# Bytes of a field of a broadcast row, for the types of fixed size; others are measured.
FIELD_BYTES = {"boolean": 8, "tinyint": 8, "smallint": 8, "int": 8, "bigint": 8, "float": 8, "double": 8, "date": 8, "timestamp": 8, "timestamp_ntz": 8}


def _bytes(kind, c):
    """Column: bytes of a value in a row; strings, binaries, arrays and structs by what they hold."""
    from pyspark.sql import types as T

    if kind.simpleString() in FIELD_BYTES:
        return F.lit(8)
    if isinstance(kind, T.StructType):
        return sum((_bytes(f.dataType, c.getField(f.name)) for f in kind.fields), F.lit(16))
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.lit(16) + F.coalesce(F.octet_length(c), F.lit(0))
    if isinstance(kind, T.ArrayType) and kind.elementType.simpleString() in FIELD_BYTES:
        return F.lit(24) + 8 * F.greatest(F.coalesce(F.size(c), F.lit(0)), F.lit(0))
    if isinstance(kind, T.ArrayType):
        return F.lit(24) + F.coalesce(F.aggregate(c, F.lit(0).cast("long"), lambda n, x: n + _bytes(kind.elementType, x)), F.lit(0))
    return F.lit(16) + F.coalesce(F.octet_length(c.cast("string")), F.lit(0))


def fits_broadcast(df: DataFrame, max_rows: int = BROADCAST_ROWS, max_bytes: int = BROADCAST_BYTES) -> bool:
    """Whether df's counted rows and measured bytes are within the bounds of a broadcast; reading stops soon after max_rows."""
    size = sum((_bytes(f.dataType, F.col(f"`{f.name}`")) for f in df.schema.fields), F.lit(16))
    seen = df.select(size.cast("long").alias("b")).limit(max_rows + 1).agg(F.count("*").alias("n"), F.sum("b").alias("b")).head()
    return seen["n"] <= max_rows and (seen["b"] or 0) <= max_bytes


def checked_broadcast(df: DataFrame, notes: list[str] | None = None, name: str = "", max_rows: int | None = None, max_bytes: int | None = None) -> DataFrame:
    """df with a broadcast hint if it fits, else as it is, to be joined by a shuffle; then notes gets a line that says so."""
    if fits_broadcast(df, max_rows or BROADCAST_ROWS, max_bytes or BROADCAST_BYTES):
        return F.broadcast(df)
    if notes is not None:
        notes.append(f"{name or 'a side'} exceeds the broadcast bounds: shuffled")
    return df


#: A key is hot if it has more than 1 / HOT_KEYS of the rows, so fewer than HOT_KEYS keys are.
HOT_KEYS = 512


def lookup(rows: DataFrame, table: DataFrame, on: list[str], weight: str, total: int, how: str = "inner") -> DataFrame:
    """rows joined with table, which has one row for each `on` and the number of rows that have it, in column weight.

    Rows of hot keys meet them where they are: fewer than HOT_KEYS rows of table have more than total / HOT_KEYS of the rows, so
    these may be broadcast at any size.  All other keys are joined by a shuffle in which no key is hot.
    """
    hot = F.col(weight) > total // HOT_KEYS + 1
    few = F.broadcast(table.filter(hot))
    rest = rows.join(few.select(*on), on, "left_anti").join(table.filter(~hot), on, how)
    return rest.unionByName(rows.join(few, on))
