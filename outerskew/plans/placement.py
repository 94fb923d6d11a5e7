"""Virtual nodes as columns: pure functions of stored data, so every branch of a plan agrees on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from outerskew.model import JoinSpec, Placement, home, key_column

# Modulus and factor of the node hash.
NODE_MODULUS, NODE_FACTOR = 2147483587, 16807
#: A number for each row of lineitem, only a seed; other tables have ids of their own.
LINE_IDENT = "(l_orderkey * 1000003 + l_partkey * 8191 + l_suppkey * 131 + l_linenumber)"


def node_sql(ident: str, n: int) -> str:
    """Node of a row by the hash of its number; reads alike in Spark and DuckDB."""
    return f"cast((({ident}) % {NODE_MODULUS}) * {NODE_FACTOR} % {NODE_MODULUS} % {n} as int)"


def file_node(n: int) -> Column:
    """Node of a row by the file block that it is scanned from: true locality for tables of many blocks."""
    return F.pmod(F.xxhash64("_metadata.file_path", "_metadata.file_block_start"), F.lit(n)).cast("int")


def normal_r(r: DataFrame, spec: JoinSpec, placement: Placement) -> DataFrame:
    """(keys, home, r): R's keys in normal form, their home, and the output columns as a struct."""
    kinds = [r.schema[c].dataType for c in spec.left_keys]
    out = r.select(*[key_column(F.col(c), t).alias(k) for c, t, k in zip(spec.left_keys, kinds, spec.keys)], F.struct(*spec.left_cols).alias("r"))
    return out.withColumn("home", home(spec.keys, kinds, placement.n)).select(*spec.keys, "home", "r")


def normal_s(s: DataFrame, spec: JoinSpec, placement: Placement) -> DataFrame:
    """(keys, node, home, s)."""
    kinds = [s.schema[c].dataType for c in spec.right_keys]
    out = s.select(*[key_column(F.col(c), t).alias(k) for c, t, k in zip(spec.right_keys, kinds, spec.keys)], F.expr(placement.node).cast("int").alias("node"), F.struct(*spec.right_cols).alias("s"))
    return out.withColumn("home", home(spec.keys, kinds, placement.n)).select(*spec.keys, "node", "home", "s")
