"""Joins around the methods: range, as-of, interval and salted joins, and pre-aggregation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str, prefix: str = "last_") -> DataFrame:
    """left with the value of the last right row of the same `by` at or before `at`: a union and one window, no join.

    Of right rows at the same time the largest value counts.
    """
    kind = right.schema[value].dataType
    both = left.select("*", F.lit(None).cast(kind).alias("_v"), F.lit(1).alias("_side"))
    for c in left.columns:
        if c not in (by, at):
            right = right.withColumn(f"_pad_{c}", F.lit(None).cast(left.schema[c].dataType))
    right = right.select(*[F.col(c) if c in (by, at) else F.col(f"_pad_{c}").alias(c) for c in left.columns], F.col(value).alias("_v"), F.lit(0).alias("_side"))
    w = W.partitionBy(by).orderBy(at, "_side", "_v").rowsBetween(W.unboundedPreceding, 0)
    out = both.unionByName(right).withColumn(prefix + value, F.last("_v", ignorenulls=True).over(w))
    return out.filter("_side = 1").drop("_v", "_side")


def range_join(points: DataFrame, bands: DataFrame, point: str, lo: str, hi: str, width: float) -> DataFrame:
    """Rows with lo <= point < hi, by equal cells of `width`: a band is copied to each cell that it touches."""
    cells = bands.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(lo) / width).cast("long"), F.floor(F.col(hi) / width).cast("long"))))
    keyed = points.withColumn("_cell", F.floor(F.col(point) / width).cast("long"))
    return keyed.join(cells, "_cell").filter((F.col(point) >= F.col(lo)) & (F.col(point) < F.col(hi))).drop("_cell")


def interval_join(left: DataFrame, right: DataFrame, lt: str, rt: str, seconds: int, on: Column | None = None) -> DataFrame:
    """Pairs whose times lie within `seconds`, by time cells of that length and their neighbours."""
    cell = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000)).cast("long")
    a = left.withColumn("_cell", F.explode(F.array(cell(lt) - 1, cell(lt), cell(lt) + 1)))
    b = right.withColumn("_cell", cell(rt))
    gap = F.abs(F.unix_micros(F.col(lt).cast("timestamp")) - F.unix_micros(F.col(rt).cast("timestamp")))
    out = a.join(b, "_cell").filter(gap <= seconds * 1_000_000).drop("_cell")
    return out.filter(on) if on is not None else out


def salted_left_join(r: DataFrame, s: DataFrame, rk: str, sk: str, seed: Column, salts: int = 8) -> DataFrame:
    """r left outer join s with s's keys salted and r copied for each salt; unmatched rows of r in a second pass by key."""
    copies = r.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    spread = s.withColumn("_salt", F.pmod(seed, F.lit(salts)).cast("int"))
    matched = copies.join(spread, (F.col(rk) == F.col(sk)) & (copies["_salt"] == spread["_salt"])).drop("_salt")
    lone = r.join(s.select(sk).distinct(), F.col(rk) == F.col(sk), "left_anti")
    return matched.unionByName(lone, allowMissingColumns=True)


def preaggregated(r: DataFrame, s: DataFrame, rk: str, sk: str, value: str) -> DataFrame:
    """Count and sum of s for each row of r, zeros included: s is aggregated before the join, which removes its skew."""
    sums = s.groupBy(F.col(sk).alias("_k")).agg(F.count("*").alias("n"), F.sum(value).alias("total"))
    return r.join(sums, F.col(rk) == F.col("_k"), "left").drop("_k").withColumn("n", F.coalesce("n", F.lit(0)).cast("long"))
