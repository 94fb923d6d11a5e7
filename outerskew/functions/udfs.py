"""UDF surface: small Python forms of core functions, for SQL users and cross-checks.  The core paths don't use them."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from outerskew.workload import intervals


@F.pandas_udf(T.IntegerType())
def udf_home(key: pd.Series, n: pd.Series) -> pd.Series:
    """key mod n, as the home of an integer key."""
    return (key % n).astype("int32")


@F.pandas_udf(T.LongType())
def udaf_probe_counter(key: pd.Series) -> int:
    """Number of probes in a group."""
    return len(key)


@F.udtf(returnType="nth: int, threshold: long, first_rank: long, width: long")
class ZipfThresholds:
    """udtf_zipf_thresholds(n, skew): the intervals of the skewed-key rule."""

    def eval(self, n: int, skew: float):
        for k, (threshold, first, width) in enumerate(intervals(n, skew)):
            yield k, threshold, first, width


def cogroup_counter_join(r: DataFrame, s: DataFrame) -> DataFrame:
    """r(key, payload) left outer join s(key, qty) by cogroups with a probe counter.

    A key's rows must fit in memory, so this is for cross-checks on small data.
    """

    def join(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        a = a.assign(probes=len(b))
        return a.merge(b[["key", "qty"]], on="key", how="left")[["key", "payload", "qty", "probes"]]

    return r.groupBy("key").cogroup(s.groupBy("key")).applyInPandas(join, "key long, payload double, qty double, probes long")


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("udf_home", udf_home)
    spark.udf.register("udaf_probe_counter", udaf_probe_counter)
    spark.udtf.register("udtf_zipf_thresholds", ZipfThresholds)
