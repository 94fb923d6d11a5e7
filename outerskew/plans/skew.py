"""Heavy keys: exact, global, sampled and bounded-memory detection, splits, profiles, thresholds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from outerskew.sources.tables import checked_broadcast, stage


def histogram(s: DataFrame, keys: list[str]) -> DataFrame:
    """(node, keys, n): rows of each key on each node; combined on the map side."""
    return s.groupBy("node", *keys).agg(F.count("*").alias("n"))


def heavy_keys_exact(s: DataFrame, keys: list[str], t: int) -> DataFrame:
    """(node, keys, n) of keys with more than t rows on a node."""
    return histogram(s, keys).filter(F.col("n") > t)


def heavy_keys_global(s: DataFrame, keys: list[str], t: int) -> DataFrame:
    """(node, keys, n) on all nodes of keys that have more than t rows over all nodes."""
    h = histogram(s, keys)
    return h.join(h.groupBy(*keys).agg(F.sum("n").alias("_all")).filter(F.col("_all") > t).select(*keys), keys)


def heavy_keys_sampled(s: DataFrame, keys: list[str], t: int, seed_sql: str, modulus: int = 10, keep: int = 3) -> DataFrame:
    """(node, keys, n): counts of the rows whose seed mod modulus is below keep, scaled up, above t."""
    part = s.filter(F.expr(f"({seed_sql}) % {modulus} < {keep}"))
    return histogram(part, keys).withColumn("n", F.floor(F.col("n") * modulus / keep).cast("long")).filter(F.col("n") > t)


def heavy_keys_summary(s: DataFrame, key: str, t: int, capacity: int = 4096) -> DataFrame:
    """(node, key, n): candidates from a frequent-items summary of fixed size for each node and partition, then counted exactly.

    A partition's summary keeps about `capacity` counters for each node and says how many rows of a key it may have dropped.
    A key that no partition kept has at most the sum of these on its node; nodes where that is above t are counted whole.
    """

    def summarise(batches):
        import pandas as pd

        kept: dict[int, dict[int, int]] = {}
        dropped: dict[int, int] = {}
        for b in batches:
            for (node, k), c in b.groupby(["node", key]).size().items():
                own = kept.setdefault(int(node), {})
                own[int(k)] = own.get(int(k), 0) + int(c)
                if len(own) > 2 * capacity:  # drop the smaller half at once
                    floor = sorted(own.values(), reverse=True)[capacity]
                    kept[int(node)] = {x: n - floor for x, n in own.items() if n > floor}
                    dropped[int(node)] = dropped.get(int(node), 0) + floor
        rows = [(node, k, 0) for node, own in kept.items() for k in own] + [(node, None, n) for node, n in dropped.items()]
        yield pd.DataFrame({"node": [r[0] for r in rows], key: pd.array([r[1] for r in rows], "Int64"), "dropped": [r[2] for r in rows]}).astype({"node": "int64", "dropped": "int64"})

    present = s.filter(F.col(key).isNotNull())
    found = present.select(F.col("node").cast("long").alias("node"), F.col(key).cast("long").alias(key)).mapInPandas(summarise, f"node long, {key} long, dropped long")
    found = found.withColumn("node", F.col("node").cast("int"))
    unsure = found.groupBy("node").agg(F.sum("dropped").alias("dropped")).filter(F.col("dropped") > t).select("node")
    named = found.filter(F.col(key).isNotNull()).select("node", key).distinct().join(unsure, "node", "left_anti")
    sure = present.join(named, ["node", key], "left_semi")
    return heavy_keys_exact(sure.unionByName(present.join(unsure, "node", "left_semi")), [key], t)


def split_heavy(s: DataFrame, heavy: DataFrame, keys: list[str], notes: list[str] | None = None) -> DataFrame:
    """s with a boolean column heavy: whether its (node, key) is in the heavy set."""
    flag = checked_broadcast(heavy.select("node", *keys, F.lit(True).alias("heavy")), notes, "the heavy set")
    return s.join(flag, ["node", *keys], "left").withColumn("heavy", F.coalesce("heavy", F.lit(False)))


def skew_profile(s: DataFrame, key: str, top: int = 10) -> DataFrame:
    """One row: rows, keys, most, mean, top_share and entropy of the key's frequencies."""
    counts = s.groupBy(key).agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n").alias("rows"), F.count("*").alias("keys"), F.max("n").alias("most"))
    heads = counts.orderBy(F.desc("n"), key).limit(top).agg(F.sum("n").alias("head"))
    info = counts.crossJoin(F.broadcast(total)).agg((-F.sum(F.col("n") / F.col("rows") * F.log2(F.col("n") / F.col("rows")))).alias("entropy"))
    one = total.crossJoin(heads).crossJoin(info)
    return one.select("rows", "keys", "most", F.round(F.col("rows") / F.col("keys"), 6).alias("mean"), F.round(F.col("head") / F.col("rows"), 6).alias("top_share"), F.round("entropy", 6).alias("entropy"))


def top_share(s: DataFrame, key: str) -> DataFrame:
    """(key, n, nth, share): keys by falling frequency with their cumulative share of rows.

    The running totals are those of frequencies (a row for each number of rows that some key has), then of the keys of one
    frequency, which are numbered in ranges; no task has all keys, however many there are.
    """
    counts = stage(s.groupBy(key).agg(F.count("*").alias("n")))
    falling = W.orderBy(F.desc("n")).rowsBetween(W.unboundedPreceding, -1)  # a row per frequency
    classes = counts.groupBy("n").agg(F.count("*").alias("keys"))
    before = classes.select("n", F.coalesce(F.sum("keys").over(falling), F.lit(0)).alias("nth0"), F.coalesce(F.sum(F.col("n") * F.col("keys")).over(falling), F.lit(0)).alias("cum0"))
    ordered = stage(counts.repartitionByRange("n", key).sortWithinPartitions("n", key).withColumn("_part", F.spark_partition_id()))
    sizes = ordered.groupBy("n", "_part").agg(F.count("*").alias("_c"))  # few for each range
    ahead = sizes.select("n", "_part", F.coalesce(F.sum("_c").over(W.partitionBy("n").orderBy("_part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_ahead"))
    inner = F.row_number().over(W.partitionBy("_part", "n").orderBy(key)) + F.col("_ahead")
    ranked = ordered.join(F.broadcast(ahead), ["n", "_part"]).withColumn("_i", inner).join(before, "n")
    total = counts.agg(F.sum("n").alias("total"))
    share = (F.col("cum0") + F.col("n") * F.col("_i")) / F.col("total")
    return ranked.crossJoin(F.broadcast(total)).select(key, "n", (F.col("nth0") + F.col("_i")).cast("int").alias("nth"), F.round(share, 6).alias("share"))
