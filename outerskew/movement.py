"""The ledger of received data: half-units by method, step and node (a tuple is 2, a key or a payload 1).

It is computed from the counts of (node, key) in S and of keys in R alone; no join is run.  Rows that a node
would send to itself count as received.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _of(step: str, kind: str, frame: DataFrame, node, half):
    return frame.select(F.lit(step).alias("step"), F.lit(kind).alias("kind"), node.cast("int").alias("node"), half.cast("long").alias("half"))


def ledger(algo: str, r: DataFrame, s: DataFrame, keys: list[str], n: int, *, t: int = 4, scope: str = "local", include_local: bool = True, delivery: str = "addressed") -> DataFrame:
    """(algo, step, kind, node, half_units) of a method on normal forms r(key, home) and s(key, node, home).

    R keys may repeat.  delivery: addressed and ordered replies go to the nodes that ask, broadcast ones to all.  include_local=False drops what a home receives from itself where that is known: rows and keys of S.
    """
    (k,) = keys
    rows_r = r.groupBy(k, "home").agg(F.count("*").alias("m"))
    pairs = s.groupBy("node", k, "home").agg(F.count("*").alias("c"))
    if not include_local:
        pairs = pairs.withColumn("far", (F.col("node") != F.col("home")).cast("long"))
    far = F.col("far") if not include_local else F.lit(1)
    node, home, c = F.col("node"), F.col("home"), F.col("c")
    m = F.coalesce(F.col("m"), F.lit(0))
    nodes = r.sparkSession.range(n).select(F.col("id").cast("int").alias("node"))
    both = pairs.join(rows_r.select(k, "m"), k, "left")
    parts = []

    def back(asks: DataFrame, kind: str, half) -> DataFrame:
        """The replies to asks: half-units for each (node, key) that asks, or for each asked key at every node."""
        if delivery != "broadcast":
            return _of("return", kind, asks, node, half * far)
        each = asks.groupBy(k).agg(F.max(half).alias("_half")).agg(F.coalesce(F.sum("_half"), F.lit(0)).alias("_half"))
        return _of("return", kind, nodes.crossJoin(F.broadcast(each)), node, F.col("_half"))

    if algo in ("split_duplicate", "split_duplicate_rowid", "split_counted"):
        over = F.col("c") > t
        if scope == "global":
            hot = pairs.groupBy(k).agg(F.sum("c").alias("_all")).filter(F.col("_all") > t).select(k, F.lit(True).alias("hot"))
            both = both.join(hot, k, "left").withColumn("heavy", F.coalesce("hot", F.lit(False)))
        else:
            both = both.withColumn("heavy", over)
        light, heavy = both.filter("not heavy"), both.filter("heavy")
        hot_keys = heavy.groupBy(k).agg(F.count("*").alias("asks"))
        copied = rows_r.join(hot_keys, k)
        parts.append(_of("push_light", "tuple", light, home, 2 * c * far))
        if algo == "split_counted":
            parts += [_of("distribute", "tuple", rows_r, home, 2 * F.col("m")), _of("push_keys", "key", heavy, home, far), back(heavy, "payload", F.greatest(m, F.lit(1)))]
        else:
            total = copied.agg(F.coalesce(F.sum("m"), F.lit(0)).alias("m"))
            parts += [_of("distribute", "tuple", rows_r.join(hot_keys, k, "left_anti"), home, 2 * F.col("m")), _of("copy", "tuple", nodes.crossJoin(F.broadcast(total)), node, 2 * F.col("m"))]
            if algo == "split_duplicate":
                parts += [_of("stage2_r", "tuple", copied, home, 2 * F.col("m")), _of("stage2_t", "tuple", heavy, home, 2 * c * m)]
            else:
                # a home that light rows of the key have reached knows of the match itself
                at_home = heavy.filter(node == home).select(k, F.lit(1).alias("own"))
                arrived = light.select(k, F.lit(1).alias("arrived")).distinct()
                missing = copied.join(at_home, k, "left").join(arrived, k, "left")
                lost = F.lit(n) - F.col("asks") - F.when(F.col("own").isNull() & F.col("arrived").isNotNull(), 1).otherwise(0)
                parts.append(_of("report", "key", missing, home, lost * F.col("m")))
    elif algo == "redistribute":
        parts += [_of("distribute", "tuple", rows_r, home, 2 * F.col("m")), _of("push_light", "tuple", pairs, home, 2 * c * far)]
    elif algo in ("duplicate", "duplicate_rowid"):
        total = rows_r.agg(F.coalesce(F.sum("m"), F.lit(0)).alias("m"))
        parts.append(_of("copy", "tuple", nodes.crossJoin(F.broadcast(total)), node, 2 * F.col("m")))
        if algo == "duplicate":
            parts += [_of("stage2_r", "tuple", rows_r, home, 2 * F.col("m")), _of("stage2_t", "tuple", both, home, 2 * c * m)]
        else:
            seen = rows_r.join(pairs.groupBy(k).agg(F.count("*").alias("asks")), k, "left")
            parts.append(_of("report", "key", seen, home, (F.lit(n) - F.coalesce("asks", F.lit(0))) * F.col("m")))
    else:
        parts += [_of("distribute", "tuple", rows_r, home, 2 * F.col("m")), _of("push_keys", "key", pairs, home, far)]
        if algo == "key_semijoin":
            parts.append(back(both, "tuple", 2 * m))
        else:
            parts.append(back(both, "payload", F.greatest(m, F.lit(1))))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("step", "kind", "node").agg(F.sum("half").cast("long").alias("half_units")).select(F.lit(algo).alias("algo"), "step", "kind", "node", "half_units")


def summary(moved: DataFrame, n: int) -> DataFrame:
    """(algo, max_units, avg_units, total_units, imbalance) over all n nodes, in tuples."""
    by_node = moved.groupBy("algo", "node").agg(F.sum("half_units").alias("h"))
    out = by_node.groupBy("algo").agg((F.max("h") / 2).alias("max_units"), (F.sum("h") / (2 * n)).alias("avg_units"), (F.sum("h") / 2).alias("total_units"))
    return out.withColumn("imbalance", F.round(F.col("max_units") / F.col("avg_units"), 6))


def zipf_mass(n: int, skew: float, blocks: int = 4000) -> list[tuple[float, int]]:
    """(share of one key, keys) of a Zipf law over n keys, in blocks of about equal keys."""
    edges = sorted({min(n, max(1, round(n ** (k / blocks)))) for k in range(blocks + 1)} | {1, n + 1} | set(range(1, min(n, 1000) + 1)))
    rows, total = [], 0.0
    for a, b in zip(edges, edges[1:]):
        mid = ((a + b - 1) / 2) ** -skew
        rows.append((mid, b - a))
        total += mid * (b - a)
    return [(w / total, k) for w, k in rows]


def predict(algo: str, r_rows: int, s_rows: int, n: int, skew: float, t: int = 4) -> tuple[float, float]:
    """(max, avg) units received per node in closed form, for unique R keys and Poisson counts of a key on a node."""
    keys = zipf_mass(r_rows, skew)
    per = lambda w: s_rows * w / n  # noqa: E731  expected rows of a key on a node

    def tail(lam: float, above: int) -> float:
        """P(count > above)."""
        if lam > 700:
            return 1.0 if lam > above else 0.0
        term = total = math.exp(-lam)
        for k in range(1, above + 1):
            term *= lam / k
            total += term
        return max(0.0, 1 - total)

    def at_most(lam: float, above: int) -> float:
        """Expected rows of a key on a node where it has `above` or fewer."""
        return lam * (1 - tail(lam, above - 1)) if above > 0 else 0.0

    splits = algo in ("split_duplicate", "split_duplicate_rowid", "split_counted")
    asked = (lambda lam: tail(lam, t)) if splits else (lambda lam: 1 - math.exp(-lam))
    hot = (lambda lam: 1 - (1 - tail(lam, t)) ** n) if splits else (lambda lam: 1.0)
    asks = sum(k * n * asked(per(w)) for w, k in keys)
    light = sum(k * n * at_most(per(w), t) for w, k in keys) if splits else float(s_rows)
    copied = sum(k * hot(per(w)) for w, k in keys)
    # what the home of one key receives on its account, and what all receive alike
    load = {
        "redistribute": lambda w: 1 + s_rows * w,
        "duplicate": lambda w: 1 + s_rows * w,
        "duplicate_rowid": lambda w: 0.5 * n * math.exp(-per(w)),
        "split_duplicate": lambda w: 1 + s_rows * w,
        "split_duplicate_rowid": lambda w: 1 - hot(per(w)) + n * at_most(per(w), t) + 0.5 * n * hot(per(w)) * (1 - asked(per(w))),
        "key_semijoin": lambda w: 1 + 0.5 * n * asked(per(w)),
        "counted_query": lambda w: 1 + 0.5 * n * asked(per(w)),
        "split_counted": lambda w: 1 + n * at_most(per(w), t) + 0.5 * n * asked(per(w)),
    }
    alike = {"redistribute": 0.0, "duplicate": float(r_rows), "duplicate_rowid": float(r_rows), "split_duplicate": copied, "split_duplicate_rowid": copied, "key_semijoin": asks / n, "counted_query": 0.5 * asks / n, "split_counted": 0.5 * asks / n}
    if algo not in load:
        raise ValueError(f"unknown method: {algo}")
    at_home = [(load[algo](w), k) for w, k in keys]
    mean = sum(x * k for x, k in at_home) / n
    # the homes of the heaviest keys, and chance among the rest: sqrt(2 ln n) deviations for the worst of n homes
    top = max(x for x, _ in at_home)
    spread = math.sqrt(2 * math.log(n) * sum(k * min(x, mean) ** 2 for x, k in at_home) / n) if n > 1 else 0.0
    most = max(mean + (top * (1 - 1 / n) if top > mean else 0.0), mean + min(spread, mean) if top <= mean else 0.0)
    return most + alike[algo], mean + alike[algo]


def relative_gain(a: float, b: float) -> float:
    """By how much of b is a less than b."""
    return (b - a) / b if b else 0.0
