"""Choice of threshold and method from a histogram, and the measures of runs."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outerskew.model import JoinRun, JoinSpec, Placement
from outerskew.movement import ledger, summary
from outerskew.operators import joins
from outerskew.plans.placement import normal_r, normal_s
from outerskew.sources.tables import measure

CANDIDATES = (0, 1, 2, 4, 8, 16, 32, 64, 128, 256, 512)


def threshold_costs(histogram: DataFrame, n: int, candidates=CANDIDATES) -> DataFrame:
    """(t, max_units, avg_units) of the light and heavy parts of S under split_counted, for all t from one (node, keys, home, n) histogram.

    R's own distribution doesn't depend on t and is left out.
    """
    each = histogram.select("home", "node", "n", F.explode(F.array(*map(F.lit, candidates))).alias("t"))
    heavy = F.col("n") > F.col("t")
    light = each.select("t", F.col("home").alias("at"), F.when(heavy, 1).otherwise(2 * F.col("n")).alias("half"))
    back = each.filter(heavy).select("t", F.col("node").alias("at"), F.lit(1).alias("half"))
    by_node = light.unionByName(back).groupBy("t", "at").agg(F.sum("half").alias("h"))
    return by_node.groupBy("t").agg((F.max("h") / 2).alias("max_units"), (F.sum("h") / (2 * n)).alias("avg_units"))


def tune_threshold(r, s, spec: JoinSpec, placement: Placement, candidates=CANDIDATES, objective: str = "max_units") -> int:
    """The candidate with the least predicted load (objective max_units, avg_units or seconds); the largest of equals, which asks least."""
    if objective == "seconds":
        took = {t: measure(joins.split_counted_join(r, s, spec, placement, t=t).rows) for t in candidates}
        return min(took, key=took.get)
    h = normal_s(s, spec, placement).groupBy("node", "home", *spec.keys).agg(F.count("*").alias("n"))
    costs = {x["t"]: x[objective] for x in threshold_costs(h, placement.n, candidates).collect()}  # a row per candidate
    least = min(costs.values(), default=0)
    return max((t for t, c in costs.items() if c == least), default=candidates[0])


def choose(r_rows: int, heavy_pairs: int, reply_rows: int, row_bytes: int, *, broadcast_bytes: int = 64 << 20, two_sided: bool = False) -> tuple[str, str]:
    """(method, delivery): what the loads call for.

    A two-sided residual or no heavy key: redistribution.  A tiny R: copies with row ids.  Heavy keys: the split
    method, broadcasting replies while they are small.
    """
    if two_sided or (not heavy_pairs and r_rows * row_bytes > broadcast_bytes // 64):
        return "redistribute", ""
    if r_rows * row_bytes <= broadcast_bytes // 64:
        return "duplicate_rowid", ""
    return "split_counted", "broadcast" if reply_rows * row_bytes <= broadcast_bytes else "addressed"


def outer_join(r: DataFrame, s: DataFrame, spec: JoinSpec, placement: Placement, *, t: int = 4, row_bytes: int = 64) -> JoinRun:
    """The join by the chosen method."""
    spec.check(r, s)
    heavy = normal_s(s, spec, placement).groupBy("node", *spec.keys).agg(F.count("*").alias("n")).filter(F.col("n") > t)
    seen = heavy.agg(F.count("*").alias("pairs"), F.countDistinct(*spec.keys).alias("keys")).head()
    method, delivery = choose(r.count(), seen["pairs"], seen["keys"], row_bytes, two_sided=bool(spec.residual_both))
    options = {"t": t, "delivery": delivery} if method == "split_counted" else {}
    run = joins.METHODS[method](r, s, spec, placement, **options)
    run.plan_note = run.plan_note or f"{method} {delivery}".strip()
    return run


def match_count(run: JoinRun, right: str) -> int:
    """Joined pairs of a run's rows; right is an output column of S that is never null."""
    return run.rows.filter(F.col(right).isNotNull()).count()


def unmatched_count(run: JoinRun, right: str) -> int:
    return run.rows.filter(F.col(right).isNull()).count()


def run_times(methods, r, s, spec: JoinSpec, placement: Placement, repeats: int = 3, **options) -> dict[str, float]:
    """Least seconds of each method's rows; the heavy set is found before the clock starts."""
    out = {}
    for m in methods:
        run = joins.METHODS[m](r, s, spec, placement, **(options if m.startswith("split") else {}))
        out[m] = min(measure(run.rows) for _ in range(repeats))
    return out


def spark_shuffle_bytes(df: DataFrame) -> int:
    """Bytes that Spark itself wrote to shuffles while df's rows were made, from its status store."""
    store = df.sparkSession.sparkContext._jsc.sc().statusStore()
    total = lambda: sum(store.stageList(None).apply(i).shuffleWriteBytes() for i in range(store.stageList(None).size()))
    before = total()
    measure(df)
    time.sleep(0.5)
    return total() - before


def received(method: str, r, s, spec: JoinSpec, placement: Placement, **options) -> DataFrame:
    """The ledger's summary for a method."""
    return summary(ledger(method, normal_r(r, spec, placement), normal_s(s, spec, placement), spec.keys, placement.n, **options), placement.n)
