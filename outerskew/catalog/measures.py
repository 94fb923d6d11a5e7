"""Queries of the cost and accuracy measures: heavy keys, received units, balance, gains, profiles."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from outerskew.catalog.joins import N, lines, zipf_sql
from outerskew.model import JoinSpec
from outerskew.movement import ledger, summary
from outerskew.operators.joins import METHODS
from outerskew.plans.placement import node_sql, normal_r, normal_s
from outerskew.plans.skew import heavy_keys_exact, heavy_keys_global, heavy_keys_sampled, heavy_keys_summary, histogram, skew_profile, top_share
from outerskew.sources.tables import load
from outerskew.workload import SKEWS, W_SPEC, orders_r, w_placement

BY_N = (2, 8, 12, 16)
SWEEP = (0, 1, 4, 16, 64, 256)
TABLED = ("redistribute", "split_duplicate", "split_duplicate_rowid", "key_semijoin", "counted_query", "split_counted")


def placed(spark, sf_dir, skew: str, n: int = N):
    """S's (k0, node, home) and R's (k0, home)."""
    spec = JoinSpec(W_SPEC.left_keys, W_SPEC.right_keys, W_SPEC.left_cols, ("qty", "ident"))
    s = normal_s(lines(spark, sf_dir, skew), spec, w_placement(n))
    return normal_r(orders_r(spark, sf_dir), spec, w_placement(n)), s


def moved(spark, sf_dir, method: str, skew: str, n: int = N, t: int = 4, scope: str = "local", delivery: str = "addressed"):
    r, s = placed(spark, sf_dir, skew, n)
    return ledger(method, r, s, ["k0"], n, t=t, scope=scope, delivery=delivery)


def moved_sql(method: str, skew: str, n: int = N, t: int = 4, scope: str = "local", delivery: str = "addressed") -> str:
    """(step, kind, node, half_units) from counts of (node, key), for the keys of orders."""
    node = node_sql("ident", n)
    hot = "c > {0}".format(t) if scope == "local" else f"key in (select key from p0 group by key having sum(c) > {t})"
    parts = {
        "redistribute": "select 'distribute' as step, 'tuple' as kind, home as node, 2 as half from r union all select 'push_light', 'tuple', home, 2 * c from p",
        "duplicate": "select 'copy' as step, 'tuple' as kind, i as node, 2 * (select count(*) from r) as half from nodes union all select 'stage2_r', 'tuple', home, 2 from r union all select 'stage2_t', 'tuple', home, 2 * c from j",
        "duplicate_rowid": f"select 'copy' as step, 'tuple' as kind, i as node, 2 * (select count(*) from r) as half from nodes union all select 'report', 'key', home, {n} - (select count(*) from p where p.key = r.key) from r",
        "key_semijoin": "select 'distribute' as step, 'tuple' as kind, home as node, 2 as half from r union all select 'push_keys', 'key', home, 1 from p union all select 'return', 'tuple', node, 2 from j",
        "counted_query": "select 'distribute' as step, 'tuple' as kind, home as node, 2 as half from r union all select 'push_keys', 'key', home, 1 from p union all select 'return', 'payload', node, 1 from p",
        "split_counted": "select 'distribute' as step, 'tuple' as kind, home as node, 2 as half from r union all select 'push_light', 'tuple', home, 2 * c from p where not hot union all select 'push_keys', 'key', home, 1 from p where hot union all select 'return', 'payload', node, 1 from p where hot",
    }
    if delivery == "broadcast":  # each asked key's reply goes to every node
        parts["split_counted"] = parts["split_counted"].replace("select 'return', 'payload', node, 1 from p where hot", "select 'return', 'payload', i, (select count(distinct key) from p where hot) from nodes")
    split = "select 'distribute' as step, 'tuple' as kind, home as node, 2 as half from r where key not in (select key from hk) union all select 'copy', 'tuple', i, 2 * (select count(*) from hk semi join r using (key)) from nodes union all select 'push_light', 'tuple', home, 2 * c from p where not hot"
    parts["split_duplicate"] = split + " union all select 'stage2_r', 'tuple', home, 2 from r where key in (select key from hk) union all select 'stage2_t', 'tuple', home, 2 * c from j where hot"
    parts["split_duplicate_rowid"] = split + f" union all select 'report', 'key', home, {n} - (select count(*) from p where p.key = r.key and hot) - (select count(*) from (select distinct key from p where p.key = r.key and not hot) x where not exists (select 1 from p q where q.key = x.key and q.hot and q.node = r.home)) from r where key in (select key from hk)"
    return f"""
with p0 as (select key, {node} as node, cast(key % {n} as int) as home, count(*) as c from {zipf_sql(skew)} group by all),
p as (select *, {hot} as hot from p0),
r as (select o_orderkey as key, cast(o_orderkey % {n} as int) as home from orders),
j as (select p.* from p join r using (key)),
hk as (select distinct key from p where hot),
nodes as (select cast(range as int) as i from range({n}))
select step, kind, node, cast(sum(half) as bigint) as half_units from ({parts[method]}) group by step, kind, node
"""


def _movement(method: str, skew: str):
    sql = f"select '{method}' as algo, step, kind, node, half_units from ({moved_sql(method, skew)})"
    return (lambda spark, sf_dir: moved(spark, sf_dir, method, skew)), sql


def _summary_sql(rows: str, n, group: str = "algo") -> str:
    return f"select {group}, max(h) / 2 as max_units, sum(h) / (2 * {n}) as avg_units, sum(h) / 2 as total_units, round((max(h) / 2) / (sum(h) / (2 * {n})), 6) as imbalance from (select {group}, node, sum(half_units) as h from ({rows}) group by {group}, node) group by {group}"


def _union(frames):
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _tabled(skew: str, methods):
    def query(spark, sf_dir):
        return _union([summary(moved(spark, sf_dir, m, skew), N) for m in methods])

    return query, _summary_sql(" union all ".join(f"select '{m}' as algo, node, half_units from ({moved_sql(m, skew)})" for m in methods), N)


def _table(spark, sf_dir):
    return _union([summary(moved(spark, sf_dir, m, skew), N).withColumn("skew", F.lit(skew)) for skew in SKEWS for m in TABLED])


def _sweep(skew: str, scope: str):
    methods = ("split_duplicate_rowid", "split_counted")

    def query(spark, sf_dir):
        return _union([summary(moved(spark, sf_dir, m, skew, t=t, scope=scope), N).withColumn("t", F.lit(t)) for m in methods for t in SWEEP])

    return query, _summary_sql(" union all ".join(f"select '{m}' as algo, {t} as t, node, half_units from ({moved_sql(m, skew, t=t, scope=scope)})" for m in methods for t in SWEEP), N, "algo, t")


def _by_n(skew: str):
    def query(spark, sf_dir):
        return _union([summary(moved(spark, sf_dir, "split_counted", skew, n=n), n).withColumn("n", F.lit(n)) for n in BY_N])

    return query, " union all ".join("select *, {0} as n from ({1})".format(n, _summary_sql(f"select 'split_counted' as algo, node, half_units from ({moved_sql('split_counted', skew, n=n)})", n)) for n in BY_N)


def _gain(spark, sf_dir):
    totals = [moved(spark, sf_dir, m, skew, t=t).agg(F.sum("half_units").alias("h")).select(F.lit(skew).alias("skew"), F.lit(m).alias("m"), "h") for skew, t in (("100", 4), ("125", 16)) for m in ("split_duplicate_rowid", "split_counted")]
    by = _union(totals).groupBy("skew").pivot("m", ["split_duplicate_rowid", "split_counted"]).agg(F.first("h"))
    return by.select("skew", F.round((F.col("split_duplicate_rowid") - F.col("split_counted")) / F.col("split_duplicate_rowid"), 6).alias("gain"))


def _gain_sql() -> str:
    one = lambda skew, t: "select '{0}' as skew, round((a - b) / a, 6) as gain from (select sum(half_units) as a from ({1})), (select sum(half_units) as b from ({2}))".format(skew, moved_sql("split_duplicate_rowid", skew, t=t), moved_sql("split_counted", skew, t=t))
    return one("100", 4) + " union all " + one("125", 16)


def entries() -> dict:
    out: dict = {}
    pairs = lambda skew: f"(select {node_sql('ident', N)} as node, key, count(*) as n from {zipf_sql(skew)} group by all)"
    plain = lambda df: df.select("node", F.col("k0").alias("key"), "n")
    for skew in SKEWS:
        out[f"heavy_exact_{skew}"] = (lambda spark, d, skew=skew: plain(heavy_keys_exact(placed(spark, d, skew)[1], ["k0"], 4)), f"select node, key, n from {pairs(skew)} where n > 4")
        for m in METHODS:
            out[f"movement_{m}_{skew}"] = _movement(m, skew)
        out[f"balance_{skew}"] = _tabled(skew, list(METHODS))
    for skew in ("100", "125"):
        out[f"heavy_global_{skew}"] = (lambda spark, d, skew=skew: plain(heavy_keys_global(placed(spark, d, skew)[1], ["k0"], 16)), f"with p as (select * from {pairs(skew)}) select node, key, n from p where key in (select key from p group by key having sum(n) > 16)")
        for scope in ("local", "global"):
            out[f"movement_sweep_{skew}" + ("" if scope == "local" else "_global")] = _sweep(skew, scope)
        out[f"movement_by_n_{skew}"] = _by_n(skew)
    for d in ("addressed", "ordered", "broadcast"):
        sql = moved_sql("split_counted", "100", delivery=d)
        out[f"movement_delivery_{d}"] = (lambda spark, sf, d=d: moved(spark, sf, "split_counted", "100", delivery=d), f"select 'split_counted' as algo, step, kind, node, half_units from ({sql})")
    out["heavy_sampled"] = (lambda spark, d: plain(heavy_keys_sampled(placed(spark, d, "100")[1], ["k0"], 8, "s.ident")), f"select node, key, cast(floor(n * 10 / 3) as bigint) as n from (select {node_sql('ident', N)} as node, key, count(*) as n from {zipf_sql('100')} where ident % 10 < 3 group by all) where floor(n * 10 / 3) > 8")
    out["heavy_summary"] = (lambda spark, d: plain(heavy_keys_summary(placed(spark, d, "125")[1], "k0", 16)), f"select node, key, n from {pairs('125')} where n > 16")
    out["movement_table"] = (_table, " union all ".join("select *, '{0}' as skew from ({1})".format(s, _summary_sql(" union all ".join(f"select '{m}' as algo, node, half_units from ({moved_sql(m, s)})" for m in TABLED), N)) for s in SKEWS))
    out["relative_gain"] = (_gain, _gain_sql())

    profile = lambda rows, k: f"with c as (select {k} as k, count(*) as n from {rows} group by 1), t as (select sum(n) as rows, count(*) as keys, max(n) as most from c) select cast(rows as bigint) as rows, keys, most, round(rows / keys, 6) as mean, round((select sum(n) from (select n from c order by n desc, k limit 10)) / rows, 6) as top_share, round((select -sum(n / rows * log2(n / rows)) from c), 6) as entropy from t"
    out["skew_profile_lineitem"] = (lambda spark, d: skew_profile(load(spark, d, "lineitem", ["l_orderkey"]), "l_orderkey"), profile("lineitem", "l_orderkey"))
    out["skew_profile_events"] = (lambda spark, d: skew_profile(load(spark, d, "events", ["user_id"]), "user_id"), profile("events", "user_id"))
    for skew in ("100", "125"):
        out[f"skew_profile_zipf_{skew}"] = (lambda spark, d, skew=skew: skew_profile(lines(spark, d, skew).select("key"), "key"), profile(zipf_sql(skew), "key"))
    z = zipf_sql("100")
    out["win_cum_share"] = (lambda spark, d: top_share(lines(spark, d, "100").select("key"), "key"), f"select key, n, cast(row_number() over o as int) as nth, round(sum(n) over (o rows unbounded preceding) / sum(n) over (), 6) as share from (select key, count(*) as n from {z} group by key) window o as (order by n desc, key)")
    out["topk_keys"] = (lambda spark, d: lines(spark, d, "100").groupBy("key").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "key").limit(20), f"select key, count(*) as n from {z} group by key order by n desc, key limit 20")

    def per_node(spark, d):
        h = histogram(placed(spark, d, "100")[1], ["k0"])
        return h.withColumn("nth", F.row_number().over(W.partitionBy("node").orderBy(F.desc("n"), "k0"))).filter("nth <= 3").select("node", F.col("k0").alias("key"), "n", "nth")

    out["topk_per_node"] = (per_node, f"select node, key, n, nth from (select *, cast(row_number() over (partition by node order by n desc, key) as int) as nth from {pairs('100')}) where nth <= 3")
    return out
