"""Streaming queries; each equals a batch query over the same events."""

from __future__ import annotations

from pyspark.sql import functions as F

from outerskew.sources.tables import load
from outerskew.streaming.events import event_stream, late_stream, running_probes, to_end, windowed_counts


def _windows(window, *by):  # window: made when a session runs
    def query(spark, d):
        rows = to_end(windowed_counts(event_stream(spark, d), window(), *by), "complete")
        return rows.select(*by, F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "total")

    return query


def _enrich(spark, d):
    customers = load(spark, d, "customer", ["c_custkey", "c_mktsegment"])
    return to_end(event_stream(spark, d).select("event_id", "user_id").join(customers, F.col("user_id") == F.col("c_custkey"), "left").select("event_id", "user_id", "c_mktsegment"))


def _probes(spark, d):
    probes = to_end(running_probes(event_stream(spark, d), "user_id"), "complete")
    return load(spark, d, "customer", ["c_custkey"]).join(probes, F.col("c_custkey") == F.col("user_id"), "left").select("c_custkey", F.coalesce("probes", F.lit(0)).cast("long").alias("probes"))


def _pairs(how: str):
    def query(spark, d):
        e = event_stream(spark, d)
        a = e.filter("event_id % 50 = 0").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "1 hour")
        b = e.filter("event_id % 50 <> 0").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "1 hour")
        return to_end(a.join(b, F.expr("ua = ub and tb >= ta and tb <= ta + interval 30 minutes"), how).select("a", "b"))

    return query


def _dedup(spark, d):
    return to_end(event_stream(spark, d).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


def _late(spark, d):
    """Counts by hour in append mode, where a tenth of the rows comes last: what falls into windows that the watermark has passed is dropped.

    A trigger drops by the watermark that the trigger before it began with, so a second file lies between the first and the late one.
    """
    rows = late_stream(spark, d, "event_id % 10 > 1", "event_id % 10 = 1", "event_id % 10 = 0")
    return to_end(windowed_counts(rows, F.window("ts", "1 hour"), late="10 minutes")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


LATE_SQL = """
with e as (select time_bucket(interval '1 hour', ts, timestamp '1970-01-01') as start, event_id % 10 = 0 as late, event_id, ts from events),
w as (select max(ts) filter (event_id % 10 > 1) - interval '10 minutes' as one, max(ts) - interval '10 minutes' as two from e)
select start, count(*) as n from e, w
where start + interval '1 hour' <= two and (not late or start + interval '1 hour' > one) group by start
"""
# an unmatched left row is sent when both watermarks have passed the time in which a partner may come
OUTER_SQL = """
with a as (select event_id as a, user_id as u, ts from events where event_id % 50 = 0),
b as (select event_id as b, user_id as u, ts from events where event_id % 50 <> 0),
w as (select least((select max(ts) from a), (select max(ts) from b)) - interval '1 hour' as mark)
select a, b from a left join b on a.u = b.u and b.ts >= a.ts and b.ts <= a.ts + interval '30 minutes', w
where b is not null or a.ts + interval '30 minutes' < mark
"""


def entries() -> dict:
    bucket = "time_bucket(interval '{0}', ts, timestamp '1970-01-01')"
    agg = "count(*) as n, round(sum(value), 4) as total"
    return {
        "stream_events": (lambda s, d: to_end(event_stream(s, d).select("event_id", "event_type", "value")), "select event_id, event_type, value from events"),
        "stream_window_tumbling": (_windows((lambda: F.window("ts", "1 hour")), "event_type"), f"select event_type, {bucket.format('1 hour')} as start, {agg} from events group by all"),
        "stream_window_sliding": (_windows((lambda: F.window("ts", "1 hour", "30 minutes"))), f"select start, {agg} from (select value, unnest([{bucket.format('30 minutes')}, {bucket.format('30 minutes')} - interval '30 minutes']) as start from events) group by start"),
        "stream_window_session": (_windows((lambda: F.session_window("ts", "10 minutes")), "user_id"), "with x as (select *, case when ts - lag(ts) over o < interval '10 minutes' then 0 else 1 end as new from events window o as (partition by user_id order by ts)), y as (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as g from x) select user_id, min(ts) as start, count(*) as n, round(sum(value), 4) as total from y group by user_id, g"),
        "stream_late": (_late, LATE_SQL),
        "stream_static_enrich": (_enrich, "select event_id, user_id, c_mktsegment from events left join customer on user_id = c_custkey"),
        "stream_probe_counters": (_probes, "select c_custkey, coalesce(n, 0) as probes from customer left join (select user_id, count(*) as n from events group by 1) on c_custkey = user_id"),
        "stream_stream_outer": (_pairs("left_outer"), OUTER_SQL),
        "stream_stream_pairs": (_pairs("inner"), "select a.event_id as a, b.event_id as b from events a join events b on a.event_id % 50 = 0 and b.event_id % 50 <> 0 and a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval '30 minutes'"),
        "stream_dedup": (_dedup, "select distinct event_id, event_type from events"),
    }
