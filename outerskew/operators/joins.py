"""Eight distributed outer-join methods over R (preserved) and S (larger, skewed), as DataFrame plans.

Every method takes (r, s, spec, placement) and returns a JoinRun.  Common to all: rows with a null key never
take part (unless null_safe), nor do rows that fail a one-sided residual; they come back as unmatched where the kind
of join asks for it.  A two-sided residual makes a probe less than a match, so every method then is the redistributing join.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from outerskew.model import JoinRun, JoinSpec, Placement
from outerskew.movement import ledger
from outerskew.plans.placement import normal_r, normal_s
from outerskew.plans.skew import heavy_keys_exact, heavy_keys_global, split_heavy
from outerskew.sources.tables import checked_broadcast, stage

CHUNK = 65536


@dataclass
class Sides:
    """R and S in normal form, less the rows that can't match, which are kept apart."""

    r: DataFrame
    s: DataFrame
    r_apart: DataFrame
    s_apart: DataFrame
    keys: list[str]
    n: int


@dataclass
class Pieces:
    """What a method makes: (r, s) pairs, then R rows without and with a partner and S rows without one, as thunks."""

    matched: Callable[[], DataFrame]
    unmatched_r: Callable[[], DataFrame]
    unmatched_s: Callable[[], DataFrame]
    probed_r: Callable[[], DataFrame]
    left: Callable[[], DataFrame] | None = None  # matched and unmatched R in one plan
    counters: Callable[[], DataFrame] | None = None
    phases: dict | None = None


def _sides(r: DataFrame, s: DataFrame, spec: JoinSpec, placement: Placement) -> Sides:
    spec.check(r, s)
    rn, sn, keys = normal_r(r, spec, placement), normal_s(s, spec, placement), spec.keys
    r_ok, s_ok = F.lit(True), F.lit(True)
    if spec.null_safe:  # null fields of structs are equal to each other
        rn, sn = (x.withColumns({k: F.struct(F.col(k).alias("v")) for k in keys}) for x in (rn, sn))
    else:
        some = reduce(lambda a, b: a & b, [F.col(k).isNotNull() for k in keys])
        r_ok, s_ok = some, some
    if spec.residual_left:
        r_ok = r_ok & F.coalesce(F.expr(spec.residual_left), F.lit(False))
    if spec.residual_right:
        s_ok = s_ok & F.coalesce(F.expr(spec.residual_right), F.lit(False))
    return Sides(rn.filter(r_ok), sn.filter(s_ok), rn.filter(~r_ok), sn.filter(~s_ok), keys, placement.n)


def _assemble(sides: Sides, p: Pieces, spec: JoinSpec) -> DataFrame:
    s_type, r_type = sides.s.schema["s"].dataType, sides.r.schema["r"].dataType
    no_s, no_r = F.lit(None).cast(s_type).alias("s"), F.lit(None).cast(r_type).alias("r")
    lone_r = lambda: p.unmatched_r().select("r").unionByName(sides.r_apart.select("r"))
    lone_s = lambda: p.unmatched_s().select("s").unionByName(sides.s_apart.select("s")).select(no_r, "s")
    if spec.how in ("left_anti", "left_semi"):
        return (lone_r() if spec.how == "left_anti" else p.probed_r()).select([F.col("r").getField(c).alias(c) for c in spec.left_cols])
    if spec.how in ("left_outer", "full_outer"):
        out = p.left().select("r", "s").unionByName(sides.r_apart.select("r", no_s)) if p.left else p.matched().select("r", "s").unionByName(lone_r().select("r", no_s))
    else:
        out = p.matched().select("r", "s")
    if spec.how in ("right_outer", "full_outer"):
        out = out.unionByName(lone_s())
    return out.select(*[F.col("r").getField(c).alias(c) for c in spec.left_cols], *[F.col("s").getField(c).alias(c) for c in spec.right_cols])


def _run(name: str, sides: Sides, p: Pieces, spec: JoinSpec, notes: list[str] | None = None, **ledger_options) -> JoinRun:
    one = len(sides.keys) == 1 and not spec.null_safe
    moved = ledger(name, sides.r, sides.s, sides.keys, sides.n, **ledger_options) if one else None
    return JoinRun(_assemble(sides, p, spec), p.counters() if p.counters else None, moved, p.phases or {}, "; ".join(notes or ()))


def with_row_id(r: DataFrame) -> DataFrame:
    """R with rid, a number of its own for each row; staged, so that every use sees the same numbers."""
    return stage(r.withColumn("rid", F.monotonically_increasing_id()))


def _heavy(s: DataFrame, keys: list[str], t: int, scope: str, hot: DataFrame | None) -> DataFrame:
    """The staged heavy set; hot, if given, has (node, keys)."""
    found = hot if hot is not None else heavy_keys_exact(s, keys, t) if scope == "local" else heavy_keys_global(s, keys, t)
    return stage(found.select("node", *keys).distinct())


def redistribute_join(r, s, spec: JoinSpec, placement: Placement, *, strategy: str | None = None, routed: bool = False) -> JoinRun:
    """Both sides go to the hash home of their key and meet there.  strategy: None, merge or shuffle_hash.

    routed sends rows to the n homes by number instead of leaving the exchange to the planner.
    """
    x = _sides(r, s, spec, placement)
    a, b = x.r, x.s
    on = x.keys
    if routed:
        a, b = a.repartitionById(x.n, "home"), b.repartitionById(x.n, "home")
        on = ["home", *on]
    b = b.hint(strategy) if strategy else b
    b = b.select(*[F.col(c).alias(f"s_{c}") for c in on], "s")
    cond = reduce(lambda p, q: p & q, [F.col(c) == F.col(f"s_{c}") for c in on])
    if spec.residual_both:
        cond = cond & F.expr(spec.residual_both)
    join = lambda how: a.join(b, cond, how)
    p = Pieces(lambda: join("inner"), lambda: join("left_anti"), lambda: b.join(a, cond, "left_anti"), lambda: join("left_semi"), lambda: join("left_outer"))
    if spec.how == "full_outer":  # one join instead of two
        both = join("full_outer")
        p.left, p.unmatched_s = lambda: both, lambda: b.limit(0)
    return _run("redistribute", x, p, spec, ["residual"] if spec.residual_both else [])


def _two_sided(fn):
    """A method for which a two-sided residual falls back to redistribution."""

    def method(r, s, spec: JoinSpec, placement: Placement, **options) -> JoinRun:
        return redistribute_join(r, s, spec, placement) if spec.residual_both else fn(r, s, spec, placement, **options)

    method.__name__, method.__doc__ = fn.__name__, fn.__doc__
    return method


def _lone_s(x: Sides) -> DataFrame:
    return x.s.join(checked_broadcast(x.r.select(*x.keys).distinct()), x.keys, "left_anti")


def _outer_by_id(r: DataFrame, t: DataFrame, keys: list[str]) -> DataFrame:
    """R with the joined rows t of its ids: the second stage of the duplicating methods."""
    return r.join(t.select(*keys, "rid", "s"), [*keys, "rid"], "left")


@_two_sided
def duplicate_join(r, s, spec, placement) -> JoinRun:
    """R is copied to all nodes and joined there; its rows are then outer-joined with the redistributed result."""
    x, notes = _sides(r, s, spec, placement), []
    rid = with_row_id(x.r)
    t = checked_broadcast(rid, notes, "R").join(x.s.drop("home"), x.keys)
    left = _outer_by_id(rid, t, x.keys)
    p = Pieces(lambda: t, lambda: left.filter("s is null"), lambda: _lone_s(x), lambda: rid.join(t.select(*x.keys, "rid"), [*x.keys, "rid"], "left_semi"), lambda: left)
    return _run("duplicate", x, p, spec, notes)


@dataclass
class Split:
    """What the two splitting duplicate methods share.  A (node, key) of the heavy set stays; all other rows of S go home."""

    copied: DataFrame  # R rows of heavy keys with ids, which every node gets
    hits: DataFrame  # (keys, rid, node, r, s): heavy rows where they are, light rows of heavy keys at their home
    cold: DataFrame  # R rows of other keys, outer-joined with light rows at home
    notes: list[str]


def _split(x: Sides, t: int, scope: str, hot) -> Split:
    notes: list[str] = []
    heavy = _heavy(x.s, x.keys, t, scope, hot)
    flagged = split_heavy(x.s, heavy, x.keys, notes)
    light = flagged.filter("not heavy").drop("heavy", "node")
    k = checked_broadcast(heavy.select(*x.keys).distinct(), notes, "heavy keys")
    copied, rest = with_row_id(x.r.join(k, x.keys, "left_semi")), x.r.join(k, x.keys, "left_anti")
    stay = checked_broadcast(copied.drop("home"), notes, "R rows of heavy keys").join(flagged.filter("heavy").drop("heavy", "home"), x.keys)
    at_home = copied.join(light.drop("home"), x.keys).withColumn("node", F.col("home"))
    of = [*x.keys, "rid", "node", "r", "s"]
    return Split(copied, stay.select(*of).unionByName(at_home.select(*of)), rest.join(light.drop("home"), x.keys, "left").select("r", "s"), notes)


@_two_sided
def split_duplicate_join(r, s, spec, placement, *, t: int = 4, scope: str = "local", hot=None) -> JoinRun:
    """Heavy rows of S stay and R's rows of their keys are copied; the rest is redistributed.

    Light rows of a key that is heavy on another node (local scope) go home and meet the copy there.  The copied part
    is resolved as in duplicate_join.
    """
    x = _sides(r, s, spec, placement)
    q = _split(x, t, scope, hot)
    left = _outer_by_id(q.copied, q.hits, x.keys).select("r", "s").unionByName(q.cold)
    p = Pieces(lambda: left.filter("s is not null"), lambda: left.filter("s is null"), lambda: _lone_s(x), lambda: x.r.join(x.s.select(*x.keys), x.keys, "left_semi"), lambda: left)
    return _run("split_duplicate", x, p, spec, q.notes, t=t, scope=scope)


def _unreported(ids: DataFrame, hits: DataFrame, keys: list[str], n: int, report: str) -> DataFrame:
    """Ids that no node matched.  misses: a node names each id that it has no hit for, and an id named by all n is unmatched; hits: the complement."""
    at = [*keys, "rid"]
    if report == "hits":
        return ids.join(hits.select(*at).distinct(), at, "left_anti")
    named = hits.groupBy(*at).agg((F.lit(n) - F.countDistinct("node")).alias("misses"))
    return ids.join(named, at, "left").filter(F.coalesce("misses", F.lit(n)) == n).drop("misses")


@_two_sided
def duplicate_rowid_join(r, s, spec, placement, *, report: str = "misses") -> JoinRun:
    """R is copied to all nodes with row ids; ids without a match go to their home, and those named by every node are unmatched."""
    x, notes = _sides(r, s, spec, placement), []
    rid = with_row_id(x.r)
    hits = checked_broadcast(rid, notes, "R").join(x.s.drop("home"), x.keys)
    lone = _unreported(rid, hits, x.keys, x.n, report)
    p = Pieces(lambda: hits, lambda: lone, lambda: _lone_s(x), lambda: rid.join(hits.select(*x.keys, "rid"), [*x.keys, "rid"], "left_semi"))
    return _run("duplicate_rowid", x, p, spec, notes)


@_two_sided
def split_duplicate_rowid_join(r, s, spec, placement, *, t: int = 4, scope: str = "local", report: str = "misses", hot=None) -> JoinRun:
    """split_duplicate_join with the copied part resolved by row ids."""
    x = _sides(r, s, spec, placement)
    q = _split(x, t, scope, hot)
    lone = lambda: _unreported(q.copied, q.hits, x.keys, x.n, report).select("r")
    no_s = F.lit(None).cast(x.s.schema["s"].dataType).alias("s")
    left = lambda: q.hits.select("r", "s").unionByName(q.cold).unionByName(lone().select("r", no_s))
    p = Pieces(lambda: q.hits.select("r", "s").unionByName(q.cold.filter("s is not null")), lambda: lone().unionByName(q.cold.filter("s is null").select("r")), lambda: _lone_s(x), lambda: x.r.join(x.s.select(*x.keys), x.keys, "left_semi"), left)
    return _run("split_duplicate_rowid", x, p, spec, q.notes, t=t, scope=scope)


def _payload(r: DataFrame, spec: JoinSpec) -> tuple[list, object]:
    """Columns of R that a reply carries (none of its keys, where they can be rebuilt), and r rebuilt from key and payload."""
    kinds = {f.name: f.dataType for f in r.schema["r"].dataType.fields}
    exact = lambda c: c in spec.left_keys and not spec.null_safe and kinds[c].simpleString() not in ("float", "double")
    sent = [F.col("r").getField(c).alias(f"_p{i}") for i, c in enumerate(spec.left_cols) if not exact(c)]
    of = lambda i, c: F.col(spec.keys[spec.left_keys.index(c)]).cast(kinds[c]) if exact(c) else F.col(f"_p{i}")
    return sent, F.struct(*[of(i, c).alias(c) for i, c in enumerate(spec.left_cols)])


def _meet(rows: DataFrame, asks: DataFrame, x: Sides, spec: JoinSpec, delivery: str, notes: list[str], whole: bool = False) -> DataFrame:
    """rows of S, where they are, with r from the replies to their nodes' asks; r is null where a key has no R row.

    A reply is a payload (whole: the R row) for each R row of an asked key, or one null.  broadcast sends each key's replies to all
    nodes, if they fit; addressed sends them to the asking nodes, and a table stored by write_placed() is joined in place; ordered
    as well, by position and without keys.
    """
    sent, rebuilt = ([F.col("r").alias("_p")], F.col("_p")) if whole else _payload(x.r, spec)
    r = x.r.select(*x.keys, F.lit(True).alias("_hit"), *sent)
    if delivery == "broadcast":
        replies, on = checked_broadcast(asks.select(*x.keys).distinct().join(r, x.keys, "left"), notes, "replies"), x.keys
    elif delivery == "addressed":
        # rows bucketed by node are partitioned well enough for a join by node and key
        rows.sparkSession.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
        replies, on = asks.select("node", *x.keys).join(r, x.keys, "left"), ["node", *x.keys]
    elif delivery == "ordered":
        replies, on = _ordered_replies(asks, r, x.keys), ["node", *x.keys]
    else:
        raise ValueError(f"unknown delivery: {delivery}")
    met = rows.drop("home").join(replies, on)
    return met.select("s", F.when(F.col("_hit"), rebuilt).alias("r"))


@_two_sided
def key_semijoin_join(r, s, spec, placement, *, delivery: str = "broadcast") -> JoinRun:
    """Each node sends its distinct keys home and gets the matching R rows back; R rows that nobody asked for are unmatched.  S stays."""
    x, notes = _sides(r, s, spec, placement), []
    asks = x.s.select("node", *x.keys, "home").distinct()
    met = _meet(x.s, asks, x, spec, delivery, notes, whole=True)
    asked = asks.select(*x.keys).distinct()
    p = Pieces(lambda: met.filter("r is not null"), lambda: x.r.join(asked, x.keys, "left_anti"), lambda: met.filter("r is null"), lambda: x.r.join(asked, x.keys, "left_semi"))
    return _run("key_semijoin", x, p, spec, notes, delivery=delivery)


def _counters(r: DataFrame, probes: DataFrame, keys: list[str]) -> DataFrame:
    """R rows with their number of probes: one for each light row and each asking node."""
    return r.join(probes.groupBy(*keys).agg(F.count("*").alias("probes")), keys, "left").withColumn("probes", F.coalesce("probes", F.lit(0)).cast("long"))


def _ordered_replies(asks: DataFrame, r: DataFrame, keys: list[str]) -> DataFrame:
    """(node, keys, payload) by position: the asker keeps sorted arrays of keys, the home sends payload arrays in their order, no keys.

    An array holds CHUNK keys at most; an element of a reply is a key's first payload, or null if it has no R row.  Further R rows of
    repeated keys follow one by one with their position, so no array grows with a key's R rows.
    """
    at = ["node", "home", "chunk"]
    place = asks.withColumn("pos", F.row_number().over(W.partitionBy("node", "home").orderBy(*keys)) - 1)
    place = place.withColumn("chunk", F.floor(F.col("pos") / CHUNK))
    kept = place.groupBy(*at).agg(F.sort_array(F.collect_list(F.struct("pos", *keys))).alias("ks"))
    sent = kept.select(*at, F.posexplode("ks").alias("at", "k")).select(*at, "at", *[F.col(f"k.{k}").alias(k) for k in keys])
    names = [c for c in r.columns if c not in keys]
    packed = r.select(*keys, F.struct(*names).alias("_r"))
    first = packed.groupBy(*keys).agg(F.min(F.xxhash64("_r")).alias("_h"), F.min_by("_r", F.xxhash64("_r")).alias("_r"), F.count("*").alias("_n"))
    replies = sent.join(first, keys, "left").groupBy(*at).agg(F.transform(F.sort_array(F.collect_list(F.struct("at", F.struct("_r").alias("v")))), lambda e: e["v"]).alias("rs"))
    zipped = kept.join(replies, at).select("node", F.explode(F.arrays_zip("ks", "rs")).alias("z"))
    out = zipped.select("node", *[F.col(f"z.ks.{k}").alias(k) for k in keys], F.col("z.rs._r").alias("_r"))
    # the other R rows of a repeated key: all but one of those with the first one's hash
    again = packed.join(first.filter("_n > 1").select(*keys, "_h"), keys).groupBy(*keys, "_h", F.xxhash64("_r").alias("_x"), "_r").agg(F.count("*").alias("_c"))
    nth = F.row_number().over(W.partitionBy(*keys, "_x").orderBy(F.desc("_c")))
    again = again.withColumn("_c", F.col("_c") - F.when((F.col("_x") == F.col("_h")) & (nth == 1), 1).otherwise(0)).filter("_c > 0")
    again = again.withColumn("_i", F.explode(F.expr("sequence(1, cast(_c as int))"))).select(*keys, "_r")
    out = out.unionByName(asks.select("node", *keys).join(again, keys))
    return out.select("node", *keys, *[F.col(f"_r.{c}").alias(c) for c in names])


@_two_sided
def counted_query_join(r, s, spec, placement, *, delivery: str = "broadcast") -> JoinRun:
    """Each node asks each home once for every key of its rows; only payloads and nulls come back, and probe counters at the homes find unmatched R rows.  S stays."""
    x, notes = _sides(r, s, spec, placement), []
    asks = x.s.select("node", *x.keys, "home").distinct()
    met = _meet(x.s, asks, x, spec, delivery, notes)
    counters = _counters(x.r, asks, x.keys)
    p = Pieces(lambda: met.filter("r is not null"), lambda: counters.filter("probes = 0"), lambda: met.filter("r is null"), lambda: counters.filter("probes > 0"), counters=lambda: counters)
    return _run("counted_query", x, p, spec, notes, delivery=delivery)


@_two_sided
def split_counted_join(r, s, spec, placement, *, t: int = 4, scope: str = "local", delivery: str = "broadcast", counter: str = "fused", hot=None) -> JoinRun:
    """Light rows of S are redistributed; heavy rows never move: their nodes ask once per key and get payloads and nulls.

    R rows are unmatched if neither a light row nor an ask has probed them.  fused reads that off the light join and the asked
    keys; explicit counts probes for every R row.  broadcast delivery joins the heavy rows where they are scanned.
    """
    x, notes = _sides(r, s, spec, placement), []
    heavy = _heavy(x.s, x.keys, t, scope, hot)
    flagged = split_heavy(x.s, heavy, x.keys, notes)
    light, hot_rows = flagged.filter("not heavy"), flagged.filter("heavy")
    asks = heavy.join(x.s.select("node", *x.keys, "home"), ["node", *x.keys], "left_semi").select("node", *x.keys) if hot is not None else heavy
    # a key has one home, so its home is read off R's rule
    asks = asks.withColumn("home", F.coalesce(F.pmod(F.xxhash64(*x.keys), F.lit(x.n)), F.lit(0)).cast("int"))
    met = _meet(hot_rows, asks, x, spec, delivery, notes)
    asked = checked_broadcast(asks.select(*x.keys).distinct().withColumn("asked", F.lit(True)), notes, "asked keys")
    counters = lambda: _counters(x.r, light.select(*x.keys).unionByName(asks.select(*x.keys)), x.keys)
    light_s, hits = light.select(*x.keys, "s"), met.filter("r is not null").select("r", "s")

    def left():
        cold = x.r.join(light_s, x.keys, "left").join(asked, x.keys, "left").filter("s is not null or asked is null")
        return cold.select("r", "s").unionByName(hits)

    lone = lambda: counters().filter("probes = 0") if counter == "explicit" else x.r.join(light_s, x.keys, "left_anti").join(asked, x.keys, "left_anti")
    probed = lambda: counters().filter("probes > 0") if counter == "explicit" else x.r.join(light.select(*x.keys).distinct().unionByName(asks.select(*x.keys)).distinct(), x.keys, "left_semi")
    lone_s = lambda: light_s.join(x.r.select(*x.keys), x.keys, "left_anti").select("s").unionByName(met.filter("r is null").select("s"))
    matched = lambda: light_s.join(x.r, x.keys).select("r", "s").unionByName(hits)
    p = Pieces(matched, lone, lone_s, probed, left if counter == "fused" else None, counters)
    return _run("split_counted", x, p, spec, notes, t=t, scope=scope, delivery=delivery)


def split_counted_phases(r, s, spec: JoinSpec, placement: Placement, *, t: int = 4) -> dict[str, float]:
    """Seconds of the four steps of split_counted_join, each with its exchange between n homes or nodes and staged before the next begins."""
    x = _sides(r, s, spec, placement)
    heavy = _heavy(x.s, x.keys, t, "local", None)
    flagged = stage(split_heavy(x.s, heavy, x.keys))  # as if S were stored by node
    took, made = {}, {}

    def step(phase: str, **frames) -> None:
        began = time.perf_counter()
        made.update({k: stage(f) for k, f in frames.items()})
        took[phase] = time.perf_counter() - began

    home = lambda df: df.repartitionById(x.n, "home")
    step("distribute", r=home(x.r))
    step("push", light=home(flagged.filter("not heavy").select(*x.keys, "home", "s")), asks=home(flagged.filter("heavy").select("node", *x.keys, "home").distinct()))
    sent, rebuilt = _payload(x.r, spec)
    found = made["asks"].join(made["r"].select(*x.keys, F.lit(True).alias("_hit"), *sent), x.keys, "left")
    step("return", replies=found.drop("home").repartitionById(x.n, "node"))
    hot = flagged.filter("heavy").drop("home").join(made["replies"], ["node", *x.keys]).select(F.when(F.col("_hit"), rebuilt).alias("r"), "s")
    asked = made["asks"].select(*x.keys).distinct().withColumn("asked", F.lit(True))
    cold = made["r"].join(made["light"].drop("home"), x.keys, "left").join(asked, x.keys, "left").filter("s is not null or asked is null")
    step("lookup", rows=cold.select("r", "s").unionByName(hot.filter("r is not null")))
    return took


METHODS = {
    "redistribute": redistribute_join,
    "duplicate": duplicate_join,
    "split_duplicate": split_duplicate_join,
    "duplicate_rowid": duplicate_rowid_join,
    "split_duplicate_rowid": split_duplicate_rowid_join,
    "key_semijoin": key_semijoin_join,
    "counted_query": counted_query_join,
    "split_counted": split_counted_join,
}
