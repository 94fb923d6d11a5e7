"""Mixing sources to target weights, with DataFrame functions only.

Every document gets a hash-random key.  Each source's key range is cut into fixed sub-ranges; their
token counts are summed with map-side combine, and prefix sums over these few sums find the one
sub-range where a source's budget ends.  Only its rows are sorted to find the exact key.  So no
source, however hot, meets in one task, and texts are never shuffled: the decision is a map-side
comparison of a document's key with its source's cut key.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from outerskew.llm.common import cut, fits_broadcast, lookup, n_words

WEIGHTS = (1, 2, 3)
MAX_EPOCHS = 3
#: Leading hexadecimal digits of a key that name its sub-range: 4,096 sub-ranges for each source.
RANGE_DIGITS = 3


def _no_source(c: Column) -> Column:
    return c.isNull()


def targets(sources: DataFrame, weights=WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """(src, no_src, source_size) -> the same with target, full and rest.

    Sources in code-point order, null last, weigh ``weights`` in turn.  A target is
    min(max_epochs * size, weight * level), where the level makes the targets sum to all sizes; it is
    read off prefix sums of the sources sorted by the level at which each is full.  ``full`` whole
    epochs and ``rest`` words of a further one make up floor(target).  The table has a row per
    source, so its global windows sort sources, not documents.
    """
    order = W.orderBy("no_src", "src")
    w = F.element_at(F.array(*[F.lit(x) for x in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    s = sources.withColumn("w", w.cast("long")).withColumn("cap", F.col("source_size") * max_epochs)
    s = s.withColumn("full_at", F.col("cap") / F.col("w"))
    by = W.orderBy("full_at", "no_src", "src")
    before, everything = by.rowsBetween(W.unboundedPreceding, -1), W.partitionBy()
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    s = s.withColumn("level_here", left / (F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0))))
    s = s.withColumn("at", F.row_number().over(by))
    fits = F.when(F.col("level_here") <= F.col("full_at"), F.col("at"))
    s = s.withColumn("level", F.min_by("level_here", fits).over(everything))
    s = s.withColumn("target", F.least(F.col("cap").cast("double"), F.col("w") * F.col("level")))
    budget = F.floor("target").cast("long")
    full = F.when(F.col("source_size") > 0, F.expr("cast(floor(target) as bigint) div source_size")).otherwise(F.lit(0)).cast("long")
    return s.withColumn("full", full).withColumn("rest", budget - F.col("full") * F.col("source_size")).select("src", "no_src", "source_size", "target", "full", "rest")


def keyed(docs: DataFrame, id_col: str, source_col: str, size: Column, keep: list[str]) -> DataFrame:
    """keep plus src, no_src, key and size.  The key is a hash of the id, so repeated ids tie."""
    return docs.select(
        *keep, F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("_src"), _no_source(F.col(source_col)).alias("_no_src"),
        F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("null")).cast("binary")).alias("_key"), size.alias("_size"))


def mix_plan(narrow: DataFrame, weights=WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """A row per source from (src, no_src, key, size): target, full, and where the last epoch ends.

    Documents with key < cut_key are taken whole in that epoch.  The rows at cut_key (tie_size words in
    all) share its last cut_rest words.  cut_key is null if nothing is left after the full epochs.
    """
    at = ["src", "no_src"]
    ranges = narrow.groupBy(*at, F.substring("key", 1, RANGE_DIGITS).alias("range")).agg(F.sum("size").alias("words"))
    ranges = cut(ranges)
    plan = targets(ranges.groupBy(*at).agg(F.sum("words").alias("source_size")), weights, max_epochs)
    up_to = W.partitionBy(*at).orderBy("range").rowsBetween(W.unboundedPreceding, 0)
    ends = ranges.withColumn("cum", F.sum("words").over(up_to)).join(plan.filter("rest > 0").select(*at, "rest"), at)
    ends = ends.filter("cum >= rest and cum - words < rest").select(*at, "range", (F.col("rest") - F.col("cum") + F.col("words")).alias("left"))
    ends = cut(ends)  # a row per source at most
    rows = narrow.withColumn("range", F.substring("key", 1, RANGE_DIGITS)).join(ends, [*at, "range"])
    keys = rows.groupBy(*at, "range", "left", "key").agg(F.sum("size").alias("tie_size"))
    keys = keys.withColumn("cum", F.sum("tie_size").over(W.partitionBy(*at).orderBy("key").rowsBetween(W.unboundedPreceding, 0)))
    cuts = keys.filter("cum >= left and cum - tie_size < left").select(*at, F.col("key").alias("cut_key"), (F.col("left") - F.col("cum") + F.col("tie_size")).alias("cut_rest"), "tie_size")
    return cut(plan.join(cuts, at, "left"))


def _with_plan(rows: DataFrame, plan: DataFrame, on: list[str]) -> DataFrame:
    """rows with their source's plan, where they are: the plan has a row per source.  More sources than may be broadcast meet by lookup()."""
    if fits_broadcast(plan):
        return rows.join(F.broadcast(plan), on)
    n = rows.groupBy(*on).agg(F.count("*").alias("_n"))
    return lookup(rows, plan.join(n, on), on, "_n", rows.count()).drop("_n")


def mix(docs: DataFrame, *, id_col="doc_id", text_col="text", source_col="source", weights=WEIGHTS, max_epochs=MAX_EPOCHS) -> DataFrame:
    """Words that the mix takes of each document: (doc_id, size, source_size, target, taken).

    A source's taken words equal floor(target) but for the rounding of tied keys.  The document at a
    cut gives a part of its words.  Null text and text without words have size 0 and give nothing; a
    null source is one source, after the others; null ids are equal to each other; repeated rows share
    a cut evenly; an empty table gives no rows; other columns are not read.
    """
    narrow = cut(keyed(docs, id_col, source_col, n_words(F.col(text_col)), [F.col(id_col).alias("_id")]).toDF("doc_id", "src", "no_src", "key", "size"))
    plan = mix_plan(narrow.select("src", "no_src", "key", "size"), weights, max_epochs)
    part = F.when(F.col("key") < F.col("cut_key"), F.col("size")).when(F.col("key") == F.col("cut_key"), F.expr("cut_rest * size div tie_size")).otherwise(F.lit(0))
    return _with_plan(narrow, plan, ["src", "no_src"]).select("doc_id", "size", "source_size", "target", (F.col("full") * F.col("size") + part).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, *, id_col="doc_id", text_col="text", source_col="source", weights=WEIGHTS, max_epochs=MAX_EPOCHS) -> DataFrame:
    """The mix itself: docs' rows and columns, whole documents, each as often as it is taken.

    The documents at a cut come once more if at least half of their words are within the budget, so a
    source is off its target by half a document at most.  Documents without words are not taken.
    """
    size = n_words(F.col(text_col))
    names = docs.columns
    narrow = cut(keyed(docs, id_col, source_col, size, []).toDF("src", "no_src", "key", "size"))
    plan = mix_plan(narrow, weights, max_epochs).toDF("_src", "_no_src", *[f"_{c}" for c in ("source_size", "target", "full", "rest", "cut_key", "cut_rest", "tie_size")])
    rows = _with_plan(keyed(docs, id_col, source_col, size, [F.struct(*[F.col(f"`{c}`") for c in names]).alias("_row")]), plan, ["_src", "_no_src"])
    once_more = F.when(F.col("_key") < F.col("_cut_key"), 1).when((F.col("_key") == F.col("_cut_key")) & (2 * F.col("_cut_rest") >= F.col("_tie_size")), 1).otherwise(0)
    copies = F.when(F.col("_size") > 0, F.col("_full") + once_more).otherwise(F.lit(0)).cast("int")
    rows = rows.withColumn("_copies", copies).filter("_copies > 0")
    return rows.withColumn("_copy", F.explode(F.expr("sequence(1, _copies)"))).select([F.col("_row").getField(c).alias(c) for c in names])


MIX_SQL = r"""
with d as (
  select doc_id, source, md5(coalesce(cast(doc_id as varchar), 'null')) as key,
         cast(len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')) as bigint) as size
  from documents),
s as (select source, cast(sum(size) as bigint) as source_size from d group by source),
w as (select *, (row_number() over (order by source is null, encode(source)) - 1) % 3 + 1 as w from s),
r as (select *, source_size * 3 as cap, cast(source_size * 3 as double) / w as full_at from w),
p as (
  select *, row_number() over o as nth,
         cast(sum(source_size) over () - coalesce(sum(cap) over (o rows between unbounded preceding and 1 preceding), 0) as double)
         / cast(sum(w) over () - coalesce(sum(w) over (o rows between unbounded preceding and 1 preceding), 0) as double) as level_here
  from r window o as (order by full_at, source is null, encode(source))),
l as (select level_here as level from p where level_here <= full_at order by nth limit 1),
t as (select source, source_size, least(cast(cap as double), w * level) as target from p, l),
b as (select *, case when source_size > 0 then cast(floor(target) as bigint) // source_size else 0 end as full_epochs from t),
x as (select *, cast(floor(target) as bigint) - full_epochs * source_size as rest from b),
k as (select source, key, sum(size) as tie_size from d group by source, key),
c as (select *, sum(tie_size) over (partition by source order by key rows unbounded preceding) as cum from k)
select d.doc_id, d.size, x.source_size, x.target,
       cast(x.full_epochs * d.size + case when c.cum <= x.rest then d.size
            when c.cum - c.tie_size < x.rest then cast(x.rest - c.cum + c.tie_size as bigint) * d.size // cast(c.tie_size as bigint) else 0 end as bigint) as taken
from d join x on d.source is not distinct from x.source
       join c on c.source is not distinct from d.source and c.key = d.key
"""
