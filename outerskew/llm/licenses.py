"""Licence scan with a positional index of rare words, with DataFrame functions only.

Templates are short, well-known notices.  The index holds, for each template word that is rare among
the templates, its inverse template frequency and its postings (template, position).  A file looks up
all its rare words, so that one notice can't hide another; each hit votes for a (template, file position -
template position); the best vote's share of the weight of the template's TOP_WORDS rarest words is the score.  A label also needs its key phrase, word for
word.  The index is a literal of fixed size and the only thing that is broadcast; files without any
key-phrase trigger word are settled by one pattern search and never exploded.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import LOWER, UPPER, cut

# Base phrases with their labels.
BASE = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))

# Label, mandatory key phrase, notice.
TEMPLATES = (
    ("gpl", "gnu general public license", "this work is licensed under the gnu general public license version 3"),
    ("gpl", "gnu general public license", "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    ("lgpl", "gnu lesser general public license", "under the terms of the gnu lesser general public license as published by the free software foundation"),
    ("agpl", "gnu affero general public license", "under the terms of the gnu affero general public license as published by the free software foundation"),
    ("apache", "apache license", "licensed under the apache license version 2 0"),
    ("mit", "mit license", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("bsd", "redistribution and use in source and binary forms", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("isc", "permission to use copy modify and or distribute", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("mpl", "mozilla public license", "subject to the terms of the mozilla public license v 2 0"),
    ("cc-by", "creative commons attribution", "licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-nc", "cc by nc", "licensed under cc by nc 4 0"),
    ("cc-by-sa", "cc by sa", "licensed under cc by sa 4 0"),
    ("cc-by-nd", "cc by nd", "licensed under cc by nd 4 0"),
    ("public-domain", "released into the public domain", "free and unencumbered software released into the public domain"),
    ("proprietary", "all rights reserved", "all rights reserved"),
)
#: One word of every phrase above is here, so a file without any of them can have no label.
TRIGGERS = ("license", "cc", "granted", "redistribution", "permission", "commons", "domain", "reserved")

TOP_WORDS = 12
MIN_SCORE = 0.6
_BREAK = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
GATE = rf"(?i)(?<!{_WORD})(?:{'|'.join(TRIGGERS)})(?!{_WORD})"


def index() -> tuple[list[str], dict[str, float], list[tuple[str, int, int]], list[float]]:
    """Rare words by falling weight (longer ones first among equals), their weights, postings (word, template, position), and template totals.

    A word is rare if at most half of the templates have it; weight = 1 + floor(4 * log2(templates / templates with it)),
    a whole number, so that sums don't depend on order.
    """
    texts = [t.split() for _, _, t in TEMPLATES]
    df: dict[str, int] = {}
    for t in texts:
        for w in set(t):
            df[w] = df.get(w, 0) + 1
    weight = {w: 1 + math.floor(4 * math.log2(len(texts) / n)) for w, n in df.items() if 2 * n <= len(texts)}
    postings = [(w, k, p) for k, t in enumerate(texts) for p, w in enumerate(t) if w in weight]
    totals = [sum(sorted((weight[w] for w in set(t) if w in weight), reverse=True)[:TOP_WORDS]) for t in texts]
    return sorted(weight, key=lambda w: (-weight[w], -len(w), w)), weight, postings, totals


def _spaced(phrase: str) -> str:
    return " " + "  ".join(phrase.split()) + " "


def _units(fragment: Column) -> Column:
    """Words in a piece of a normal form, where each word has a space on either side."""
    return ((F.length(fragment) - F.length(F.replace(fragment, F.lit(" "), F.lit("")))) / 2).cast("long")


def _scores(files: DataFrame) -> DataFrame:
    """(key, scores): for each distinct normal form, the best alignment's share of each template's weight."""
    rare, weight, postings, totals = index()
    looked_up = F.create_map(*[x for w in rare for x in (F.lit(w), F.array(*[F.struct(F.lit(k).alias("t"), F.lit(p).alias("p")) for v, k, p in postings if v == w]))])
    weights = F.create_map(*[x for w in rare for x in (F.lit(w), F.lit(weight[w]))])
    words = files.filter("norm is not null").select("key", F.split(F.trim("norm"), "  ").alias("words"))
    hits = words.select("key", F.posexplode("words").alias("at", "w")).filter(F.col("w").isin(rare))
    votes = hits.select("key", "w", "at", F.explode(F.element_at(looked_up, F.col("w"))).alias("x")).select("key", "w", F.col("x.t").alias("t"), (F.col("at") - F.col("x.p")).alias("off")).distinct()
    best = votes.groupBy("key", "t", "off").agg(F.sum(F.element_at(weights, F.col("w"))).alias("v")).groupBy("key", "t").agg(F.max("v").alias("v"))
    share = F.least(F.lit(1.0), F.col("v") / F.element_at(F.array(*map(F.lit, totals)), F.col("t") + 1))
    return best.groupBy("key").agg(F.collect_list(F.struct("t", share.alias("score"))).alias("scores"))  # a few templates


def scan(docs: DataFrame, *, id_col="doc_id", text_col="text", min_score: float = MIN_SCORE) -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score) for every row.

    Null text counts as empty: no words, no labels, score 0.  Equal texts get equal values; repeated rows
    and null ids are kept; an empty table gives no rows; other columns are not read.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), text.alias("t"), F.size(F.array_remove(F.split(text, _BREAK + "+"), "")).cast("long").alias("n_words"), text.rlike(GATE).alias("hit"))
    spaced = F.concat(F.lit(" "), F.array_join(F.array_remove(F.split(F.translate("t", UPPER, LOWER), _BREAK + "+"), ""), "  "), F.lit(" "))
    rows = rows.select("doc_id", "n_words", F.when(F.col("hit"), spaced).alias("norm"))
    files = cut(rows.withColumn("key", F.coalesce(F.md5("norm"), F.concat(F.lit("none:"), F.xxhash64("doc_id").cast("string")))))

    has = lambda p: F.contains(F.col("norm"), F.lit(_spaced(p)))
    places = lambda p: ((F.length("norm") - F.length(F.replace(F.col("norm"), F.lit(_spaced(p)), F.lit("")))) / len(_spaced(p))).cast("long")
    n_base = places(BASE[0][0])
    for p, _ in BASE[1:]:
        n_base = n_base + places(p)
    first = F.least(*[F.when(has(p), _units(F.substring_index("norm", _spaced(p), 1))) for p, _ in BASE])
    last = F.greatest(*[F.when(has(p), F.col("n_words") - _units(F.substring_index("norm", _spaced(p), -1)) - len(p.split())) for p, _ in BASE])
    base = [F.when(has(p), F.lit(label)) for p, label in BASE]
    out = files.join(_scores(files), "key", "left")
    out = out.withColumn("scores", F.coalesce("scores", F.array().cast("array<struct<t:int,score:double>>")))
    of = lambda k: F.array_max(F.transform(F.filter("scores", lambda s: s["t"] == k), lambda s: s["score"]))
    verified = F.array_compact(F.array(*[F.when(has(p) & (of(k) >= min_score), F.struct(F.lit(label).alias("label"), of(k).alias("score"))) for k, (label, p, _) in enumerate(TEMPLATES)]))
    out = out.withColumn("verified", verified).withColumn("base", F.array_compact(F.array(*base)))
    joined = lambda a: F.array_join(F.array_sort(F.array_distinct(a)), ",")
    return out.select(
        "doc_id", "n_words", F.coalesce(n_base, F.lit(0)).cast("long").alias("n_base"), first.cast("long").alias("first_word"), last.cast("long").alias("last_word"),
        joined(F.col("base")).alias("base_labels"), joined(F.concat("base", F.col("verified.label"))).alias("labels"),
        F.coalesce(F.array_max(F.col("verified.score")), F.lit(0.0)).alias("score"))


def scan_sql() -> str:
    """DuckDB SQL for scan() over documents."""
    rare, weight, postings, totals = index()
    q = lambda s: "'" + s + "'"
    values = lambda rows: ", ".join(f"({', '.join(map(str, r))})" for r in rows)
    n = lambda p: len(_spaced(p))
    units = lambda x: f"(length({x}) - length(replace({x}, ' ', ''))) // 2"
    return rf"""
with rare(w, weight) as (values {values((q(w), weight[w]) for w in rare)}),
posting(w, t, p) as (values {values((q(w), k, p) for w, k, p in postings)}),
template(t, label, phrase, total) as (values {values((k, q(label), q(_spaced(p)), totals[k]) for k, (label, p, _) in enumerate(TEMPLATES))}),
base(label, phrase, words) as (values {values((q(label), q(_spaced(p)), len(p.split())) for p, label in BASE)}),
d as (select row_number() over () as row, doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as words from documents),
f as (select row, doc_id, len(words) as n_words, words, ' ' || array_to_string(words, '  ') || ' ' as norm from d),
b as (select row, sum((length(norm) - length(replace(norm, phrase, ''))) // length(phrase)) as n_base,
             min({units("split_part(norm, phrase, 1)")}) as first_word,
             max(f.n_words - base.words - {units("split_part(norm, phrase, -1)")}) as last_word, list(label) as labels
      from f join base on contains(norm, phrase) group by row),
u as (select row, unnest(words) as w, generate_subscripts(words, 1) - 1 as pos from f),
v as (select distinct row, w, weight, t, pos - p as off from u join rare using (w) join posting using (w)),
s as (select row, t, max(v) as v from (select row, t, off, sum(weight) as v from v group by all) group by all),
m as (select row, label, least(1.0, v / total) as score from s join template using (t) join f using (row) where contains(norm, phrase) and least(1.0, v / total) >= {MIN_SCORE}),
g as (select row, list(label) as labels, max(score) as score from m group by row)
select doc_id, cast(n_words as bigint) as n_words, cast(coalesce(n_base, 0) as bigint) as n_base, cast(first_word as bigint) as first_word, cast(last_word as bigint) as last_word,
       coalesce(array_to_string(list_sort(list_distinct(b.labels)), ','), '') as base_labels,
       coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(b.labels, []), coalesce(g.labels, [])))), ','), '') as labels,
       cast(coalesce(score, 0) as double) as score
from f left join b using (row) left join g using (row)
"""
