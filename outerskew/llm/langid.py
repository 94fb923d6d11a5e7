"""Language identification with bit-sliced n-gram Bloom filters.

Each slot of the filter holds a bitmask with one bit per language, so one lookup of an n-gram returns
all languages that contain it.  A text's languages are counted by the bits of its n-grams' masks; each
count is corrected for the false positives that its language's fill lets through, and the largest
corrected share decides.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import give_back, trimmed

UNKNOWN = "und"
N = 4
HASHES = 3
SLOT_BITS = 20
#: Documented bounds: documents in the training sample and n-grams kept, for each language.
SAMPLE_DOCS, KEPT = 2000, 60_000
#: Words in which an n-gram must occur in a language's sample, as a share of its n-grams.
MIN_SHARE = 4e-6
_MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)


@lru_cache(1)
def _letters() -> np.ndarray:
    """For each code point, whether it is a letter."""
    return np.fromiter((chr(c).isalpha() for c in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)


def ngrams(text: str | None) -> np.ndarray | None:
    """Hashes of all n-grams of letters in lower case, runs of other characters counting as one blank; None without a letter."""
    if not text:
        return None
    c = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    letter = _letters()[c]
    if not letter.any():
        return None
    c = np.where(letter, c, 32).astype(np.uint64)
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    c = np.concatenate([np.full(1, 32, np.uint64), c[keep], np.full(N - 1, 32, np.uint64)])
    if c[1] == 32:
        c = c[1:]
    h = np.zeros(len(c) - N + 1, np.uint64)
    for k in range(N):
        h = h * np.uint64(1 << 21) + c[k : len(c) - N + 1 + k] if k < 3 else (h ^ (h >> np.uint64(29))) * np.uint64(_MIX[0]) + c[k : len(c) - N + 1 + k]
    return h


def _slots(h: np.ndarray, k: int) -> np.ndarray:
    x = (h ^ (h >> np.uint64(31))) * np.uint64(_MIX[k])
    return ((x ^ (x >> np.uint64(29))) * np.uint64(_MIX[(k + 1) % 3]) >> np.uint64(64 - SLOT_BITS)).astype(np.int64)


class LanguageModel:
    """Filters of the learned languages: masks[slot, word], 64 languages to a word."""

    def __init__(self, grams: dict[str, np.ndarray]):
        self.languages = sorted(grams)
        self.masks = np.zeros((1 << SLOT_BITS, max(1, -(-len(grams) // 64))), np.uint64)
        for i, lang in enumerate(self.languages):
            for k in range(HASHES):
                self.masks[_slots(grams[lang], k), i // 64] |= np.uint64(1 << (i % 64))
        fill = np.array([((self.masks[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1)).mean() for i in range(len(self.languages))])
        self.false_positive = fill**HASHES

    def predict(self, text: str | None) -> tuple[str, float]:
        h = ngrams(text)
        if h is None or not self.languages:
            return UNKNOWN, 0.0
        m = self.masks[_slots(h, 0)]
        for k in range(1, HASHES):
            m = m & self.masks[_slots(h, k)]
        hits = np.array([np.count_nonzero(m[:, i // 64] & np.uint64(1 << (i % 64))) for i in range(len(self.languages))])
        share = np.clip((hits / len(h) - self.false_positive) / np.maximum(1 - self.false_positive, 1e-9), 0, 1)
        best = int(np.argmax(share))
        return self.languages[best], float(share[best])


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string")) % 3 == 1


def fit(docs: DataFrame, *, id_col="doc_id", text_col="text", lang_col="lang", sample_docs: int = SAMPLE_DOCS, kept: int = KEPT) -> LanguageModel:
    """Learn from text and non-null language of documents that are not held out.

    The sample is bounded: per language about sample_docs documents, those whose ids hash below a threshold;
    the n-grams kept are a language's `kept` most frequent ones above MIN_SHARE.  The model is 8 MB for up to
    64 languages, whatever the corpus.  Null ids are hashed as 'null' and never held out.
    """
    rows = docs.select(F.col(id_col).alias("i"), F.col(text_col).alias("t"), F.col(lang_col).cast("string").alias("lang"))
    rows = rows.filter(F.col("lang").isNotNull() & F.col("t").isNotNull() & ~F.coalesce(held_out(F.col("i")), F.lit(False)))
    rank = F.xxhash64(F.coalesce(F.col("i").cast("string"), F.lit("null")))
    counts = rows.groupBy("lang").count().collect()  # a row per language
    if not counts:
        return LanguageModel({})
    limit = F.create_map(*[x for r in counts for x in (F.lit(r["lang"]), F.lit(float(min(1.0, sample_docs / r["count"]))))])
    rows = rows.filter(F.pmod(rank, F.lit(1 << 20)) < F.element_at(limit, F.col("lang")) * (1 << 20)).select("lang", "t")

    @trimmed
    def count(batches):
        for b in batches:
            for lang, part in b.groupby("lang"):
                grams = [g for g in map(ngrams, part["t"]) if g is not None]
                if grams:
                    g, n = np.unique(np.concatenate(grams), return_counts=True)
                    yield pd.DataFrame({"lang": lang, "g": g.view(np.int64), "n": n.astype(np.int64)})

    grams = rows.mapInPandas(count, "lang string, g long, n long").groupBy("lang", "g").agg(F.sum("n").alias("n")).filter("n > 1")
    found = grams.toPandas()  # bounded by the sample
    model = {r["lang"]: np.zeros(0, np.uint64) for r in counts}
    for lang, part in found.groupby("lang"):
        part = part[part["n"] >= max(2, MIN_SHARE * part["n"].sum())].sort_values(["n", "g"], ascending=[False, True])[:kept]
        model[lang] = part["g"].to_numpy().view(np.uint64)
    return LanguageModel(model)


def identify(docs: DataFrame, model: LanguageModel, *, id_col="doc_id", text_col="text") -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for every row, from its whole text.

    `und` with score 0 if the text is null or has no letter.  Ties go to the first language in order.  Repeated
    rows and null ids are kept (a null id is not held out); an empty table gives no rows; other columns are not read.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # of fixed size

    @trimmed
    def run(batches):
        for b in batches:
            found = [shared.value.predict(t) for t in b["t"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "held_out": b["held_out"], "lang_pred": [x for x, _ in found], "score": np.array([s for _, s in found], float)})

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(held_out(F.col(id_col)), F.lit(False)).alias("held_out"), F.col(text_col).alias("t"))
    return rows.mapInPandas(run, "doc_id long, held_out boolean, lang_pred string, score double")


def accepted(docs: DataFrame, model: LanguageModel, *, text_col="text", min_score: float = 0.05) -> DataFrame:
    """docs without the rows whose text is in none of the learned languages: no letter, or hardly an n-gram known."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for t in texts:
            yield pd.Series([-1.0 if p == UNKNOWN else s for p, s in map(shared.value.predict, t)], dtype=float)
        give_back()

    return docs.filter(score(F.col(text_col)) >= min_score)
