"""Removal of passages that repeat across documents, by MinHash banding of sliding paragraphs.

Repeated passages begin anywhere in a line, so every run of PARAGRAPH words is a paragraph.  Its signature is a
MinHash of its five-word shingles under each of BANDS * ROWS hash functions; a band is ROWS of these with the distances of
the shingles that they come from.  Neighbouring paragraphs mostly share their MinHashes, so a document emits a band
only where it changes.  A passage of min_words or more that is copied with a Jaccard similarity of MIN_JACCARD holds PARAGRAPH
equal words in a row (see `equal_run`), and equal paragraphs agree on every band: so one band has full recall for the
default, and `tuned` gives their number for paragraphs that need not be equal.

Colliding paragraphs are joined to the first document that has the band, first within each batch of rows, whose pairs are
verified on the spot, then over all of them; so a paragraph in a third of all documents sends on a row for each batch, not for each
document.  A collision is grown word by word to both ends and across changed words; the exact Jaccard similarity of the two
passages must be met, else they are parted at the widest change.  What is removed are the equal words of a verified pair,
min_words or more, so nothing goes that an earlier document doesn't have.  Verified pairs are clustered by connected components.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from outerskew.llm.common import bytes_of, cut, fresh_dir, lookup, remove_dir, stored, trimmed
from outerskew.llm.components import components
from outerskew.llm.shingles import MIN_JACCARD, SHINGLE, pair_mix, permuted, shingles, sliding_min, word_hashes

MIN_WORDS = 50
#: Words in a paragraph: what one changed word leaves of the shortest passage.
PARAGRAPH = 24
ROWS, BANDS = 2, 1
#: Words of either side that a changed place may have, and equal words that must follow it.
GAP, RESUME = 10, 8
#: Bytes of text that are hashed at once.
BULK = 4 << 20
#: Characters of text whose documents are compared with each other at once, before the bands of all meet.
BATCH = 8 << 20
#: First key of rows that can't go by their id.
OWN_KEYS = 1 << 62
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def equal_run(words: int, min_jaccard: float = MIN_JACCARD) -> int:
    """Equal words in a row that any copy of a passage of `words` words with single changed words and that similarity must hold.

    c changes far from each other take 5 * c shingles out of either side, so c is at most m * (1 - J) / (1 + J) / 5 of m shingles.
    """
    m = words - SHINGLE + 1
    c = int(m * (1 - min_jaccard) / (1 + min_jaccard) / SHINGLE + 1e-9)
    return -(-(words - c) // (c + 1))


def bands_of(hashes: list[np.ndarray], paragraph: int = PARAGRAPH, rows: int = ROWS, bands: int = BANDS):
    """(document, band, first word, last word + 1) of the shingles that make up each band, for documents given by their word hashes."""
    size = np.array([len(w) for w in hashes], np.int64)
    span = paragraph - SHINGLE + 1
    if not size.sum() or size.max() < paragraph:
        return (np.zeros(0, np.int64),) * 4
    w = np.concatenate(hashes)
    start = np.cumsum(size) - size
    doc = np.repeat(np.arange(len(size)), size)
    h = shingles(w)
    n = len(h) - span + 1
    whole = doc[:n] == doc[paragraph - 1 : paragraph - 1 + n]  # paragraphs that lie in one document
    place = np.arange(len(h), dtype=np.uint64)
    out = []
    for b in range(bands):
        at = []
        for k in range(b * rows, (b + 1) * rows):  # a hash's upper half, then its place: minima say where they are
            low = sliding_min((permuted(h, k) & np.uint64(0xFFFFFFFF00000000)) | place, span)
            at.append((low & np.uint64(0xFFFFFFFF)).astype(np.int64))
        new = np.ones(n, bool)
        new[1:] = np.any([x[1:] != x[:-1] for x in at], 0) | ~whole[:-1]
        at = [x[new & whole] for x in at]
        band = h[at[0]] + np.uint64(b)
        for x in at[1:]:
            band = pair_mix(band, h[x], (x - at[0]).astype(np.int64).view(np.uint64))
        of = doc[at[0]]
        out.append((of, band.view(np.int64), np.minimum.reduce(at) - start[of], np.maximum.reduce(at) + SHINGLE - start[of]))
    return tuple(np.concatenate(x) for x in zip(*out))


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame | None]:
    """docs with `_key`, and a table (key, doc) of the keys that aren't their ids, if there are any.

    A row's key is its id; ids that stand for several texts, and those beyond OWN_KEYS, give each text a key above
    all others.  Null ids and texts have no key.
    """
    named, text = F.col(id_col).cast("long"), F.col(text_col)
    rows = docs.select(named.alias("doc"), F.xxhash64(text).alias("h"), text.isNotNull().alias("has")).filter("doc is not null and has")
    odd = cut(rows.groupBy("doc").agg(F.min("h").alias("a"), F.max("h").alias("b")).filter((F.col("a") != F.col("b")) | (F.col("doc") >= OWN_KEYS)).select(F.col("doc").alias("_odd")))
    n = odd.count()
    if not n:
        return docs.withColumn("_key", F.when(text.isNotNull(), named)), None
    own = F.lit(OWN_KEYS) + F.pmod(F.xxhash64(named, text), F.lit(OWN_KEYS))
    marked = docs.join(F.broadcast(odd) if n <= 100_000 else odd, named == F.col("_odd"), "left")
    marked = marked.withColumn("_key", F.when(text.isNotNull(), F.when(F.col("_odd").isNotNull(), own).otherwise(named))).drop("_odd")
    names = cut(marked.filter(F.col("_key") >= OWN_KEYS).select(F.col("_key").alias("key"), named.alias("doc")).distinct())
    return marked, names


def _joined(doc, s, e, kdoc, ks):
    """Collisions on one diagonal of two documents, joined where they touch: (doc, s, e, kdoc, ks, ke)."""
    order = np.lexsort((e, s, s - ks, kdoc, doc))
    doc, s, e, kdoc, ks = (x[order] for x in (doc, s, e, kdoc, ks))
    pair = np.r_[True, (doc[1:] != doc[:-1]) | (kdoc[1:] != kdoc[:-1]) | ((s - ks)[1:] != (s - ks)[:-1])] if len(doc) else np.zeros(0, bool)
    # bands end about where they begin, so the one before says how far a run has come
    head = np.flatnonzero(pair | np.r_[True, s[1:] > e[:-1]]) if len(doc) else np.zeros(0, np.int64)
    far = np.maximum.reduceat(e, head) if len(head) else e[:0]
    return doc[head], s[head], far, kdoc[head], ks[head], ks[head] + far - s[head]


def _batch(keys, texts, min_words: int, margin: int) -> tuple[pd.DataFrame, list[pd.DataFrame]]:
    """A batch of documents: (doc, band, at) for the first document of each band, and the verified passages that the others share with it.

    at is 64 * first word + number of words of a band's shingles.  Both documents are here, so their pairs are grown here.
    """
    raw = list(map(bytes_of, texts))
    long_enough = [k for k, x in enumerate(raw) if len(x) >= 2 * min_words - 1]
    docs, words, found, part, size = [], [], [], [], 0

    def bulk():
        of, band, s, e = bands_of(part)
        found.append((np.array(docs[len(docs) - len(part) :], np.int64)[of], len(docs) - len(part) + of, band, s, e))

    for k in long_enough:
        w = word_hashes(raw[k])
        if len(w) < min_words:
            continue
        docs.append(keys[k])
        words.append(w.astype(np.uint32).view(np.int32))
        part.append(w)
        size += len(raw[k])
        if size >= BULK:
            bulk()
            part, size = [], 0
    if part:
        bulk()
    if not found:
        return pd.DataFrame({"doc": np.zeros(0, np.int64), "band": np.zeros(0, np.int64), "at": np.zeros(0, np.int64)}), []
    doc, row, band, s, e = (np.concatenate(x) for x in zip(*found))
    order = np.lexsort((s, row, doc, band))
    doc, row, band, s, e = (x[order] for x in (doc, row, band, s, e))
    head = np.flatnonzero(np.r_[True, band[1:] != band[:-1]]) if len(band) else np.zeros(0, np.int64)
    first = np.repeat(head, np.diff(np.r_[head, len(band)]))
    met = doc != doc[first]
    heads = pd.DataFrame({"doc": doc[~met], "band": band[~met], "at": s[~met] * 64 + e[~met] - s[~met]})
    first = first[met]
    r, s, e, kr, ks, ke = _joined(row[met], s[met], e[met], row[first], s[first])
    grown = []
    for lo in range(0, len(r), 500):
        at = slice(lo, lo + 500)
        rows = {"doc": np.array(docs)[r[at]], "s": s[at], "kdoc": np.array(docs)[kr[at]], "ks": ks[at], "region": np.arange(lo, lo + len(r[at]))}
        rows["w"] = [words[i][max(0, a - margin) : b + margin] for i, a, b in zip(r[at].tolist(), s[at].tolist(), e[at].tolist())]
        rows["kw"] = [words[i][max(0, a - margin) : b + margin] for i, a, b in zip(kr[at].tolist(), ks[at].tolist(), ke[at].tolist())]
        grown.append(_grow(pd.DataFrame(rows), margin, min_words))
    return heads, grown


_FOUND = "doc long, s int, e int, kdoc long, ks int, jaccard double, region long, part int"


def _banded(rows: DataFrame, min_words: int, margin: int) -> tuple[str, DataFrame, DataFrame]:
    """(path, heads, passages): bands of documents that are the first to have them in their batch, and what batches have found."""
    spark = rows.sparkSession

    @trimmed
    def run(batches):
        for b in (p for whole in batches for _, p in whole.groupby(np.cumsum([len(t) for t in whole["t"]]) // BATCH)):
            heads, grown = _batch(b["doc"].tolist(), b["t"], min_words, margin)
            for lo in range(0, len(heads), 200_000):
                yield heads.iloc[lo : lo + 200_000].reindex(columns=["doc", "band", "at", "s", "e", "kdoc", "ks", "jaccard", "region", "part"]).astype({"s": "Int32", "e": "Int32", "kdoc": "Int64", "ks": "Int32", "region": "Int64", "part": "Int32"})
            for g in grown:
                if len(g):
                    yield g.assign(band=pd.array([None] * len(g), "Int64"), at=pd.array([None] * len(g), "Int64"))

    path = fresh_dir(spark, "bands")
    rows.mapInPandas(run, "doc long, band long, at long, s int, e int, kdoc long, ks int, jaccard double, region long, part int").write.option("compression", "zstd").parquet(path)
    made = spark.read.parquet(path)
    return path, made.filter("band is not null").select("doc", "band", "at"), made.filter("band is null").drop("band", "at")


def regions(heads: DataFrame) -> DataFrame:
    """(doc, s, e, kdoc, ks, ke): collisions of first documents of bands with the very first, on one diagonal joined where they touch; gaps are bridged when they are grown."""
    earlier = W.partitionBy("band").orderBy("doc", "at").rowsBetween(W.unboundedPreceding, 0)
    met = heads.select("doc", "at", F.first("doc").over(earlier).alias("kdoc"), F.first("at").over(earlier).alias("kat")).filter("doc > kdoc")
    hits = met.select("doc", "kdoc", F.shiftright("at", 6).cast("int").alias("s"), F.shiftright("kat", 6).cast("int").alias("ks"), F.col("at").bitwiseAND(F.lit(63)).cast("int").alias("n"))
    hits = hits.select("doc", "kdoc", "s", "ks", (F.col("s") + F.col("n")).alias("e"), (F.col("ks") + F.col("n")).alias("ke"))
    diagonal = F.col("s") - F.col("ks")
    order = W.partitionBy("doc").orderBy("kdoc", diagonal, "s", "e")
    apart = (F.col("kdoc") != F.lag("kdoc").over(order)) | (diagonal != F.lag(diagonal).over(order)) | (F.col("s") > F.lag("e").over(order))
    hits = hits.withColumn("new", F.coalesce(apart, F.lit(True)).cast("int")).withColumn("run", F.sum("new").over(order.rowsBetween(W.unboundedPreceding, 0)))
    return hits.groupBy("doc", "run").agg(F.min("s").alias("s"), F.max("e").alias("e"), F.first("kdoc").alias("kdoc"), F.min("ks").alias("ks"), F.max("ke").alias("ke")).drop("run")


def _equal_runs(x, y, hx, hy, i: int, j: int) -> list[tuple[int, int, int]]:
    """(first, last + 1, first in y) of equal words from x[i], y[j] on, across changed places of up to GAP words."""
    out = []
    while True:
        m = min(len(x) - i, len(y) - j)
        same = x[i : i + m] == y[j : j + m]
        n = m if same.all() else int(np.argmin(same))
        if n:
            out.append((i, i + n, j))
        i, j = i + n, j + n
        ahead = GAP + RESUME - SHINGLE + 1
        same = hx[i : i + ahead, None] == hy[None, j : j + ahead]
        if not same.any():
            return out
        last = RESUME - SHINGLE
        r, c = np.nonzero(same[:-last, :-last] & same[last:, last:])
        if not len(r):
            return out
        k = int(np.argmin(r + c + np.abs(r - c)))
        i, j = i + int(r[k]), j + int(c[k])


def _verified(runs: list, hx, hy):
    """(runs, jaccard) of passages: runs are parted at the widest change until the two sides' shingles are similar enough."""
    todo = [runs]
    while todo:
        part = todo.pop()
        (s, _, ks), (a, e, b) = part[0], part[-1]
        if len(part) == 1:
            yield part, 1.0
            continue
        p, q = np.unique(hx[s : max(s, e - SHINGLE) + 1]), np.unique(hy[ks : max(ks, b + e - a - SHINGLE) + 1])
        both = len(np.intersect1d(p, q, assume_unique=True))
        jaccard = both / (len(p) + len(q) - both)
        if jaccard >= MIN_JACCARD:
            yield part, jaccard
            continue
        width = [(max(v[0] - u[1], v[2] - u[2] - u[1] + u[0]), -min(u[1] - u[0], v[1] - v[0]), k + 1) for k, (u, v) in enumerate(zip(part, part[1:]))]
        k = max(width)[2]
        todo += [part[:k], part[k:]]


def _across(x, y, l: int, kl: int, min_words: int):
    """Runs of one pair that goes on across changed words: (first, last + 1, first in y, jaccard, passage)."""
    hx, hy = shingles(x.astype(np.uint64)), shingles(y.astype(np.uint64))
    runs = _equal_runs(x, y, hx, hy, l, kl)
    n, kn = len(x), len(y)
    back = [(n - e, n - s, kn - j - (e - s)) for s, e, j in _equal_runs(x[::-1], y[::-1], shingles(x[::-1].astype(np.uint64)), shingles(y[::-1].astype(np.uint64)), n - l, kn - kl)][::-1]
    if back and runs and back[-1][1] == l and back[-1][2] + l - back[-1][0] == kl:
        runs[0] = (back[-1][0], runs[0][1], back.pop()[2])
    for k, (part, jaccard) in enumerate(_verified(back + runs, hx, hy) if back or runs else ()):
        if sum(e - s for s, e, _ in part) >= min_words:
            for s, e, ks in part:
                yield s, e, ks, jaccard, k


def _first_difference(x, y, at, kat, n, step: int):
    """For each pair, how many words from x[at], y[kat] on (or back) are equal, n at most."""
    total = int(n.sum())
    edge = np.cumsum(n) - n
    inside = (np.arange(total) - np.repeat(edge, n)) * step
    differ = np.flatnonzero(x[np.repeat(at, n) + inside] != y[np.repeat(kat, n) + inside])
    k = np.searchsorted(differ, edge)
    hit = np.append(differ, total)[k]
    return np.minimum(hit - edge, n)


def _grow(b: pd.DataFrame, margin: int, min_words: int) -> pd.DataFrame:
    """Grow pairs of regions both ways and verify them.  Arrays hold the words from margin before to margin after a region.

    All pairs are grown at once to the first differing words; only pairs that agree again behind these are taken one by one.
    """
    out: dict[str, list] = {c: [] for c in ("doc", "s", "e", "kdoc", "ks", "jaccard", "region", "part")}
    if len(b):
        xs, ys = b["w"].tolist(), b["kw"].tolist()
        n, kn = np.array([len(v) for v in xs], np.int64), np.array([len(v) for v in ys], np.int64)
        x, y = np.concatenate(xs).astype(np.int32), np.concatenate(ys).astype(np.int32)
        x0, y0 = np.cumsum(n) - n, np.cumsum(kn) - kn
        s, ks = b["s"].to_numpy(np.int64), b["ks"].to_numpy(np.int64)
        l, kl = np.minimum(s, margin), np.minimum(ks, margin)
        ahead = _first_difference(x, y, x0 + l, y0 + kl, np.minimum(n - l, kn - kl), 1)
        back = _first_difference(x, y, x0 + l - 1, y0 + kl - 1, np.minimum(l, kl), -1)
        again = _agrees(x, y, x0, y0, n, kn, l + ahead, kl + ahead) | _agrees(x[::-1], y[::-1], len(x) - x0 - n, len(y) - y0 - kn, n, kn, n - l + back, kn - kl + back)
        plain = ~again & (ahead + back >= min_words)
        doc, kdoc, region = b["doc"].to_numpy(), b["kdoc"].to_numpy(), b["region"].to_numpy()
        for c, v in (("doc", doc), ("s", s - back), ("e", s + ahead), ("kdoc", kdoc), ("ks", ks - back), ("jaccard", np.ones(len(s))), ("region", region), ("part", np.zeros(len(s), np.int64))):
            out[c].append(v[plain])
        rows = [(doc[i], s[i] - l[i] + p, s[i] - l[i] + q, kdoc[i], ks[i] - kl[i] + kp, jaccard, region[i], part)
                for i in np.flatnonzero(again).tolist() for p, q, kp, jaccard, part in _across(x[x0[i] : x0[i] + n[i]], y[y0[i] : y0[i] + kn[i]], int(l[i]), int(kl[i]), min_words)]
        for c, v in zip(out, zip(*rows)):
            out[c].append(np.array(v))
    return pd.DataFrame({c: np.concatenate(v) if v else np.zeros(0) for c, v in out.items()})


def _agrees(x, y, x0, y0, n, kn, i, j) -> np.ndarray:
    """Whether a five-word shingle within GAP + RESUME words behind x[i] is also behind y[j], for each pair."""
    width = GAP + RESUME - SHINGLE + 1

    def behind(v, start, size, at):
        place = at[:, None] + np.arange(width)
        ok = place <= (size - SHINGLE)[:, None]
        h = shingles(v.astype(np.uint64)) if len(v) >= SHINGLE else np.zeros(1, np.uint64)
        return h[np.minimum(np.where(ok, start[:, None] + place, 0), len(h) - 1)], ok

    a, ok = behind(x, x0, n, i)
    c, kok = behind(y, y0, kn, j)
    return ((a[:, :, None] == c[:, None, :]) & ok[:, :, None] & kok[:, None, :]).any((1, 2))


def _passages(docs: DataFrame, min_words: int) -> DataFrame:
    """(doc, s, e, kdoc, ks, jaccard, far, region, part) of equal runs of verified pairs, for rows (doc, t) by key."""
    margin = min_words + GAP  # so that the smallest passage is seen whole from any paragraph in it
    path, heads, near = _banded(docs, min_words, margin)
    pairs = stored(regions(heads).withColumn("region", F.monotonically_increasing_id()))
    near = stored(near)
    remove_dir(docs.sparkSession, path)
    # what is wanted of a document: its regions, for their pairs, and the regions that others point to
    own = pairs.select("doc", F.struct(F.lit(1).alias("own"), "s", "e", "kdoc", "ks", "ke", "region").alias("x"))
    kept = pairs.select("kdoc", "ks", "ke").distinct().select(F.col("kdoc").alias("doc"), F.struct(F.lit(0).alias("own"), F.col("ks").alias("s"), F.col("ke").alias("e"), "kdoc", "ks", "ke", F.lit(-1).cast("long").alias("region")).alias("x"))
    asked = own.unionByName(kept).groupBy("doc").agg(F.collect_list("x").alias("asked"))  # a document's own regions

    names = ("own", "s", "e", "kdoc", "ks", "ke", "region", "doc", "w")

    @trimmed
    def fetch(batches):
        for b in batches:
            rows, size = [], 0
            for d, t, spans in zip(b["doc"].tolist(), b["t"], b["asked"]):
                w = word_hashes(bytes_of(t)).astype(np.uint32).view(np.int32)
                for r in spans:
                    rows.append((*r.values(), d, w[max(0, r["s"] - margin) : r["e"] + margin]))
                    size += len(rows[-1][-1])
                    if size > 1 << 20:
                        yield pd.DataFrame(rows, columns=names)
                        rows, size = [], 0
            if rows:
                yield pd.DataFrame(rows, columns=names)

    at = ["kdoc", "ks", "ke"]
    words = docs.join(asked, "doc").mapInPandas(fetch, "own int, s int, e int, kdoc long, ks int, ke int, region long, doc long, w array<int>")
    # a kept region comes first, then the regions that are compared with it: a batch of documents has one at most
    met = words.repartition(*at).sortWithinPartitions(*at, "own")

    @trimmed
    def grow(batches):
        last = None
        for b in batches:
            is_own, w = b["own"].to_numpy() == 1, b["w"].tolist()
            place = np.maximum.accumulate(np.where(is_own, -1, np.arange(len(b))))
            b = b.assign(kw=[w[k] if k >= 0 else last for k in place.tolist()])[is_own]
            if len(w) and place[-1] >= 0:
                last = w[place[-1]]
            for lo in range(0, len(b), 500):
                yield _grow(b.iloc[lo : lo + 500], margin, min_words)

    return met.mapInPandas(grow, _FOUND).select("*", F.lit(True).alias("far")).unionByName(near.select("*", F.lit(False).alias("far")))


def _runs(df: DataFrame) -> DataFrame:
    """df with `run`: spans (doc, s, e) share the first word of their union if they overlap so far that each shingle of the union lies in one."""
    order = W.partitionBy("doc").orderBy("s", "e")
    df = df.withColumn("_far", F.max("e").over(order.rowsBetween(W.unboundedPreceding, -1)))
    return df.withColumn("run", F.max(F.when(F.col("_far").isNull() | (F.col("s") > F.col("_far") - (SHINGLE - 1)), F.col("s"))).over(order.rowsBetween(W.unboundedPreceding, 0))).drop("_far")


def _clusters(found: DataFrame) -> DataFrame:
    """(doc, s, e, kdoc, jaccard, cluster): the cluster is the smallest key in the component of passages that verified pairs link."""
    of = ["doc", "kdoc", "far", "region", "part"]  # regions of one batch have numbers of their own
    sides = found.groupBy(*of).agg(F.min("s").alias("s"), F.max("e").alias("e"), F.min("ks").alias("ks"), F.max(F.col("ks") + F.col("e") - F.col("s")).alias("ke"))
    sides = stored(sides.withColumn("pair", F.monotonically_increasing_id()))
    own = sides.select("pair", F.lit(True).alias("own"), "doc", "s", "e").unionByName(sides.select("pair", F.lit(False).alias("own"), F.col("kdoc").alias("doc"), F.col("ks").alias("s"), F.col("ke").alias("e")))
    # passages of a document that overlap are one node
    nodes = stored(_runs(own).withColumn("node", F.xxhash64("doc", "run")).select("pair", "own", "doc", "run", "node"))
    edges = nodes.groupBy("pair").agg(F.min("node").alias("a"), F.max("node").alias("b"))
    linked = nodes.select("node", "doc").distinct().join(components(edges), "node", "left").withColumn("component", F.coalesce("component", "node"))
    first = linked.groupBy("component").agg(F.min("doc").alias("cluster"), F.count("*").alias("n"))
    known = lookup(linked, first, ["component"], "n", linked.count()).select("node", "cluster")
    by_pair = sides.select("pair", *of).join(nodes.filter("own").select("pair", "node").join(known, "node"), "pair").select(*of, "cluster")
    return found.join(by_pair, of).select("doc", "s", "e", "kdoc", "jaccard", "cluster")


def _removals(keyed: DataFrame, text_col: str, min_words: int, clusters: bool) -> DataFrame:
    rows = keyed.select(F.col("_key").alias("doc"), F.col(text_col).alias("t")).filter("doc is not null")
    found = _passages(rows, min_words)
    found = _clusters(stored(found)) if clusters else found.withColumn("cluster", F.lit(None).cast("long"))
    return _runs(found).groupBy("doc", "run").agg(F.min("s").alias("start_word"), F.max("e").alias("end_word"), F.min("kdoc").alias("kdoc"), F.countDistinct("kdoc").alias("n_sources"), F.min("jaccard").alias("jaccard"), F.min("cluster").alias("cluster")).drop("run")


def repeated(docs: DataFrame, *, id_col="doc_id", text_col="text", min_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, start_word, end_word, n_words, kept_doc_id, cluster_id, n_sources, jaccard): a row per run of words to remove.

    Words are runs of other than ASCII white space, compared with A-Z in lower case.  A passage that documents share, word for word or
    with changes that leave a Jaccard similarity of MIN_JACCARD, min_words equal words or more, stays in the one with the smallest id; its equal words
    are listed for all others, with the smallest id that has the first part of it, the number of documents it was matched
    with, and the smallest id in its cluster.  Changed words are not listed, so a passage with changes has several rows.  Null texts and
    null ids are left alone; of an id that stands for several texts each text is a document of its own, after all other ids;
    repeated rows count as one document; an empty table gives no rows; other columns are not read.
    """
    keyed, names = _keyed(docs, id_col, text_col)
    found = _removals(keyed, text_col, min_words, True)
    id_of = {}
    for c in ("doc", "kdoc", "cluster"):
        id_of[c] = F.col(c)
        if names is not None:
            found = found.join(names.select(F.col("key").alias(c), F.col("doc").alias(f"_{c}")), c, "left")
            id_of[c] = F.coalesce(f"_{c}", c)
    n = (F.col("end_word") - F.col("start_word")).alias("n_words")
    return found.select(id_of["doc"].alias("doc_id"), "start_word", "end_word", n, id_of["kdoc"].alias("kept_doc_id"), id_of["cluster"].alias("cluster_id"), "n_sources", "jaccard")


def without(text: str | None, spans) -> str | None:
    """text less the given runs of words (first, last + 1); white space before a removed run goes with it."""
    if text is None or not len(spans):
        return text
    raw = text.encode("utf-8", "surrogatepass")
    at = [m.span() for m in _WORD.finditer(raw)]
    out, done = [], 0
    for s, e in sorted(spans):
        start = at[s - 1][1] if s else 0
        out.append(raw[done : max(done, start)])
        stop = at[min(e, len(at)) - 1][1]
        if not start:
            stop = at[e][0] if e < len(at) else len(raw)
        done = max(done, stop)
    out.append(raw[done:])
    return b"".join(out).decode("utf-8", "surrogatepass")


def remove_repeated(docs: DataFrame, *, id_col="doc_id", text_col="text", min_words: int = MIN_WORDS) -> DataFrame:
    """docs with the listed passages cut out of their texts; rows whose text was nothing else go.  Rows without an id or a text stay as they are."""
    keyed, _ = _keyed(docs, id_col, text_col)
    found = _removals(keyed, text_col, min_words, False)
    cuts = cut(found.groupBy(F.col("doc").alias("_cut_key")).agg(F.collect_list(F.struct(F.col("start_word").alias("s"), F.col("end_word").alias("e"))).alias("_cuts")))

    @F.pandas_udf("string")
    def apply(t: pd.Series, spans: pd.Series) -> pd.Series:
        return pd.Series([without(x, [(r["s"], r["e"]) for r in c]) for x, c in zip(t, spans)], dtype=object)

    joined = keyed.join(cuts, F.col("_key") == F.col("_cut_key"), "left")
    text = F.when(F.col("_cuts").isNotNull(), apply(F.col(text_col), F.coalesce("_cuts", F.array().cast("array<struct<s:int,e:int>>")))).otherwise(F.col(text_col))
    out = joined.withColumn("_new", text).filter(F.col("_cuts").isNull() | F.col("_new").rlike(r"[^\x20\x09-\x0D]"))
    return out.select([F.col("_new").alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns])
