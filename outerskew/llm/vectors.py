"""Near-duplicate embeddings by iterative quantisation and multi-index Hamming tables.

A rotation learned on a bounded sample turns centred vectors into balanced binary codes.  Each code is cut into
blocks, whose width and number grow with the table, and vectors of one label that agree on a block are candidates, which the original
vectors then decide, in double precision.  Equal vectors are one entry with a count.  A bucket with many
entries is cut into chunks and each pair of chunks is a work item of bounded size; a pair of vectors is
judged only at the first block where it agrees.  Work items return counts and a forest of links,
never pairs, so a group of g vectors sends O(g) rows on for each of its chunks.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import cut, lookup
from outerskew.llm.components import components

MIN_COSINE = 0.98
#: Expected share of linked pairs that agree on no block, and blocks of a code of the smallest width.
MISSED, LEAST_TABLES, LEAST_BITS = 0.001, 8, 8
#: Entries that a block value should have on average.
BUCKET = 64
#: Documented bound of the sample on which the rotation is learned.
SAMPLE = 20_000
#: Entries in a chunk of a bucket; a work item compares two chunks at most.
CHUNK = 1024
#: Bytes of vectors that one task should get, on average.
TASK_BYTES = 16 << 20


def shape(n: int, min_cosine: float = MIN_COSINE, block_bits: int | None = None) -> tuple[int, int]:
    """(tables, bits of a block) for labels of up to n distinct vectors.

    Blocks widen with log2(n), so that buckets keep their size; as a bit of a pair at min_cosine differs with probability
    acos(min_cosine) / pi, as many blocks are taken as leave MISSED of such pairs without an equal one.
    """
    bits = block_bits or max(LEAST_BITS, math.ceil(math.log2(max(1, n) / BUCKET)))
    equal = (1 - math.acos(max(-1.0, min(1.0, min_cosine))) / math.pi) ** bits
    return max(LEAST_TABLES, math.ceil(math.log(MISSED) / math.log1p(-min(equal, 1 - 1e-9)))), bits


@dataclass
class Rotation:
    """Code bits of vectors of one dimension: signs of centred vectors along learned axes."""

    mean: np.ndarray
    axes: np.ndarray
    tables: int

    def blocks(self, x: np.ndarray) -> np.ndarray:
        """(n, tables) block values of (n, dim) vectors."""
        bits = (x / np.linalg.norm(x, axis=1, keepdims=True) - self.mean) @ self.axes > 0
        width = bits.shape[1] // self.tables
        return (bits.reshape(len(x), self.tables, width).astype(np.int64) << np.arange(width)).sum(2)


def learn(x: np.ndarray, tables: int, block_bits: int, rounds: int = 30, seed: int = 0) -> Rotation:
    """Iterative quantisation: alternate between the codes of rotated principal components and the rotation that fits them best.

    More bits than dimensions come from further rotations of the same components.
    """
    rng = np.random.default_rng(seed)
    dim, bits = x.shape[1], tables * block_bits
    if len(x):
        x = x / np.linalg.norm(x, axis=1, keepdims=True)
    mean = x.mean(0) if len(x) else np.zeros(dim)
    spread = np.linalg.svd(x - mean, full_matrices=False)[2] if len(x) else np.eye(dim)
    basis = np.linalg.qr(np.vstack([spread, np.eye(dim)]).T)[0][:, :dim]
    axes = []
    while sum(a.shape[1] for a in axes) < bits:
        k = min(dim, bits - sum(a.shape[1] for a in axes))
        part = basis[:, :k] if k == len(basis) or not axes else basis[:, rng.permutation(dim)[:k]]
        turn = np.linalg.qr(rng.normal(size=(k, k)))[0]
        v = (x - mean) @ part if len(x) else np.zeros((0, k))
        for _ in range(rounds if len(x) else 0):
            u, _, w = np.linalg.svd(np.where(v @ turn > 0, 1.0, -1.0).T @ v)
            turn = (u @ w).T
        axes.append(part @ turn)
    return Rotation(mean, np.hstack(axes), tables)


def fit(vectors: DataFrame, tables: int, block_bits: int, *, sample: int = SAMPLE) -> dict[int, Rotation]:
    """Rotations by dimension from about `sample` of the distinct vectors (columns node, u), those that hash lowest."""
    total = vectors.count()
    share = min(1.0, sample / max(1, total))
    rows = vectors.filter(F.pmod(F.xxhash64("node"), F.lit(1 << 20)) < share * (1 << 20)).orderBy("node").select("u").toPandas()["u"]  # bounded
    by_dim: dict[int, list] = {}
    for v in rows:
        by_dim.setdefault(len(v), []).append(v)
    return {d: learn(np.array(v, np.float64), tables, block_bits) for d, v in by_dim.items()}


def _matrix(column) -> np.ndarray:
    return np.array(column.tolist(), np.float64)


def _judge(a: pd.DataFrame, b: pd.DataFrame | None, table: int, min_cosine: float):
    """Links of one work item: counts per node and a forest of edges.  b is None for a chunk with itself."""
    x = _matrix(a["u"])
    y = x if b is None else _matrix(b["u"])
    cos = (x @ y.T) / np.outer(np.linalg.norm(x, axis=1), np.linalg.norm(y, axis=1))
    ok = cos >= min_cosine
    p = np.array(a["blocks"].tolist(), np.int64)
    q = p if b is None else np.array(b["blocks"].tolist(), np.int64)
    for t in range(table):
        ok &= p[:, None, t] != q[None, :, t]
    na, nb = a["node"].to_numpy(), (a if b is None else b)["node"].to_numpy()
    ca, cb = a["copies"].to_numpy(), (a if b is None else b)["copies"].to_numpy()
    if b is None:
        np.fill_diagonal(ok, False)
        counts = [(na, ok @ ca)]
    else:
        counts = [(na, ok @ cb), (nb, ok.T @ ca)]
    edges = []
    todo = np.flatnonzero(ok.any(1))
    root = {}

    def top(k):
        while root.setdefault(k, k) != k:
            root[k] = root[root[k]]
            k = root[k]
        return k

    for i in todo.tolist():
        for j in nb[ok[i]].tolist():
            r, s = top(int(na[i])), top(j)
            if r != s:
                root[max(r, s)] = min(r, s)
                edges.append((int(na[i]), j))
    return counts, edges


def near_duplicates(rows: DataFrame, *, id_col="vec_id", vector_col="embedding", label_col="label", min_cosine: float = MIN_COSINE, sample: int = SAMPLE, block_bits: int | None = None) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row.

    Vectors link if their labels are equal and not null and their cosine in double precision is min_cosine or
    more.  Vectors that are null, empty, zero or hold null or non-finite components, and rows with a null label or
    id, link with nothing: n_links 0, component_id their own id.  Vectors of unequal length don't link.  Repeated rows
    are vectors of their own that link with each other.  An empty table gives no rows; other columns are not read.
    Recall: a linked pair is missed only if it differs in each of the blocks; see the README for measured figures.
    """
    all_rows = rows.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).alias("label"), F.col(vector_col).cast("array<double>").alias("v"))
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    good = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & F.coalesce(F.forall("v", finite) & F.exists("v", lambda x: x != 0.0), F.lit(False))
    all_rows = all_rows.withColumn("good", good)
    # u is v times a power of two, exactly, so that its largest component is about 1: no square overflows or vanishes
    power = F.pow(F.lit(2.0), F.greatest(F.floor(F.log2(F.array_max(F.transform("v", F.abs)))), F.lit(-1074)).cast("double"))
    classes = all_rows.filter("good").groupBy("label", "v").agg(F.min("vec_id").alias("node"), F.count("*").alias("copies"))
    classes = cut(classes.withColumn("_p", power).withColumn("u", F.expr("transform(v, x -> x / _p)")).drop("_p"))
    most = classes.groupBy("label").agg(F.count("*").alias("n"), F.max(F.size("v")).alias("dim"), F.sum("copies").alias("rows")).agg(F.max("n").alias("n"), F.sum("n").alias("all"), F.max("dim").alias("dim"), F.sum("rows").alias("rows")).head()
    tables, width = shape(most["n"] or 0, min_cosine, block_bits)
    model = rows.sparkSession.sparkContext.broadcast(fit(classes, tables, width, sample=sample))

    def code(batches):
        for b in batches:
            out = np.zeros((len(b), tables), np.int64)
            dims = b["u"].map(len).to_numpy()
            for d in np.unique(dims):
                x = np.array(b["u"][dims == d].tolist(), np.float64)
                r = model.value.get(int(d)) or learn(np.zeros((0, int(d))), tables, width)
                out[dims == d] = r.blocks(x)
            yield pd.DataFrame({"label": b["label"], "node": b["node"], "copies": b["copies"], "u": b["u"], "blocks": list(out)})

    kind = classes.schema["label"].dataType.simpleString()
    coded = cut(classes.select("label", "node", "copies", "u").mapInPandas(code, f"label {kind}, node long, copies long, u array<double>, blocks array<long>"))
    keyed = coded.select("label", "node", "copies", "u", "blocks", F.posexplode("blocks").alias("table", "value"))
    sizes = cut(coded.select("label", F.posexplode("blocks").alias("table", "value")).groupBy("label", "table", "value").agg(F.count("*").alias("size")).filter("size > 1"))
    chunks = F.ceil(F.col("size") / CHUNK)
    entries = sizes.agg(F.sum(F.col("size") * chunks)).head()[0] or 0
    keyed = lookup(keyed, sizes, ["label", "table", "value"], "size", (most["all"] or 0) * tables)
    keyed = keyed.withColumn("chunks", chunks.cast("int")).withColumn("chunk", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int"))
    other = F.explode(F.expr("sequence(0, chunks - 1)"))
    work = keyed.withColumn("other", other).select("label", "table", "value", F.least("chunk", "other").alias("lo"), F.greatest("chunk", "other").alias("hi"), "chunk", "node", "copies", "u", "blocks")
    tasks = max(1, -(-entries * 8 * ((most["dim"] or 0) + tables) // TASK_BYTES))
    work = work.withColumn("task", F.pmod(F.xxhash64("label", "table", "value", "lo", "hi"), F.lit(tasks)))

    def judge(pdf: pd.DataFrame) -> pd.DataFrame:
        nodes, links, a, b = [], [], [], []
        for (_, table, _, lo, hi), part in pdf.groupby(["label", "table", "value", "lo", "hi"], sort=False):
            for _, same in part.groupby(part["u"].map(len)):
                left = same[same["chunk"] == lo]
                if lo == hi:
                    if len(left) < 2:
                        continue
                    counts, edges = _judge(left, None, table, min_cosine)
                else:
                    right = same[same["chunk"] == hi]
                    if not len(left) or not len(right):
                        continue
                    counts, edges = _judge(left, right, table, min_cosine)
                for who, n_links in counts:
                    nodes.append(who[n_links > 0])
                    links.append(n_links[n_links > 0])
                a += [x for x, _ in edges]
                b += [y for _, y in edges]
        nodes = np.concatenate(nodes) if nodes else np.zeros(0, np.int64)
        links = np.concatenate(links) if links else np.zeros(0, np.int64)
        one = pd.DataFrame({"node": nodes, "links": links}).groupby("node", as_index=False).sum()
        return pd.concat([one.assign(other=pd.array([pd.NA] * len(one), "Int64")), pd.DataFrame({"node": np.array(a, np.int64), "links": 0, "other": pd.array(b, "Int64")})], ignore_index=True)

    found = cut(work.groupBy("task").applyInPandas(judge, "node long, links long, other long"))
    counts = found.filter("other is null").groupBy("node").agg(F.sum("links").alias("links"))
    groups = components(found.filter("other is not null"), "node", "other")
    known = classes.drop("u").join(counts, "node", "left").join(groups, "node", "left")
    known = known.select("label", "v", "copies", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "node").alias("component_id"))
    linked = lookup(all_rows.filter("good"), known, ["label", "v"], "copies", most["rows"] or 0).select("vec_id", "n_links", "component_id")
    alone = all_rows.filter("not good").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    out = linked.unionByName(alone)
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))
