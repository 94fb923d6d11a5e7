"""Embedding classes against all pairs, and the pipeline's stages in a row."""

import numpy as np
from pyspark.sql import functions as F

from outerskew.llm import vectors


def test_links_by_all_pairs(spark):
    rng = np.random.default_rng(3)
    base = rng.normal(size=(60, 64))
    x = np.vstack([base, base[:30] + 0.09 * rng.normal(size=(30, 64)), base[:10], base[:1] + 0.05 * rng.normal(size=(200, 64))])
    label = [int(k) % 3 for k in range(len(x))]
    rows = [(k, v.tolist(), n) for k, (v, n) in enumerate(zip(x, label))]
    odd = [(900, None, 1), (901, [0.0] * 64, 1), (902, [float("nan")] * 64, 1), (903, [None] * 64, 1), (904, x[0].tolist(), None), (905, [1.0, 2.0], 0), (906, [], 0)]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>, label int")
    got = {r["vec_id"]: r for r in vectors.near_duplicates(df).collect()}
    assert len(got) == len(rows) + len(odd)
    assert all(got[k]["n_links"] == 0 and got[k]["component_id"] == k and got[k]["kept"] for k, _, _ in odd)
    y = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (y @ y.T >= 0.98) & (np.array(label)[:, None] == np.array(label)[None, :])
    np.fill_diagonal(near, False)
    found = np.array([got[k]["n_links"] for k in range(len(x))])
    assert (found <= near.sum(1)).all() and found.sum() >= 0.97 * near.sum()
    assert vectors.near_duplicates(df.limit(0)).count() == 0


def test_links_of_any_magnitude(spark):
    """Parallel vectors link however large or small they are; so do repeated rows; clashing names do no harm."""
    rng = np.random.default_rng(4)
    v = rng.normal(size=(3, 16))
    rows = [(k, (v[0] * 10.0**p).tolist(), "x", k, "u", 1.0) for k, p in enumerate((200, 250, -200, -250, 0, 0, 307, -300))]
    rows += [(20, v[1].tolist(), "x", 1, "u", 1.0), (20, v[1].tolist(), "x", 1, "u", 1.0), (21, [5e-324, 0.0], "x", 1, "u", 1.0), (22, [1e308, 0.0], "x", 1, "u", 1.0), (None, v[0].tolist(), "x", 1, "u", 1.0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string, node long, u string, size double")
    got = sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in vectors.near_duplicates(df).collect() if r["vec_id"] is not None)
    assert got == [(k, 7, 0) for k in range(8)] + [(20, 1, 20), (20, 1, 20), (21, 1, 21), (22, 1, 21)]


def test_recall_of_wide_blocks(spark):
    """Blocks as wide as for 4 million and 250 million vectors of a label, on learned codes: links of pairs at the least cosine."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(2000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    y = rng.normal(size=x.shape)
    y -= (y * x).sum(1, keepdims=True) * x
    y = 0.98 * x + np.sqrt(1 - 0.98**2) * y / np.linalg.norm(y, axis=1, keepdims=True)
    for n in (10**4, 4 * 10**6, 25 * 10**7):
        tables, bits = vectors.shape(n)
        r = vectors.learn(x, tables, bits)
        assert (r.blocks(x) == r.blocks(y)).any(1).mean() >= 0.985, (n, tables, bits)


def test_pipeline_stages(spark):
    import corpus_pipeline as pipeline

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    names, at = docs.columns, docs
    for name, stage in pipeline.STAGES[:-1]:
        before, at = at, stage(spark, at, "/root/testdata/sf0.001")
        assert at.columns == names, name
        if name != "source_mix":
            assert at.join(before, "doc_id", "left_anti").count() == 0 and at.count() <= before.count()
    last = pipeline.STAGES[-1][1](spark, at, "/root/testdata/sf0.001")
    assert last.count() == at.count() and last.filter("not lossless").count() == 0
    assert pipeline.run(spark, "/root/testdata/sf0.001").agg(F.sum("n_tokens")).head()[0] > 0
