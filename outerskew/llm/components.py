"""Connected components of an edge table: local contraction, and alternating large-star and small-star rounds.

Each round is two aggregations and two joins on the edge table, whose edges are then contracted in parts of EDGES; after O(log n) rounds in
practice every node hangs directly from the smallest of its component.  Edges, labels and nodes stay distributed.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import cut, lookup, trimmed

#: Edges that a task takes, and that are contracted at once.
EDGES = 200_000


def _star(edges: DataFrame, n: int, large: bool) -> DataFrame:
    """edges (a, b) with a > b, n of them.  Large: hang a's larger neighbours from its smallest; small: its smaller ones and itself.

    The node of a great class has an edge to each of the others, so neighbours meet by lookup(), which leaves such edges in place.
    """
    if large:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("degree"))
        moved = lookup(both.filter("b > a"), low, ["a"], "degree", 2 * n).select(F.col("b").alias("a"), F.col("m").alias("b"))
        # a node's own edge to its smallest neighbour is the moved edge of that neighbour
    else:
        low = edges.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("degree"))
        moved = lookup(edges, low, ["a"], "degree", n).filter("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        moved = moved.unionByName(low.select("a", F.col("m").alias("b")))
    return moved.filter("a <> b").distinct()


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges from every node of a few edges to the smallest that it reaches by them."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while (apart := root[x] != root[y]).any():
        x, y = x[apart], y[apart]
        p, q = root[x], root[y]
        np.minimum.at(root, np.maximum(p, q), np.minimum(p, q))
        while not np.array_equal(up := root[root], root):
            root = up
    hangs = np.flatnonzero(root != np.arange(len(nodes)))
    return nodes[hangs], nodes[root[hangs]]


def _contracted(edges: DataFrame, n: int, size: int) -> DataFrame:
    """edges, about n of them, in tasks of about `size`, where trees of that many edges at once become stars: as many edges or fewer, the same components."""

    @trimmed
    def run(batches):
        held, rows = [], 0
        for batch in batches:
            held.append(batch)
            rows += len(batch)
            if rows >= size:
                yield flush(held)
                held, rows = [], 0
        if held:
            yield flush(held)

    def flush(held):
        b = pd.concat(held)
        return pd.DataFrame(dict(zip("ab", _forest(b["a"].to_numpy(np.int64), b["b"].to_numpy(np.int64)))))

    return edges.coalesce(max(1, -(-n // size))).mapInPandas(run, "a long, b long")


def _state(edges: DataFrame) -> tuple[int, bool]:
    """(number of edges, whether they are anything but stars, each edge once)."""
    ends = edges.selectExpr("stack(2, a, 1L, 0L, b, 0L, 1L) AS (node, up, down)").groupBy("node").agg(F.sum("up").alias("up"), F.sum("down").alias("down"))
    n, odd = ends.agg(F.sum("up"), F.max((F.col("up") > 1) | ((F.col("up") > 0) & (F.col("down") > 0)))).head()
    return n or 0, bool(odd)


def components(edges: DataFrame, a: str = "a", b: str = "b", size: int = EDGES) -> DataFrame:
    """(node, component) for every node that has an edge, both long; component is the smallest node reachable."""
    e = edges.select(F.greatest(a, b).cast("long").alias("a"), F.least(a, b).cast("long").alias("b")).filter("a <> b").distinct()
    e = cut(e)
    e = cut(_contracted(e, e.count(), size))
    while (state := _state(e))[1]:
        n = state[0]
        e = cut(_star(e, n, True))
        e = cut(_contracted(_star(e, n, False), n, size))
    return e.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(e.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
