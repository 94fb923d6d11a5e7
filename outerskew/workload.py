"""Skewed foreign keys over lineitem, by integer arithmetic that Spark and DuckDB read alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from outerskew.model import JoinSpec, Placement
from outerskew.plans.placement import LINE_IDENT, node_sql
from outerskew.sources.tables import load

# Fixed values of the key rule: moduli and factors of its two seeds, and the factor that scatters ranks over keys.
U_MODULUS, U_FACTOR = 2147483647, 48271
V_MODULUS, V_FACTOR = 2147483629, 69621
SCATTER = 7919
SINGLE_RANKS = 32
SKEWS = {"0": 0.0, "100": 1.0, "125": 1.25}


def intervals(n: int, skew: float) -> list[tuple[int, int, int]]:
    """(threshold, first rank, width): ranks from 1 singly up to 32, then from doubling first ranks; without skew one interval."""
    if not skew:
        return [(U_MODULUS, 1, n)]
    edges = list(range(1, min(n, SINGLE_RANKS) + 2))
    while edges[-1] <= n:
        edges.append(min(n + 1, 2 * edges[-1]))
    mass = [sum(r**-skew for r in range(a, b)) for a, b in zip(edges, edges[1:])]
    total, seen, out = sum(mass), 0.0, []
    for (a, b), w in zip(zip(edges, edges[1:]), mass):
        seen += w
        out.append((int(seen / total * (U_MODULUS - 1)), a, b - a))
    return [*out[:-1], (U_MODULUS, *out[-1][1:])]


def seeded_sql(ident: str = LINE_IDENT, source: str = "lineitem") -> str:
    """SQL of a table with its row number ident and the two seeds u and v, each computed once."""
    seeds = f"ident % {U_MODULUS} * {U_FACTOR} % {U_MODULUS} as u, ident % {V_MODULUS} * {V_FACTOR} % {V_MODULUS} as v"
    return f"(select *, {seeds} from (select *, {ident} as ident from {source}) i)"


def zipf_key_sql(n: int, skew: float) -> str:
    """SQL of a key in [0, n), over the seeds, whose ranks follow a Zipf law."""
    cases = " ".join(f"when u < {th} then {first} + v % {width}" for th, first, width in intervals(n, skew))
    # never null, so that no null filter is pushed below the seeds and repeats them
    return f"coalesce(cast((case {cases} end) * {SCATTER} % {n} as bigint), -1)"


def zipf_lines(spark: SparkSession, sf_dir: str, skew: str, n_keys: int | None = None) -> DataFrame:
    """S: (key, qty, line, ident) of lineitem with a derived key."""
    n_keys = n_keys or load(spark, sf_dir, "orders").count()
    seeded = load(spark, sf_dir, "lineitem").withColumn("ident", F.expr(LINE_IDENT))
    seeded = seeded.selectExpr("*", f"ident % {U_MODULUS} * {U_FACTOR} % {U_MODULUS} as u", f"ident % {V_MODULUS} * {V_FACTOR} % {V_MODULUS} as v")
    return seeded.selectExpr(f"{zipf_key_sql(n_keys, SKEWS[skew])} as key", "l_quantity as qty", "l_linenumber as line", "ident")


def orders_r(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R: (o_orderkey, o_totalprice)."""
    return load(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"])


W_SPEC = JoinSpec(("o_orderkey",), ("key",), ("o_orderkey", "o_totalprice"), ("qty", "line"))


def w_placement(n: int = 16) -> Placement:
    return Placement(n, node_sql("ident", n))
