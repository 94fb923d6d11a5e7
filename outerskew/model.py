"""What a join needs to know and what it gives back."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

KINDS = ("left_outer", "inner", "left_anti", "left_semi", "right_outer", "full_outer")


@dataclass(frozen=True)
class JoinSpec:
    """R joined with S on left_keys = right_keys.

    left_cols and right_cols are the output columns; their names may not clash.  residual_left, residual_right and
    residual_both are SQL conditions of the ON clause over structs r and s, such as ``r.price > s.bid``.
    """

    left_keys: tuple[str, ...]
    right_keys: tuple[str, ...]
    left_cols: tuple[str, ...]
    right_cols: tuple[str, ...]
    how: str = "left_outer"
    null_safe: bool = False
    residual_left: str | None = None
    residual_right: str | None = None
    residual_both: str | None = None

    def check(self, r: DataFrame, s: DataFrame) -> None:
        if self.how not in KINDS:
            raise ValueError(f"unknown kind of join: {self.how}")
        if not self.left_keys or len(self.left_keys) != len(self.right_keys):
            raise ValueError("as many left as right keys are needed, and at least one")
        if clash := set(self.left_cols) & set(self.right_cols):
            raise ValueError(f"output names clash: {sorted(clash)}")
        for a, b in zip(self.left_keys, self.right_keys):
            x, y = r.schema[a].dataType, s.schema[b].dataType
            if isinstance(x, T.MapType):
                raise ValueError(f"{a}: maps can't be keys")
            if x != y and not (isinstance(x, T.IntegralType) and isinstance(y, T.IntegralType)):
                raise ValueError(f"{a} and {b} are of different types: {x.simpleString()}, {y.simpleString()}")

    @property
    def keys(self) -> list[str]:
        """Names of the keys in normal form."""
        return [f"k{i}" for i in range(len(self.left_keys))]


@dataclass(frozen=True)
class Placement:
    """n virtual nodes, and how a row of S gets its node: a SQL expression over S (see plans.placement)."""

    n: int = 16
    node: str = "node"


@dataclass
class JoinRun:
    """Lazily built frames: the answer, probe counts by R row, the received half-units, and the phases."""

    rows: DataFrame
    counters: DataFrame | None = None
    movement: DataFrame | None = None
    phases: dict[str, DataFrame] = field(default_factory=dict)
    plan_note: str = ""


def key_column(c: Column, kind: T.DataType) -> Column:
    """Keys as joins compare them: integers as long, -0.0 as 0.0, all NaN alike."""
    if isinstance(kind, T.IntegralType):
        return c.cast("long")
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return F.when(F.isnan(c), F.lit(float("nan"))).otherwise(c + F.lit(0.0)).cast("double")
    return c


def home(keys: list[str], kinds: list[T.DataType], n: int) -> Column:
    """Home of a key: key mod n for one integer, else a hash mod n; null keys go to 0."""
    if len(keys) == 1 and isinstance(kinds[0], T.IntegralType):
        h = F.pmod(F.col(keys[0]), F.lit(n))
    else:
        h = F.pmod(F.xxhash64(*keys), F.lit(n))
    return F.coalesce(h, F.lit(0)).cast("int")
