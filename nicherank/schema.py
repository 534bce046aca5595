"""What to rank: dimensions, object, score, aggregate and relation.

``normalize`` turns any table into the canonical rows ``d0..dk string, obj, s
bigint`` that every operator reads. Scores are integers in minor units, so ranks
never depend on the order of a floating-point sum. A star is a cleared bit of a
cell's mask, never a null, so null stays a value of its own.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

AGGREGATES = ("sum", "count", "max", "min", "avg", "const")
RELATIONS = (">", ">=", "<", "<=")
#: Strengths stay below this sum; beyond it the score must be a decimal.
LARGEST = 1 << 62


@dataclass(frozen=True)
class CubeSpec:
    """``dims`` are (name, expression) pairs; expressions are SQL texts or
    Columns. ``score`` is an integer expression (None for counting)."""

    dims: tuple[tuple[str, object], ...]
    obj: object
    score: object | None = None
    agg: str = "sum"
    relation: str = ">"
    #: Sums are kept in 38 decimal digits instead of 64 bits.
    wide: bool = False

    def __post_init__(self) -> None:
        if self.agg not in AGGREGATES:
            raise ValueError(f"unknown aggregate {self.agg}")
        if self.relation not in RELATIONS:
            raise ValueError(f"unknown relation {self.relation}")
        if not 1 <= len(self.dims) <= 20:
            raise ValueError("between 1 and 20 dimensions")
        if self.score is None and self.agg != "count":
            raise ValueError(f"{self.agg} needs a score")

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def names(self) -> list[str]:
        return [f"d{i}" for i in range(self.d)]

    @property
    def prunable(self) -> bool:
        """Whether a part of a cell bounds the whole in the direction of the
        relation: strengths that only grow, compared upwards (or minima,
        compared downwards)."""
        up = self.agg in ("sum", "count", "max", "const") and self.relation in (">", ">=")
        return up or (self.agg == "min" and self.relation in ("<", "<="))

    def without(self, dropped: Sequence[str]) -> CubeSpec:
        return replace(self, dims=tuple(x for x in self.dims if x[0] not in set(dropped)))


def column(expression: object) -> Column:
    return F.expr(expression) if isinstance(expression, str) else expression


def literal(v: object) -> str:
    """A value in SQL."""
    if v is None:
        return "NULL"
    if isinstance(v, str):
        return "'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'"
    return f"{v}L" if isinstance(v, int) and not isinstance(v, bool) else str(v)


def normalize(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Canonical rows; only the columns that the spec names are read. A row
    without a score says nothing about any object and is no fact."""
    dims = [column(e).cast("string").alias(f"d{i}") for i, (_, e) in enumerate(spec.dims)]
    score = F.lit(1).cast("long") if spec.score is None else column(spec.score).cast("long")
    rows = df.select(*dims, column(spec.obj).alias("obj"), (score.cast("decimal(38,0)") if spec.wide else score).alias("s"))
    return rows if spec.score is None else rows.where(F.col("s").isNotNull())


def profile(rows: DataFrame, spec: CubeSpec) -> tuple[int, object, object]:
    """Number of normalised rows, and the lowest and highest score."""
    if spec.score is None:
        return rows.count(), 1, 1
    return tuple(rows.agg(F.count("*"), F.min("s"), F.max("s")).first())


def fitted(spec: CubeSpec, n: int, low, high) -> CubeSpec:
    """The spec with a strength type that holds the sum of all rows."""
    most = 0 if low is None else max(abs(int(low)), abs(int(high)))
    return replace(spec, wide=True) if spec.agg in ("sum", "avg") and n * most > LARGEST else spec


def grows(spec: CubeSpec, low) -> bool:
    """Whether strengths only grow with a cell, given the lowest score: sums do
    unless a score is negative."""
    return spec.agg != "sum" or low is None or low >= 0


def validate(df: DataFrame, spec: CubeSpec) -> None:
    """Reject what cannot group or add up. Reads the schema, then one aggregate
    over the score (negative scores and sums near the integer limit)."""
    rows = normalize(df, spec)
    for (name, e), f in zip(spec.dims, df.select(*[column(e).alias(f"x{i}") for i, (_, e) in enumerate(spec.dims)]).schema.fields):
        if isinstance(f.dataType, (T.DoubleType, T.FloatType, T.ArrayType, T.MapType, T.StructType)):
            raise ValueError(f"dimension {name} must be an atomic, exactly comparable type, not {f.dataType.simpleString()}")
    low, n, high = rows.agg(F.min("s"), F.count("*"), F.max(F.abs("s"))).first()
    if low is not None and low < 0 and spec.agg in ("sum", "const"):
        raise ValueError("negative scores: strengths would not grow with the cell; search exhaustively")
    if high is not None and spec.agg == "sum" and n * high > LARGEST:
        raise ValueError("sums could leave 64 bits; use a coarser minor unit")
