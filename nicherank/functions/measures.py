"""Appeal of a cell: a score that falls with the target's rank and grows with
the cell's weight. Every measure has a Column form, a Python form for bounds,
and a SQL form for oracles; all compute the same double."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Arguments of a measure, as Columns or numbers: rank, tuple count, object count, stars, rows in all.
Measure = Callable[[object, object, object, object, object], object]


@dataclass(frozen=True)
class Appeal:
    name: str
    column: Measure
    python: Measure
    sql: str
    #: Weights that the measure reads: a subset of tuples, objects, level.
    reads: frozenset = field(default_factory=frozenset)
    #: Cells of appeal 0 do not qualify at all.
    zero_is_out: bool = False
    #: The Python form on numpy arrays, if it has one of its own.
    vector: Measure | None = None

    def many(self, rank, tuples, objects, level, n: int) -> np.ndarray:
        """The appeal of many cells at once (arrays, or one number for all)."""
        if self.vector is not None:
            return np.asarray(self.vector(rank, tuples, objects, level, n), float)
        columns = np.broadcast_arrays(rank, tuples, objects, level)
        return np.array([self.python(r, t, o, x, n) for r, t, o, x in zip(*(c.tolist() for c in columns))], float)

    def upper(self, rank_lo: int, tuples: int, objects: int, level: int, n: int) -> float:
        """Largest value that these bounds allow (rank from below, weights from above)."""
        return self.python(max(1, rank_lo), tuples, min(objects, tuples), level, n)


def inverse_rank() -> Appeal:
    return Appeal("inverse", lambda r, t, o, level, n: F.lit(1.0) / r, lambda r, t, o, level, n: 1.0 / r, "1.0::DOUBLE / rnk", vector=lambda r, t, o, level, n: 1.0 / (r + 0 * t))


def iceberg(minsup: int, f: str = "inv") -> Appeal:
    """``f(rank)`` where the cell has ``minsup`` rows, else out."""
    if f == "inv":
        return Appeal(
            f"iceberg{minsup}", lambda r, t, o, level, n: F.when(t >= minsup, F.lit(1.0) / r).otherwise(0.0),
            lambda r, t, o, level, n: 1.0 / r if t >= minsup else 0.0,
            f"CASE WHEN tuple_count >= {minsup} THEN 1.0::DOUBLE / rnk ELSE 0.0 END", frozenset({"tuples"}), True,
            lambda r, t, o, level, n: np.where(t >= minsup, 1.0 / r, 0.0),
        )
    raise ValueError(f)


def percentile() -> Appeal:
    return Appeal("percentile", lambda r, t, o, level, n: o.cast("double") / r, lambda r, t, o, level, n: float(o) / r, "obj_count::DOUBLE / rnk", frozenset({"objects"}))


def band(t: int, n: int) -> int:
    """Largest l with ``t * 2**l <= n`` (integers only)."""
    return (n // t).bit_length() - 1


def rank_minus_penalty() -> Appeal:
    """``-rank - 2**l`` where ``2**-l`` is the band of the cell's selectivity."""
    return Appeal(
        "penalty", lambda r, t, o, level, n: -r.cast("double") - F.pow(F.lit(2.0), F.length(F.bin(F.floor(n / t).cast("long"))) - 1),
        lambda r, t, o, level, n: float(-r - (1 << band(t, n))) if t else float("-inf"),
        "(-rnk - (1::BIGINT << (length(bin((n // tuple_count)::BIGINT)) - 1)))::DOUBLE", frozenset({"tuples"}),
        vector=lambda r, t, o, level, n: np.where(t > 0, -r - 2.0 ** (np.frexp((n // np.maximum(t, 1)).astype(float))[1] - 1), -np.inf),
    )


def smooth(c: int) -> Appeal:
    """``1/rank`` damped by ``t / (t + c)``."""
    return Appeal(
        f"smooth{c}", lambda r, t, o, level, n: (F.lit(1.0) / r) * (t / (t + F.lit(c).cast("double"))),
        lambda r, t, o, level, n: (1.0 / r) * (t / (t + float(c))), f"(1.0::DOUBLE / rnk) * (tuple_count::DOUBLE / (tuple_count + {c}))", frozenset({"tuples"}),
        vector=lambda r, t, o, level, n: (1.0 / r) * (t / (t + float(c))),
    )


def level_weight() -> Appeal:
    """``(1 + stars) / rank``: the weight needs no data."""
    return Appeal(
        "level", lambda r, t, o, level, n: (F.lit(1.0) + level) / r, lambda r, t, o, level, n: (1.0 + level) / r,
        "(1.0::DOUBLE + level) / rnk", frozenset({"level"}),
    )


def product(name: str, f: tuple[Callable, Callable, str], g: tuple[Callable, Callable, str], sig: str = "tuples") -> Appeal:
    """User-supplied ``f(rank) * g(weight)``: each as Column, Python and SQL form."""
    at = {"tuples": 1, "objects": 2, "level": 3}[sig]
    name_of = {"tuples": "tuple_count", "objects": "obj_count", "level": "level"}[sig]
    return Appeal(
        name, lambda *a: f[0](a[0]) * g[0](a[at]), lambda *a: f[1](a[0]) * g[1](a[at]),
        f"({f[2].format(x='rnk')}) * ({g[2].format(x=name_of)})", frozenset({sig}),
    )


def arrow(appeal: Appeal) -> Appeal:
    """The measure with its Python form run on Arrow batches, for users' own
    functions that have no Column form. Slower than a Column."""
    def run(r: pd.Series, t: pd.Series, o: pd.Series, level: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([appeal.python(*x) for x in zip(r, t, o, level, n)], dtype="float64")

    return replace(appeal, column=lambda *columns: F.pandas_udf(run, T.DoubleType())(*columns))


def with_top_pct(df, rank: str = "rnk", objects: str = "obj_count"):
    """The share of the cell's objects that rank no worse, in hundredths."""
    return df.withColumn("top_pct", F.round(F.lit(100.0) * F.col(rank) / F.col(objects), 9))


def appeal_column(appeal: Appeal, level: Column, n: Column | int) -> Column:
    n = F.lit(n) if isinstance(n, int) else n
    return appeal.column(F.col("rnk"), F.col("tuple_count"), F.col("obj_count"), level, n)
