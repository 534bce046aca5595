"""Cells as single integers.

Only values that occur in some target's rows can be part of a wanted cell. Each
such value gets a code from 1 in its dimension's bit field; any other value, and a
star, is 0. A row's packed code therefore says which cells it can reach, and a
cell of it is the packed code under a mask of fields: expansion, semi-join and
aggregation work on one 64-bit key in generated code instead of on strings.
"""

from __future__ import annotations

from collections.abc import Sequence
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nicherank.operators.lattice import masks
from nicherank.schema import CubeSpec, literal

#: Values of targets that the driver numbers, at most.
MOST_VALUES = 500_000
#: Values of a dimension that are told apart without a join, at most.
FEW_VALUES = 12
#: Values that codes are translated by in generated code, at most.
LISTED_VALUES = 20_000


class Codes:
    """The numbering of one footprint (``mask, d..`` cells)."""

    def __init__(self, spec: CubeSpec, values: list[dict]):
        self.spec, self.values = spec, values
        self.bits = [max(1, (len(v)).bit_length()) for v in values]
        self.shifts = [sum(self.bits[:i]) for i in range(spec.d)]
        self.fits = sum(self.bits) <= 62

    def field(self, mask: int) -> int:
        return sum(((1 << b) - 1) << s for i, (b, s) in enumerate(zip(self.bits, self.shifts)) if mask >> i & 1)

    def key(self, mask: int, dims: Sequence) -> int:
        return sum(self.values[i][v] << self.shifts[i] for i, v in enumerate(dims) if mask >> i & 1)

    def _code(self, df: DataFrame, i: int) -> tuple[DataFrame, str]:
        """The code of dimension ``i`` in SQL (null equals null): a few values are
        tested in generated code, a longer list is joined by broadcast."""
        if len(self.values[i]) <= FEW_VALUES:
            tests = " ".join(f"WHEN d{i} <=> {literal(v)} THEN {k}" for v, k in self.values[i].items())
            return df, f"cast(CASE {tests} ELSE 0 END as bigint)" if tests else "0L"
        out = df.join(self._listed(df, i, f"cv{i}", f"cc{i}"), F.expr(f"d{i} <=> cv{i}"), "left")
        return out, f"coalesce(cc{i}, 0L)"

    def _listed(self, df: DataFrame, i: int, value: str, code: str) -> DataFrame:
        frame = df.sparkSession.createDataFrame(pa.table({value: pa.array(list(self.values[i]), pa.string()), code: pa.array(list(self.values[i].values()), pa.int64())}))
        return F.broadcast(frame) if len(self.values[i]) <= 200_000 else frame

    def encode(self, rows: DataFrame) -> DataFrame:
        """``packed, obj, s, c`` of normalised rows."""
        codes, keep = [], [c for c in rows.columns if not c.startswith("d")]
        for i in range(self.spec.d):
            rows, code = self._code(rows, i)
            codes.append(f"shiftleft({code}, {self.shifts[i]})")
        return rows.selectExpr(f"{' | '.join(codes)} as packed", *keep)

    def recode(self, encoded: DataFrame, other: Codes) -> DataFrame:
        """Rows encoded by ``other`` codes, in these: a list of codes for each
        dimension, read at the place that the other code names."""
        codes = []
        for i, values in enumerate(other.values):
            own = [0, *(self.values[i].get(v, 0) << self.shifts[i] for v in values)]
            codes.append(f"array({', '.join(f'{k}L' for k in own)})[cast(shiftright(packed & {other.field(1 << i)}L, {other.shifts[i]}) as int)]")
        return encoded.selectExpr(f"{' | '.join(codes)} as packed", *[c for c in encoded.columns if c != "packed"])

    def encode_cells(self, cells: DataFrame) -> DataFrame:
        """``cells`` (mask, d.., more) with their ``key``."""
        codes, columns = [], cells.columns
        for i in range(self.spec.d):
            cells, code = self._code(cells, i)
            codes.append(f"if(mask & {1 << i} != 0, shiftleft({code}, {self.shifts[i]}), 0L)")
        return cells.selectExpr(*columns, f"{' | '.join(codes)} as key")

    def mask_of(self, key: str) -> Column:
        return F.expr(" | ".join(f"if({key} & {self.field(1 << i)}L != 0, {1 << i}, 0)" for i in range(self.spec.d)))

    def decode(self, df: DataFrame) -> DataFrame:
        """``key`` turned back into ``mask, d..``; other columns follow."""
        rest = [c for c in df.columns if c != "key"]
        for i in range(self.spec.d):
            df = df.join(self._listed(df, i, f"d{i}", f"cc{i}"), F.expr(f"shiftright(key & {self.field(1 << i)}L, {self.shifts[i]}) = cc{i}"), "left")
        return df.select(self.mask_of("key").alias("mask"), *self.spec.names, *rest)

    def live(self) -> str:
        """Bits of all fields of a row whose value has a code, in SQL."""
        fields = [((1 << b) - 1) << s for b, s in zip(self.bits, self.shifts)]
        return " | ".join(f"if(packed & {f}L != 0, {f}L, 0L)" for f in fields)

    def expand(self, encoded: DataFrame, wanted: Sequence[int] | None = None) -> DataFrame:
        """``key`` and the other columns, once for every wanted cuboid in which
        the row has a coded value in each dimension."""
        fields = [self.field(m) for m in (masks(self.spec.d) if wanted is None else wanted)]
        rest = [c for c in encoded.columns if c != "packed"]
        # a constant array keeps the generated loop short, however many cuboids there are
        rows = encoded.selectExpr("packed", f"{self.live()} as live", *rest, f"explode(array({', '.join(f'{f}L' for f in fields)})) as field")
        return rows.where("live & field = field").selectExpr("packed & field as key", *rest)


class Coded(NamedTuple):
    """A long table coded once, for the index and the searches of several targets."""

    codes: Codes
    #: ``packed, obj, s`` of all rows, and the frame in memory behind them.
    rows: DataFrame
    held: DataFrame
    #: Whether all rows of an object are in one part.
    dealt: bool
    #: Rows of each dimension's values, by code, and all rows.
    counts: list[list[int]]
    n: int


def number_values(found: Sequence[tuple[int, object]], spec: CubeSpec) -> Codes | None:
    """Codes for (dimension, value) pairs; ``None`` if one key cannot hold them."""
    values: list[dict] = [{} for _ in range(spec.d)]
    for i, v in sorted(found, key=lambda r: (r[0], r[1] is not None, r[1] or "")):
        values[i][v] = len(values[i]) + 1
    codes = Codes(spec, values)
    return codes if codes.fits else None


def codes_of(fp: DataFrame, spec: CubeSpec) -> Codes | None:
    """Number the values of a footprint; ``None`` if there are too many for the
    driver or for one key."""
    single = fp.where(F.bit_count("mask") == 1).select(F.log2("mask").cast("int").alias("i"), F.coalesce(*spec.names).alias("v")).distinct()
    found = single.limit(MOST_VALUES + 1).collect()
    return number_values([(r["i"], r["v"]) for r in found], spec) if len(found) <= MOST_VALUES else None


def codes_of_all(rows: DataFrame, spec: CubeSpec) -> Codes | None:
    """Number every value of normalised rows, under the same caps."""
    pairs = F.array(*[F.struct(F.lit(i).alias("i"), F.col(c).alias("v")) for i, c in enumerate(spec.names)])
    found = rows.select(F.explode(pairs).alias("p")).select("p.i", "p.v").distinct().limit(MOST_VALUES + 1).collect()
    return number_values([(r["i"], r["v"]) for r in found], spec) if len(found) <= MOST_VALUES else None
