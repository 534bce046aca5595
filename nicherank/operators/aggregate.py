"""Strengths of objects in cells, and ranks of targets there."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nicherank.operators.lattice import explode_cells, masks
from nicherank.schema import CubeSpec

#: Rows of cells that are sent to every task, at most; more cells are joined by a shuffle.
BROADCAST_CELLS = 200_000
#: Values of a target that are turned into a filter of a scan, at most.
FILTER_VALUES = 5_000

#: Tables of up to so many bytes (one split of a scan) are dealt out evenly before any work on them.
FEW_BYTES = 1 << 27
#: Rows of one part of a long table that is dealt by object, about.
PART_ROWS = 500_000
#: Groups of objects whose rows are counted to find an object too large for one part.
OBJECT_GROUPS = 1 << 14
#: Rows that one core expands and aggregates in the time that is worth a job of its own.
WAVE_ROWS = 8_000_000


def short(df: DataFrame) -> bool:
    """Whether the tables that ``df`` reads are small together, by the sizes
    that the planner knows (no job)."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    return sum(int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size())) <= FEW_BYTES


def spread(df: DataFrame) -> DataFrame:
    """A short table is often one file, hence one task; its rows are dealt to
    all cores before they are coded and expanded. Longer ones stay as read."""
    return df.repartition(df.sparkSession.sparkContext.defaultParallelism) if short(df) else df


def object_sizes(rows: DataFrame) -> tuple:
    """The number of rows, a bound of those of one object (the most of a group
    of objects, so that no object is sent), and the lowest and highest score."""
    counts = rows.groupBy(F.pmod(F.xxhash64("obj"), F.lit(OBJECT_GROUPS))).agg(F.count("*").alias("n"), F.min("s").alias("low"), F.max("s").alias("high"))
    return tuple(counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("n"), F.lit(0)), F.min("low"), F.max("high")).first())


def part_count(rows: DataFrame, n: int) -> int:
    return max(rows.sparkSession.sparkContext.defaultParallelism, -(-n // PART_ROWS))


def by_object(rows: DataFrame) -> DataFrame:
    """Rows dealt so that all of one object are in one task: sums by cell and
    object then need no exchange of pairs. Rows in which one object would
    overload a task stay as they are."""
    n, most = object_sizes(rows)[:2]
    return rows if most > PART_ROWS else rows.repartition(part_count(rows, n), "obj")


def base_cuboid(rows: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row for each combination of all dimensions and object: ``s`` is what
    its rows contribute to any cell, ``c`` their number."""
    s = F.min("s") if spec.agg == "min" else F.max("s") if spec.agg in ("max", "const") else F.sum("s")
    return rows.groupBy(*spec.names, "obj").agg(s.alias("s"), F.count("*").alias("c"))


def counted(rows: DataFrame) -> DataFrame:
    """Raw rows in the form of a base cuboid, where grouping would not shrink them."""
    return rows.withColumn("c", F.lit(1).cast("long"))


def strength_of(spec: CubeSpec) -> Column:
    if spec.agg == "avg":
        return F.sum("s") / F.sum("c")
    return {"sum": F.sum, "count": F.sum, "max": F.max, "const": F.max, "min": F.min}[spec.agg]("s")


def sized(cells: DataFrame, n: int) -> DataFrame:
    """``cells`` marked for broadcast if their checked number allows it."""
    return F.broadcast(cells) if n <= BROADCAST_CELLS else cells


def live_dims(cells: DataFrame, spec: CubeSpec) -> Column | None:
    """Mask of the dimensions whose value occurs in some wanted cell. Rows need
    only be expanded to submasks of it. ``None`` if there are too many values."""
    single = cells.where(F.bit_count("mask") == 1)
    values = single.select(F.log2("mask").cast("int").alias("i"), F.coalesce(*spec.names).alias("v")).distinct().limit(FILTER_VALUES + 1).collect()
    if len(values) > FILTER_VALUES:
        return None
    live = F.lit(0)
    for i, c in enumerate(spec.names):
        own = [r["v"] for r in values if r["i"] == i]
        test = F.coalesce(F.col(c).isin([v for v in own if v is not None]), F.lit(False)) if any(v is not None for v in own) else F.lit(False)
        if None in own:
            test = test | F.col(c).isNull()
        live = live.bitwiseOR(F.when(test, F.lit(1 << i)).otherwise(F.lit(0)))
    return live


def relevant(base: DataFrame, spec: CubeSpec, cells: DataFrame, n_cells: int, wanted: Sequence[int] | None = None, live: Column | None = None) -> DataFrame:
    """Base rows expanded to the given cells only; the semi-join stands before
    any shuffle. Extra columns of ``cells`` come along."""
    expanded = explode_cells(base, spec.d, masks(spec.d) if wanted is None else wanted, live)
    extra = [c for c in cells.columns if c not in ("mask", *spec.names)]
    right = sized(cells, n_cells).withColumnsRenamed({c: f"cell_{c}" for c in ("mask", *spec.names)})
    cond = F.col("mask") == F.col("cell_mask")
    for c in spec.names:
        cond = cond & F.col(c).eqNullSafe(F.col(f"cell_{c}"))
    return expanded.join(right, cond).select("mask", *spec.names, "obj", "s", "c", *extra)


def strengths(rows: DataFrame, spec: CubeSpec, keep: Sequence[str] = ()) -> DataFrame:
    """``mask, d.., obj, m, c``; columns in ``keep`` depend on the cell alone."""
    return rows.groupBy("mask", *spec.names, "obj", *keep).agg(strength_of(spec).alias("m"), F.sum("c").alias("c"))


def beats(relation: str, m: Column, tm: Column) -> Column:
    return {">": m > tm, ">=": m >= tm, "<": m < tm, "<=": m <= tm}[relation]


def rank_cells(m: DataFrame, spec: CubeSpec, fp: DataFrame, n_cells: int) -> DataFrame:
    """``target, mask, d.., rnk, obj_count, tuple_count, tm`` for every target
    and cell of ``fp``: one plus the other objects that beat the target."""
    right = sized(fp.select("target", "mask", *spec.names, "tm"), n_cells).withColumnsRenamed({c: f"cell_{c}" for c in ("mask", *spec.names)})
    cond = F.col("mask") == F.col("cell_mask")
    for c in spec.names:
        cond = cond & F.col(c).eqNullSafe(F.col(f"cell_{c}"))
    both = m.join(right, cond)
    ahead = beats(spec.relation, F.col("m"), F.col("tm")) & (F.col("obj") != F.col("target"))
    return both.groupBy("target", "mask", *spec.names, "tm").agg(
        (F.sum(F.when(ahead, 1).otherwise(0)) + 1).cast("long").alias("rnk"), F.count("*").alias("obj_count"), F.sum("c").alias("tuple_count")
    )
