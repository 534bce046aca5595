"""Cuboids as bit masks, and the cells in which a target occurs.

Bit ``i`` of a mask is set where dimension ``i`` has a value; a cell is a mask with
one value for each set bit. ``gid`` is the number that SQL's ``grouping_id`` gives
the same cuboid (first dimension most significant, stars set).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nicherank.schema import CubeSpec


def masks(d: int) -> list[int]:
    return list(range(1 << d))


def dfs_order(d: int) -> list[int]:
    """Depth-first: a cuboid is followed by those that add a later dimension."""
    out, stack = [], [0]
    while stack:
        m = stack.pop()
        out.append(m)
        stack.extend(m | 1 << i for i in range(d - 1, m.bit_length() - 1, -1))
    return out


def wave_order(d: int, how: str = "dfs") -> list[int]:
    if how == "dfs":
        return dfs_order(d)
    down = sorted(masks(d), key=lambda m: (m.bit_count(), gid(m, d)))
    return {"top_down": down, "bottom_up": down[::-1]}[how]


def tree_parent(mask: int) -> int:
    """The depth-first parent: without the last dimension."""
    return mask & ~(1 << mask.bit_length() - 1) if mask else 0


def in_subtree(mask: int, root: int) -> bool:
    """Whether the depth-first subtree of ``root`` holds ``mask``."""
    return mask & ((1 << root.bit_length()) - 1) == root


def gid(mask: int, d: int) -> int:
    return sum(1 << d - 1 - i for i in range(d) if not mask >> i & 1)


def gid_column(mask: str, d: int) -> Column:
    """The grouping id of the cuboid that column ``mask`` says."""
    return F.expr("cast(" + " + ".join(f"if({mask} & {1 << i} = 0, {1 << d - 1 - i}, 0)" for i in range(d)) + " as bigint)")


def level_column(mask: Column, d: int) -> Column:
    return F.lit(d) - F.bit_count(mask)


def mask_list(wanted: Sequence[int], d: int) -> str:
    """Cuboids as an array in SQL. Plans are built from a few texts: a call for
    each small expression costs the driver more than the parse."""
    return f"sequence(0, {(1 << d) - 1})" if list(wanted) == masks(d) else f"array({', '.join(map(str, wanted))})" if len(wanted) else "cast(array() as array<int>)"


def explode_cells(rows: DataFrame, d: int, wanted: Sequence[int], live: Column | None = None) -> DataFrame:
    """Each row once for every wanted mask, with starred dimensions cleared;
    ``live`` is a mask of dimensions whose values can matter for the row."""
    choice = F.expr(mask_list(wanted, d))
    if live is not None:
        choice = F.filter(choice, lambda m: m.bitwiseAND(F.bitwise_not(live)) == 0)
    out = rows.withColumn("mask", F.explode(choice))
    keep = [c for c in rows.columns if not (c.startswith("d") and c[1:].isdigit())]
    return out.selectExpr("mask", *[f"if(mask & {1 << i} != 0, d{i}, null) as d{i}" for i in range(d)], *[f"`{c}`" for c in keep])


def strength(spec: CubeSpec, merged: bool = False) -> Column:
    """Aggregate of the rows (or of base-cuboid rows) of an object in a cell."""
    if spec.agg == "avg":
        return F.sum("s") / F.sum("c") if merged else F.avg("s")
    if spec.agg in ("sum", "count"):
        return F.sum("s")
    return F.min("s") if spec.agg == "min" else F.max("s")


def footprint(rows: DataFrame, spec: CubeSpec, targets: Sequence[object]) -> DataFrame:
    """``target, mask, d.., tm, tt``: each target's cells, its strength and rows
    there. The filter on the object reaches the scan."""
    own = rows.where(F.col("obj").isin(list(targets)))
    cells = explode_cells(own, spec.d, masks(spec.d))
    return cells.groupBy(F.col("obj").alias("target"), "mask", *spec.names).agg(strength(spec).alias("tm"), F.count("*").alias("tt"))


def same_cell(spec: CubeSpec, left: DataFrame, right: DataFrame) -> Column:
    """Equality of cells; a null value equals a null value of the same mask."""
    cond = left["mask"] == right["mask"]
    for c in spec.names:
        cond = cond & left[c].eqNullSafe(right[c])
    return cond


def subtree_min(fp: DataFrame, spec: CubeSpec) -> DataFrame:
    """``target, mask, d.., lowest``: the target's smallest strength in the cell
    and its depth-first descendants. Each cell reports to its tree ancestors."""
    ancestors = {}
    for m in masks(spec.d):
        chain, x = [m], m
        while x:
            x = tree_parent(x)
            chain.append(x)
        ancestors[m] = chain
    lookup = F.element_at(F.array(*[F.array(*[F.lit(a) for a in ancestors[m]]) for m in masks(spec.d)]), F.col("mask") + 1)
    up = fp.withColumn("above", F.explode(lookup)).select("target", F.col("above").alias("mask"), *[F.when(F.col("above").bitwiseAND(F.lit(1 << i)) != 0, F.col(c)).alias(c) for i, c in enumerate(spec.names)], "tm")
    return up.groupBy("target", "mask", *spec.names).agg(F.min("tm").alias("lowest"))


def edges(fp: DataFrame, spec: CubeSpec) -> DataFrame:
    """Pairs of a footprint cell and each parent with one star more:
    ``target, mask, d.., star, parent_mask`` (``star``: the dimension starred)."""
    out = fp.select("target", "mask", *spec.names, F.explode(F.array(*[F.lit(i) for i in range(spec.d)])).alias("star"))
    bit = F.element_at(F.array(*[F.lit(1 << i) for i in range(spec.d)]), F.col("star") + 1)
    return out.where(F.col("mask").bitwiseAND(bit) != 0).withColumn("parent_mask", F.col("mask").bitwiseXOR(bit))


def ranked_window(spec: CubeSpec) -> Window:
    return Window.partitionBy("mask", *spec.names).orderBy(F.desc("m"))
