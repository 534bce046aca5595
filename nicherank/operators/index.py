"""The offline score index: for each heavy cell its weights and a strip of top
strengths, without object ids; and the iceberg cube it is compared with.

A strip holds ranks and strengths from best to worst: all of the first ``k``, or
``thin`` of them at evenly spaced ranks (and the last one that a smaller cell
has), so that any strength falls between two stored ranks.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nicherank.operators.aggregate import BROADCAST_CELLS, base_cuboid, counted, relevant, sized, spread, strength_of, strengths
from nicherank.operators.encode import Coded, Codes, codes_of_all
from nicherank.operators.lattice import explode_cells, masks, ranked_window, tree_parent
from nicherank.operators.strips import key_strips, with_strips
from nicherank.schema import CubeSpec, normalize


def heavy_cells(base: DataFrame, spec: CubeSpec, minsig: int) -> DataFrame:
    """``mask, d.., tuple_count`` of all cells of at least ``minsig`` rows,
    level by level: a cell is counted only if its depth-first parent is heavy."""
    total = base.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("tuple_count")).where(F.col("tuple_count") >= minsig)
    level = total.select(F.lit(0).alias("mask"), *[F.lit(None).cast("string").alias(c) for c in spec.names], "tuple_count").persist()
    out, n = level, level.count()
    for bits in range(1, spec.d + 1):
        if not n:
            break
        wanted = [m for m in masks(spec.d) if m.bit_count() == bits]
        rows = explode_cells(base, spec.d, wanted)
        parent = F.element_at(F.array(*[F.lit(tree_parent(m)) for m in masks(spec.d)]), F.col("mask") + 1)
        rows = rows.withColumn("up", parent)
        above = sized(level, n).select(F.col("mask").alias("x"), *[F.col(c).alias(f"x{i}") for i, c in enumerate(spec.names)])
        cond = F.col("up") == F.col("x")
        for i, c in enumerate(spec.names):
            cond = cond & F.when(F.col("up").bitwiseAND(F.lit(1 << i)) != 0, F.col(c)).eqNullSafe(F.col(f"x{i}"))
        level = rows.join(above, cond, "left_semi").groupBy("mask", *spec.names).agg(F.sum("c").alias("tuple_count")).where(F.col("tuple_count") >= minsig).persist()
        n = level.count()
        out = out.unionByName(level)
    return out


def heavy_keys(base: DataFrame, codes: Codes, minsig: int, held: list[DataFrame]) -> tuple[DataFrame, int, list[int]]:
    """Keys of all cells of at least ``minsig`` rows, their number and cuboids,
    level by level on coded rows: a cell is counted only if the cell without its
    last dimension is heavy."""
    d = codes.spec.d
    total = base.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    level = base.sparkSession.createDataFrame([(0,)] if total >= minsig and total else [], "key long")
    out, n, every, cuboids, wanted = level, 1 if total >= minsig and total else 0, 0, [0], [0]
    while n:
        every += n
        wanted = [m | 1 << i for m in wanted for i in range(m.bit_length(), d)]
        if not wanted:
            break
        packed = F.col("packed")
        pairs = F.array(*[F.struct(packed.bitwiseAND(F.lit(codes.field(m)).cast("long")).alias("key"), packed.bitwiseAND(F.lit(codes.field(tree_parent(m))).cast("long")).alias("up")) for m in wanted])
        rows = base.select(F.explode(pairs).alias("p"), "c").select("p.key", "p.up", "c")
        rows = rows.join(sized(level.withColumnRenamed("key", "up"), n), "up", "left_semi")
        level = rows.groupBy("key").agg(F.sum("c").alias("t")).where(F.col("t") >= minsig).select("key").persist()
        held.append(level)
        found = level.groupBy(codes.mask_of("key").alias("mask")).count().collect()
        n, wanted = sum(r["count"] for r in found), sorted(r["mask"] for r in found)
        cuboids += wanted
        out = out.unionByName(level)
    return out, every, cuboids


def iceberg_keys(df: DataFrame, spec: CubeSpec, minsig: int, held: list[DataFrame] | None = None) -> tuple[Codes, DataFrame] | None:
    """Codes, and ``key, obj, m, c`` of every object in every heavy cell;
    ``None`` if the values do not fit one key. Frames that stay in memory for it
    are added to ``held``."""
    held = [] if held is None else held
    rows = normalize(spread(df), spec)
    codes = codes_of_all(rows, spec)
    if codes is None:
        return None
    s = F.min("s") if spec.agg == "min" else F.max("s") if spec.agg in ("max", "const") else F.sum("s")
    base = codes.encode(counted(rows)).groupBy("packed", "obj").agg(s.alias("s"), F.sum("c").alias("c")).persist()
    held.append(base)
    keys, n, cuboids = heavy_keys(base, codes, minsig, held)
    expanded = codes.expand(base, cuboids).join(sized(keys, n), "key", "left_semi")
    return codes, expanded.groupBy("key", "obj").agg(strength_of(spec).alias("m"), F.sum("c").alias("c"))


def iceberg_cube(df: DataFrame, spec: CubeSpec, minsig: int) -> DataFrame:
    """``mask, d.., obj, m, c`` of every object in every heavy cell."""
    if (coded := iceberg_keys(df, spec, minsig)) is not None:
        return coded[0].decode(coded[1])
    base = base_cuboid(normalize(df, spec), spec).persist()
    heavy = heavy_cells(base, spec, minsig)
    return strengths(relevant(base, spec, heavy.drop("tuple_count"), heavy.count()), spec)


def full_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Strengths of all objects in all cells (the limit of the index)."""
    return strengths(explode_cells(base_cuboid(normalize(df, spec), spec), spec.d, masks(spec.d)), spec)


def kept_ranks(k: int, thin: int | None) -> list[int]:
    """Ranks that a strip stores."""
    if thin is None or thin >= k:
        return list(range(1, k + 1))
    return sorted({-(-i * k // thin) for i in range(1, thin + 1)})


def ranks_of(k: int, thin: int | Sequence[int] | None) -> list[int]:
    """Ranks that a strip stores; of several thicknesses, all that any of them does."""
    return kept_ranks(k, thin) if thin is None or isinstance(thin, int) else sorted({r for t in thin for r in kept_ranks(k, t)})


def strip_cells(m: DataFrame, spec: CubeSpec, k: int, thin: int | Sequence[int] | None = None, by: Sequence[str] | None = None) -> DataFrame:
    """Strips from strengths. The top ``k`` of each cell are limited before the
    shuffle of the window; counts come from a plain aggregate."""
    by = list(by or ("mask", *spec.names))
    best = F.desc("m") if spec.relation[0] == ">" else F.asc("m")
    order = Window.partitionBy(*by).orderBy(best, "obj")
    counts = m.groupBy(*by).agg(F.sum("c").alias("tuple_count"), F.count("*").alias("obj_count"))
    top = m.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k)
    right = counts.withColumnsRenamed({c: f"x{c}" for c in by})
    cond = F.lit(True)
    for c in by:
        cond = cond & F.col(c).eqNullSafe(F.col(f"x{c}"))
    both = top.join(right, cond)
    ranks = ranks_of(k, thin)
    if len(ranks) < k:
        both = both.where(F.col("r").isin(ranks) | (F.col("r") == F.least(F.lit(k), F.col("obj_count"))))
    return both.groupBy(*by, "tuple_count", "obj_count").agg(F.array_sort(F.collect_list(F.struct("r", F.col("m").alias("v")))).alias("strip"))


def build_index(df: DataFrame, spec: CubeSpec, k: int, minsig: int, thin: int | Sequence[int] | None = None, coded: Coded | None = None, held: list[DataFrame] | None = None) -> DataFrame:
    """``mask, d.., tuple_count, obj_count, strip`` of the heavy cells, kept in
    memory (spilling). With several thicknesses ``thinner`` gives each of them.
    ``coded`` are the rows, if they are coded already. With ``held`` the cells are
    kept in their short form, keys and strengths; release the frames added to it."""
    ranks = ranks_of(k, thin)
    keyed = key_strips(df, spec, k, minsig, ranks, coded)
    if keyed is None:
        kept = out = strip_cells(iceberg_cube(df, spec, minsig), spec, k, thin).persist()
    elif held is None:
        kept = out = keyed[0].decode(with_strips(keyed[1], k, ranks)).persist()
    else:
        kept = keyed[1].persist()
        out = keyed[0].decode(with_strips(kept, k, ranks))
    if held is not None:
        held.append(kept)
    kept.count()
    return out


def thin_strip(k: int, thin: int) -> Column:
    """The entries of one thickness, of a strip that holds all their ranks."""
    return F.expr(f"filter(strip, e -> e.r IN ({', '.join(map(str, kept_ranks(k, thin)))}) OR e.r = least({k}, obj_count))")


def thinner(index: DataFrame, k: int, thin: int) -> DataFrame:
    """The index of one thickness, from one that was built for several."""
    return index.withColumn("strip", thin_strip(k, thin))


def save_index(index: DataFrame, path: str) -> None:
    """One folder for each cuboid, so that a query reads only the masks it needs."""
    index.write.mode("overwrite").partitionBy("mask").parquet(path)


def load_index(spark, path: str, wanted: Sequence[int] | None = None) -> DataFrame:
    out = spark.read.parquet(path)
    return out if wanted is None else out.where(F.col("mask").isin(list(wanted)))


def index_bounds(fp: DataFrame, index: DataFrame, spec: CubeSpec, minsig: int, n: int | None = None) -> DataFrame:
    """Bounds of rank and weight of every footprint cell (``fp`` has ``tm``,
    ``tt``): exact between neighbouring stored ranks; beyond the strip only from
    below; an absent cell has fewer than ``minsig`` rows. If ``n`` says that the
    cells are few, the strips of others are left where they lie."""
    x = index.selectExpr("mask as xmask", *[f"{c} as x{c}" for c in spec.names], "tuple_count", "obj_count", "strip")
    same = F.expr(" AND ".join(["mask = xmask", *(f"{c} <=> x{c}" for c in spec.names)]))
    if n is not None and n <= BROADCAST_CELLS:
        x = x.join(F.broadcast(fp.select("mask", *spec.names)), same, "left_semi")
    both = fp.join(x, same, "left")
    both = both.withColumn("j", F.expr(f"size(filter(strip, s -> s.v {spec.relation} tm))"))
    before, after = "if(j > 0, element_at(strip, greatest(j, 1)).r, 0)", "cast(if(j < size(strip), element_at(strip, least(j + 1, size(strip))).r, null) as bigint)"
    lo, hi = (f"{before} + 1", f"coalesce({after}, obj_count)") if len(spec.relation) == 1 else (f"greatest({before}, 1)", f"coalesce({after} - 1, obj_count)")
    here = "xmask IS NOT NULL"
    return both.selectExpr(
        "mask", *spec.names, "tm", "tt",
        f"cast(if({here}, {lo}, 1) as bigint) as rank_lo", f"cast(if({here}, {hi}, null) as bigint) as rank_hi",
        f"cast(if({here}, tuple_count, tt) as bigint) as sig_lo", f"cast(if({here}, tuple_count, {max(0, minsig - 1)}) as bigint) as sig_hi",
        "obj_count",
    )


def index_sizes(df: DataFrame, spec: CubeSpec, k: int, minsig: int, thins: Sequence[int]) -> DataFrame:
    """Cells and stored strengths of indexes of several thicknesses and of the
    iceberg cube, and their size in bytes of eight for each strength."""
    ranks = ranks_of(k, thins)
    if (keyed := key_strips(df, spec, k, minsig, ranks)) is not None:
        cells = with_strips(keyed[1], k, ranks)
    else:
        cells = strip_cells(iceberg_cube(df, spec, minsig), spec, k, thins)
    entries = {"iceberg": F.sum("obj_count"), **{f"thin_{t}": F.sum(F.size(thin_strip(k, t))) for t in thins}}
    one = cells.agg(F.count("*").alias("cells"), *[F.coalesce(x, F.lit(0)).cast("long").alias(name) for name, x in entries.items()])
    rows = F.explode(F.array(*[F.struct(F.lit(name).alias("structure"), "cells", F.col(name).alias("entries")) for name in entries]))
    return one.select(rows.alias("x")).select("x.*").withColumn("bytes", F.col("entries") * 8)


def refresh_strengths(state: DataFrame, new_rows: DataFrame, spec: CubeSpec) -> DataFrame:
    """Strengths after more base rows: additive aggregates merge by cell and
    object; other cells stay as they are."""
    fresh = strengths(explode_cells(base_cuboid(normalize(new_rows, spec), spec), spec.d, masks(spec.d)), spec)
    merge = {"sum": F.sum, "count": F.sum, "max": F.max, "const": F.max, "min": F.min}[spec.agg]
    return state.unionByName(fresh).groupBy("mask", *spec.names, "obj").agg(merge("m").alias("m"), F.sum("c").alias("c"))


def refresh_index(index: DataFrame, state: DataFrame, new_rows: DataFrame, spec: CubeSpec, k: int, minsig: int, thin: int | None = None) -> DataFrame:
    """The index after more base rows. ``state`` holds the refreshed strengths of
    all cells; only strips of cells that a new row falls in are built anew."""
    rows = normalize(new_rows, spec).select(*spec.names).distinct()
    touched = explode_cells(rows, spec.d, masks(spec.d)).distinct().selectExpr("mask as t_mask", *[f"{c} as t_{c}" for c in spec.names])
    cond = F.expr(" AND ".join(["mask = t_mask", *(f"{c} <=> t_{c}" for c in spec.names)]))
    fresh = strip_cells(state.join(touched, cond, "left_semi"), spec, k, thin).where(F.col("tuple_count") >= minsig)
    return index.join(touched, cond, "left_anti").unionByName(fresh)


__all__ = ["build_index", "full_cube", "heavy_cells", "iceberg_cube", "index_bounds", "index_sizes", "kept_ranks", "load_index", "ranked_window", "refresh_index", "refresh_strengths", "save_index", "strip_cells", "thinner"]
