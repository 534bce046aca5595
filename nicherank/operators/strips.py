"""Strips of heavy cells without an exchange of (cell, object) pairs.

Every row belongs to a cell of nearly every cuboid, so a shuffle of expanded rows
is as many times the table as there are cuboids. Here rows are shuffled instead
of pairs, a few times each, as compressed blocks of columns. A dimension of many values, none of them too
frequent, brings all rows of one value together: all its cells are then whole in
one group, and are counted, added up and ranked there, a cuboid below a light
cell never being entered. Cuboids without such a dimension have few, large
cells; their rows are grouped by object, so that strengths are whole, and the
best of each group are merged by cell.

A strip says nothing of objects, so ties need no order.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nicherank.operators.aggregate import spread
from nicherank.operators.encode import MOST_VALUES, Coded, Codes, number_values
from nicherank.schema import CubeSpec, normalize

#: Rows of one group, about; a dimension with a more frequent value does not split.
GROUP_ROWS = 1_000_000
#: Values of a dimension that splits, at least.
SPLIT_VALUES = 32
#: Rows that a task sorts and packs at once for a shuffle, about.
DEAL_ROWS = 1 << 20

#: Cells and their strengths at the stored ranks, which the number of objects tells.
SCHEMA = pa.schema([("key", pa.int64()), ("tuple_count", pa.int64()), ("obj_count", pa.int64()), ("v", pa.list_(pa.int64()))])
DDL = "key long, tuple_count long, obj_count long, v array<long>"


def totals(m: np.ndarray, starts: np.ndarray, agg: str) -> np.ndarray:
    """The strength of each run of rows; a sum beyond 64 bits is an error."""
    if agg in ("max", "const"):
        return np.maximum.reduceat(m, starts)
    if agg == "min":
        return np.minimum.reduceat(m, starts)
    if np.abs(m.astype(np.float64)).sum() < 2.0**62:
        return np.add.reduceat(m, starts)
    return np.add.reduceat(m.astype(object), starts).astype(np.int64)


def small(ids: np.ndarray, most: int) -> np.ndarray:
    """Ids in the narrowest type (a stable sort of two-byte numbers is linear)."""
    return ids.astype(np.uint16 if most <= 1 << 16 else np.int64)


def cells_of_group(packed: np.ndarray, obj: np.ndarray, s: np.ndarray, codes: Codes, first: int | None, others: Sequence[int], minsig: int, agg: str, up: bool, k: int) -> Iterator[tuple]:
    """For each cuboid of ``first`` (if any) and some of the ``others``: keys,
    rows and objects of the heavy cells, the strengths of all, cell by cell from
    best to worst, and where each cell's begin (the best ``k`` are in order)."""
    order = np.argsort(obj, kind="stable")
    packed, obj, s = packed[order], obj[order], s[order]
    fields = [(packed >> sh) & ((1 << b) - 1) for b, sh in zip(codes.bits, codes.shifts)]

    def visit(at: np.ndarray, cell: np.ndarray, keys: np.ndarray, rest: Sequence[int]):
        # ``at``: rows, by object; ``cell``: the place of each one's cell in ``keys``
        n = np.bincount(cell, minlength=len(keys))
        by = np.argsort(small(cell, len(keys)), kind="stable")
        c, o = cell[by], obj[at[by]]
        starts = np.flatnonzero(np.r_[True, (c[1:] != c[:-1]) | (o[1:] != o[:-1])])
        m, c = totals(s[at[by]], starts, agg), c[starts]
        best = np.argsort(-m if up else m)
        best = best[np.argsort(small(c[best], len(keys)), kind="stable")]
        objects = np.bincount(c, minlength=len(keys))
        yield keys, n, objects, m[best], np.cumsum(objects) - objects
        for x, i in enumerate(rest):
            values = 1 << codes.bits[i]
            wide = cell * values + fields[i][at]
            inside = fields[i][at] > 0
            # the counts of all pairs of cell and value, unless most would be empty
            if len(keys) * values <= 4 * len(at) + 1024:
                pair, ids, count = np.arange(len(keys) * values), wide, np.bincount(wide[inside], minlength=len(keys) * values)
            else:
                pair, ids, count = np.unique(wide, return_inverse=True, return_counts=True)
            heavy = (count >= minsig) & (pair % values > 0) & (count > 0)
            if not heavy.any():
                continue
            stays = np.flatnonzero(inside & heavy[ids])
            place = np.cumsum(heavy) - 1
            pair = pair[heavy]
            yield from visit(at[stays], place[ids[stays]], keys[pair // values] | (pair % values) << codes.shifts[i], rest[x + 1 :])

    every = np.arange(len(packed))
    if first is None:
        if len(packed):
            yield from visit(every, np.zeros(len(packed), np.int64), np.zeros(1, np.int64), list(others))
    elif len(packed) >= max(1, minsig):
        yield from visit(every, np.zeros(len(packed), np.int64), packed[:1] & codes.field(1 << first), list(others))


def picked(objects: np.ndarray, ranks: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the stored ranks of every cell, one cell after another, and how
    many each one has: the ranks that it reaches, and its last one within ``k``."""
    last = np.minimum(objects, k)
    reach = np.searchsorted(ranks, last, side="right")
    extra = (reach == 0) | (ranks[np.maximum(reach, 1) - 1] != last)
    sizes = reach + extra
    start = np.cumsum(sizes) - sizes
    step = np.arange(sizes.sum()) - np.repeat(start, sizes)
    r = ranks[np.minimum(step, len(ranks) - 1)]
    ends = start + sizes - 1
    r[ends] = last
    return r, sizes


def group_function(codes: Codes, first: int | None, others: Sequence[int], minsig: int, agg: str, up: bool, k: int, ranks: Sequence[int] | None = None) -> Callable[[pa.Table], pa.Table]:
    """The heavy cells of one group of rows with their strengths at ``ranks``, or
    (without them) their best ``k``."""
    wanted = np.array(range(1, k + 1) if ranks is None else ranks, np.int64)

    def run(rows: pa.Table) -> pa.Table:
        obj = rows.column("obj").combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy()
        out = []
        for keys, n, objects, m, start in cells_of_group(rows.column("packed").to_numpy(), obj, rows.column("s").to_numpy(), codes, first, others, minsig, agg, up, k):
            r, sizes = picked(objects, wanted, k)
            v = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)], pa.int32()), pa.array(m[np.repeat(start, sizes) + r - 1], pa.int64()))
            out.append(pa.Table.from_arrays([pa.array(keys, pa.int64()), pa.array(n, pa.int64()), pa.array(objects, pa.int64()), v.cast(SCHEMA.field(3).type)], schema=SCHEMA))
        return pa.concat_tables(out) if out else SCHEMA.empty_table()

    return run


def block(rows: pa.Table) -> bytes:
    """Rows as compressed bytes: of an integer, each byte place is a column of
    its own (those that are 0 in all rows are left out); of one in order, of its steps."""
    columns = {}
    for name in rows.column_names:
        x = rows.column(name).combine_chunks()
        if x.type == pa.int64() and not x.null_count:
            x = x.to_numpy()
            ordered = len(x) > 0 and bool((x[1:] >= x[:-1]).all())
            # steps that leave 64 bits come back as they went
            x = np.r_[x[:1], x[1:] - x[:-1]] if ordered else x
            places = np.ascontiguousarray(x.view(np.uint8).reshape(-1, 8).T)
            columns |= {f"{name}{'+' if ordered else '.'}{b}": pa.array(p) for b, p in enumerate(places) if b == 0 or p.any()}
        else:
            columns[name] = x
    table, sink = pa.table(columns), pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_table(table)
    return sink.getvalue().to_pybytes()


def rows_of(data: bytes) -> pa.Table:
    """What ``block`` was made from."""
    table = pa.ipc.open_stream(data).read_all()
    columns: dict = {}
    steps = set()
    for name, x in zip(table.column_names, table.columns):
        if place := re.fullmatch(r"(.*)([.+])(\d)", name):
            name, kind, b = place.groups()
            columns.setdefault(name, np.zeros((table.num_rows, 8), np.uint8))[:, int(b)] = x.to_numpy()
            if kind == "+":
                steps.add(name)
        else:
            columns[name] = x
    columns = {k: x.view(np.int64).reshape(-1) if isinstance(x, np.ndarray) else x for k, x in columns.items()}
    return pa.table({k: np.cumsum(x) if k in steps else x for k, x in columns.items()})


def by_place(place: np.ndarray) -> tuple[np.ndarray, list[int]]:
    """The order of rows by their place, and where each place's begin and end."""
    order = np.argsort(small(place, int(place.max(initial=0)) + 1), kind="stable")
    place = place[order]
    return order, [0, *(np.flatnonzero(place[1:] != place[:-1]) + 1).tolist(), len(place)]


def packing(places: Callable[[pa.Table], np.ndarray], columns: Sequence[str]) -> Callable:
    """Turns rows into ``part, block``: some columns of the rows of each place, in their order."""

    def pack(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        table = pa.Table.from_batches(held)
        to = places(table)
        order, cuts = by_place(to)
        table = table.select(columns).take(order)
        blocks = [block(table.slice(a, b - a)) for a, b in zip(cuts, cuts[1:])]
        return pa.RecordBatch.from_arrays([pa.array(to[order[cuts[:-1]]], pa.int32()), pa.array(blocks, pa.binary())], names=["part", "block"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= DEAL_ROWS:
                yield pack(held)
                held, n = [], 0
        if n:
            yield pack(held)

    return deal


def dealt(rows: DataFrame, parts: int, run: Callable[[pa.Table], pa.Table], place: np.ndarray | None = None, field: int = 0, shift: int = 0) -> DataFrame:
    """``run`` on all rows (``packed, obj, s``) of each group. With ``place``,
    the part that each group goes to, parts hold several groups, which a field of
    ``packed`` tells; without, a group (``grp``) is a part."""
    group = lambda table: (table.column("packed").to_numpy() & field) >> shift
    deal = packing((lambda table: place[group(table)]) if place is not None else lambda table: table.column("grp").to_numpy(), ["packed", "obj", "s"])

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks: dict[int, list] = {}
        for batch in batches:
            for part, data in zip(*(batch.column(c).to_pylist() for c in ("part", "block"))):
                blocks.setdefault(part, []).append(data)
        while blocks:
            table = pa.concat_tables([rows_of(x) for x in blocks.popitem()[1]])
            if place is None:
                yield from run(table).to_batches()
            else:
                order, cuts = by_place(group(table))
                table = table.take(order)
                for a, b in zip(cuts, cuts[1:]):
                    yield from run(table.slice(a, b - a)).to_batches()

    return rows.mapInArrow(deal, "part int, block binary").repartitionById(parts, "part").mapInArrow(solve, DDL)


def of_part(run: Callable[[pa.Table], pa.Table]) -> Callable:
    """``run`` on all rows of a part."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if held := list(batches):
            yield from run(pa.Table.from_batches(held)).to_batches()

    return f


def shares(counts: Sequence[int], parts: int) -> np.ndarray:
    """A part for each group (the first, which has no code, included), the
    largest groups first to the part with the fewest rows."""
    out, filled = np.zeros(len(counts) + 1, np.int64), [(0, p) for p in range(parts)]
    for g in sorted(range(len(counts)), key=lambda g: -counts[g]):
        n, p = heapq.heappop(filled)
        out[g + 1] = p
        heapq.heappush(filled, (n + counts[g], p))
    return out


def heavy_values(rows: DataFrame, spec: CubeSpec, minsig: int) -> tuple[Codes | None, list[list[int]], int]:
    """Codes of the values with at least ``minsig`` rows (no other is part of a
    heavy cell), the rows of each value by dimension and code, and all rows."""
    pairs = F.array(F.struct(F.lit(-1).alias("i"), F.lit(None).cast("string").alias("v")), *[F.struct(F.lit(i).alias("i"), F.col(c).alias("v")) for i, c in enumerate(spec.names)])
    counts = rows.select(F.explode(pairs).alias("p")).groupBy("p.i", "p.v").agg(F.count("*").alias("n"))
    found = counts.where((F.col("n") >= minsig) | (F.col("i") < 0)).limit(MOST_VALUES + 1).collect()
    if len(found) > MOST_VALUES:
        return None, [], 0
    codes = number_values([(r["i"], r["v"]) for r in found if r["i"] >= 0], spec)
    of = {(r["i"], r["v"]): r["n"] for r in found}
    return codes, [[of[i, v] for v in values] for i, values in enumerate(codes.values)] if codes else [], sum(r["n"] for r in found if r["i"] < 0)


def key_strips(df: DataFrame, spec: CubeSpec, k: int, minsig: int, ranks: Sequence[int], coded: Coded | None = None) -> tuple[Codes, DataFrame] | None:
    """Codes, and ``key, tuple_count, obj_count, v`` of the heavy cells (see
    ``with_strips``); from ``coded`` rows, if there are any. ``None`` if strengths
    are no 64-bit integers or the values do not fit a key."""
    if spec.wide or spec.agg == "avg":
        return None
    if coded is not None:
        codes, counts, n, rows = coded.codes, coded.counts, coded.n, coded.rows
    else:
        codes, counts, n = heavy_values(normalize(df, spec), spec, minsig)
        if codes is None:
            return None
        rows = codes.encode(normalize(spread(df), spec))
    up = spec.relation[0] == ">"
    most = [max(c, default=0) for c in counts]
    splits = sorted((i for i in range(spec.d) if len(codes.values[i]) >= SPLIT_VALUES and most[i] <= GROUP_ROWS), key=lambda i: most[i])
    rest = [i for i in range(spec.d) if i not in splits]
    groups = max(df.sparkSession.sparkContext.defaultParallelism, -(-n // GROUP_ROWS))
    out = None
    for x, i in enumerate(splits):
        # cuboids of this dimension without one that split before it
        others = [j for j in range(spec.d) if j not in splits[: x + 1]]
        run = group_function(codes, i, others, minsig, spec.agg, up, k, ranks)
        own = codes.field(1 << i)
        wanted = rows.where(f"packed & {own}L != 0").selectExpr(f"packed & {codes.field(sum(1 << j for j in (i, *others)))}L as packed", "obj", "s")
        part = dealt(wanted, groups, run, shares(counts[i], groups), own, codes.shifts[i])
        out = part if out is None else out.unionByName(part)
    run = group_function(codes, None, rest, 1, spec.agg, up, k)
    if coded is not None and coded.dealt:
        best = rows.coalesce(groups).mapInArrow(of_part(run), DDL)
    else:
        best = dealt(rows.selectExpr(f"pmod(xxhash64(obj), {groups}) as grp", f"packed & {codes.field(sum(1 << j for j in rest))}L as packed", "obj", "s"), groups, run)
    whole = best.groupBy("key").agg(F.sum("tuple_count").alias("tuple_count"), F.sum("obj_count").alias("obj_count"), F.sort_array(F.flatten(F.collect_list("v")), not up).alias("v"))
    last = f"cast(least({k}, obj_count) as int)"
    kept = f"filter(sequence(1, {last}), r -> r = {last} OR array_contains(array({', '.join(map(str, ranks))}), r))"
    whole = whole.where(F.col("tuple_count") >= minsig).selectExpr("key", "tuple_count", "obj_count", f"transform({kept}, r -> v[r - 1]) as v")
    return codes, whole if out is None else out.unionByName(whole)


def with_strips(cells: DataFrame, k: int, ranks: Sequence[int]) -> DataFrame:
    """``strip`` instead of ``v``: the strengths with their ranks, which are the
    stored ones that a cell reaches and its last one within ``k``."""
    rank = f"cast(if(j = size(v) - 1, least({k}, obj_count), array({', '.join(map(str, ranks))})[j]) as int)"
    return cells.selectExpr("key", "tuple_count", "obj_count", f"transform(v, (x, j) -> named_struct('r', {rank}, 'v', x)) as strip")
