"""Ranks in cells, from rows that are dealt by object.

All rows of an object are in one part, so its strength in a cell is whole there.
A part counts for each cell its objects that are ahead; only these counts travel.
Cuboids are taken one after another, so that a part needs memory for its own rows,
however many cells there are: no pairs of cell and object are shuffled or spilled.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nicherank.operators import aggregate
from nicherank.operators.encode import Codes
from nicherank.operators.strips import DEAL_ROWS, of_part, packing, rows_of, small, totals
from nicherank.schema import CubeSpec, literal

BEATS = {">": np.greater, ">=": np.greater_equal, "<": np.less, "<=": np.less_equal}
#: Objects next to each other that are dealt to one part, at most.
NEAR = 64
#: What is counted in each cell; strengths to compare with besides the target's follow.
COUNTS = ("ahead", "objects", "rows")


def blocks_by_object(rows: DataFrame, parts: int, near: int = 1) -> DataFrame:
    """Rows dealt by object, sent as compressed blocks; in each part by object.
    Of integers so many next to each other share a part, which makes steps short."""
    columns = rows.columns
    of = f"obj div {near}" if near > 1 and isinstance(rows.schema["obj"].dataType, T.LongType) else "obj"
    deal = packing(lambda table: table.column("part").to_numpy(), columns)

    def in_order(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # blocks of rows in order are shorter
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= DEAL_ROWS:
                yield from deal(pa.Table.from_batches(held).sort_by("obj").to_batches())
                held, n = [], 0
        if n:
            yield from deal(pa.Table.from_batches(held).sort_by("obj").to_batches())

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [rows_of(x) for batch in batches for x in batch.column("block").to_pylist()]
        if held:
            yield from pa.concat_tables(held).select(columns).sort_by("obj").combine_chunks().to_batches(max_chunksize=1 << 16)

    sent = rows.withColumn("part", F.expr(f"pmod(xxhash64({of}), {parts})").cast("int")).mapInArrow(in_order, "part int, block binary")
    return sent.repartitionById(parts, "part").mapInArrow(unpack, rows.schema)


def kept_by_object(rows: DataFrame, bits: int) -> tuple[DataFrame, DataFrame, bool]:
    """Coded rows (``packed`` of so many bits, ``obj``, ``s``) dealt by object
    and kept in memory (spilling); the frame to release; and whether all rows of
    an object are in one part (see ``by_object``). If 63 bits hold a row's code and
    score, both travel and are kept as one integer."""
    n, most, low, high = aggregate.object_sizes(rows)
    narrow = isinstance(high, int) and (high - low).bit_length() + bits <= 63
    if narrow:
        rows = rows.selectExpr(f"shiftleft(s - ({low}L), {bits}) | packed as word", "obj")
    dealt = most <= aggregate.PART_ROWS
    # such a run of objects is a small share of a part
    near = max(1, min(NEAR, aggregate.PART_ROWS // (8 * max(1, most))))
    # objects in order, whose column is then short
    held = (blocks_by_object(rows, aggregate.part_count(rows, n), near) if dealt else rows.sortWithinPartitions("obj")).persist()
    held.count()
    out = held.selectExpr(f"word & {(1 << bits) - 1}L as packed", "obj", f"shiftright(word, {bits}) + ({low}L) as s") if narrow else held
    return out, held, dealt


class Cuboid(NamedTuple):
    """Wanted cells of one cuboid, by key."""

    mask: int
    field: int
    keys: np.ndarray
    #: Strengths to compare objects with, the target's first; and which there are.
    limits: list[tuple[np.ndarray, np.ndarray]]


def cuboids(cells: Sequence[tuple[int, int, Sequence[int | None]]], codes: Codes) -> list[Cuboid]:
    """Cells (mask, key, strengths to compare with) by cuboid."""
    by_mask: dict[int, list] = {}
    for mask, key, limits in cells:
        by_mask.setdefault(mask, []).append((key, limits))
    out = []
    for mask, found in sorted(by_mask.items()):
        found.sort(key=lambda x: x[0])
        columns = list(zip(*(limits for _, limits in found)))
        limits = [(np.array([v or 0 for v in x], np.int64), np.array([v is not None for v in x])) for x in columns]
        out.append(Cuboid(mask, codes.field(mask), np.array([key for key, _ in found], np.int64), limits))
    return out


def part_function(wanted: Sequence[Cuboid], fields: Sequence[int], agg: str, relation: str, low: int | None = None) -> Callable[[pa.Table], pa.Table]:
    """Counts of the wanted cells in one part (``packed, obj, s, other``: whether
    it is no target). With ``low``, objects whose total does not beat it are left
    out; how many tells a row without a key."""
    beats, most = BEATS[relation], len(wanted[0].limits)
    names = ["key", *COUNTS, *(f"p{i}" for i in range(most - 1))]

    def strengths(s: np.ndarray, starts: np.ndarray) -> np.ndarray:
        try:
            return totals(s, starts, agg)
        except OverflowError as sums:
            raise OverflowError("ARITHMETIC_OVERFLOW") from sums

    def run(rows: pa.Table) -> pa.Table:
        obj = rows.column("obj").combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy()
        packed, s, other = (rows.column(c).to_numpy() for c in ("packed", "s", "other"))
        if (obj[1:] < obj[:-1]).any():
            order = np.argsort(obj, kind="stable")
            packed, obj, s, other = packed[order], obj[order], s[order], other[order]
        out = []
        if low is not None and len(obj):
            starts = np.flatnonzero(np.r_[True, obj[1:] != obj[:-1]])
            stays = beats(strengths(s, starts), low) | ~other[starts]
            out.append(np.array([[-1, 0, (~stays).sum(), *[0] * most]], np.int64))
            stays = np.repeat(stays, np.diff(np.r_[starts, len(obj)]))
            packed, obj, s, other = packed[stays], obj[stays], s[stays], other[stays]
        live = np.zeros(len(packed), np.int32)
        for i, f in enumerate(fields):
            live |= ((packed & f) != 0).astype(np.int32) << i
        for x in wanted:
            at = np.flatnonzero((live & x.mask) == x.mask)
            key = packed[at] & x.field
            cell = np.minimum(np.searchsorted(x.keys, key), len(x.keys) - 1)
            found = x.keys[cell] == key
            at, cell = at[found], cell[found]
            if not len(at):
                continue
            by = np.argsort(small(cell, len(x.keys)), kind="stable")
            at, cell = at[by], cell[by]
            o = obj[at]
            starts = np.flatnonzero(np.r_[True, (cell[1:] != cell[:-1]) | (o[1:] != o[:-1])])
            m, c, rival = strengths(s[at], starts), cell[starts], other[at[starts]]
            count = lambda places: np.bincount(places, minlength=len(x.keys))
            ahead = [count(c[rival & known[c] & beats(m, limit[c])]) for limit, known in x.limits]
            counts = np.stack([x.keys, ahead[0], count(c), count(cell), *ahead[1:]], axis=1)
            out.append(counts[counts[:, 3] > 0])
        every = np.concatenate(out) if out else np.zeros((0, len(names)), np.int64)
        return pa.table({name: pa.array(np.ascontiguousarray(every[:, i])) for i, name in enumerate(names)})

    return run


def counts_of(rows: DataFrame, cells: Sequence[tuple[int, int, Sequence[int | None]]], codes: Codes, spec: CubeSpec, target: object, low: int | None = None) -> DataFrame:
    """``key, ahead, objects, rows, p0..`` of the cells (mask, key, and the
    strengths that are compared: the target's for ``ahead``, then those of ``p0..``), from
    rows (``packed, obj, s``) of which all of an object are in one part."""
    fields = [codes.field(1 << i) for i in range(spec.d)]
    run = part_function(cuboids(cells, codes), fields, spec.agg, spec.relation, low)
    names = [*COUNTS, *(f"p{i}" for i in range(len(cells[0][2]) - 1))]
    ddl = ", ".join(f"{c} long" for c in ("key", *names))
    dealt = rows.selectExpr("packed", "obj", "s", f"coalesce(obj <> {literal(target)}, false) as other")
    return dealt.mapInArrow(of_part(run), ddl).groupBy("key").agg(*[F.sum(c).alias(c) for c in names])
