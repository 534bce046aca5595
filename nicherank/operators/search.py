"""Finding the cells in which a target looks best.

``scan_all`` ranks the target in every cell of its footprint. The pruned searches
keep, on the driver, one small record for each footprint cell (their number is
checked against a cap; beyond it the search is exhaustive): its exact weight
from one light pass, a lower bound of its rank, and a state. They aggregate
cells in waves, a wave being one Spark job over the cuboids it needs, and skip a
cell once the best key it could still have sorts after the R-th best result.

Results are deterministic: appeal descending, then rank, more rows, grouping id,
and values with nulls first.
"""

from __future__ import annotations

import heapq
import time
from collections.abc import Iterable, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nicherank.functions.measures import Appeal, appeal_column
from nicherank.operators.aggregate import BROADCAST_CELLS, WAVE_ROWS, base_cuboid, beats, by_object, counted, live_dims, rank_cells, relevant, short, sized, spread, strength_of, strengths
from nicherank.operators.encode import LISTED_VALUES, Coded, codes_of, number_values
from nicherank.operators.lattice import footprint, gid, gid_column, in_subtree, level_column, wave_order
from nicherank.operators.parts import counts_of, kept_by_object
from nicherank.operators.strips import heavy_values
from nicherank.plans.counters import Counters
from nicherank.schema import CubeSpec, fitted, grows, literal, normalize, profile

#: Rows of open cells that are worth a wave, in rows of the table (every wave reads them all).
PASSES = 4
#: Footprint cells that the driver keeps records of, at most.
DRIVER_CELLS = 1_000_000


def results(ranked: DataFrame, spec: CubeSpec, appeal: Appeal, n: int, weights: DataFrame | None = None) -> DataFrame:
    """Ranked cells with appeal, level and grouping id. ``weights`` multiplies
    the appeal of single cells (``mask, d.., w``)."""
    out = ranked.withColumn("appeal", appeal_column(appeal, level_column(F.col("mask"), spec.d), n))
    if weights is not None:
        cond = F.col("mask") == F.col("w_mask")
        for c in spec.names:
            cond = cond & F.col(c).eqNullSafe(F.col(f"w_{c}"))
        w = weights.withColumnsRenamed({c: f"w_{c}" for c in ("mask", *spec.names)})
        out = out.join(w, cond, "left").withColumn("appeal", F.col("appeal") * F.coalesce("w", F.lit(1.0))).drop("w", "w_mask", *[f"w_{c}" for c in spec.names])
    if appeal.zero_is_out:
        out = out.where(F.col("appeal") != 0)
    return out.withColumn("gid", gid_column("mask", spec.d))


def order_of(spec: CubeSpec) -> list:
    """The order of results: by the exact appeal, which is rounded only when shown."""
    return [F.desc("appeal"), F.asc("rnk"), F.desc("tuple_count"), F.asc("gid"), *[F.asc_nulls_first(c) for c in spec.names]]


def shown(spec: CubeSpec) -> list:
    return ["gid", *spec.names, "rnk", "obj_count", "tuple_count", F.round("appeal", 9).alias("appeal")]


def top_r(out: DataFrame, spec: CubeSpec, r: int) -> DataFrame:
    return out.orderBy(*order_of(spec)).limit(r).select(*shown(spec))


def settled(out: DataFrame, held: Sequence[DataFrame]) -> DataFrame:
    """A short answer (R rows) as a table of its own; what it was made from is released."""
    rows = out.collect()
    for frame in held:
        frame.unpersist()
    return out.sparkSession.createDataFrame(rows, out.schema)


def _base(rows: DataFrame, spec: CubeSpec, compact: bool | None) -> DataFrame:
    """The base cuboid if it shrinks the rows by half or more, as a sample
    tells when not said."""
    if compact is None:
        some = rows.select(*spec.names, "obj").limit(20_000)
        n, groups = some.count(), some.distinct().count()
        compact = 2 * groups <= n
    return base_cuboid(rows, spec) if compact else counted(rows)


def ranked_footprint(df: DataFrame, spec: CubeSpec, targets: Sequence[object], compact: bool | None = None, held: list[DataFrame] | None = None) -> DataFrame:
    """Every footprint cell of every target with its rank and weights. Frames
    that stay in memory for it are added to ``held``; release them after use."""
    held = [] if held is None else held
    rows = normalize(df, spec)
    fp = footprint(rows, spec, targets).persist()
    held.append(fp)
    n = fp.count()
    codes = codes_of(fp, spec)
    if codes is None:  # too many values for one key: join on the values themselves
        cells = fp.select("mask", *spec.names).distinct() if len(targets) > 1 else fp.select("mask", *spec.names)
        m = strengths(relevant(_base(rows, spec, compact), spec, cells, n, live=live_dims(cells, spec)), spec)
        return rank_cells(m, spec, fp, n)
    own = codes.encode_cells(fp).persist()
    held.append(own)
    dealt = codes.encode(counted(normalize(spread(df), spec)))
    rows = merged(dealt, spec, False if compact is None and short(df) else compact)
    ahead = F.expr(f"1 + count_if(obj <> target AND m {spec.relation} tm)")
    if len(targets) == 1 and n > BROADCAST_CELLS:
        # the target's strength travels with the rows, so that no join meets all objects of a large cell on one key
        m = key_strengths(codes.expand(rows), spec, own.select("key", "target", "tm"), n, ("target", "tm"))
    else:
        keys = own.select("key").distinct() if len(targets) > 1 else own.select("key")
        m = key_strengths(codes.expand(rows), spec, keys, n).join(sized(own.select(F.col("key").alias("k"), "target", "tm"), n), F.col("key") == F.col("k"))
    ranked = m.groupBy("key", "target").agg(ahead.alias("rnk"), F.count("*").alias("obj_count"), F.sum("c").alias("tuple_count"))
    return ranked.join(sized(own.select("key", "target", "mask", *spec.names, "tm"), n), ["key", "target"]).select("target", "mask", *spec.names, "tm", "rnk", "obj_count", "tuple_count")


def repeated(encoded: DataFrame) -> bool:
    """Whether merging rows with one code and object shrinks a sample by half or more."""
    n, groups = encoded.select("packed", "obj").limit(20_000).agg(F.count("*"), F.count_distinct("packed", "obj")).first()
    return 2 * groups <= n


def merged(encoded: DataFrame, spec: CubeSpec, compact: bool | None = None) -> DataFrame:
    """Rows with one code and object merged, if that shrinks them by half or more
    (as a sample tells when not said)."""
    if compact is None:
        compact = repeated(encoded)
    if not compact:
        return encoded
    s = F.min("s") if spec.agg == "min" else F.max("s") if spec.agg in ("max", "const") else F.sum("s")
    return encoded.groupBy("packed", "obj").agg(s.alias("s"), F.sum("c").alias("c"))


def key_strengths(expanded: DataFrame, spec: CubeSpec, keys: DataFrame, n: int, carry: Sequence[str] = ()) -> DataFrame:
    """``key, obj, m, c`` of the wanted cells, and columns of ``keys`` to carry
    along (they depend on the key); the join stands before the shuffle."""
    rows = expanded.join(sized(keys, n), "key", "inner" if carry else "left_semi")
    return rows.groupBy("key", "obj").agg(strength_of(spec).alias("m"), F.sum("c").alias("c"), *[F.first(x).alias(x) for x in carry])


def scan_all(df: DataFrame, spec: CubeSpec, target: object, r: int, appeal: Appeal, weights: DataFrame | None = None, compact: bool | None = None) -> DataFrame:
    """Exhaustive: aggregate every footprint cell."""
    n, low, high = profile(normalize(df, spec), spec)
    held: list[DataFrame] = []
    spec = fitted(spec, n, low, high)
    return settled(top_r(results(ranked_footprint(df, spec, [target], compact, held), spec, appeal, n, weights), spec, r), held)


def enumerate_full_cube(df: DataFrame, spec: CubeSpec, target: object, r: int, appeal: Appeal) -> DataFrame:
    """Naive: aggregate the whole cube, then keep the target's cells."""
    rows = normalize(df, spec)
    n, low, high = profile(rows, spec)
    spec = fitted(spec, n, low, high)
    rows = normalize(df, spec)
    stars = [f"g{i}" for i in range(spec.d)]
    cube = rows.cube(*spec.names, "obj").agg(*[F.grouping(c).alias(g) for c, g in zip(spec.names, stars)], F.grouping("obj").alias("all"), strengths_raw(spec).alias("m"), F.count("*").alias("c"))
    mask = sum((F.when(F.col(g) == 0, F.lit(1 << i)).otherwise(F.lit(0)) for i, g in enumerate(stars)), F.lit(0))
    cube = cube.where(F.col("all") == 0).withColumn("mask", mask).select("mask", *spec.names, "obj", "m", "c").persist()
    own = cube.where(F.col("obj") == F.lit(target)).select(F.col("obj").alias("target"), "mask", *spec.names, F.col("m").alias("tm"))
    return settled(top_r(results(rank_cells(cube, spec, own, own.count()), spec, appeal, n), spec, r), [cube])


def strengths_raw(spec: CubeSpec):
    return {"sum": F.sum, "count": F.sum, "max": F.max, "const": F.max, "min": F.min, "avg": F.avg}[spec.agg]("s")


def multi_target(df: DataFrame, spec: CubeSpec, targets: Sequence[object], r: int, appeal: Appeal) -> DataFrame:
    """The best cells of several targets from one pass over the data."""
    from pyspark.sql import Window

    n, low, high = profile(normalize(df, spec), spec)
    held: list[DataFrame] = []
    spec = fitted(spec, n, low, high)
    out = results(ranked_footprint(df, spec, targets, held=held), spec, appeal, n)
    order = Window.partitionBy("target").orderBy(*order_of(spec))
    best = out.withColumn("place", F.row_number().over(order)).where(F.col("place") <= r)
    return settled(best.select("target", "place", *shown(spec)), held)


def global_rank(df: DataFrame, spec: CubeSpec, targets: Sequence[object]) -> DataFrame:
    """Rank of each target in the apex."""
    rows = normalize(df, spec)
    total = rows.groupBy("obj").agg(strengths_raw(spec).alias("m"))
    own = sized(total.where(F.col("obj").isin(list(targets))).select(F.col("obj").alias("target"), F.col("m").alias("tm")), len(targets))
    ahead = beats(spec.relation, F.col("m"), F.col("tm")) & (F.col("obj") != F.col("target"))
    return total.crossJoin(own).groupBy("target", "tm").agg((F.sum(F.when(ahead, 1).otherwise(0)) + 1).cast("long").alias("rnk"), F.count("*").alias("obj_count")).select("target", "rnk", "obj_count")


def group_search(df: DataFrame, spec: CubeSpec, targets: Sequence[object], r: int, combine: str = "avg_gain", cells: str = "union", minsup: int = 1) -> DataFrame:
    """Cells in which a group of targets stands out: the mean gain over the
    global rank (or the mean, best or worst rank) of its members there."""
    held: list[DataFrame] = []
    ranked = ranked_footprint(df, spec, targets, held=held).where(F.col("tuple_count") >= minsup)
    everywhere = global_rank(df, spec, targets).select(F.col("target").alias("t"), F.col("rnk").alias("global"))
    both = ranked.join(sized(everywhere, len(targets)), F.col("target") == F.col("t"))
    value = {"avg_gain": F.sum(F.col("global") - F.col("rnk")) / F.count("*").cast("double"), "avg_rank": -F.sum("rnk") / F.count("*").cast("double"), "best": -F.min("rnk").cast("double"), "worst": -F.max("rnk").cast("double")}[combine]
    out = both.groupBy("mask", *spec.names).agg(value.alias("value"), F.count("*").alias("members"), F.first("tuple_count").alias("tuple_count"))
    if cells == "intersection":
        out = out.where(F.col("members") == len(set(targets)))
    best = out.withColumn("gid", gid_column("mask", spec.d)).orderBy(F.desc("value"), F.desc("members"), F.desc("tuple_count"), "gid", *[F.asc_nulls_first(c) for c in spec.names]).limit(r)
    return settled(best.select("gid", *spec.names, "members", "tuple_count", F.round("value", 9).alias("value")), held)


def rank_every_object(df: DataFrame, spec: CubeSpec, minsig: int) -> DataFrame:
    """Rank of every object in every cell of at least ``minsig`` rows."""
    from nicherank.operators.index import iceberg_cube
    from nicherank.operators.lattice import ranked_window

    cube = iceberg_cube(df, spec, minsig)
    order = ranked_window(spec) if spec.relation[0] == ">" else ranked_window(spec).orderBy("m")
    return cube.select(gid_column("mask", spec.d).alias("gid"), *spec.names, "obj", "m", F.rank().over(order).cast("long").alias("rnk"))


# --- pruned searches ---------------------------------------------------------


def coded_rows(df: DataFrame, spec: CubeSpec) -> Coded | None:
    """Codes of all values, and the coded rows of a long table dealt by object
    and kept in memory (spilling), for the index and the searches of several
    targets. ``None`` if the table is short or has too many values to translate."""
    if short(df) or spec.wide:
        return None
    rows = normalize(df, spec)
    codes, counts, n = heavy_values(rows, spec, 1)
    if codes is None or sum(map(len, codes.values)) > LISTED_VALUES:
        return None
    return Coded(codes, *kept_by_object(codes.encode(rows), sum(codes.bits)), counts, n)


def stored(rows: DataFrame) -> DataFrame:
    """Rows in memory (spilling); until they are, plans on them do not know how they are dealt."""
    rows = rows.persist()
    rows.count()
    return rows


@dataclass(slots=True)
class Cell:
    mask: int
    dims: tuple
    tm: object
    tuples: int = 0
    objects: int | None = None
    rank_lo: int = 1
    state: str = "unseen"  # unseen (not counted yet), alive, exact, skipped
    #: The row count is only an upper bound; rank and counts come from untouched rows.
    guessed: bool = False
    sure: bool = False
    key: int = 0
    #: Its place in the lists of the footprint.
    at: int = 0
    #: What the appeal is multiplied with.
    factor: float = 1.0

    def tail(self, d: int) -> tuple:
        """Ties after appeal and rank: more rows, grouping id, values."""
        return (-self.tuples, gid(self.mask, d), tuple((0, "") if v is None else (1, v) for v in self.dims))


class Unsafe(Exception):
    """The data break an assumption that the bounds rest on."""


class Search:
    """One pruned search; ``run`` returns the top cells and fills ``counters``.

    ``cells``: skip cells by bounds; ``objects``: drop objects that cannot rank
    above the target anywhere in what is left (``"auto"``: only if the open
    cells need more than one wave); ``bound``: ``max``, ``union`` or
    ``partial_sum`` over seen children; ``order``: ``dfs``, ``top_down``,
    ``bottom_up`` or ``best_first``; ``wave_width``: cuboids of one wave (1 is
    the depth-first schedule with dropping inside subtrees; by default as many
    as one job is worth, see ``WAVE_ROWS``); ``ties``: ``key`` compares whole
    sort keys, ``any`` appeals only; ``weight``: ``exact``, ``estimate`` or
    ``index``; ``weights``: a table ``mask, d.., w`` of factors of single cells;
    ``coded``: what ``coded_rows`` made of the table, to be shared by searches.

    Every choice gives the same answer (but ``weight="estimate"``, which says so
    in its notes). Negative scores under a sum, negative factors, or footprints
    beyond the driver's caps are searched exhaustively, with the same factors.
    """

    def __init__(self, df: DataFrame, spec: CubeSpec, target: object, r: int, appeal: Appeal, *, cells: bool = True, objects: bool | str = True, bound: str = "max", order: str = "dfs", wave_width: int | None = None, ties: str = "key", alive_only: bool = True, weight: str = "exact", index: DataFrame | None = None, minsig: int = 0, weights: DataFrame | None = None, coded: Coded | None = None):
        self.df, self.spec, self.target, self.r, self.appeal = df, spec, target, r, appeal
        self.cells_on, self.objects_on, self.bound, self.order, self.width = cells, objects, bound, order, wave_width
        self.ties, self.alive_only, self.weight = ties, alive_only, weight
        self.index, self.minsig, self.weights, self.coded = index, minsig, weights, coded
        self.counters = Counters(method="search")
        self.best: list[tuple] = []
        self.spark = df.sparkSession
        #: Rows of open cells that one wave takes, unless its width is given.
        self.budget = WAVE_ROWS * self.spark.sparkContext.defaultParallelism

    # keys sort ascending; the first r are the result
    def key(self, c: Cell, rank: int) -> tuple:
        objects = c.objects if c.objects is not None else c.tuples
        return (-self.value(c, rank, c.tuples, objects), rank, *c.tail(self.spec.d))

    def value(self, c: Cell, rank: int, tuples: int, objects: int) -> float:
        v = self.appeal.python(rank, tuples, objects, self.spec.d - c.mask.bit_count(), self.n)
        return v * c.factor if c.factor != 1.0 else v

    def threshold(self) -> tuple | None:
        return self.best[self.r - 1][0] if len(self.best) >= self.r else None

    def hopeless(self, c: Cell) -> bool:
        top = -self.value(c, c.rank_lo, c.tuples, c.objects if c.objects is not None else c.tuples)
        if self.appeal.zero_is_out and top == 0:
            return True
        t = self.threshold()
        if t is None or not self.cells_on:
            return False
        return top >= t[0] if self.ties == "any" else (top, c.rank_lo, *c.tail(self.spec.d)) > t

    def add(self, c: Cell, rank: int, objects: int, sure: bool) -> None:
        c.state, c.rank_lo, c.objects, c.sure = "exact", rank, objects, sure
        self.open[c.at] = False
        k = self.key(c, rank)
        if self.appeal.zero_is_out and k[0] == 0:
            return
        self.best.append((k, c))
        self.best.sort(key=lambda x: x[0])
        del self.best[self.r :]

    def exhaustive(self, why: str) -> DataFrame:
        self.counters.notes.append(why + ": searched exhaustively")
        if self.weight == "estimate":
            self.counters.notes.append("weights are exact")
        return scan_all(self.df, self.spec, self.target, self.r, self.appeal, self.weights)

    def run(self) -> DataFrame:
        began = time.perf_counter()
        self.base = self.whole = self.low = None
        try:
            if not self.spec.prunable:
                raise Unsafe("aggregate and relation give no bounds")
            if self.spec.agg == "sum" and self.spark.conf.get("spark.sql.ansi.enabled") != "true":
                # without checked arithmetic a sum that leaves 64 bits goes unnoticed
                n, low, high = profile(normalize(self.df, self.spec), self.spec)
                if fitted(self.spec, n, low, high) != self.spec:
                    raise Unsafe("sums may leave 64 bits")
            if self.weights is not None and (low := self.weights.agg(F.min("w")).first()[0]) is not None and low < 0:
                raise Unsafe("negative factors")
            out = self.from_index() if self.index is not None and self.weight == "index" and self.weights is None else None
            return self.online() if out is None else out
        except Unsafe as why:
            return self.exhaustive(str(why))
        except Exception as failure:
            if "ARITHMETIC_OVERFLOW" not in str(failure):
                raise
            return self.exhaustive("sums leave 64 bits")
        finally:
            for frame in (self.base, self.whole):
                if frame is not None:
                    frame.unpersist()
            self.counters.seconds = time.perf_counter() - began

    def skip(self, c: Cell) -> None:
        c.state = "skipped"
        self.open[c.at] = False
        self.counters.cells_skipped += 1

    def load(self, own: pa.Table) -> None:
        """Codes of the given footprint cells, and lists of what is known of
        them. Records are made of cells that come into question only."""
        spec = self.spec
        if own.num_rows > DRIVER_CELLS:
            raise Unsafe("more cells than the driver numbers")
        self.masks = own.column("mask").to_numpy().astype(np.int64)
        # each dimension as a short list of values and every cell's place in it
        coded = [own.column(c).combine_chunks().dictionary_encode(null_encoding="encode") for c in spec.names]
        lists, places = [x.dictionary.to_pylist() for x in coded], [x.indices.to_numpy() for x in coded]
        has = [(self.masks >> i & 1).astype(bool) for i in range(spec.d)]
        self.codes = number_values({(i, lists[i][k]) for i in range(spec.d) for k in np.unique(places[i][has[i]]).tolist()}, spec)
        if self.codes is None:
            raise Unsafe("more values than one key holds")
        # a star is 0 in its field, so the key is the sum of the codes of the values
        self.keys = np.zeros(own.num_rows, np.int64)
        for i in range(spec.d):
            code = np.array([self.codes.values[i].get(v, 0) for v in lists[i]] or [0], np.int64)
            self.keys += np.where(has[i], code[places[i]] << self.codes.shifts[i], 0) if own.num_rows else 0
        columns = [own.column("tm").to_pylist(), *(own.column(c).to_pylist() for c in spec.names)]
        self.tms, self.dims = columns[0], list(zip(*columns[1:])) if own.num_rows else []
        self.factors = own.column("w").to_pylist() if "w" in own.column_names else None
        #: Rows of each cell, or a bound of them; whether it can still be a result.
        self.up, self.open = own.column("tt").to_numpy().astype(np.int64), np.ones(own.num_rows, bool)
        self.table: dict[tuple, Cell] = {}
        self.by_key: dict[int, Cell] = {}
        self.counters.cells_in_footprint = max(self.counters.cells_in_footprint, own.num_rows)

    def cells_at(self, places: Iterable[int]) -> list[Cell]:
        """Records of the cells at some places."""
        out = []
        for k in places:
            c = Cell(int(self.masks[k]), self.dims[k], self.tms[k], int(self.up[k]), key=int(self.keys[k]), at=int(k))
            if self.factors and self.factors[k] is not None:
                c.factor = self.factors[k]
            self.table[c.mask, c.dims] = self.by_key[c.key] = c
            out.append(c)
        return out

    def online(self) -> DataFrame:
        """Search with bounds from the data alone, or with ranks (not weights) from the index."""
        spec = self.spec
        rows = normalize(self.df, spec)
        fp = footprint(rows, spec, [self.target]).drop("target")
        if self.weights is not None:
            w = self.weights.withColumnsRenamed({c: f"w_{c}" for c in ("mask", *spec.names)})
            cond = F.col("mask") == F.col("w_mask")
            for c in spec.names:
                cond = cond & F.col(c).eqNullSafe(F.col(f"w_{c}"))
            fp = fp.join(w, cond, "left").select("mask", *spec.names, "tm", "tt", "w")
        if self.index is not None:
            fp = fp.persist()
        self.rows, self.tm_type = rows, fp.schema["tm"].dataType
        self.load(fp.limit(DRIVER_CELLS + 1).toArrow())
        self.counters.jobs += 1
        try:
            if len(self.keys):
                self.prepare()
                self.search(fp)
            return self.report()
        finally:
            fp.unpersist()

    def search(self, fp: DataFrame) -> None:
        """Weights, seeds, then cells in waves."""
        if self.index is not None or self.weight == "estimate" or self.weights is not None:
            # every weight is wanted
            self.cells_at(range(len(self.keys)))
            self.count_rows([c for c in self.table.values() if c.mask == 0] if self.weight == "estimate" else list(self.table.values()))
            if self.weight == "estimate":
                self.estimate()
            if self.index is not None:
                self.seed(fp)
            self.schedule()
        elif not self.by_levels():
            self.schedule()

    def schedule(self) -> None:
        if self.order == "best_first":
            self.drop_global()
            self.best_first()
        else:
            self.waves()

    def by_levels(self) -> bool:
        """Count cells from few to many valued dimensions, up to two in one job.
        A cell has no more rows than its parents; if that already makes it
        hopeless it is never counted, nor is anything below it. Levels whose
        bounded rows are together worth one wave are counted in one job.
        Whether the search is finished."""
        d, best_first = self.spec.d, self.order == "best_first"
        level_of = np.bitwise_count(self.masks)
        sorted_at = np.argsort(self.keys)
        sorted_keys = self.keys[sorted_at]
        level = min(2, d)
        self.count_rows(self.cells_at(np.flatnonzero(level_of <= level).tolist()))
        if best_first:
            self.drop_global()
            self.aggregate(self.batch(2 * self.r))
        while level < d:
            for k in range(level + 1, d + 1):
                at = np.flatnonzero((level_of == k) & self.open)
                least = np.full(len(at), np.iinfo(np.int64).max)
                for i in range(d):
                    has = np.flatnonzero(self.masks[at] >> i & 1)
                    parents = self.keys[at[has]] & ~self.codes.field(1 << i)
                    least[has] = np.minimum(least[has], self.up[sorted_at[np.searchsorted(sorted_keys, parents)]])
                self.up[at] = least
                best = self.appeal.many(np.ones(len(at), np.int64), least, least, d - k, self.n)
                dead = best == 0 if self.appeal.zero_is_out else np.zeros(len(at), bool)
                if self.cells_on and (t := self.threshold()) is not None:
                    dead |= -best > t[0]
                self.open[at[dead]] = False
                self.counters.cells_skipped += int(dead.sum())
            waiting = np.flatnonzero(self.open & (level_of > level))
            level = d if not len(waiting) or self.up[waiting].sum() <= self.budget and self.width is None else level + 1
            cells = self.cells_at(waiting[level_of[waiting] <= level].tolist())
            self.count_rows(cells)
            if best_first:
                self.aggregate(self.batch(8 * self.r))
        if best_first:
            self.best_first(32 * self.r)
        return best_first

    def prepare(self) -> None:
        """Open the fact rows, coded and kept in memory (spilling to disk)."""
        if self.coded is not None:
            self.base = self.whole = counted(self.codes.recode(self.coded.rows, self.coded.codes))
            return
        rows = self.codes.encode(counted(normalize(spread(self.df), self.spec)))
        # a sample that tells whether merging pays is itself a job: small tables are taken as they are; others tell before they are dealt
        self.base = self.whole = rows.persist() if short(self.df) else stored(merged(by_object(rows), self.spec, repeated(rows)))

    def frame(self, cells: Sequence[Cell], parents: bool = False) -> DataFrame:
        """Keys and target strengths of some cells, and of each one's parents."""
        columns = {"key": [c.key for c in cells], "tm": [c.tm for c in cells]}
        for i in range(self.spec.d if parents else 0):
            columns[f"p{i}"] = [p.tm if (p := self.parent(c, i)) is not None else None for c in cells]
        return self.small(columns)

    def small(self, columns: dict[str, list]) -> DataFrame:
        """A driver-made list of keys and strengths."""
        m = pa.int64() if isinstance(self.tm_type, T.LongType) else pa.decimal128(38, 0) if isinstance(self.tm_type, T.DecimalType) else pa.float64()
        table = pa.table({k: pa.array(v, pa.int64() if k == "key" else m) for k, v in columns.items()})
        return sized(self.spark.createDataFrame(table), table.num_rows)

    def parent(self, c: Cell, i: int) -> Cell | None:
        if not c.mask >> i & 1:
            return None
        return self.by_key.get(c.key & ~self.codes.field(1 << i))

    def expanded(self, cells: Sequence[Cell], rows: DataFrame | None = None) -> DataFrame:
        wanted = sorted({c.mask for c in cells})
        return self.codes.expand(self.base if rows is None else rows, wanted)

    def count_rows(self, cells: Sequence[Cell]) -> None:
        """Exact row counts of some cells, over all objects and without any
        object key. The apex tells the number of rows and the lowest score."""
        if not cells:
            return
        keys = self.frame(cells).select("key")
        rows = self.expanded(cells, self.whole).join(keys, "key", "left_semi")
        for row in rows.groupBy("key").agg(F.sum("c").alias("tuples"), F.min("s").alias("low"), F.max("s").alias("high")).collect():
            c = self.by_key[row["key"]]
            c.tuples, c.guessed, c.state = row["tuples"], False, "alive" if c.state != "exact" else "exact"
            self.up[c.at] = c.tuples
            if c.mask == 0:
                self.n = c.tuples
                self.budget = max(self.budget, PASSES * self.n)
                if not grows(self.spec, row["low"]):
                    raise Unsafe("negative scores")
                if fitted(self.spec, self.n, row["low"], row["high"]) != self.spec:
                    raise Unsafe("sums may leave 64 bits")
        self.counters.jobs += 1

    def estimate(self) -> None:
        """Row counts as if dimensions were independent."""
        share = {}
        for i, c in enumerate(self.spec.names):
            for v, k in self.rows.groupBy(c).count().where(F.coalesce(F.col(c).isin([x for x in self.codes.values[i] if x is not None]), F.lit(True))).collect():
                share[i, v] = k / self.n
        self.counters.notes.append("weights estimated as if dimensions were independent")
        for cell in self.table.values():
            x = float(self.n)
            for i, v in enumerate(cell.dims):
                if cell.mask >> i & 1:
                    x *= share[i, v]
            # a target's own rows are known, hence a lower limit
            cell.tuples, cell.state, cell.guessed = max(cell.tuples, round(x)), "alive", False

    def seed(self, fp: DataFrame) -> None:
        """Rank bounds from the score index; exact cells are results at once."""
        from nicherank.operators.index import index_bounds

        for row in index_bounds(fp, self.index, self.spec, self.minsig, len(self.keys)).collect():
            c = self.table[row["mask"], tuple(row[x] for x in self.spec.names)]
            c.rank_lo = max(c.rank_lo, row["rank_lo"])
            if row["rank_lo"] == row["rank_hi"]:
                self.add(c, row["rank_lo"], row["obj_count"], True)
        self.counters.jobs += 1

    def from_index(self) -> DataFrame | None:
        """Search with ranks and weights from the score index: two jobs on
        the target's own rows and the index, and at most one more wave (or waves, on
        much data) over the fact rows for the cells it leaves undecided. Bounds
        of a footprint beyond the driver's cap are cut down where the index
        lies. ``None`` if the index lacks the apex, which tells the number of rows."""
        from nicherank.operators.index import index_bounds

        rows = normalize(self.df, self.spec)
        fp = footprint(rows, self.spec, [self.target]).drop("target").persist()
        try:
            self.rows, self.tm_type = rows, fp.schema["tm"].dataType
            bounds = index_bounds(fp, self.index, self.spec, self.minsig, fp.count())
            own = bounds.limit(DRIVER_CELLS + 1).toArrow()
            self.counters.jobs += 2
            if own.num_rows > DRIVER_CELLS:
                own = self.undecided(bounds)
        finally:
            fp.unpersist()
        lo, hi, sig_lo, sig_hi, objects = (own.column(x).to_numpy() for x in ("rank_lo", "rank_hi", "sig_lo", "sig_hi", "obj_count"))
        masks, level = own.column("mask").to_numpy(), self.spec.d - np.bitwise_count(own.column("mask").to_numpy())
        if not own.num_rows:
            self.load(own)
            return self.report()
        apex = np.flatnonzero((masks == 0) & (sig_lo == sig_hi))
        if not len(apex):
            return None
        self.n = int(sig_hi[apex[0]])
        self.budget = max(self.budget, PASSES * self.n)
        # nulls arrive as not-a-number: no upper bound of a rank, or no known number of objects
        known = ~np.isnan(hi.astype(float))
        most = np.where(np.isnan(objects.astype(float)), sig_hi, objects).astype(np.int64)
        best = self.appeal.many(lo, sig_hi, most, level, self.n)
        worst = self.appeal.many(np.where(known, hi, 1).astype(np.int64), sig_lo, most, level, self.n)[known]
        keep = best != 0 if self.appeal.zero_is_out else np.ones(own.num_rows, bool)
        worst = worst[worst != 0] if self.appeal.zero_is_out else worst
        if self.cells_on and len(worst) >= self.r:
            keep &= best >= np.partition(worst, len(worst) - self.r)[len(worst) - self.r]
        self.counters.cells_in_footprint = own.num_rows
        self.counters.cells_skipped += int((~keep).sum())
        self.load(own.filter(pa.array(keep)))
        cells = self.cells_at(range(int(keep.sum())))
        for c, rank_lo, rank_hi, a, b, o in zip(cells, *(x[keep].tolist() for x in (lo, hi, sig_lo, sig_hi, most))):
            c.tuples, c.state, c.rank_lo, c.guessed = b, "alive", rank_lo, a != b
            c.objects = None if c.guessed else o
            if rank_lo == rank_hi:
                self.add(c, rank_lo, o, True)
        open_ = self.alive()
        if not open_:
            self.counters.notes.append("answered from the index alone")
            return self.report()
        self.recode(open_)
        self.prepare()
        # one pass over the rows settles all open cells if they are worth one wave; weights come with it
        if self.width is None and sum(c.tuples for c in open_) <= self.budget:
            self.aggregate(open_, final=True)
        else:
            self.count_rows([c for c in self.alive() if c.guessed])
            self.schedule()
        return self.report()

    def undecided(self, bounds: DataFrame) -> pa.Table:
        """Cells of a very large footprint that can still be a result, and the apex."""
        level, r = level_column(F.col("mask"), self.spec.d), self.r
        n = self.index.where("mask = 0").agg(F.max("tuple_count")).first()[0]
        if n is None:
            raise Unsafe("more cells than the driver numbers, and no apex in the index")
        best = self.appeal.column(F.col("rank_lo"), F.col("sig_hi"), F.coalesce("obj_count", "sig_hi"), level, F.lit(n))
        worst = F.when(F.col("rank_hi").isNotNull(), self.appeal.column(F.col("rank_hi"), F.col("sig_lo"), F.coalesce("obj_count", F.lit(1)), level, F.lit(n)))
        bounds = bounds.withColumn("hi", best).withColumn("lo", worst)
        if self.appeal.zero_is_out:
            bounds = bounds.where("hi != 0 OR mask = 0").withColumn("lo", F.when(F.col("lo") != 0, F.col("lo")))
        sure = bounds.where("lo IS NOT NULL").select("lo").orderBy(F.desc("lo")).limit(r).agg(F.count("*").alias("k"), F.min("lo").alias("least"))
        open_ = bounds.crossJoin(F.broadcast(sure)).where(f"k < {r} OR hi >= least OR mask = 0") if self.cells_on else bounds
        self.counters.jobs += 2
        return open_.limit(DRIVER_CELLS + 1).toArrow()

    def recode(self, open_: list[Cell]) -> None:
        """Number only the values of the cells that are still open: rows without
        any of them need not be expanded."""
        codes = number_values({(i, v) for c in open_ for i, v in enumerate(c.dims) if c.mask >> i & 1}, self.spec)
        self.codes, self.by_key = codes, {}
        for c in open_:
            c.key = codes.key(c.mask, c.dims)
            self.by_key[c.key] = c
        self.table = {(c.mask, c.dims): c for c in open_}

    def alive(self, wanted: Iterable[int] | None = None) -> list[Cell]:
        out = []
        wanted = set(wanted) if wanted is not None else None
        for c in self.table.values():
            if c.state == "alive" and (wanted is None or c.mask in wanted):
                if self.hopeless(c):
                    if wanted is not None:
                        self.skip(c)
                else:
                    out.append(c)
        return out

    def lowest(self):
        """The weakest the target is in any cell that is still open."""
        made = {c.at for c in self.table.values()}
        open_ = [c.tm for c in self.table.values() if c.state == "alive" and not self.hopeless(c) or not self.alive_only and c.state != "exact"]
        open_ += [self.tms[k] for k in (np.flatnonzero(self.open).tolist() if self.alive_only else range(len(self.tms))) if k not in made]
        return (min(open_) if self.spec.relation[0] == ">" else max(open_)) if open_ else None

    def drop_global(self) -> None:
        """Objects whose total cannot beat the target in any cell still open
        leave the base rows, not the rows that cells are counted on."""
        if not self.objects_on or "objects" in self.appeal.reads:
            return
        if self.objects_on == "auto" and int(self.up[self.open].sum()) <= self.budget:
            return
        low = self.lowest()
        if low is None or low == getattr(self, "dropped_at", None):
            return
        self.dropped_at = low
        if self.in_parts():
            # each part leaves them out by itself
            self.low = low
            return
        total = self.base.groupBy("obj").agg(strength_of(self.spec).alias("m"))
        stays = beats(self.spec.relation, F.col("m"), F.lit(low)) | (F.col("obj") == F.lit(self.target))
        every, kept = total.agg(F.count("*"), F.count_if(stays)).first()
        self.counters.jobs += 1
        self.counters.objects_dropped += every - kept
        if kept < every:
            smaller = self.base.join(sized(total.where(stays).select("obj"), kept), "obj", "left_semi").select("packed", "obj", "s", "c").persist()
            if self.base is not self.whole:
                smaller.count()
                self.base.unpersist()
            self.base = smaller

    def in_parts(self) -> bool:
        """Whether every part has all rows of its objects, and so counts by itself who is ahead."""
        return self.coded is not None and self.coded.dealt and self.bound == "max"

    def counts(self, cells: Sequence[Cell], parents: bool = False, low=None) -> DataFrame:
        """``key, ahead, objects, rows`` (and ``p0..`` for parents) of some cells, counted in parts."""
        above = lambda c: [p.tm if (p := self.parent(c, i)) is not None else None for i in range(self.spec.d if parents else 0)]
        return counts_of(self.whole, [(c.mask, c.key, [c.tm, *above(c)]) for c in cells], self.codes, self.spec, self.target, low)

    def settle_guesses(self, cells: list[Cell]) -> list[Cell]:
        """Once objects were dropped, rows no longer tell weights: count first
        what is only bounded, and leave out what that rules out."""
        if (self.base is not self.whole or self.low is not None) and any(c.guessed for c in cells):
            self.count_rows([c for c in cells if c.guessed])
            cells = [c for c in cells if not self.hopeless(c)]
        return cells

    def aggregate(self, cells: list[Cell], rows: DataFrame | None = None, final: bool = False) -> None:
        """One wave: ranks of the cells, and (unless it is the ``final`` one) for
        their parents the number of objects that are already ahead within one child."""
        cells = self.settle_guesses(cells)
        if not cells:
            return
        spec, climbs = self.spec, self.cells_on and not final
        wide = self.bound in ("union", "partial_sum") and climbs
        self.counters.jobs += 1
        above = [f"p{i}" for i in range(spec.d)] if climbs else []
        parts = rows is None and self.in_parts()
        frame = None if parts else self.frame(cells, climbs)
        if parts:
            m = None
        elif len(cells) > BROADCAST_CELLS:
            m = key_strengths(self.expanded(cells, rows), spec, frame, len(cells), ("tm", *above))
        else:
            m = key_strengths(self.expanded(cells, rows), spec, frame.select("key"), len(cells)).join(frame, "key")
        if wide:
            m = m.persist()
        ahead = lambda col: F.expr(f"count_if(obj <> {literal(self.target)} AND m {spec.relation} {col})")
        if parts:
            got = self.counts(cells, climbs, self.low)
        else:
            got = m.groupBy("key").agg(ahead("tm").alias("ahead"), F.count("*").alias("objects"), F.sum("c").alias("rows"), *[ahead(p).alias(p) for p in above])
        found = got.collect()
        gone = sum(row["objects"] for row in found if row["key"] < 0)
        self.counters.objects_dropped = max(self.counters.objects_dropped, gone)
        whole = self.base is self.whole and rows is None and not gone
        for row in found:
            if row["key"] < 0:
                continue
            c = self.by_key[row["key"]]
            self.counters.cells_aggregated += 1
            self.counters.objects_aggregated += row["objects"]
            self.counters.tuples_scanned += row["rows"]
            if whole:
                c.tuples, c.guessed = c.tuples if self.weight == "estimate" else row["rows"], False
            self.add(c, row["ahead"] + 1, row["objects"], whole)
            for i, p in enumerate(above):
                up = self.parent(c, i)
                if up is not None and up.state == "alive":
                    up.rank_lo = max(up.rank_lo, row[p] + 1)
        if wide:
            self.widen(m)
            m.unpersist()

    def widen(self, m: DataFrame) -> None:
        """Tighter bounds over all aggregated siblings of a parent at once: the
        distinct objects ahead in some child, or ahead by the sum over the
        children of one dimension (each object counted once)."""
        spec = self.spec
        up = m.select(F.explode(F.array(*[F.struct(F.col("key").bitwiseAND(F.lit(~self.codes.field(1 << i)).cast("long")).alias("key"), F.lit(i).alias("star"), F.col(f"p{i}").alias("ptm"), F.col("m").alias("m"), F.col("obj").alias("obj")) for i in range(spec.d)])).alias("u")).select("u.*").where(F.col("ptm").isNotNull())
        if self.bound == "partial_sum" and spec.agg in ("sum", "count"):
            up = up.groupBy("key", "obj", "star", "ptm").agg(F.sum("m").alias("m"))
        up = up.where(beats(spec.relation, F.col("m"), F.col("ptm")) & (F.col("obj") != F.lit(self.target)))
        got = up.select("key", "obj").distinct().groupBy("key").agg(F.count("*").alias("ahead"))
        self.counters.jobs += 1
        for row in got.collect():
            p = self.by_key.get(row["key"])
            if p is not None and p.state == "alive":
                p.rank_lo = max(p.rank_lo, row["ahead"] + 1)

    def waves(self) -> None:
        """Cuboids in order, a wave at a time; before each wave objects are
        dropped against all that is still open."""
        spec, dropped = self.spec, []
        order = wave_order(spec.d, self.order)
        while order:
            self.drop_global()
            waiting: dict[int, int] = {}
            for c in self.alive():
                waiting[c.mask] = waiting.get(c.mask, 0) + c.tuples
            wave: list[int] = []
            work = 0
            while order and (len(wave) < self.width if self.width else not wave or work + waiting.get(order[0], 0) <= self.budget):
                work += waiting.get(order[0], 0)
                wave.append(order.pop(0))
            cells = self.alive(wave)
            if not cells:
                continue
            rows = self.narrow(dropped, wave) if dropped else None
            self.aggregate(cells, rows, final=not any(waiting.get(m) for m in order))
            if self.objects_on and "objects" not in self.appeal.reads and self.order == "dfs" and self.width == 1 and 1 <= wave[0].bit_count() < spec.d:
                gone = self.subtree_losers(wave[0], cells, self.base if rows is None else rows)
                if gone is not None:
                    dropped.append((wave[0], gone))
        for _, gone in dropped:
            gone.unpersist()

    def subtree_losers(self, mask: int, cells: list[Cell], rows: DataFrame) -> DataFrame | None:
        """Objects of the cuboid's aggregated cells that cannot beat the target
        in any open cell of the depth-first subtree: ``key, obj`` pairs."""
        spec = self.spec
        below: dict[tuple, object] = {}
        up = spec.relation[0] == ">"
        for c in self.table.values():
            if c.mask != mask and in_subtree(c.mask, mask) and (not self.alive_only or c.state == "alive" and not self.hopeless(c)):
                top = tuple(v if mask >> i & 1 else None for i, v in enumerate(c.dims))
                below[top] = c.tm if top not in below else (min if up else max)(below[top], c.tm)
        open_ = [(c.key, below[c.dims]) for c in cells if c.dims in below]
        if not open_:
            return None
        low = self.small({"key": [k for k, _ in open_], "low": [v for _, v in open_]})
        m = key_strengths(self.codes.expand(rows, [mask]), spec, low.select("key"), len(open_)).join(low, "key")
        lost = m.where(~beats(spec.relation, F.col("m"), F.col("low")) & (F.col("obj") != F.lit(self.target))).select("key", "obj").persist()
        n = lost.count()
        self.counters.jobs += 1
        self.counters.objects_dropped += n
        if not n:
            lost.unpersist()
        return lost if n else None

    def narrow(self, dropped: list, wave: Sequence[int]) -> DataFrame:
        """Base rows without the (cell, object) pairs dropped above the wave."""
        rows = self.base
        for mask, lost in dropped:
            if all(in_subtree(w, mask) and w != mask for w in wave):
                right = lost.select(F.col("key").alias("lost"), F.col("obj").alias("lost_obj"))  # joined by broadcast only if the planner finds it small
                rows = rows.join(right, (F.col("packed").bitwiseAND(F.lit(self.codes.field(mask)).cast("long")) == F.col("lost")) & (F.col("obj") == F.col("lost_obj")), "left_anti")
        return rows

    def batch(self, size: int) -> list[Cell]:
        """The counted cells with the best possible keys."""
        objects = lambda c: c.objects if c.objects is not None else c.tuples
        return heapq.nsmallest(size, self.alive(), key=lambda c: (-self.value(c, c.rank_lo, c.tuples, objects(c)), c.rank_lo, *c.tail(self.spec.d)))

    def best_first(self, size: int | None = None) -> None:
        """Batches of the cells with the best possible keys, growing fourfold, or
        all that is open once that is worth one wave."""
        size, first = size or 2 * self.r, size is None
        while open_ := self.alive():
            last = not first and self.width is None and sum(c.tuples for c in open_) <= self.budget
            self.aggregate(open_ if last else self.batch(size), final=last)
            size, first = size * 4, False

    def report(self) -> DataFrame:
        """The answer. Cells whose figures came from pruned rows are aggregated
        once more over all rows."""
        spec, cells = self.spec, [c for _, c in self.best]
        if not cells or self.weight != "estimate" and all(c.sure and not c.guessed for c in cells):
            return self.spark.createDataFrame([(gid(c.mask, spec.d), *c.dims, c.rank_lo, c.objects, c.tuples, round(self.value(c, c.rank_lo, c.tuples, c.objects), 9)) for c in cells], answer_schema(spec))
        if self.in_parts():
            got = self.counts(cells)
        else:
            wanted = sorted({c.mask for c in cells})
            frame = self.frame(cells)
            m = key_strengths(self.codes.expand(self.whole, wanted), spec, frame.select("key"), len(cells)).join(frame, "key")
            other = (F.col("obj") != F.lit(self.target)) & beats(spec.relation, F.col("m"), F.col("tm"))
            got = m.groupBy("key").agg(F.sum(F.when(other, 1).otherwise(0)).alias("ahead"), F.count("*").alias("objects"), F.sum("c").alias("rows"))
        rows = []
        for x in got.collect():
            c = self.by_key[x["key"]]
            c.rank_lo, c.objects = x["ahead"] + 1, x["objects"]
            if self.weight != "estimate":
                c.tuples = x["rows"]
            rows.append((self.key(c, c.rank_lo), (gid(c.mask, spec.d), *c.dims, c.rank_lo, c.objects, c.tuples, round(self.value(c, c.rank_lo, c.tuples, c.objects), 9))))
        self.counters.jobs += 1
        return self.spark.createDataFrame([r for _, r in sorted(rows, key=lambda r: r[0])][: self.r], answer_schema(spec))


def answer_schema(spec: CubeSpec) -> str:
    return ", ".join(["gid long", *[f"{c} string" for c in spec.names], "rnk long", "obj_count long", "tuple_count long", "appeal double"])


def prune_cells(df, spec, target, r, appeal, **kw) -> DataFrame:
    """Skip cells by bounds; every object stays."""
    return Search(df, spec, target, r, appeal, objects=False, **kw).run()


def prune_objects(df, spec, target, r, appeal, **kw) -> DataFrame:
    """Drop hopeless objects; every qualifying cell is aggregated."""
    return Search(df, spec, target, r, appeal, cells=False, **kw).run()


def prune_cells_objects(df, spec, target, r, appeal, **kw) -> DataFrame:
    """Both prunings."""
    return Search(df, spec, target, r, appeal, **kw).run()


def indexed(df, spec, target, r, appeal, index: DataFrame, minsig: int, weight: str = "index", **kw) -> DataFrame:
    """Both prunings, started from the score index; the fact rows beyond the
    target's own are opened only if some cell stays undecided."""
    return Search(df, spec, target, r, appeal, index=index, minsig=minsig, weight=weight, **kw).run()
