"""Approximate nearest neighbours by an inverted multi-index.

Vectors are split into two halves, each quantised by its own k-means codebook
(trained on a bounded sample); a cell is a pair of centroids. A query walks the
cells by the sum of its two half distances with a heap until the cells walked
hold enough candidates, and candidates are reranked by exact distance.

Both codebooks and the table of cell sizes are bounded by parameters and sent
to every task. Entries of one left centroid meet the queries that walk any of
its cells in a co-group; a centroid with more than ``SLICE_ROWS`` entries is cut
into slices by a hash of the id, and more than ``BLOCK_QUERIES`` queries into
blocks, so that a vector which a third of all rows share does not meet in one
task. Each group yields its own nearest few, and the best of those are the
query's.

Defined cases: vectors that are null, empty, zero, of another length than most
or hold a null or non-finite component neither ask nor answer; equal distances
go to the smaller id; repeated vectors are separate candidates; rows that
repeat an id count as one candidate each; with fewer candidates than asked for,
all are returned; an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nicherank.llm.common import record


@dataclass(frozen=True)
class IndexSettings:
    #: Vectors that the codebooks are trained on, at most; centroids of a half, at most.
    sample: int = 8192
    centroids: int = 64
    rounds: int = 12
    #: Candidates that a query looks at: at least so many, and at least this share (in thousandths) of all.
    candidates: int = 3000
    share: int = 0
    seed: int = 3


#: Entries and queries that meet in one group, about at most.
SLICE_ROWS, BLOCK_QUERIES = 4096, 4096


def kmeans(x: np.ndarray, k: int, rounds: int, seed: int) -> np.ndarray:
    """Lloyd's method from distinct starting rows; empty centroids move to the
    rows that are farthest from theirs."""
    rng = np.random.default_rng(seed)
    distinct = np.unique(x, axis=0)
    if len(distinct) <= k:
        return distinct
    c = distinct[rng.choice(len(distinct), k, replace=False)]
    for _ in range(rounds):
        d = (c * c).sum(1)[None, :] - 2 * x @ c.T
        near = d.argmin(1)
        n = np.bincount(near, minlength=k)
        total = np.zeros_like(c)
        np.add.at(total, near, x)
        c = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], c)
        if (n == 0).any():
            far = np.argsort(-(d[np.arange(len(x)), near] + (x * x).sum(1)))[: (n == 0).sum()]
            c[n == 0] = x[far]
    return c


def walk(left: np.ndarray, right: np.ndarray, sizes: np.ndarray, enough: int) -> list[int]:
    """Non-empty cells by ascending ``left + right`` until they hold
    ``enough`` entries. ``sizes`` is indexed by (left, right)."""
    a, b = np.argsort(left, kind="stable"), np.argsort(right, kind="stable")
    heap, seen, out, held = [(float(left[a[0]] + right[b[0]]), 0, 0)], {(0, 0)}, [], 0
    while heap and held < enough:
        _, i, j = heapq.heappop(heap)
        n = int(sizes[a[i], b[j]])
        if n:
            out.append(int(a[i]) * len(b) + int(b[j]))
            held += n
        for p, q in ((i + 1, j), (i, j + 1)):
            if p < len(a) and q < len(b) and (p, q) not in seen:
                seen.add((p, q))
                heapq.heappush(heap, (float(left[a[p]] + right[b[q]]), p, q))
    return out


def usable(df: DataFrame, key: str, vector: str) -> DataFrame:
    """``(vec_id, v)`` of the rows that take part."""
    v = F.col(vector).cast("array<double>")
    big = F.lit(float("inf"))
    good = F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < big)) & F.exists(v, lambda x: x != 0), F.lit(False))
    return df.where(good & F.col(key).isNotNull()).select(F.col(key).cast("long").alias("vec_id"), v.alias("v"))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1)


class MultiIndex:
    """Codebooks and cell sizes; ``entries`` has a cell for every vector."""

    def __init__(self, df: DataFrame, settings: IndexSettings = IndexSettings(), key: str = "vec_id", vector: str = "embedding"):
        self.settings, rows = settings, usable(df, key, vector)
        sizes = rows.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").head()
        self.total, self.width = (sizes["n"], sizes["d"]) if sizes else (0, 0)
        self.rows = rows.where(F.size("v") == self.width)
        if not self.total:
            return
        half = self.half = max(1, self.width // 2)
        sample = np.array([r["v"] for r in self.rows.orderBy(F.xxhash64("vec_id", "v")).limit(settings.sample).collect()])
        k = max(2, min(settings.centroids, int(round((self.total / 16) ** 0.5))))
        self.left, self.right = kmeans(sample[:, :half], k, settings.rounds, settings.seed), kmeans(sample[:, half:], k, settings.rounds, settings.seed)
        left, right = self.left, self.right

        def assign(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            schema = pa.schema([("vec_id", pa.int64()), ("v", pa.list_(pa.float64())), ("cell", pa.int32())])
            for batch in batches:
                if batch.num_rows:
                    x = _matrix(batch.column("v"))
                    a = ((left * left).sum(1) - 2 * x[:, :half] @ left.T).argmin(1)
                    b = ((right * right).sum(1) - 2 * x[:, half:] @ right.T).argmin(1)
                    yield record(schema, vec_id=batch.column("vec_id"), v=batch.column("v"), cell=(a * len(right) + b).astype(np.int32))

        self.entries = self.rows.mapInArrow(assign, "vec_id long, v array<double>, cell int")
        # at most centroids^2 rows
        counted = self.entries.groupBy("cell").agg(F.count("*").alias("n")).collect()
        self.sizes = np.zeros((len(left), len(right)), np.int64)
        for r in counted:
            self.sizes[r["cell"] // len(right), r["cell"] % len(right)] = r["n"]

    def search(self, queries: DataFrame, k: int = 10, key: str = "vec_id", vector: str = "embedding", exclude_self: bool = True) -> DataFrame:
        """The ``k`` nearest entries found for each row of ``queries``."""
        out = "query_id long, rank int, vec_id long, score double"
        if not self.total:
            return queries.sparkSession.createDataFrame([], out)
        left, right, sizes, half, s = self.left, self.right, self.sizes, self.half, self.settings
        enough = max(s.candidates, k + 1, -(-self.total * s.share // 1000))
        slices = np.maximum(1, -(-sizes.sum(1) // SLICE_ROWS))
        asked = usable(queries, key, vector).where(F.size("v") == self.width)
        blocks = max(1, -(-asked.count() // BLOCK_QUERIES))

        def plan(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            schema = pa.schema([("query_id", pa.int64()), ("q", pa.list_(pa.float64())), ("part", pa.int32()), ("slice", pa.int32()), ("cells", pa.list_(pa.int32()))])
            for batch in batches:
                for i, v in zip(batch.column("vec_id").to_pylist(), _matrix(batch.column("v")) if batch.num_rows else ()):
                    mine: dict[int, list[int]] = {}
                    for c in walk(((left - v[:half]) ** 2).sum(1), ((right - v[half:]) ** 2).sum(1), sizes, enough):
                        mine.setdefault(c // len(right), []).append(c % len(right))
                    rows = [(a, n, own) for a, own in mine.items() for n in range(slices[a])]
                    yield record(schema, query_id=[i] * len(rows), q=[v] * len(rows), part=[r[0] for r in rows], slice=[r[1] for r in rows], cells=[r[2] for r in rows])

        planned = asked.mapInArrow(plan, "query_id long, q array<double>, part int, slice int, cells array<int>")
        planned = planned.withColumn("block", F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int"))
        width = len(right)
        cut = F.element_at(F.lit(slices.tolist()), F.col("part") + 1)
        entries = self.entries.select("vec_id", "v", F.floor(F.col("cell") / width).cast("int").alias("part"), (F.col("cell") % width).alias("right"))
        entries = entries.withColumn("slice", F.pmod(F.xxhash64("vec_id"), cut.cast("long")).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

        def rerank(_key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
            found: list[tuple] = []
            if len(a) and len(b):
                ids, x, cell = b["vec_id"].to_numpy(), np.stack(b["v"].to_numpy()), b["right"].to_numpy()
                for i, q, cells in zip(a["query_id"], a["q"], a["cells"]):
                    walked = np.zeros(width, bool)
                    walked[cells] = True
                    ok = np.flatnonzero(walked[cell] & (ids != i)) if exclude_self else np.flatnonzero(walked[cell])
                    d = np.sqrt(((x[ok] - q) ** 2).sum(1))
                    if len(ok) > k:
                        near = d <= np.partition(d, k - 1)[k - 1]
                        ok, d = ok[near], d[near]
                    best = np.lexsort((ids[ok], d))[:k]
                    found += zip([i] * len(best), ids[ok[best]], d[best])
            return pd.DataFrame(found, columns=["query_id", "vec_id", "score"]).astype({"query_id": "int64", "vec_id": "int64", "score": "float64"})

        keys = ["part", "slice", "block"]
        near = planned.groupBy(*keys).cogroup(entries.groupBy(*keys)).applyInPandas(rerank, "query_id long, vec_id long, score double")
        # Spark keeps the k best of each query in every task before it shuffles
        order = Window.partitionBy("query_id").orderBy("score", "vec_id")
        ranked = near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
        return ranked.select("query_id", "rank", "vec_id", "score")


def brute_force(ids: np.ndarray, x: np.ndarray, queries: Iterable[int], k: int = 10) -> dict[int, list[tuple[int, float]]]:
    """Exact neighbours on a small input, for recall."""
    at, out = {int(i): n for n, i in enumerate(ids)}, {}
    for q in queries:
        d = np.sqrt(((x - x[at[q]]) ** 2).sum(1))
        order = np.lexsort((ids, d))
        out[q] = [(int(ids[n]), float(d[n])) for n in order if ids[n] != q][:k]
    return out
