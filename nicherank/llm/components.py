"""Connected components of an edge table by repeated union-find.

Edges are dealt by node; each task contracts its edges with a union-find whose
roots are the smallest ids, and a join then points every node to the root of
its root. This goes on until every node has one root that has none itself. The
work of a round is a few shuffles of two-column rows; nothing is collected, and
lineage is cut by a reliable checkpoint in each round. A short list of edges is
contracted in one task, which needs no rounds.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nicherank.llm.common import checkpoint

DDL = "node long, root long"
#: Edges that one task contracts alone, at most (16 bytes each); more are dealt and take rounds.
FEW_EDGES = 1 << 15


class UnionFind:
    """Path-halving union-find over integers; the smaller root wins."""

    def __init__(self) -> None:
        self.parent: dict[int, int] = {}

    def find(self, x: int) -> int:
        parent = self.parent
        while (p := parent.setdefault(x, x)) != x:
            parent[x] = x = parent[p]
        return x

    def union(self, a: int, b: int) -> None:
        a, b = self.find(a), self.find(b)
        if a != b:
            self.parent[max(a, b)] = min(a, b)


def _contract(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sets = UnionFind()
    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            sets.union(a, b)
    nodes = np.fromiter(sets.parent, np.int64, len(sets.parent))
    roots = np.fromiter(map(sets.find, list(sets.parent)), np.int64, len(nodes))
    moved = nodes != roots
    yield pa.RecordBatch.from_arrays([pa.array(nodes[moved]), pa.array(roots[moved])], names=["node", "root"])


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``(node, root)`` of every node whose component has a smaller id; edges
    with a null end and loops are ignored. The edges are read twice or more:
    hand in a checkpoint of what is costly."""
    stars = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("node"), F.least(a, b).alias("root"))
    if stars.count() <= FEW_EDGES:
        return checkpoint(stars.coalesce(1).mapInArrow(_contract, DDL))
    while True:
        local = stars.repartition("node").mapInArrow(_contract, DDL)
        local = checkpoint(local)
        least = local.groupBy("node").agg(F.min("root").alias("least"))
        hooks = local.join(least, "node").where(F.col("root") != F.col("least")).select(F.col("root").alias("node"), F.col("least").alias("root"), F.lit(True).alias("moved"))
        # a second join key makes Spark shuffle both sides anew, so that it can split a large component
        tag = F.col("least").bitwiseXOR(F.lit(1)).alias("tag")
        above = least.select(F.col("node").alias("least"), F.col("least").alias("higher")).select("*", tag)
        jumped = least.select("*", tag).join(above, ["least", "tag"], "left").select("node", F.coalesce("higher", "least").alias("root"), F.col("higher").isNotNull().alias("moved"))
        state = checkpoint(jumped.unionByName(hooks))
        stars = state.select("node", "root")
        if not state.where("moved").limit(1).count():
            return stars
