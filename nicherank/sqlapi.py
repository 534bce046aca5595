"""SQL surface: search answers as views, and a table function of cuboids."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nicherank.functions.measures import Appeal
from nicherank.operators import search
from nicherank.schema import CubeSpec


def register_masks(spark: SparkSession, name: str = "cells_of") -> None:
    """``SELECT * FROM cells_of(d)``: mask, stars and grouping id of each cuboid;
    none for a null."""

    @F.udtf(returnType="mask int, level int, gid long")
    class Cells:
        def eval(self, d: int):
            for m in range(1 << d if d is not None else 0):
                stars = [i for i in range(d) if not m >> i & 1]
                yield m, len(stars), sum(1 << d - 1 - i for i in stars)

    spark.udtf.register(name, Cells)


def answer_view(df: DataFrame, spec: CubeSpec, target: object, r: int, appeal: Appeal, view: str, method: str = "prune_cells_objects", **kw) -> DataFrame:
    """Run a search and give its answer a name that SQL can read."""
    out = getattr(search, method)(df, spec, target, r, appeal, **kw)
    for i, (name, _) in enumerate(spec.dims):
        out = out.withColumnRenamed(f"d{i}", name)
    out.createOrReplaceTempView(view)
    return out
