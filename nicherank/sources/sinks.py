"""Where answers go: files, views, and index folders."""

from __future__ import annotations

from pyspark.sql import DataFrame

from nicherank.operators.index import load_index, save_index


def report(df: DataFrame, path: str, fmt: str = "csv") -> None:
    """A small answer as one csv or json file."""
    writer = df.coalesce(1).write.mode("overwrite")
    writer.option("header", True).csv(path) if fmt == "csv" else writer.json(path)


def as_view(df: DataFrame, name: str) -> DataFrame:
    df.createOrReplaceTempView(name)
    return df


__all__ = ["as_view", "load_index", "report", "save_index"]
