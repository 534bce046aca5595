"""What the training-data operators share: reading tables, bounded Arrow
batches, the checkpoint folder, and byte views of text columns.

Executors may hold Arrow batches of many megabytes of text; every Python stage
therefore walks them in slices of at most ``SLICE_BYTES`` of text (a single
longer text makes a slice of its own).
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

SLICE_BYTES = 4 << 20


#: Rows of one Arrow batch: texts and pages are long, and both the JVM and the worker hold a batch whole.
BATCH_ROWS = 1000


def text_batches(spark: SparkSession) -> None:
    """Let the session hand Python batches of ``BATCH_ROWS`` rows at most (a
    setting of the running session, not one fixed at its start)."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(name, "10000")) > BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table, read by Spark's reader only (any file system)."""
    text_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_dir(spark: SparkSession) -> None:
    """Use the session's ``spark.checkpoint.dir``; only where no folder is
    configured and everything runs in one process (tests, notebooks) set a
    temporary one. Executors elsewhere could not read such a folder."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        configured = sc.getConf().get("spark.checkpoint.dir")
        if not configured and not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(configured or tempfile.mkdtemp(prefix="nicherank-checkpoint-"))


def checkpoint(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the shared folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def keyed_text(df: DataFrame, key: str, text: str) -> DataFrame:
    """``(key, text)`` only, with a null text as the empty string."""
    return df.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text"))


def byte_lengths(column: pa.Array) -> np.ndarray:
    return pc.binary_length(column).to_numpy(zero_copy_only=False).astype(np.int64)


def slices(batches: Iterable[pa.RecordBatch], column: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Batches cut so that ``column`` holds about ``most`` bytes in each."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        ends = np.cumsum(byte_lengths(batch.column(column)))
        start = 0
        while start < n:
            base = ends[start - 1] if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, base + most, side="right")))
            yield batch.slice(start, stop - start)
            start = stop


def byte_texts(column: pa.Array) -> list[bytes]:
    """The UTF-8 bytes of each text."""
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        return column.cast(pa.large_binary()).to_pylist()
    return column.cast(pa.binary()).to_pylist()


def record(schema: pa.Schema, **columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) for f in schema], schema=schema)


def splitmix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit mixer (public-domain constants of SplitMix64)."""
    x = x.astype(np.uint64, copy=True)
    x += np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Written:
    """Parquet copies of intermediate tables in the shared checkpoint folder:
    they cut lineage, survive lost executors, and can be dropped when they have
    served."""

    def __init__(self, spark: SparkSession):
        sc = spark.sparkContext
        checkpoint_dir(spark)
        self.spark = spark
        self.root = f"{sc._jsc.sc().getCheckpointDir().get()}/tables-{uuid.uuid4().hex}"

    def table(self, name: str, df: DataFrame) -> DataFrame:
        df.write.parquet(f"{self.root}/{name}", compression="snappy")
        return self.spark.read.parquet(f"{self.root}/{name}")

    def drop(self, name: str) -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def keep_rows(df: DataFrame, text: str, judge: Callable[[list[bytes]], list[bool]]) -> DataFrame:
    """The rows of ``df``, with all columns, whose text ``judge`` keeps (one map
    stage; a null text is judged as empty)."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "body"):
            kept = part.filter(pa.array(judge(byte_texts(part.column("body"))), pa.bool_()))
            if kept.num_rows:
                yield kept.select(["row"])

    # the row travels as one struct, so that no column of it can clash
    rows = df.select(F.struct(*(F.col(f"`{c}`") for c in df.columns)).alias("row"), F.coalesce(F.col(text), F.lit("")).alias("body"))
    kept = rows.mapInArrow(run, T.StructType([rows.schema["row"]]))
    return kept.select(*(F.col("row").getField(c).alias(c) for c in df.columns))
