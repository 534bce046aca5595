"""Training-data pipeline over ``documents``: quality rules, quality classifier,
near-duplicate removal, repeated-string removal, packing.

Each stage takes ``(spark, docs, sf_dir)`` and returns a table; all but the last
return the columns of ``documents``. The stages work on whichever rows and texts
the stage before them kept.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nicherank.deploy import ship
from nicherank.llm.common import checkpoint_dir, table, text_batches
from nicherank.llm.near_dedup import one_of_each
from nicherank.llm.packing import pack_documents
from nicherank.llm.quality_cnn import keep_by_classifier
from nicherank.llm.quality_rules import keep_by_rules
from nicherank.llm.suffix_dedup import remove_repeats


def _ready(spark: SparkSession) -> None:
    ship(spark)
    text_batches(spark)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the repetition rules."""
    _ready(spark)
    return keep_by_rules(docs)


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted to be good by the classifier, which is trained on the labelled ones left."""
    _ready(spark)
    return keep_by_classifier(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group: the one with the smallest id; of rows that
    repeat both id and text one."""
    _ready(spark)
    return one_of_each(docs)


def repeated_strings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the byte strings that occur again; ``n_chars`` follows."""
    _ready(spark)
    kept = remove_repeats(docs)
    return kept.withColumn("n_chars", F.length("text").cast(kept.schema["n_chars"].dataType)) if "n_chars" in kept.columns else kept


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their windows."""
    _ready(spark)
    return pack_documents(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("quality_classifier", quality_classifier),
    ("near_duplicates", near_duplicates),
    ("repeated_strings", repeated_strings),
    ("packing", packing),
]

#: The classifier and the tokenizer have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written and reread in the shared checkpoint folder."""
    checkpoint_dir(spark)
    root = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k + 1 == len(STAGES):
            return out
        out.write.parquet(f"{root}/{k}_{name}")
        docs = spark.read.parquet(f"{root}/{k}_{name}")
    return docs
