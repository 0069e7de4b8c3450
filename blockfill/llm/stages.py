"""Pipeline stages: ``(spark, docs, sf_dir) -> DataFrame``. All but the last return the columns of documents."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, neardup, pii
from . import packing as packer
from . import quality
from .common import STORED, checkpoint_folder, forget, pick

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule and the certified quality rules keep, row by row."""
    return quality.filtered(pick(docs, *COLUMNS), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates."""
    return neardup.first_of_each(docs, COLUMNS)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages of the benchmark."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), COLUMNS)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind."""
    return pii.redacted(docs, COLUMNS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packed pieces of all that came so far."""
    return packer.pack(docs)


def run(spark: SparkSession, sf_dir: str, stages) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    place = f"{checkpoint_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    before = None
    for k, (name, stage) in enumerate(stages):
        out, had = f"{place}/{k}-{name}", set(STORED)
        stage(spark, docs, sf_dir).write.parquet(out)
        docs = spark.read.parquet(out)
        # What the stage stored, and the table it read, have served.
        forget(spark, *[x for x in list(STORED) if x not in had], *([before] if before else []))
        before = out
    return docs
