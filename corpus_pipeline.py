"""A training-data pipeline: toxicity, quality, near duplicates, mixing, packing.

Every stage takes (spark, docs, sf_dir), where docs is what the stage before kept,
and returns a DataFrame; ``run`` writes each as Parquet under the shared checkpoint
folder and reads it again. All stages but the last keep the columns of ``docs``, whatever
their names. A stage's folder is removed once the next one is written, but for the last.

In every stage null, empty and very long texts, null ids and rows that repeat are rows like
any others, as its operator's docstring says: those without a text hold no hit and are kept by
toxicity, have the thresholds' own grade in quality, are their own class of near duplicates, weigh
nothing in mixing and are one end id in packing; of rows that repeat a document one class
keeps its least id. Without labels of both kinds the two classifiers keep everything. An
empty table gives an empty result.
"""
from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from mixaqp.llm.common import table
from mixaqp.llm.mixing import mix
from mixaqp.llm.near_duplicates import one_of_each
from mixaqp.llm.packing import pack_documents
from mixaqp.llm.quality import fit_quality, keep_good
from mixaqp.llm.toxicity import fit_toxicity, keep_clean
from mixaqp.sources.lineage import remove, shared_folder


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose predicted label is not toxic."""
    return keep_clean(docs, *fit_toxicity(docs, table(spark, sf_dir, "labels")))


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are likely of quality."""
    return keep_good(docs, fit_quality(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates."""
    return one_of_each(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents drawn by their calibrated probabilities."""
    return mix(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents, packed into sequences."""
    return pack_documents(docs)


STAGES = [("toxicity", toxicity), ("quality", quality), ("near_duplicates", near_duplicates), ("mixing", mixing), ("packing", packing)]

#: The classifiers and the tokenizer are not SQL; a brute-force version tests each stage.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn over ``documents``."""
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs, before = table(spark, sf_dir, "documents"), None
    for k, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{k}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        if before:
            remove(spark, before)
        docs, before = spark.read.parquet(path), path
    return docs
