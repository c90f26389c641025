"""A corpus pipeline of five stages: grade, deduplicate, decontaminate, mask personal data, pack.

Each stage takes (spark, docs, sf_dir), works on all rows that the one before kept, and returns the
columns of ``documents``, but for the last one, which returns the packed pieces. Between stages the rows are written as Parquet and
read again.

Null ids, texts and other columns, repeated rows and empty tables have the results that each
operator's module states; an empty table of documents stays empty through all stages.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from schemagrid.llm import common, decontamination, packing, pii, quality, simhash, token_counts


def grade(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose chance of the best grade is at least one half."""
    grader = quality.fitted(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))
    return quality.without_poor(docs, grader)


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the least id of each component of near duplicates."""
    return simhash.without_copies(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any window of a benchmark item."""
    return decontamination.without_contaminated(docs, common.table(spark, sf_dir, "benchmark"))


def mask(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind; n_chars follows the text."""
    return pii.without_personal_data(docs, length_col="n_chars" if "n_chars" in docs.columns else None)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, measured in tokens, with their bins."""
    from schemagrid import _tokenizer_assets

    return packing.packed(docs, packing.token_lengths(_tokenizer_assets.path(token_counts.MODEL)))


STAGES = [("grade", grade), ("deduplicate", deduplicate), ("decontaminate", decontaminate), ("mask", mask), ("pack", pack)]

ORACLE_SQL = None  # a fitted grader, components and packing are beyond SQL; tests compare with brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``. What lies between them is in the shared checkpoint folder; a stage's rows go once the next one's are written."""
    folder = f"{common.checkpoint_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = common.table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs.write.parquet(f"{folder}/{k}-{name}")
            docs = spark.read.parquet(f"{folder}/{k}-{name}")
            if k:
                common.delete(spark, f"{folder}/{k - 1}-{STAGES[k - 1][0]}")
    return docs
