"""A training corpus from raw documents: quality, copies, near copies, secrets, packing.

Each stage takes (spark, docs, sf_dir) and returns a table that is written before the
next one reads it. All but the last return the columns of `documents`, further columns
included, whatever their names.

Results for odd input: a null text counts as empty. Empty texts are judged like others by
the classifier; those that stay are copies of one another, so one of them stays, that of
the largest id. Rows with null ids take part; an id wins over none. Rows that repeat an
id with one text are one document, with several texts one each: no text goes because
another with its id does. Ties go as each operator says. Empty tables pass through all
stages; without labels no document is rejected. Texts of any length are read whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from recql.llm import exact_dedup, near_dedup, packing, quality, secret_scan
from recql.llm.common import table
from recql.storage import materialise

#: Least quality score of a document that stays.
LEAST_QUALITY = 0.3


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the quality classifier rejects, learnt from the given labels."""
    model = quality.learn(docs, table(spark, sf_dir, "labels"))
    return quality.keep_good(docs, model, LEAST_QUALITY)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts, that of the largest id."""
    return exact_dedup.drop_copies(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies (five words, a similarity of 0.8), that of the smallest id."""
    return near_dedup.drop_near_copies(docs, percent=80)


def secrets_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, the secrets in their texts replaced by a mark."""
    return secret_scan.redact_secrets(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each document's token pieces lie in sequences of 2048 tokens."""
    return packing.pack_documents(docs)


STAGES = [("quality", quality_stage), ("exact_dedup", exact_stage), ("near_dedup", near_stage), ("secrets", secrets_stage), ("packing", packing_stage)]

#: SQL can express neither the classifier nor the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
