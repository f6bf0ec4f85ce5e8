"""The corpus pipeline: toxicity, language ID, near copies, best-fit packing.

Each stage is a function of (spark, docs, sf_dir); its result is written as Parquet and read again as the
next one's docs. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from roadstate.llm import langid, nearcopies, packing, toxicity
from roadstate.llm.registry import language_model, toxicity_model
from roadstate.runtime import materialize, read_table


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects the documents that score 0.7 or more for toxicity."""
    return toxicity.drop_toxic(docs, toxicity_model(docs, read_table(spark, sf_dir, "labels")))


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects the documents that have no letter to tell a language by."""
    return langid.keep_known(docs, language_model(docs))


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the smallest id of every group of near copies (five words, similarity 0.8 or more)."""
    return nearcopies.keep_first(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bins of 8,192 bytes, without two documents of a source or two copies in one."""
    return packing.pack(docs)


STAGES = [("toxicity", clean), ("language", known_language), ("near_copies", without_near_copies), ("packing", packed)]

#: The stages hold trained models and a component search: no SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
