"""The corpus pipeline: language ID, exact dedup, near-duplicate dedup, benchmark decontamination, packing.

Every stage takes (spark, docs, sf_dir) and works on all that the one before it kept; what it returns is written as Parquet in
the shared folder and read again for the next. All but the last return the columns of documents.

In every stage: an empty table gives an empty table; rows may repeat and are judged each; further columns are carried, whatever
their names; texts may be of any length, as all work goes slice by slice; a null doc_id is allowed. What null and empty texts do is
said at each stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from modelsweep.llm import decontamination, exact_dedup, language_id, near_dup, packing
from modelsweep.llm.common import documents, materialise
from modelsweep.ship import ship


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is recognised; rejected ones go, and so do null texts and those without a letter."""
    ship(spark)
    return language_id.keep_known(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts (case of A-Z aside) the row with the largest doc_id (null is the smallest). Null and empty texts are equal."""
    ship(spark)
    return exact_dedup.drop_copies(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class, the one with the smallest doc_id (null is the largest). Texts without words stay."""
    ship(spark)
    return near_dup.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no item of the benchmark. Null and empty texts hold none; null and empty items match nothing."""
    ship(spark)
    return decontamination.clean(docs, documents(spark, sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the documents in their training sequences. A null or empty text is one piece, its end id."""
    ship(spark)
    return packing.pack(docs)


STAGES = [("language", language), ("exact", exact), ("near", near), ("decontaminate", decontaminate), ("pack", packed)]
#: Language ID, near-duplicate classes and tokenisation can't be said in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
