"""From raw documents to packed sequences: five stages, each one corpus operator.

Every stage but the last returns the columns of ``documents``; its result is
written as Parquet and read again as the next stage's input.

Defined results: the stages take any nulls, empty and very long texts, repeated rows
and further columns, as their operators state; a null text fails the quality rules;
rows without an id pass the near-duplicate stage; empty tables give empty tables.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternspark.llm import line_dedup, packing, quality, simhash, toxicity
from patternspark.llm.tables import table
from patternspark.storage import durable


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules or line depletion reject go."""
    return quality.keep_quality(docs)


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ordinal model calls toxic go."""
    return toxicity.drop_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def site_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that a host repeats are cut; every document stays.  Copies count as one page."""
    cut = line_dedup.drop_site_lines(docs, distinct_texts=True).drop("_dropped")
    return cut.withColumn("n_chars", F.char_length("text").cast("long"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class stays, that with the smallest id."""
    return simhash.keep_one_per_class(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with their places in sequences."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("toxicity", toxicity_filter),
    ("line_dedup", site_lines),
    ("simhash_near_dedup", near_duplicates),
    ("best_fit_packing", best_fit_packing),
]

#: The trained model and the tokeniser have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
