"""Documents to packed sequences: language, exact copies, near copies, personal data, packing."""

from __future__ import annotations

from tensorspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from tensorspark.llm import content_sort, forest, hdlang, packing, pii
from tensorspark.llm.base import stored, table


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language is found; those without letters go. Empty tables stay empty."""
    return hdlang.keep_identified(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group of equal texts."""
    return content_sort.drop_exact_duplicates(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group linked at a Jaccard similarity of 0.8 on five words."""
    return forest.keep_one_of_each(docs)


def personal(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data and disclosing terms generalised in text."""
    return pii.sanitise(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the packed sequences."""
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("language", language), ("exact_dedup", exact), ("near_dedup", near), ("pii", personal), ("packing", packed)]

#: Learned profiles, sketches and tokenizers are beyond SQL; a test holds the documents that run() keeps against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
