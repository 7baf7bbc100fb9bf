"""The operators as named queries over the given tables."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from tensorspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import content_sort, forest, hdlang, nnpu, packing, pii, quality, repeats, rollups, wfst
from .base import scratch, table

PIECE_MODEL = "piece_bpe_32k.model"
COUNT_MODEL = "byte_bpe_50k.tiktoken"
PACK_MODEL = "word_bpe_49k.json"


def op1_sentencepiece_wfst(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wfst.encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path(PIECE_MODEL))


def op2_content_sort_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return content_sort.exact_duplicates(table(spark, sf_dir, "documents"))


def op3_pu_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nnpu.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op4_token_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    ledger = rollups.TokenLedger(spark, f"{scratch(spark)}/ledger-{uuid.uuid4().hex}")
    counter = rollups.byte_bpe_counter(_tokenizer_assets.path(COUNT_MODEL))
    return rollups.maintained(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), counter, "byte_bpe_50k", ledger)


def op5_hyperdimensional_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hdlang.identify(table(spark, sf_dir, "documents"))


def op6_vector_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Instruction data: the first quarter of a document is its prompt, which bears no loss; three limits hold together."""
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path(PACK_MODEL), segments=64, loss=1920, loss_of=packing.after_prompt)


def op7_quality_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.apply_policy(quality.ledger(table(spark, sf_dir, "documents")))


def op8_forest_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forest.jaccard_join(table(spark, sf_dir, "documents"))


def op9_repeated_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.repeated_parts(table(spark, sf_dir, "documents"))


def op10_disclosure_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.personal_data(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_sentencepiece_wfst, op2_content_sort_dedup, op3_pu_toxicity, op4_token_rollups, op5_hyperdimensional_language, op6_vector_packing, op7_quality_ledger, op8_forest_jaccard, op9_repeated_units, op10_disclosure_pii)}


def oracle_sql() -> dict[str, str]:
    return {"op2_content_sort_dedup": content_sort.SQL, "op7_quality_ledger": quality.SQL}
