"""The corpus pipeline: what is left of `documents` after five stages, and its tokens."""

from __future__ import annotations

from trajengine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from trajengine.llm import bpe, mixing, neardup, pii, toxicity
from trajengine.llm.common import settle, table
from trajengine.llm.queries import pii_key

#: Target weights of the mixing stage, whatever the input's mixture is. Of documents that are good with a posterior of
#: KEEP or more none goes; the budget is the one that leaves the good tokens as many as they are.
WEIGHTS, BUDGET, MOST, KEEP = {"good": 0.95, "poor": 0.05}, "good", 2.0, 0.5


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score 0.5 or more for toxicity go."""
    return toxicity.keep_clean(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near-duplicates stays: five-word shingles, 0.8 or more."""
    return neardup.keep_one(docs, width=5, percent=80)


def hide_personal_values(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal numbers, dates and addresses become pseudonyms; n_chars stays that of the source."""
    return pii.pseudonymise(docs, pii_key(spark))


def mix_domains(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows are left out or repeated by the rates that meet the target weights."""
    return mixing.apply_rates(docs, mixing.document_rates(docs, table(spark, sf_dir, "labels"), targets=WEIGHTS, budget=BUDGET, most=MOST, keep=KEEP))


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids and counts of each document's tokens, and digests of the ids and of what they decode to."""
    return bpe.encode_documents(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [("toxicity", drop_toxic), ("near_duplicates", drop_near_duplicates), ("personal_values", hide_personal_values), ("mixing", mix_domains), ("tokens", tokenise)]

#: No stage but the last row-wise ones has SQL; tests/llm tests the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
