"""The registered queries of this subpackage: thin, each over its whole table by production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajengine.llm import bpe, fingerprint, mixing, neardup, oracles, pii, quality, rules, suffix_dedup, token_counts, toxicity
from trajengine.llm.common import held_out, table

#: The secret of the registered queries where the session names none; real data need their own.
PII_KEY = "trajengine-demo-key"


def pii_key(spark: SparkSession) -> str:
    return spark.conf.get("spark.trajengine.pii.key", PII_KEY)


def op1_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pii.pseudonymise(docs, pii_key(spark), count_col="n_replaced")


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from trajengine import _tokenizer_assets

    return bpe.encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, keep_ids=False)


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from trajengine import _tokenizer_assets

    counted = token_counts.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 2048).alias("over_limit"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score_documents(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op5_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.compare_with_next(table(spark, sf_dir, "documents"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = quality.score_documents(docs, quality.learn(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.document_rates(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), width=4, percent=80)


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    judged = rules.judge(docs, rules.learn(docs, table(spark, sf_dir, "labels")))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digests(suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"), length=100))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_pseudonyms, op2_byte_bpe, op3_token_counts, op4_toxicity, op5_fingerprints, op6_quality, op7_mixing, op8_near_duplicates, op9_quality_rules, op10_suffix_dedup, pipeline)}
#: The others learn from labels, hash or encode in ways that SQL lacks; tests/llm holds them against brute force.
ORACLES: dict[str, str] = {"op8_near_duplicates": oracles.NEAR_DUPLICATES, "op10_suffix_dedup": oracles.REPEATS}
