"""One query for each text operator, over its whole tables, and SQL twins where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import exact, lines, lm, mixing, near, packing, quality, secrets, suffix, toxicity
from .sql import ORACLE  # noqa: F401


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = lm.backoff_scores(_table(spark, sf_dir, "documents"))
    mean = F.when(F.col("n_tokens") > 0, F.round(F.col("log_score") / F.col("n_tokens"), 6) + 0.0)
    return x.select("doc_id", "n_tokens", "n_backed_off", (F.round("log_score", 4) + 0.0).alias("log_score"), mean.alias("mean_log_score"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.find_copies(_table(spark, sf_dir, "documents"))


def op3_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = mixing.mix_sources(_table(spark, sf_dir, "documents"))
    return x.select("doc_id", F.col("m_size").alias("size"), F.col("m_source_size").alias("source_size"), F.col("m_target").alias("target"), (F.col("m_copies") * F.col("m_size")).alias("taken"))


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix.report(suffix.without_repeats(_table(spark, sf_dir, "documents"), gram=suffix.SEEK_GRAM, seek=suffix.SEEK))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = quality.judge(_table(spark, sf_dir, "documents"), columns=["doc_id"])
    counts = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return x.select("doc_id", *[F.col(f"q_{c}").alias(c) for c in counts])


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.report(secrets.find_secrets(_table(spark, sf_dir, "documents")))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = lines.dedup_lines(_table(spark, sf_dir, "documents"))
    return x.select("doc_id", F.col("l_n_lines").cast("long").alias("n_lines"), F.col("l_n_removed").cast("long").alias("n_removed"), F.sha2(F.coalesce("l_kept", F.lit("")), 256).alias("kept_sha256"))


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.digests(packing.pack(_table(spark, sf_dir, "documents"), digest=True))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = toxicity.train(docs, _table(spark, sf_dir, "labels"))
    x = toxicity.score(docs, model)
    return x.select("doc_id", (toxicity.remainder(F.col("doc_id")) == 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op10_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = near.near_join(_table(spark, sf_dir, "documents"))
    return x.select("doc_id", "class_id", "links", "class_size")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_lm_scoring": op1_lm_scoring,
    "op2_exact_dedup": op2_exact_dedup,
    "op3_mix_sources": op3_mix_sources,
    "op4_suffix_dedup": op4_suffix_dedup,
    "op5_quality_rules": op5_quality_rules,
    "op6_secret_scan": op6_secret_scan,
    "op7_line_dedup": op7_line_dedup,
    "op8_best_fit_packing": op8_best_fit_packing,
    "op9_toxicity": op9_toxicity,
    "op10_ngram_jaccard_join": op10_ngram_jaccard_join,
}
