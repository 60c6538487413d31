"""The thin queries: each applies one operator to its whole table and derives the digest columns."""

from __future__ import annotations

from collections.abc import Callable

from dpcorpus import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpcorpus.llm import decontaminate, host_rules, licenses, lines, lm_scores, ngram_join, packing, quality_pu, sql, suffix_dedup, token_files
from dpcorpus.llm.common import crc_of_id, table

Query = Callable[[SparkSession, str], DataFrame]


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op2_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = lines.drop_common_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


def op4_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = token_files.scratch_path(spark)
    manifest = token_files.write(table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("word_bpe_49k.json"), end_id=2)
    return token_files.digest(manifest)


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0, capacity=2048)


def op6_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    train = (crc_of_id(F.col("doc_id")) % 7) != 2
    out = lm_scores.score(table(spark, sf_dir, "documents"), train, order=3)
    return out.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = quality_pu.fit(docs, table(spark, sf_dir, "labels"), folds=5, held_out=0)
    held_out = (crc_of_id(F.col("doc_id")) % 5) == 0
    return quality_pu.score(docs, model, threshold=0.3).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op8_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"), length=400, keep_first=False)
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op9_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    ids = F.sha2(F.array_join("items", ",").cast("binary"), 256)
    return out.select("doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), ids.alias("items_sha256"), "contaminated")


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = host_rules.apply_rules(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (op1_license_scan, op2_ngram_jaccard_join, op3_line_dedup, op4_token_files, op5_best_fit_packing, op6_lm_scoring, op7_quality_classifier, op8_suffix_array_dedup, op9_benchmark_decontamination, op10_quality_rules)}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_license_scan": sql.licenses(),
        "op3_line_dedup": sql.lines(),
        "op9_benchmark_decontamination": sql.contamination(),
        "op10_quality_rules": sql.host_rules(),
    }
