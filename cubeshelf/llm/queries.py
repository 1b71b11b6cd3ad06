"""Registered queries of the training-data operators, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, decontam, langid, ngram_lm, packing, pii, quality, rans, simhash, suffix
from .tokens import vocabulary_path


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and near-duplicate class of every whole document."""
    near = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return near.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op2_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole document with its personal data replaced."""
    return pii.pseudonymise(table(spark, sf_dir, "documents")).select("doc_id", "text", "n_replaced")


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every whole document, written as coded files and read back."""
    back = rans.round_trip(spark, table(spark, sf_dir, "documents"), vocabulary_path("word_bpe_49k.json"), 1)
    return back.select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op4_backoff_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language-model score of every whole document."""
    got = ngram_lm.score(table(spark, sf_dir, "documents"))
    return got.select("doc_id", "n_words", F.round("score", 6).alias("score"))


def op6_crf_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every whole text; a third of the documents is held out from the fit."""
    docs = table(spark, sf_dir, "documents")
    model = langid.train(langid.sample(docs))
    got = langid.identify(docs.select("doc_id", "text"), model)
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) == 1
    return got.select("doc_id", held.alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))


def op7_suffix_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole document without its 400-byte strings that occur elsewhere, and what it
    holds of repeated passages of 256 bytes (some fifty short words) and more."""
    got = suffix.remove_repeats(table(spark, sf_dir, "documents"), 400)
    return got.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "n_passages", "n_passage_bytes")


#: Least probability of a grade above toxic for a document to stay.
KEEP = 0.7


def ratings_of(labels: DataFrame) -> DataFrame:
    """Grades 0 toxic, 1 poor, 2 good."""
    return labels.select("doc_id", F.when(F.col("toxic") == 1, 0).when(F.col("quality") == 0, 1).when(F.col("quality") == 1, 2).alias("grade"))


def op8_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected grade of every whole document, and whether it is kept: not toxic at odds of
    ``KEEP`` or better."""
    docs = table(spark, sf_dir, "documents")
    model = quality.fit(*quality.rated_sample(docs, ratings_of(table(spark, sf_dir, "labels"))))
    got = quality.grade(docs, model)
    tail = lambda j: F.coalesce(F.get("tails", F.lit(j - 1)), F.lit(0.0))
    return got.select("doc_id", "expected_grade", tail(1).alias("p_not_toxic"), tail(2).alias("p_good"), (tail(1) >= KEEP).alias("keep"))


def op9_multiprobe_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 10 nearest of every hundredth vector among all others."""
    return ann.search(table(spark, sf_dir, "embeddings"))


def op10_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every (document, benchmark item) pair within the item's edit budget."""
    return decontam.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's pieces in as few sequences of 1024 tokens as found."""
    packed = packing.pack(table(spark, sf_dir, "documents"), vocabulary_path("byte_bpe_50k.json"), 2, 1024)
    return packed.select("doc_id", "piece", "start", "length", F.crc32("ids").alias("ids_crc32"), "sequence_id", "offset")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_simhash_near_dedup": op1_simhash_near_dedup,
        "op2_surrogates": op2_surrogates,
        "op3_token_files": op3_token_files,
        "op4_backoff_scores": op4_backoff_scores,
        "op5_best_fit_packing": op5_best_fit_packing,
        "op6_crf_language": op6_crf_language,
        "op7_suffix_repeats": op7_suffix_repeats,
        "op8_ordinal_quality": op8_ordinal_quality,
        "op9_multiprobe_search": op9_multiprobe_search,
        "op10_benchmark_leaks": op10_benchmark_leaks,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op4_backoff_scores": ngram_lm.ORACLE_SQL,
    }
