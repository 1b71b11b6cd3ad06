"""Cleaning pipeline over ``documents``: five stages, each written and reread.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the
columns of ``documents``, and every stage works on what its predecessor kept.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeshelf.llm import decontam, langid, packing, pii, simhash
from cubeshelf.llm.common import drop_stage, possible, stage
from cubeshelf.llm.tokens import vocabulary_path

#: Share of a document's words that its language has at least.
LEAST_SHARE = 0.5


def keep_known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the random field can tell: those without a letter go, and those
    in which no language has a share of ``LEAST_SHARE`` of the words. Working columns are the
    stage's own, whatever the table's columns are called."""
    model = langid.train(langid.sample(docs))
    told = langid.identify(docs.select(F.struct(*docs.columns).alias("row"), "text"), model)
    return told.where(f"lang_pred <> 'und' and lang_score >= {LEAST_SHARE}").select("row.*")


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of smallest doc_id of each class of texts alike to 0.8 in five-word
    shingles. A null doc_id stays; rows that share a doc_id are one document. Texts that surely
    stay are not shuffled."""
    near = simhash.similar_documents(docs, words=5, similarity=0.8)
    extra = stage(near.where("doc_id <> component_id").select("doc_id").distinct(), "extra")
    asked, kept = possible(docs, "doc_id", extra)
    return kept.unionAll(asked.join(extra, "doc_id", "left_anti").select(*docs.columns))


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item within its edit budget. A row is judged by its own
    text, known by a hash of doc_id and text, so null and repeated doc_ids are no exception."""
    row = F.xxhash64("doc_id", "text")
    leaks = decontam.find_leaks(docs.select(row.alias("doc_id"), "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    gone = leaks.select(F.col("doc_id").alias("leak")).distinct()
    return docs.join(gone, row == F.col("leak"), "left_anti").select(*docs.columns)


def replace_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced and their length brought up to date."""
    return pii.pseudonymise(docs).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences of 1024 tokens."""
    packed = packing.pack(docs, vocabulary_path("byte_bpe_50k.json"), 2, 1024)
    return packed.select("doc_id", "piece", "start", "length", F.crc32("ids").alias("ids_crc32"), "sequence_id", "offset")


STAGES = [
    ("language_id", keep_known_language),
    ("near_dedup", keep_one_of_near_copies),
    ("decontamination", drop_leaks),
    ("pii", replace_personal_data),
    ("packing", pack_sequences),
]

#: Fingerprints, edit distances and tokens are beyond SQL; tests hold the rows against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; between stages the documents are written and reread."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    done: list[DataFrame] = []
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
        drop_stage(*done)
        done = [docs]
    return STAGES[-1][1](spark, docs, sf_dir)
