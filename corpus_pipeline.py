"""The corpus pipeline: stages over documents, each written as Parquet and reread by the next.

language ID (documents without a letter, or whose language is doubtful, go) -> MinHash near-dedup (the least doc_id of each
group stays) -> suffix-array dedup (repeated 200-byte strings are cut out of texts) -> benchmark decontamination (documents
that hold a test item go) -> SentencePiece (ids of what is left).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from infoclust.llm import decontaminate, language, minhash, pieces, repeats
from infoclust.llm.common import written

#: A language is doubtful below this posterior.
MIN_SCORE = 0.5


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text has a letter and a language that the model is sure of, each judged by its own text; learns from the
    documents it is given. A row without a doc_id is judged like any other."""
    return language.confident(docs, MIN_SCORE)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each near-duplicate group (five-word shingles, .8); of rows equal in id and text
    one stays, and all rows without an id."""
    return minhash.deduplicated(docs, k=5, percent=80)


def repeat_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, its text without the bytes of 200-byte strings that start anywhere else; n_chars is counted anew."""
    return repeats.without_repeats(docs).withColumn("n_chars", F.char_length("text").cast("long")).select(docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_pieces, piece_ids, ids_crc32, round_trip, decoded_sha256) of every document left."""
    return pieces.coded(docs)


STAGES = [
    ("language_id", language_id),
    ("near_dedup", near_dedup),
    ("repeat_dedup", repeat_dedup),
    ("decontamination", decontamination),
    ("encoding", encoding),
]

#: Training a classifier, suffix arrays and tokenizers can't be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and reread."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
