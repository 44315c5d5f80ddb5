"""The corpus pipeline: stages over `documents`, each written as Parquet and read again as the next one's input.

Every stage but the last returns the columns of documents. SQL can express neither the first stage's learned profiles
nor the last one's packing, so ORACLE_SQL is None and tests hold the pipeline against a plain Python version.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.llm.common import written
from quadlets.llm.op01_substring_dedup import substring_dedup
from quadlets.llm.op02_near_dedup import near_duplicates
from quadlets.llm.op04_decontamination import decontaminate
from quadlets.llm.op07_language_id import held_out, language_id
from quadlets.llm.op08_packing import pack

ORACLE_SQL = None


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the profiles tell; null texts, texts without a letter, and texts that share no n-gram
    with any language's profile go. Where no language could be learned, all texts with letters stay."""
    return language_id(docs, ~held_out(), told="__told").where("__told").select(*docs.columns)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that five-word shingles link at a similarity of 0.8, the one with the least doc_id."""
    kept = near_duplicates(docs, shingle=5, percent=80).where("kept").select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("__id")), "left_semi")


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words and more that a document with a smaller doc_id has; documents of which nothing stays go."""
    rest = tuple(c for c in docs.columns if c not in ("text", "n_words", "n_removed", "spans", "kept_text"))
    cut = substring_dedup(docs, carry=(*rest, "text"))
    text = F.when(F.col("n_removed") == 0, F.col("text")).otherwise(F.col("kept_text"))
    cut = cut.where("n_removed = 0 or n_removed < n_words").withColumn("text", text)
    if "n_chars" in docs.columns:
        cut = cut.withColumn("n_chars", F.when(F.col("n_removed") == 0, F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType))
    return cut.select(*(c for c in docs.columns if c in (*rest, "text")))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which 5 % of the words or more lie in 13-word windows of benchmark items go."""
    return decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).where(~F.col("contaminated")).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 1024 tokens."""
    return pack(docs)


STAGES = [
    ("language_id", keep_known_languages),
    ("near_dedup", keep_one_of_near_copies),
    ("substring_dedup", drop_repeated_passages),
    ("decontamination", drop_contaminated),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir; returns what the last one makes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
