"""A corpus pipeline: quality, line dedup, near-duplicates, decontamination, packing.

Every stage takes (spark, docs, sf_dir) and gives the columns of `documents`, the last one the pieces of
packed sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.llm import decontam, linededup, neardup, packing, quality
from livejoin.llm.registry import MIN_SITES, tokenizer_path
from livejoin.llm.store import materialise, tidy

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
REJECT_BELOW = 0.3  # a document goes when its probability of good quality is lower


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject; each row is judged where it is read."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality.good_documents(docs, labels, REJECT_BELOW).select(*COLUMNS)


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that many sites share; those left without any text go."""
    cleaned = linededup.remove_boilerplate(docs, MIN_SITES)
    emptied = (F.col("n_removed") > 0) & (F.trim(F.col("text")) == "")
    return cleaned.where(~F.coalesce(emptied, F.lit(False))).select(*[F.length("text").cast("long").alias(c) if c == "n_chars" else F.col(c) for c in COLUMNS])


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group (five-word shingles), the one with the smallest id."""
    tidy(spark)
    members = neardup.near_duplicates(docs, size=5, percent=80)
    gone = materialise(members.where(~F.col("kept")).select(F.col("doc_id").alias("__id")))
    return docs.join(gone, docs["doc_id"] == gone["__id"], "left_anti").select(*COLUMNS)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no window of a benchmark item occurs."""
    tidy(spark)
    return decontam.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select(*COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the packed sequences."""
    tidy(spark)
    return packing.pack_documents(docs, tokenizer_path())


STAGES = [("quality", keep_quality), ("line_dedup", drop_boilerplate), ("near_duplicates", drop_near_duplicates), ("decontamination", drop_contaminated), ("packing", pack)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each written as Parquet and read again by the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(*COLUMNS)
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)


#: Classifier and tokenizer are beyond SQL; the tests look at each stage's columns, row counts and ids only.
ORACLE_SQL = None
