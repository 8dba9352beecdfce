"""A training corpus from raw documents: five stages, each written as Parquet and read again before the next.

Cases, for every stage: an empty table gives no rows; all but the last keep the columns of their input, whatever their names; very long texts are handled whole.
What else a stage does with nulls and repeated rows is said in its own words.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from segsieve.llm import decontaminate, line_dedup, near_dup, packing, quality
from segsieve.llm.common import passing, written

TABLE = "documents"


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the classifier, trained on the labels of these documents, rejects.

    Null and empty texts are judged by the classifier's bias; repeated rows alike; a null id has no label but is judged. Without labels of both classes all have one score.
    """
    return quality.accepted(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def line_chunks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes repeated multi-line chunks and passages of over 50 words; every document stays, if need be with an empty text.

    A null text stays null; rows equal in id and text count as one document; null ids come first in the order of occurrences.
    """
    return line_dedup.dedup_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies: five-word shingles, similarity of 0.8 or more.

    Documents without words, null texts among them, have nothing to compare and all stay; of repeated rows, and of copies without ids, one stays.
    """
    return near_dup.one_of_each(docs, width=5, num=4, den=5)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the benchmark contaminates. Null and empty texts are clean; repeated rows are judged alike."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per document with its place: bucket, batch and slot. Null and empty texts have no tokens; repeated rows have places of their own."""
    return packing.pack(docs)


STAGES = [
    ("quality", quality_classifier),
    ("line_dedup", line_chunks),
    ("near_dup", near_duplicates),
    ("decontamination", benchmark),
    ("packing", packed),
]

#: SQL expresses neither the classifier nor the near-duplicate join; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/{TABLE}.parquet")
    for name, stage in STAGES:
        with passing(spark) as kept:
            docs = kept(written(stage(spark, docs, sf_dir), f"pipeline-{name}"))
    return docs
