"""Sources and sinks: the given tables under fixed schemas, text dumps, raw bytes, and cleaned output."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segsieve.functions import html

SCHEMAS = {
    "pages": "page_id bigint, url string, html string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
    "benchmark": "item_id bigint, text string",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; those of the method under a fixed schema, so that nothing is inferred."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS and name not in ("labels", "events") else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """df over all cores: a small table lies in fewer pieces than there are cores, a large one stays as it lies."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df if df.rdd.getNumPartitions() >= cores else df.repartition(cores)


def text_files(spark: SparkSession, path: str, whole: bool = True) -> DataFrame:
    """doc (the file's path), text: a document a file, or a line."""
    return spark.read.text(path, wholetext=whole).select(F.col("_metadata.file_path").alias("doc"), F.col("value").alias("text"))


def byte_pages(spark: SparkSession, path: str) -> DataFrame:
    """url (the file's path), html of files whose charset they declare themselves."""
    return spark.read.format("binaryFile").load(path).select(F.col("path").alias("url"), html.decode_bytes(F.col("content")).alias("html"))


def json_pages(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMAS["pages"]).json(path)


def csv_pages(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMAS["pages"]).csv(path, header=True, multiLine=True, escape='"')


def write_clean(cleaned: DataFrame, path: str, form: str = "parquet", by: list[str] | None = None) -> None:
    """Cleaned documents, partitioned by columns such as a language; as text, the text column alone."""
    out = cleaned.select("text") if form == "text" else cleaned
    writer = out.write.mode("overwrite").format(form)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_rejected(rejected: DataFrame, path: str) -> None:
    """Pages that the guard set aside, with their size."""
    rejected.withColumn("n_chars", F.length("html")).write.mode("overwrite").parquet(path)


def run_only(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()
