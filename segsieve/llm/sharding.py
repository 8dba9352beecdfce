"""Proportional stratified interleaving: every shard gets the mixture of sources that the whole table has.

Rows of a source are put in a seeded random order; a row of rank r among n gets the fractional rank (r + u) / n, where u, from 0 to 1, is drawn for
each source: many sources of one row or two spread over the whole range. In the order of fractional ranks each stretch holds the sources in
proportion, and cutting it into equal stretches gives shards whose row counts differ by one at most (law `rows`). DataFrame functions
only. Texts are not shuffled: only ids, sizes and checksums are, from a table that is written once.

Cases: a null source is a stratum of its own; a null text counts no bytes and has checksum 0; very long texts count whole; null or repeated ids are
allowed: rows without an id are told apart by their place in the input, rows equal in every column used are interchangeable; an empty table gives no
rows; other columns are not returned.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segsieve.llm.common import fine_bucket, place_of, ranked, utf8_size, written

SEED = "segsieve-1"
#: Rows of a bucket that one task sorts; a table has 256 buckets at least.
BUCKET_ROWS = 100_000
OVERHEAD = 8


def shards(docs: DataFrame, n_shards: int = 24, by: str = "source", seed: str = SEED) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard (null: this law moves rows when a shard is added) and the stratum."""
    buckets = max(256, docs.count() // BUCKET_ROWS)
    crc = F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    rows = docs.select(
        "doc_id",
        (utf8_size(F.col("text")) + OVERHEAD).alias("size"),
        crc.alias("text_crc32"),
        F.when(F.col(by).isNull(), F.lit("0")).otherwise(F.concat(F.lit("1"), F.col(by))).alias("stratum"),
        F.md5(F.concat_ws("/", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), crc.cast("string"), place_of("doc_id")).cast("binary")).alias("lot"),
    )
    rows = written(rows, "shard-rows").withColumn("coarse", fine_bucket(F.col("lot"), buckets))
    within = ranked(rows, ["stratum"], "coarse", ["lot", "doc_id", "text_crc32", "size"], "r", "n")
    own = (F.conv(F.substring(F.md5(F.col("stratum").cast("binary")), 1, 8), 16, 10).cast("double") + 0.5) / 2.0**32
    along = within.withColumn("frac", (F.col("r") + own) / F.col("n")).withColumn("stretch", F.floor(F.col("frac") * buckets))
    placed = ranked(along, [], "stretch", ["frac", "stratum", "lot", "doc_id", "text_crc32", "size"], "g", "all_rows")
    shard = F.expr(f"g * {n_shards} div all_rows")
    return placed.withColumn("shard", shard).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("rows").alias("law"),
        F.col("shard").cast("int").alias("shard"),
        F.expr(f"g - (shard * all_rows + {n_shards - 1}) div {n_shards}").cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
        F.when(F.col("stratum") != "0", F.expr("substr(stratum, 2)")).alias("source"),
    )
