"""What both classifiers share: the rows they learn from, and held-out marks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FOLDS = 5


def remainder(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo the number of folds; null for a null id."""
    return (F.crc32(doc_id.cast("string").cast("binary")) % FOLDS).cast("int")


def held_out(doc_id: Column) -> Column:
    return F.coalesce(remainder(doc_id) == 0, F.lit(False))


def sample(docs: DataFrame, labels: DataFrame, label: str, bound: int) -> DataFrame:
    """(text, y, part): at most `bound` labelled documents outside the held-out fold, in the order of a hash of their ids.

    part is 0 to 9, by the same hash: part 9 is kept for calibration. The bound makes the ids fit for a broadcast.
    """
    lot = F.md5(F.concat(F.lit("learn/"), F.col("doc_id").cast("string")).cast("binary"))
    ids = (
        labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull())
        .where(~held_out(F.col("doc_id")))
        .groupBy("doc_id")
        .agg(F.max(F.col(label).cast("int")).alias("y"))
        .withColumn("lot", lot)
        .orderBy("lot", "doc_id")
        .limit(bound)
    )
    part = F.expr("cast(conv(substr(lot, 25, 8), 16, 10) as bigint) % 10").cast("int")
    return docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").select("text", "y", part.alias("part"))
