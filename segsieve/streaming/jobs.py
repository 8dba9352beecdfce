"""Streams: cleaning of arriving pages, counts that grow, windows over events, duplicates and late rows, and a drift monitor."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from segsieve.functions.alphabet import LEXICAL
from segsieve.operators import ngrams, score, segments
from segsieve.operators.model import Pair
from segsieve.sources.tables import SCHEMAS


def page_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(SCHEMAS["pages"]).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def clean_stream(pages: DataFrame, models: Pair | dict[str, Pair], out: str, checkpoint: str) -> StreamingQuery:
    """Cleaned pages as they come: the same stateless plan as the batch."""
    return score.sieve_html(pages, models).writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


def count_stream(pages: DataFrame, n: int, name: str, checkpoint: str) -> StreamingQuery:
    """n-gram counts of all pages so far, in a table in memory."""
    segs = pages.select(F.explode(segments.nested(F.coalesce("html", F.lit("")))).alias("s")).select(LEXICAL.fold(F.col("s.text")).alias("folded"))
    counts = segs.select(F.explode(ngrams.grams(F.col("folded"), n)).alias("g")).groupBy("g").agg(F.count(F.lit(1)).alias("cnt"))
    return counts.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode("complete").trigger(availableNow=True).start()


def windowed(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts by tumbling or sliding window; rows later than the watermark are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", size, slide) if slide else F.window("ts", size)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))


def without_repeats(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Each event once, as long as its copies come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


DRIFT = "host string, n_pages long, n_segments long, n_dropped long, share double"


def drift(cleaned: DataFrame) -> DataFrame:
    """Running share of dropped segments by host, from (host, n_segments, n_dropped) rows; the state is three numbers a host."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        pages, total, gone = state.get if state.exists else (0, 0, 0)
        for pdf in batches:
            pages, total, gone = pages + len(pdf), total + int(pdf["n_segments"].sum()), gone + int(pdf["n_dropped"].sum())
        state.update((pages, total, gone))
        yield pd.DataFrame({"host": [key[0]], "n_pages": [pages], "n_segments": [total], "n_dropped": [gone], "share": [gone / total if total else 0.0]})

    return cleaned.groupBy("host").applyInPandasWithState(update, DRIFT, "n_pages long, n_segments long, n_dropped long", "update", GroupStateTimeout.NoTimeout)
