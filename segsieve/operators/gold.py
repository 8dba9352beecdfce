"""Gold standard of the given pages: the text of the one article element. The only module that may look at page structure."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.functions import html
from segsieve.operators import segments

ARTICLE = r"(?is)<article\b.*?</article[ \t\r\n]*>"
FOLDS = 10


def with_article(pages: DataFrame) -> DataFrame:
    """pages with `_gold`: the segments of the article."""
    article = F.regexp_extract(F.col("html"), ARTICLE, 0)
    return pages.withColumn("_gold", segments.nested(html.to_text(html.normalise(article))))


def gold_segments(pages: DataFrame) -> DataFrame:
    """doc_id, segs of the article, through the same stages as the whole page."""
    article = F.regexp_extract(F.col("html"), ARTICLE, 0)
    return pages.select(F.col("page_id").alias("doc_id"), segments.nested(html.to_text(html.normalise(article))).alias("segs"))


def raw_and_gold(pages: DataFrame) -> DataFrame:
    """doc_id, raw, gold: both segment arrays in one row, so that no later step has to join them."""
    article = F.regexp_extract(F.col("html"), ARTICLE, 0)
    return pages.select(
        F.col("page_id").alias("doc_id"),
        segments.nested(html.to_text(html.normalise(F.col("html")))).alias("raw"),
        segments.nested(html.to_text(html.normalise(article))).alias("gold"),
    )


def fold(key: Column, k: int = FOLDS) -> Column:
    return F.pmod(key, F.lit(k)).cast("int")


def adjudicate(a: DataFrame, b: DataFrame, c: DataFrame) -> DataFrame:
    """doc_id, seg_no, keep: where two annotators agree, theirs; elsewhere the third's. Null where nobody decides."""
    keys = ["doc_id", "seg_no"]
    both = a.select(*keys, F.col("keep").alias("a")).join(b.select(*keys, F.col("keep").alias("b")), keys, "full").join(c.select(*keys, F.col("keep").alias("c")), keys, "left")
    return both.select(*keys, F.when(F.col("a").eqNullSafe(F.col("b")), F.col("a")).otherwise(F.col("c")).alias("keep"))


def inside_gold(pages: DataFrame) -> DataFrame:
    """doc_id, seg_no, kind, text, in_gold of every segment of the whole page. A text stands in both or in neither."""
    both = raw_and_gold(pages)
    texts = F.transform("gold", lambda s: s["text"])
    return both.select("doc_id", F.posexplode("raw").alias("i", "s"), texts.alias("g")).select("doc_id", (F.col("i") + 1).alias("seg_no"), "s.kind", "s.text", F.array_contains("g", F.col("s.text")).alias("in_gold"))
