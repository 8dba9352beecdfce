"""Stage 3: invalid characters, canned blocks, segments and their labels. Nested per document, so that nothing is shuffled."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.functions import html

INVALID = r"[\x00-\x08\x0B-\x1F\x7F\x{FFFD}]"
MIN_BARS = 2

# Blocks that are canned by their wording, as (name, pattern) pairs.
RULES = [
    ("copyright", r"(?i)^(©|\(c\) |copyright )"),
    ("rights", r"(?i)all rights reserved"),
    ("top", r"(?i)^(back to top|skip to content|print this page)$"),
]
BULLET = r"^[*+•o-] "
ENUMERATED = r"^([0-9]{1,3}[.)]|\([a-zA-Z0-9]\)) "


def strip_invalid(col: Column) -> Column:
    """Controls other than tab and line feed, and the replacement character."""
    return F.regexp_replace(col, INVALID, "")


def count_bars(col: Column) -> Column:
    return F.length(col) - F.length(F.replace(col, F.lit("|"), F.lit("")))


def is_bar_block(col: Column, min_bars: int = MIN_BARS) -> Column:
    return count_bars(col) >= min_bars


def is_known_block(col: Column, rules: list[tuple[str, str]] = RULES) -> Column:
    return reduce(lambda a, b: a | b, [F.rlike(col, F.lit(p)) for _, p in rules])


def is_bullet(col: Column) -> Column:
    return F.rlike(col, F.lit(BULLET))


def is_enumerated(col: Column) -> Column:
    return F.rlike(col, F.lit(ENUMERATED))


def label(col: Column, markers: bool = True) -> Column:
    """p, h or l; without markers headings cannot be told."""
    listed = is_bullet(col) | is_enumerated(col)
    if not markers:
        return F.when(listed, "l").otherwise("p")
    return F.when(F.startswith(col, F.lit(html.HEADING)), "h").when(F.startswith(col, F.lit(html.ITEM)) | listed, "l").otherwise("p")


def _tidy(col: Column) -> Column:
    return F.trim(F.regexp_replace(col, "[ \t\n]+", " "))


def pieces(text: Column, break_on: str = "blank") -> Column:
    """array<string>: paragraphs between blank lines, or lines; `auto` takes lines where a text has no blank line."""
    clean = strip_invalid(F.coalesce(text, F.lit("")))
    blank, line = F.split(clean, "\n[ \t]*\n[ \t\n]*", -1), F.split(clean, "\n", -1)
    parts = {"blank": blank, "line": line, "auto": F.when(F.rlike(clean, F.lit("\n[ \t]*\n")), blank).otherwise(line)}[break_on]
    return F.filter(F.transform(parts, _tidy), lambda x: (x != "") & (x != html.HEADING) & (x != html.ITEM))


def bare(col: Column) -> Column:
    """A segment without its marks."""
    return F.translate(col, html.HEADING + html.ITEM, "")


def nested(text: Column, break_on: str = "blank", markers: bool = True, heuristics: bool = False) -> Column:
    """array<struct<kind, text>>; with heuristics, without bar blocks and known blocks."""
    parts = pieces(text, break_on)
    if heuristics:
        parts = F.filter(parts, lambda x: ~is_bar_block(bare(x)) & ~is_known_block(bare(x)))
    return F.transform(parts, lambda x: F.struct(label(x, markers).alias("kind"), bare(x).alias("text")))


def page_segments(pages: DataFrame, heuristics: bool = False) -> DataFrame:
    """doc_id, segs of HTML pages."""
    text = html.to_text(html.normalise(F.col("html")))
    return pages.select(F.col("page_id").alias("doc_id"), nested(text, heuristics=heuristics).alias("segs"))


def text_segments(docs: DataFrame, key: str = "doc_id", break_on: str = "line", heuristics: bool = False) -> DataFrame:
    """doc_id, segs of existing text dumps."""
    return docs.select(F.col(key).alias("doc_id"), nested(F.col("text"), break_on, False, heuristics).alias("segs"))


def rows(segmented: DataFrame) -> DataFrame:
    """doc_id, seg_no (from 1), kind, text, one row per segment."""
    return segmented.select("doc_id", F.posexplode("segs").alias("i", "s")).select("doc_id", (F.col("i") + 1).alias("seg_no"), "s.kind", "s.text")


def rendered(segs: Column, with_markers: bool = False) -> Column:
    """One segment per line, with its label in front if wanted."""
    return F.array_join(F.transform(segs, lambda s: F.concat(F.lit("<"), s["kind"], F.lit("> "), s["text"]) if with_markers else s["text"]), "\n")
