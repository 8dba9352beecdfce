"""Systems to compare: all give (doc_id, segs) of what they keep, so that one evaluator serves all."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.functions import html
from segsieve.functions.alphabet import PAD
from segsieve.operators import gold, score, segments
from segsieve.operators.model import Pair


def plain(pages: DataFrame) -> DataFrame:
    """Everything a text browser would show: stages 1 and 2 only."""
    return segments.page_segments(pages)


def heuristics_only(pages: DataFrame) -> DataFrame:
    """Stages 1 to 3, without models."""
    return segments.page_segments(pages, heuristics=True)


def full(pages: DataFrame, models: Pair | dict[str, Pair], key: Column | None = None, tau: float = 0.0) -> DataFrame:
    segmented = pages.select(F.col("page_id").alias("doc_id"), segments.nested(html.to_text(html.normalise(F.col("html"))), heuristics=True).alias("segs"), (F.lit("") if key is None else key).alias("_key"))
    return score.scored(segmented, models, F.col("_key")).select("doc_id", score.kept(tau).alias("segs"))


def dumps(pages: DataFrame) -> DataFrame:
    """doc_id, text: the plain dump of each page, as an existing text corpus would hold it."""
    return pages.select(F.col("page_id").alias("doc_id"), html.plain_dump(html.to_text(html.normalise(F.col("html")))).alias("text"))


def full_text(pages: DataFrame, models: Pair | dict[str, Pair], tau: float = 0.0) -> DataFrame:
    """Stages 3 and 4 on the dump: marks are lost, so headings cannot be told."""
    segmented = dumps(pages).select("doc_id", segments.nested(F.col("text"), "blank", False).alias("segs"))
    return score.scored(segmented, models).select("doc_id", score.kept(tau).alias("segs"))


def link_density(pages: DataFrame, most: float = 0.5) -> DataFrame:
    """Blocks whose characters are mostly inside links go: the usual heuristic on tags that the models do without."""
    marked = F.regexp_replace(F.regexp_replace(html.normalise(F.col("html")), r"(?i)<a\b[^>]*>", PAD), r"(?i)</a[ \t\r\n]*>", "\x03")
    text = html.to_text(marked)
    parts = F.filter(F.transform(F.split(text, "\n[ \t]*\n[ \t\n]*", -1), lambda x: F.regexp_replace(F.regexp_replace(x, "[ \t\n]+", " "), "^ +| +$", "")), lambda x: x != "")

    def inside(x: Column) -> Column:
        return F.length(x) - F.length(F.regexp_replace(x, "\x02[^\x03]*\x03", "")) - 2 * (F.length(x) - F.length(F.translate(x, "\x03", "")))

    good = F.filter(parts, lambda x: inside(x) <= most * F.length(F.translate(segments.bare(x), "\x02\x03", "")))
    return pages.select(F.col("page_id").alias("doc_id"), F.transform(good, lambda x: F.struct(segments.label(F.translate(x, "\x02\x03", "")).alias("kind"), F.translate(segments.bare(x), "\x02\x03", "").alias("text"))).alias("segs"))


@dataclass(frozen=True)
class System:
    """A way to clean pages: with models or without, with the rules for canned blocks, on the page or on its plain dump."""

    name: str
    models: Pair | dict[str, Pair] | None = None
    heuristics: bool = False
    dump: bool = False


def side_by_side(pages: DataFrame, systems: list[System], marks: bool = False, key: Column | None = None, keep: list[str] | None = None) -> DataFrame:
    """system, doc_id, keep, out_words, gold_words of all systems: pages are rendered once, scored in one pass, and meet their gold in their own row.

    With marks, a system of neither models nor rules has none.
    """
    from segsieve.operators.evaluate import marked, words

    keep = keep or []
    text = html.to_text(html.normalise(F.col("html")))
    one = gold.with_article(pages).select(F.col("page_id").alias("doc_id"), *keep, (F.lit("") if key is None else key).alias("_key"), text.alias("_text"), "_gold")
    one = one.withColumn("_page", segments.nested(F.col("_text")))
    if any(s.dump for s in systems):
        one = one.withColumn("_dump", segments.nested(html.plain_dump(F.col("_text")), "blank", False))
    for i, s in enumerate(systems):
        if s.models is not None:
            one = score.scored(one, s.models, F.col("_key"), "_dump" if s.dump else "_page", f"_lp{i}")

    def kept(i: int, s: System) -> Column:
        def good(seg: Column, at: Column) -> Column:
            out = F.lit(True)
            if s.heuristics:
                out = out & ~segments.is_bar_block(seg["text"]) & ~segments.is_known_block(seg["text"])
            return out if s.models is None else out & (F.get(f"_lp{i}.clean", at) >= F.get(f"_lp{i}.dirty", at))

        return F.filter("_dump" if s.dump else "_page", good)

    def sequence(segs: Column, plain: bool = False) -> Column:
        if not marks:
            return words(segments.rendered(segs))
        return F.filter(marked(segs), lambda w: ~w.isin("<p>", "<h>", "<l>")) if plain else marked(segs)

    each = [F.struct(F.lit(s.name).alias("system"), sequence(kept(i, s), s.models is None and not s.heuristics).alias("out_words")) for i, s in enumerate(systems)]
    return one.select("doc_id", *keep, F.explode(F.array(*each)).alias("s"), sequence(F.col("_gold")).alias("gold_words")).select("s.system", "doc_id", *keep, "s.out_words", "gold_words")


def many(pages: DataFrame, models: dict[str, Pair]) -> DataFrame:
    """systems, doc_id, out_words, gold_words of many full systems: a row for each different result of a page, with the names of those that gave it."""
    from segsieve.operators.evaluate import words

    one = gold.with_article(pages).select(F.col("page_id").alias("doc_id"), segments.nested(html.to_text(html.normalise(F.col("html"))), heuristics=True).alias("_page"), words(segments.rendered(F.col("_gold"))).alias("gold_words"))
    return score.judged(one, models, ["doc_id", "gold_words"], "_page").select("systems", "doc_id", words(F.array_join("texts", "\n")).alias("out_words"), "gold_words")


def compared(system: str, kept: DataFrame, truth: DataFrame, marks: bool = False) -> DataFrame:
    """system, doc_id, out_words, gold_words. Both sides come from one table by one key, so the join needs one exchange each."""
    from segsieve.operators.evaluate import marked, words

    def sequence(segs: Column) -> Column:
        return marked(segs) if marks else words(segments.rendered(segs))

    return kept.select("doc_id", sequence(F.col("segs")).alias("out_words")).join(truth.select("doc_id", sequence(F.col("segs")).alias("gold_words")), "doc_id").select(F.lit(system).alias("system"), "doc_id", "out_words", "gold_words")
