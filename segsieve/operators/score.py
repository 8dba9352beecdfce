"""Stage 4: every segment is scored by both models and dropped if the dirty one is the more probable. No shuffle."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.functions import html
from segsieve.functions.alphabet import ALPHABETS
from segsieve.operators import segments
from segsieve.operators.model import Pair, scores_of

DEFAULT = ""


def scored(segmented: DataFrame, models: Pair | dict[str, Pair], key: Column | None = None, segs: str = "segs", out: str = "lp") -> DataFrame:
    """segmented (doc_id, segs, ...) with `out`: arrays of log-probabilities, clean and dirty, aligned with segs.

    With several models, `key` names each row's; rows whose key has none take the model of the empty key, or else keep everything.
    """
    pairs = {DEFAULT: models} if isinstance(models, Pair) else models
    alphabet = ALPHABETS[next(iter(pairs.values())).alphabet]
    sent = segmented.sparkSession.sparkContext.broadcast(pairs)

    @F.pandas_udf("struct<clean: array<double>, dirty: array<double>>")
    def logs(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.DataFrame]:
        for folded, names in batches:
            clean, dirty = [None] * len(folded), [None] * len(folded)
            for name, at in names.groupby(names, dropna=False).indices.items():
                pair = sent.value.get(name, sent.value.get(DEFAULT))
                texts = [s for i in at for s in folded.iat[i]]
                a, b = pair.score(texts) if pair else ([0.0] * len(texts), [0.0] * len(texts))
                start = 0
                for i in at:
                    end = start + len(folded.iat[i])
                    clean[i], dirty[i] = a[start:end], b[start:end]
                    start = end
            yield pd.DataFrame({"clean": clean, "dirty": dirty})

    folded = F.transform(segs, lambda s: alphabet.fold(s["text"]))
    return segmented.withColumn(out, logs(folded, F.coalesce(key if key is not None else F.lit(DEFAULT), F.lit(DEFAULT))))


#: Characters that are scored by many pairs at once.
BLOCK = 1_000_000


def judged(segmented: DataFrame, models: dict[str, Pair], keep: list[str], segs: str = "segs") -> DataFrame:
    """systems, keep, texts (array<string>): a row for each different way in which the named pairs keep the segments of a row, with the names whose way it is.

    One worker a task scores all pairs, which must be of one alphabet; ties are kept.
    """
    alphabet = ALPHABETS[next(iter(models.values())).alphabet]
    sent, names = segmented.sparkSession.sparkContext.broadcast(list(models.values())), list(models)

    def ways(pdf: pd.DataFrame) -> pd.DataFrame:
        flags = np.array([a >= b for a, b in scores_of(sent.value, [s for row in pdf["_folded"] for s in row])])
        start, at, systems, texts = 0, [], [], []
        for i, row in enumerate(pdf["_texts"]):
            found, end = {}, start + len(row)
            for name, good in zip(names, flags[:, start:end], strict=True):
                found.setdefault(good.tobytes(), (good, []))[1].append(name)
            start = end
            for good, own in found.values():
                at.append(i)
                systems.append(own)
                texts.append([s for s, ok in zip(row, good, strict=True) if ok])
        return pdf[keep].iloc[at].assign(systems=systems, texts=texts)[["systems", *keep, "texts"]]

    def judge(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            block = pdf["_folded"].map(lambda row: sum(map(len, row))).cumsum() // BLOCK
            for _, part in pdf.groupby(block.to_numpy()):
                yield ways(part)

    columns = segmented.select(*keep, F.transform(segs, lambda s: s["text"]).alias("_texts"), F.transform(segs, lambda s: alphabet.fold(s["text"])).alias("_folded"))
    schema = ", ".join(["systems array<string>", *(f"{k} {columns.schema[k].dataType.simpleString()}" for k in keep), "texts array<string>"])
    return columns.mapInPandas(judge, schema)


def kept(tau: float = 0.0) -> Column:
    """The segments whose clean log-probability plus tau is not below the dirty one; ties stay."""
    return F.filter("segs", lambda s, i: F.get("lp.clean", i) + tau >= F.get("lp.dirty", i))


def assembled(df: DataFrame, tau: float = 0.0, with_markers: bool = False, extra: list[str] | None = None) -> DataFrame:
    """doc_id, text, n_segments, n_dropped."""
    left = df.withColumn("_kept", kept(tau))
    return left.select("doc_id", *(extra or []), segments.rendered(F.col("_kept"), with_markers).alias("text"), F.size("segs").alias("n_segments"), (F.size("segs") - F.size("_kept")).alias("n_dropped"))


def verdicts(df: DataFrame, tau: float = 0.0) -> DataFrame:
    """doc_id, seg_no, kind, text, lp_clean, lp_dirty, llr, is_boilerplate."""
    return df.select("doc_id", F.posexplode(F.arrays_zip("segs", F.col("lp.clean").alias("clean"), F.col("lp.dirty").alias("dirty"))).alias("i", "z")).select(
        "doc_id",
        (F.col("i") + 1).alias("seg_no"),
        F.col("z.segs.kind").alias("kind"),
        F.col("z.segs.text").alias("text"),
        F.col("z.clean").alias("lp_clean"),
        F.col("z.dirty").alias("lp_dirty"),
        (F.col("z.clean") - F.col("z.dirty")).alias("llr"),
        (F.col("z.dirty") > F.col("z.clean") + tau).alias("is_boilerplate"),
    )


def sieve_html(pages: DataFrame, models: Pair | dict[str, Pair], tau: float = 0.0, heuristics: bool = True, with_markers: bool = False) -> DataFrame:
    """Stages 1 to 4 on HTML pages. Null pages give an empty text."""
    key = None if isinstance(models, Pair) else page_language(F.col("html"))
    text = html.to_text(html.normalise(F.col("html")))
    segmented = pages.select(F.col("page_id").alias("doc_id"), segments.nested(text, heuristics=heuristics).alias("segs"), (F.lit(DEFAULT) if key is None else key).alias("_key"))
    return assembled(scored(segmented, models, F.col("_key")), tau, with_markers)


def sieve_text(docs: DataFrame, models: Pair | dict[str, Pair], key: str = "doc_id", language: str | None = None, break_on: str = "line", tau: float = 0.0, heuristics: bool = False, with_markers: bool = False) -> DataFrame:
    """Stages 3 and 4 on existing text dumps."""
    segmented = docs.select(F.col(key).alias("doc_id"), segments.nested(F.col("text"), break_on, False, heuristics).alias("segs"), (F.col(language) if language else F.lit(DEFAULT)).alias("_key"))
    return assembled(scored(segmented, models, F.col("_key")), tau, with_markers)


def page_language(page: Column) -> Column:
    return F.lower(F.regexp_extract(page, "(?i)<html[^>]*[ ]lang[ ]*=[ ]*[\"']?([a-z]+)", 1))
