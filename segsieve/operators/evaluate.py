"""Measures: words, alignments, precision, recall and F by file and system, significance, histograms, segment marks, ranks."""

from __future__ import annotations

import difflib
import math
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.functions.ordered import running, value_bucket


def words(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), "[ \t\r\n]+", -1), lambda w: w != "")


def matched_difflib(a: list[str], b: list[str], autojunk: bool = True) -> int:
    return sum(m.size for m in difflib.SequenceMatcher(None, a, b, autojunk).get_matching_blocks())


def matched_lcs(a: list[str], b: list[str]) -> int:
    """Length of the longest common subsequence, a row of the table at a time."""
    if not len(a) or not len(b):
        return 0
    codes = {w: i for i, w in enumerate(dict.fromkeys([*a, *b]))}
    x, y = np.array([codes[w] for w in a]), np.array([codes[w] for w in b])
    row = np.zeros(len(y) + 1, np.int64)
    for c in x:
        new = np.maximum(row[1:], row[:-1] + (y == c))
        row[1:] = np.maximum.accumulate(new)
    return int(row[-1])


def distance(a: list[str], b: list[str]) -> int:
    """Least insertions, deletions and replacements of words."""
    codes = {w: i for i, w in enumerate(dict.fromkeys([*a, *b]))}
    y, steps = np.array([codes[w] for w in b], np.int64), np.arange(len(b) + 1)
    row = steps.copy()
    for i, w in enumerate(a, 1):
        new = np.concatenate([[i], np.minimum(row[1:] + 1, row[:-1] + (y != codes[w]))])
        row = np.minimum.accumulate(new - steps) + steps
    return int(row[-1])


#: Characters of the lines whose distances are found together.
TOGETHER = 65_536


def mirror_distances(texts: list[str]) -> np.ndarray:
    """Edit distance of each text to its reverse, exact at any length.

    It is twice the least number of edits inside a text that make it read alike from both ends: an alignment with the reverse is its own mirror image beyond the
    middle, so half the table is enough. Texts of like length are worked off together, spans by growing size; what stands right of a shorter one never enters its spans.
    """
    out, sizes = np.zeros(len(texts), np.int64), np.array([len(t) for t in texts], np.int64)
    order, end = np.argsort(sizes, kind="stable"), len(texts)
    while end and sizes[order[end - 1]] > 1:
        width = int(sizes[order[end - 1]])
        mine = order[max(0, end - max(1, TOGETHER // width)) : end]
        end -= len(mine)
        codes = np.frombuffer("".join(texts[i].ljust(width) for i in mine).encode("utf-32-le"), np.uint32).reshape(len(mine), width)
        if codes.max() < 256:
            codes = codes.astype(np.uint8)
        # Columns are texts, so that every span of one size is a contiguous stretch of rows.
        codes, kind = np.ascontiguousarray(codes.T), np.int16 if width < 2**15 else np.int32
        two, one = np.zeros((width + 1, len(mine)), kind), np.zeros((width, len(mine)), kind)
        last, done = sizes[mine], 0
        for size in range(2, width + 1):
            n = width - size + 1
            new = np.minimum(one[:n], one[1 : n + 1])
            new += 1
            np.minimum(new, two[1 : n + 1] + (codes[:n] != codes[size - 1 :]), out=new)
            two, one = one, new
            while done < len(mine) and last[done] <= size:
                out[mine[done]] = 2 * int(new[0, done]) if last[done] == size else 0
                done += 1
    return out


def aligned(df: DataFrame, match: Callable[[list[str], list[str]], int] = matched_difflib, keys: list[str] | None = None) -> DataFrame:
    """keys, n_out, n_gold, n_match from (keys, out_words, gold_words): both sequences ride in one row, so no shuffle."""
    keys = keys or ["system", "doc_id"]
    schema = ", ".join(f"{k} {df.schema[k].dataType.simpleString()}" for k in keys) + ", n_out long, n_gold long, n_match long"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = pdf[keys].copy()
            out["n_out"], out["n_gold"] = pdf["out_words"].map(len), pdf["gold_words"].map(len)
            out["n_match"] = [match(list(a), list(b)) for a, b in zip(pdf["out_words"], pdf["gold_words"], strict=True)]
            yield out

    return df.select(*keys, "out_words", "gold_words").mapInPandas(run, schema)


def bag_overlap(df: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """The same columns, with the order of words ignored: an upper bound of every alignment."""
    keys = keys or ["system", "doc_id"]
    tagged = df.select(*keys, F.explode(F.concat(F.transform("out_words", lambda w: F.struct(w.alias("w"), F.lit(1).alias("o"))), F.transform("gold_words", lambda w: F.struct(w.alias("w"), F.lit(0).alias("o"))))).alias("t"))
    counts = tagged.groupBy(*keys, "t.w").agg(F.sum("t.o").alias("a"), F.sum(1 - F.col("t.o")).alias("b"))
    found = counts.groupBy(*keys).agg(F.sum("a").alias("n_out"), F.sum("b").alias("n_gold"), F.sum(F.least("a", "b")).alias("n_match"))
    empty = df.where((F.size("out_words") == 0) & (F.size("gold_words") == 0)).select(*keys, *[F.lit(0).cast("long").alias(k) for k in ("n_out", "n_gold", "n_match")])
    return found.unionByName(empty)


def with_scores(counts: DataFrame) -> DataFrame:
    """p, r and f; 0 where their denominators are."""

    def ratio(a: str, b: str) -> Column:
        return F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)

    f = F.when(F.col("n_out") + F.col("n_gold") > 0, 2 * F.col("n_match") / (F.col("n_out") + F.col("n_gold"))).otherwise(0.0)
    return counts.withColumn("p", ratio("n_match", "n_out")).withColumn("r", ratio("n_match", "n_gold")).withColumn("f", f)


def micro(scores: DataFrame) -> DataFrame:
    pooled = scores.groupBy("system").agg(*[F.sum(c).alias(c) for c in ("n_out", "n_gold", "n_match")], F.count(F.lit(1)).alias("n_files"))
    return with_scores(pooled)


def macro(scores: DataFrame) -> DataFrame:
    return scores.groupBy("system").agg(*[x for c in ("f", "p", "r") for x in (F.avg(c).alias(f"{c}_mean"), F.stddev_samp(c).alias(f"{c}_sd"))], F.count(F.lit(1)).alias("n_files"))


def error_reduction(base: Column, system: Column) -> Column:
    """Share of the errors (1 - precision) of the base that the system does not make."""
    return F.when(base < 1, ((1 - base) - (1 - system)) / (1 - base))


def paired(scores: DataFrame, a: str, b: str, measure: str) -> DataFrame:
    """doc_id, d: a's measure less b's on each file."""
    one = scores.where(F.col("system").isin(a, b)).groupBy("doc_id").agg(F.sum(F.when(F.col("system") == a, F.col(measure)).otherwise(-F.col(measure))).alias("d"), F.count(F.lit(1)).alias("n"))
    return one.where("n = 2").select("doc_id", "d")


def paired_t(scores: DataFrame, a: str, b: str, measure: str) -> DataFrame:
    """t, df; null t where all differences are equal."""
    d = paired(scores, a, b, measure).agg(F.avg("d").alias("m"), F.stddev_samp("d").alias("s"), F.count(F.lit(1)).alias("n"))
    return d.select(F.lit(a).alias("a"), F.lit(b).alias("b"), F.lit(measure).alias("measure"), F.when(F.col("s") > 0, F.col("m") / (F.col("s") / F.sqrt("n"))).alias("t"), (F.col("n") - 1).alias("df"))


def two_sided_p(t: float, df: int) -> float:
    """Two-sided probability of a t value, by the continued fraction of the incomplete beta function."""
    x, a, b = df / (df + t * t), df / 2, 0.5
    if x >= 1:
        return 1.0
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x))

    def fraction(x: float, a: float, b: float) -> float:
        tiny = 1e-300
        c, d = 1.0, 1 / max(1 - (a + b) * x / (a + 1), tiny)
        h = d
        for m in range(1, 500):
            for top in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
                d = 1 / (1 + top * d or tiny)
                c = 1 + top / c or tiny
                h *= d * c
            if abs(d * c - 1) < 1e-15:
                break
        return h

    return front * fraction(x, a, b) / a if x < (a + 1) / (a + b + 2) else 1 - front * fraction(1 - x, b, a) / b


def p_value(t: str, df: str) -> Column:
    """Two-sided probability of each t value; null for none."""

    @F.pandas_udf("double")
    def p(ts: pd.Series, dfs: pd.Series) -> pd.Series:
        return pd.Series([None if pd.isna(a) else two_sided_p(a, int(b)) for a, b in zip(ts, dfs, strict=True)], dtype="float64")

    return p(t, df)


def gain_histogram(scores: DataFrame, a: str, b: str, measure: str = "p", width: float = 0.05) -> DataFrame:
    """bin (of `width`, by its lower edge's number), n files: how far a is above b."""
    return paired(scores, a, b, measure).groupBy(F.floor(F.round(F.col("d") / width, 9)).cast("int").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def gain_summary(scores: DataFrame, a: str, b: str, measure: str = "p", much: float = 0.1) -> DataFrame:
    d = F.round("d", 9)
    return paired(scores, a, b, measure).agg(F.count(F.lit(1)).alias("n_files"), F.count_if(d > 0).alias("n_better"), F.count_if(d == 0).alias("n_same"), F.count_if(d < 0).alias("n_worse"), F.count_if(d > much).alias("n_much_better"))


def marked(segs: Column) -> Column:
    """array<string>: a mark for each segment's label before its words."""
    return F.flatten(F.transform(segs, lambda s: F.concat(F.array(F.concat(F.lit("<"), s["kind"], F.lit(">"))), words(s["text"]))))


def matched_marks(a: list[str], b: list[str], labelled: bool = True) -> int:
    """Marks that an alignment of both sequences puts on each other."""
    if not labelled:
        a, b = (["<s>" if w in ("<p>", "<h>", "<l>") else w for w in x] for x in (a, b))
    blocks = difflib.SequenceMatcher(None, a, b, False).get_matching_blocks()
    return sum(w in ("<p>", "<h>", "<l>", "<s>") for m in blocks for w in a[m.a : m.a + m.size])


def segmentation(df: DataFrame, labelled: bool = True, keys: list[str] | None = None) -> DataFrame:
    """keys, n_out, n_gold, n_match over marks, from (keys, out_words, gold_words) with marks."""
    keys = keys or ["system", "doc_id"]

    def marks(c: str) -> Column:
        return F.size(F.filter(c, lambda w: w.isin("<p>", "<h>", "<l>"))).cast("long")

    counted = df.withColumn("_o", marks("out_words")).withColumn("_g", marks("gold_words"))
    out = aligned(counted, lambda a, b: matched_marks(a, b, labelled), [*keys, "_o", "_g"])
    return out.select(*keys, F.col("_o").alias("n_out"), F.col("_g").alias("n_gold"), "n_match")


def seg_bag(df: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """The same by counts of labels alone."""
    keys = keys or ["system", "doc_id"]

    def marks(c: str, k: str) -> Column:
        return F.size(F.filter(c, lambda w: w == f"<{k}>")).cast("long")

    n = {(c, k): marks(c, k) for c in ("out_words", "gold_words") for k in "phl"}
    total = {c: sum((n[c, k] for k in "hl"), n[c, "p"]) for c in ("out_words", "gold_words")}
    return df.select(*keys, total["out_words"].alias("n_out"), total["gold_words"].alias("n_gold"), sum((F.least(n["out_words", k], n["gold_words", k]) for k in "hl"), F.least(n["out_words", "p"], n["gold_words", "p"])).alias("n_match"))


def auc(scored: DataFrame, score: str, positive: Column) -> DataFrame:
    """Chance that a positive row outranks a negative one, ties counting half. Scores meet as counts by distinct value, within stretches of the range."""
    by = scored.where(F.col(score).isNotNull()).groupBy(F.col(score).alias("s")).agg(F.count_if(positive).alias("a"), F.count_if(~positive).alias("b"))
    got = running(by, value_bucket("s"), ["s"], {"till": "b"}).withColumn("below", F.col("till") - F.col("b")).agg(F.sum(F.col("a") * (F.col("below") + F.col("b") / 2)).alias("u"), F.sum("a").alias("a"), F.sum("b").alias("b"))
    return got.select(F.when((F.col("a") > 0) & (F.col("b") > 0), F.col("u") / (F.col("a") * F.col("b"))).alias("auc"), F.col("a").alias("n_positive"), F.col("b").alias("n_negative"))


def confusion(verdicts: DataFrame, truth: DataFrame) -> DataFrame:
    """in_gold, dropped, n segments and n_chars."""
    return verdicts.join(truth.select("doc_id", "seg_no", "in_gold"), ["doc_id", "seg_no"]).groupBy("in_gold", F.col("is_boilerplate").alias("dropped")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("n_chars"))
