"""Character n-grams: extraction with start pads, counts, marginals, differential counts. All relational."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segsieve.functions import html
from segsieve.functions.alphabet import LEXICAL, PAD, Alphabet
from segsieve.operators import gold, segments

SENT_ORDER = 3

def grams(folded: Column, n: int) -> Column:
    """array<string>: the n characters that end at each character, with pads before the first."""
    padded = F.concat(F.lit(PAD * (n - 1)), folded)
    return F.regexp_extract_all(padded, F.lit(f"(?s)(?=(.{{{n}}}))."), F.lit(1))


def split_gram(df: DataFrame, n: int, column: str = "g") -> DataFrame:
    """hist and ch in place of the gram."""
    return df.withColumn("hist", F.substring(column, 1, n - 1) if n > 1 else F.lit("")).withColumn("ch", F.substring(column, n, 1)).drop(column)


def explode_grams(segs: DataFrame, n: int, keep: list[str], folded: str = "folded") -> DataFrame:
    return split_gram(segs.select(*keep, F.explode(grams(F.col(folded), n)).alias("g")), n)


def count_grams(segs: DataFrame, n: int, by: list[str] | None = None, folded: str = "folded") -> DataFrame:
    """by, hist, ch, cnt; partial sums are made before the shuffle."""
    by = by or []
    return split_gram(segs.select(*by, F.explode(grams(F.col(folded), n)).alias("g")).groupBy(*by, "g").agg(F.count(F.lit(1)).alias("cnt")), n)


def corpus_segments(pages: DataFrame, alphabet: Alphabet = LEXICAL, k: int = gold.FOLDS, ids: bool = False) -> DataFrame:
    """fold, corpus (raw or gold), folded, and doc_id if wanted: one row per segment of the whole page and of its gold."""
    both = gold.raw_and_gold(pages)

    def tagged_as(corpus: str) -> Column:
        return F.transform(corpus, lambda s: F.struct(F.lit(corpus).alias("corpus"), s["text"].alias("text")))

    tagged = F.concat(tagged_as("raw"), tagged_as("gold"))
    return both.select("doc_id", gold.fold(F.col("doc_id"), k).alias("fold"), F.explode(tagged).alias("s")).select(*(["doc_id"] if ids else []), "fold", "s.corpus", alphabet.fold(F.col("s.text")).alias("folded"))


def raw_segments(pages: DataFrame, alphabet: Alphabet = LEXICAL, k: int = gold.FOLDS) -> DataFrame:
    """fold, folded of the segments of whole pages; their articles are not rendered. A plain explode would have Spark render a page again to see whether it has segments."""
    parts = segments.pieces(html.to_text(html.normalise(F.col("html"))))
    whole = pages.select(gold.fold(F.col("page_id"), k).alias("fold"), F.explode_outer(parts).alias("s")).where("s is not null")
    return whole.select("fold", alphabet.fold(segments.bare(F.col("s"))).alias("folded"))


def count_pair(segs: DataFrame, n: int, by: list[str] | None = None) -> DataFrame:
    """by, hist, ch, raw, gold: both corpora in one aggregation."""
    by = by or []
    one = segs.select(*by, (F.col("corpus") == "raw").cast("long").alias("r"), F.explode(grams(F.col("folded"), n)).alias("g"))
    return split_gram(one.groupBy(*by, "g").agg(F.sum("r").alias("raw"), F.sum(1 - F.col("r")).alias("gold")), n)


def dirty_counts(pair: DataFrame) -> DataFrame:
    """Differential counts: raw minus gold at the highest order, none below zero."""
    return pair.withColumn("cnt", F.greatest(F.col("raw") - F.col("gold"), F.lit(0))).drop("raw", "gold").where("cnt > 0")


def clean_counts(pair: DataFrame) -> DataFrame:
    return pair.withColumnRenamed("gold", "cnt").drop("raw").where("cnt > 0")


def clamped(pair: DataFrame) -> DataFrame:
    """How many n-grams the gold has more often than the raw pages, and by how much in all."""
    less = F.col("raw") < F.col("gold")
    return pair.agg(F.count(F.when(less, 1)).alias("n_clamped"), F.coalesce(F.sum(F.when(less, F.col("gold") - F.col("raw"))), F.lit(0)).alias("mass"))


def orders(counts: DataFrame, n: int, by: list[str] | None = None) -> DataFrame:
    """by, k, hist, ch, cnt for all orders 1 to n, by dropping history from the left: the text is not read again."""
    by = by or []
    k = F.explode(F.sequence(F.lit(1), F.lit(n))).alias("k")
    long = counts.select(*by, "hist", "ch", "cnt", k)
    return long.select(*by, "k", F.expr("right(hist, k - 1)").alias("hist"), "ch", "cnt").groupBy(*by, "k", "hist", "ch").agg(F.sum("cnt").alias("cnt"))


def with_history_totals(ordered: DataFrame, by: list[str] | None = None) -> DataFrame:
    return ordered.withColumn("total", F.sum("cnt").over(Window.partitionBy(*(by or []), "k", "hist")))


def probabilities(ordered: DataFrame, size: int, by: list[str] | None = None) -> DataFrame:
    """p for seen n-grams: relative frequency, at order 1 with one added to each character's count."""
    p = F.when(F.col("k") == 1, (F.col("cnt") + 1) / (F.col("total") + size)).otherwise(F.col("cnt") / F.col("total"))
    return with_history_totals(ordered, by).withColumn("p", p.cast("double"))


def unigrams(counts: DataFrame, size: int = LEXICAL.size, symbols: str = "".join(map(chr, range(32, 127)))) -> DataFrame:
    """ch, p of every character of the alphabet, seen or not."""
    spark = counts.sparkSession
    letters = spark.createDataFrame([(c,) for c in symbols], "ch string")
    seen = counts.groupBy("ch").agg(F.sum("cnt").alias("cnt"))
    total = counts.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("total"))
    return letters.join(seen, "ch", "left").crossJoin(F.broadcast(total)).select("ch", ((F.coalesce("cnt", F.lit(0)) + 1) / (F.col("total") + size)).alias("p"))


def weights(n: int, q: float) -> list[float]:
    """Weight of the estimate that has dropped j history characters, j = 0 to n - 1; sums to one for every q from 0 to 1."""
    powers = [q**j for j in range(n)]
    return [p / sum(powers) for p in powers]


def _sent(df: DataFrame, k: int) -> DataFrame:
    """Rows by n-grams of order k: broadcast where the alphabet bounds them, else left to the planner."""
    return F.broadcast(df) if k <= SENT_ORDER else df


def smoothed(counts: DataFrame, n: int, q: float, size: int) -> DataFrame:
    """hist, ch, p of the seen n-grams of the highest order, interpolated over all orders."""
    probs = probabilities(orders(counts, n), size)
    out = counts.select("hist", "ch")
    total = F.lit(0.0)
    for j, w in enumerate(weights(n, q)):
        k = n - j
        one = probs.where(F.col("k") == k).select(F.col("hist").alias("_h"), F.col("ch").alias("_c"), F.col("p").alias(f"p{k}"))
        out = out.join(_sent(one, k), (F.expr(f"right(hist, {k - 1})") == F.col("_h")) & (F.col("ch") == F.col("_c")), "left").drop("_h", "_c")
        total = total + w * F.coalesce(f"p{k}", F.lit(0.0))
    return out.select("hist", "ch", total.alias("p"))


def gram_scores(wanted: DataFrame, counts: DataFrame, n: int, q: float, size: int, unseen: str = "zero", name: str = "p") -> DataFrame:
    """wanted (hist, ch and any other columns) with the probability, for n-grams seen or not. An unseen history adds nothing, or its weight goes to the seen ones (`renorm`)."""
    ordered = with_history_totals(orders(counts, n))
    out, total, mass = wanted, F.lit(0.0), F.lit(0.0)
    whole = ordered.where("k = 1").agg(F.coalesce(F.max("total"), F.lit(0)).alias("_n"))
    for j, w in enumerate(weights(n, q)):
        k = n - j
        one = ordered.where(F.col("k") == k).select(F.col("hist").alias("_h"), F.col("ch").alias("_c"), F.col("cnt").alias(f"c{k}"), F.col("total").alias(f"t{k}"))
        out = out.join(_sent(one, k), (F.expr(f"right(hist, {k - 1})") == F.col("_h")) & (F.col("ch") == F.col("_c")), "left").drop("_h", "_c")
        if k == 1:
            continue
        total = total + w * F.coalesce(F.col(f"c{k}") / F.col(f"t{k}"), F.lit(0.0))
        if unseen == "renorm":
            known = one.select("_h", F.lit(True).alias(f"s{k}")).distinct()
            out = out.join(_sent(known, k), F.expr(f"right(hist, {k - 1})") == F.col("_h"), "left").drop("_h")
            mass = mass + F.when(F.col(f"s{k}"), w).otherwise(0.0)
    out = out.crossJoin(F.broadcast(whole))
    last = weights(n, q)[-1]
    total = total + last * (F.coalesce("c1", F.lit(0)) + 1) / (F.col("_n") + size)
    return out.select(*wanted.columns, (total / (mass + last) if unseen == "renorm" else total).alias(name))


def log_probs(segs: DataFrame, models: dict[str, DataFrame], n: int, q: float, size: int, keys: list[str]) -> DataFrame:
    """keys, and for each name the natural logarithm of each segment's probability under that name's counts: the relational path, n-grams cut once.

    Up to order 3 the counts are broadcast and each n-gram looks its orders up where it stands; beyond, distinct n-grams are scored and joined back.
    """

    def log(p: str) -> Column:
        return F.when(F.col(p) > 0, F.log(p)).otherwise(-1e9)

    each, scores = explode_grams(segs, n, keys), None
    if n <= SENT_ORDER:
        for i, counts in enumerate(models.values()):
            each = gram_scores(each, counts, n, q, size, name=f"_p{i}")
        return each.groupBy(*keys).agg(*[F.sum(log(f"_p{i}")).alias(name) for i, name in enumerate(models)])
    wanted = each.select("hist", "ch").distinct()
    for name, counts in models.items():
        one = gram_scores(wanted, counts, n, q, size).select("hist", "ch", log("p").alias(name))
        scores = one if scores is None else scores.join(one, ["hist", "ch"])
    return each.join(scores, ["hist", "ch"]).groupBy(*keys).agg(*[F.sum(name).alias(name) for name in models])


def log_prob(segs: DataFrame, counts: DataFrame, n: int, q: float, size: int, keys: list[str], out: str = "lp") -> DataFrame:
    """The same under one model."""
    return log_probs(segs, {out: counts}, n, q, size, keys)
