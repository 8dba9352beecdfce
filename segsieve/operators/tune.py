"""Tuning: held-out cross-entropy over (n, q) from n-gram counts alone; the text is read once."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segsieve.operators import ngrams

QS = [round(0.1 * k, 1) for k in range(1, 10)] + [0.95, 1.0]


def fold_counts(segs: DataFrame, n: int) -> DataFrame:
    """fold, hist, ch, cnt of the raw pages: joint counts of clean text and boilerplate."""
    return ngrams.count_grams(segs.where("corpus = 'raw'"), n, ["fold"])


def complement(counts: DataFrame, n: int) -> DataFrame:
    """fold, k, hist, ch, cnt (own), rest, rest_total: what the other folds have of each n-gram and of its history, as a difference to the whole."""
    own = ngrams.orders(counts, n, ["fold"])
    same, near, mine = Window.partitionBy("k", "hist", "ch"), Window.partitionBy("k", "hist"), Window.partitionBy("k", "hist", "fold")
    return own.repartition("k", "hist").select(
        "fold", "k", "hist", "ch", "cnt", (F.sum("cnt").over(same) - F.col("cnt")).alias("rest"), (F.sum("cnt").over(near) - F.sum("cnt").over(mine)).alias("rest_total")
    )


def fold_probabilities(counts: DataFrame, n: int, size: int, in_sample: bool = False) -> DataFrame:
    """fold, k, hist, ch, cnt, p of every n-gram of a fold under the other folds' counts, or under all counts."""
    rest = complement(counts, n)
    if in_sample:
        rest = rest.withColumn("rest", F.sum("cnt").over(Window.partitionBy("k", "hist", "ch"))).withColumn("rest_total", F.sum("cnt").over(Window.partitionBy("k", "hist")))
    p = F.when(F.col("k") == 1, (F.col("rest") + 1) / (F.col("rest_total") + size)).when(F.col("rest_total") > 0, F.col("rest") / F.col("rest_total")).otherwise(0.0)
    return rest.select("fold", "k", "hist", "ch", "cnt", p.cast("double").alias("p"))


def grid(counts: DataFrame, n_most: int, ns: list[int], qs: list[float], size: int, in_sample: bool = False) -> DataFrame:
    """n, q, fold, xent in bits a character. An n-gram of probability zero (only at q = 0) makes the fold's value null."""
    probs = fold_probabilities(counts, n_most, size, in_sample)
    spark = counts.sparkSession
    top = probs.where(F.col("k").isin(ns)).select("fold", F.col("k").alias("n"), F.col("hist").alias("h"), F.col("ch").alias("c"), F.col("cnt").alias("weight"))
    parts = top.withColumn("k", F.explode(F.sequence(F.lit(1), F.col("n")))).withColumn("hist", F.expr("right(h, k - 1)"))
    joined = parts.join(probs.select("fold", "k", "hist", F.col("ch").alias("c"), "p"), ["fold", "k", "hist", "c"])
    wide = joined.groupBy("fold", "n", "h", "c").agg(F.max("weight").alias("weight"), *[F.max(F.when(F.col("k") == k, F.col("p"))).alias(f"p{k}") for k in range(1, n_most + 1)])
    points = spark.createDataFrame([(n, float(q), *(ngrams.weights(n, q)[n - k] if k <= n else 0.0 for k in range(1, n_most + 1))) for n in ns for q in qs], f"n int, q double, {', '.join(f'w{k} double' for k in range(1, n_most + 1))}")
    mixed = sum((F.coalesce(f"p{k}", F.lit(0.0)) * F.col(f"w{k}") for k in range(1, n_most + 1)), F.lit(0.0))
    each = wide.join(F.broadcast(points), "n").withColumn("p", mixed)
    bits = F.sum(F.col("weight") * F.log2(F.when(F.col("p") > 0, F.col("p")))) / F.sum("weight")
    return each.groupBy("n", "q", "fold").agg(F.when(F.count(F.when(F.col("p") <= 0, 1)) == 0, -bits).alias("xent"))


def over_folds(points: DataFrame) -> DataFrame:
    """n, q, xent: mean over folds; null if a fold has none."""
    return points.groupBy("n", "q").agg(F.when(F.count("xent") == F.count(F.lit(1)), F.avg("xent")).alias("xent"))


def best(means: DataFrame) -> DataFrame:
    return means.where("xent is not null").orderBy("xent", "n", "q").limit(1)


def best_q_per_n(means: DataFrame) -> DataFrame:
    return means.where("xent is not null").groupBy("n").agg(F.min_by("q", F.struct(F.round("xent", 9), "q")).alias("q"), F.min("xent").alias("xent"))
