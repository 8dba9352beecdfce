"""Functions for SQL users: folding, scores, verdicts, and segments as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from segsieve.functions import parser
from segsieve.operators.model import Pair


def _fold(s: str) -> str:
    return "".join(c if " " <= c <= "~" else "~" for c in s)


def register(spark: SparkSession, models: Pair) -> None:
    """sieve_fold(text), sieve_score(text), is_boilerplate(text) and the table function sieve_segments(html)."""
    sent = spark.sparkContext.broadcast(models)

    def scores(texts: pd.Series) -> pd.Series:
        a, b = sent.value.score([_fold(t or "") for t in texts])
        return pd.Series(a - b)

    spark.udf.register("sieve_fold", F.pandas_udf(lambda s: s.map(lambda t: None if t is None else _fold(t)), "string"))
    spark.udf.register("sieve_score", F.pandas_udf(scores, "double"))
    spark.udf.register("is_boilerplate", F.pandas_udf(lambda s: scores(s) < 0, "boolean"))

    @F.udtf(returnType="seg_no int, text string")
    class Segments:
        def eval(self, page: str) -> Iterator[tuple[int, str]]:
            yield from enumerate((x for x in parser.render(page).split("\n\n") if x), 1)

    spark.udtf.register("sieve_segments", Segments)


def pooled_f():
    """A grouped-aggregate function: F from pooled counts of matched, output and gold words."""

    @F.pandas_udf("double")
    def f(match: pd.Series, out: pd.Series, gold: pd.Series) -> float:
        return float(2 * match.sum() / max(1, out.sum() + gold.sum()))

    return f
