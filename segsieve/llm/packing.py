"""Optimal length buckets: bucket bounds that minimise padding, then token-budget batches inside each bucket.

Lengths are the tokens that `tokens` counts; they are written once and read twice, for the histogram and for the places. The histogram of lengths over all
rows goes to the driver, a row for each length that occurs: texts of D different lengths hold D (D - 1) / 2 tokens at least, so a corpus of T
tokens has at most sqrt(2 T) + 1 rows there, seven million for 100 TB. A dynamic programme over it finds at most `n_buckets` bounds with
the least total padding; bounds are lengths that occur. Every row is padded to the bound of its bucket; a batch holds as many rows as the token
budget allows at that bound, one at least.

Cases: null and empty texts have length 0 and share a bucket with the shortest; texts longer than the budget make batches of one row, however long;
equal lengths share a bucket; null or repeated ids are allowed, and rows without an id are told apart by their place in the input; an empty table gives
no rows; other columns are not returned.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.llm.common import batches_of, fine_bucket, place_of, ranked, written
from segsieve.llm.tokens import with_token_counts

N_BUCKETS = 16
TOKEN_BUDGET = 16_384
BUCKET_ROWS = 100_000


def best_bounds(lengths: np.ndarray, counts: np.ndarray, n_buckets: int) -> list[int]:
    """The increasing bounds, the last being the longest length, with the least sum of counts * (bound - length).

    best[j] after k rounds is the least padding of the first j lengths in k buckets. The best start of the last bucket never
    falls as j rises (the cost has the quadrangle property), so each round halves its ranges; all ranges of a depth are tried at once.
    """
    order = np.argsort(lengths)
    x, c = np.asarray(lengths, np.float64)[order], np.asarray(counts, np.float64)[order]
    n = len(x)
    if not n:
        return []
    number, mass = np.concatenate([[0], np.cumsum(c)]), np.concatenate([[0], np.cumsum(c * x)])

    def cost(i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Padding when the lengths i to j - 1 share the bound of j - 1."""
        return x[j - 1] * (number[j] - number[i]) - (mass[j] - mass[i])

    best = np.concatenate([[0.0], cost(np.zeros(n, np.int64), np.arange(1, n + 1))])
    cuts = []
    for _ in range(min(n_buckets, n) - 1):
        new, start = best.copy(), np.zeros(n + 1, np.int64)
        low, high, least, most = (np.array([v]) for v in (1, n, 0, n - 1))
        while len(low):
            j = (low + high) // 2
            sizes = np.minimum(most, j - 1) - least + 1
            first = np.concatenate([[0], np.cumsum(sizes)[:-1]])
            i = np.arange(sizes.sum()) + np.repeat(least - first, sizes)
            padding = best[i] + cost(i, np.repeat(j, sizes))
            new[j] = np.minimum.reduceat(padding, first)
            hits = np.flatnonzero(padding == np.repeat(new[j], sizes))
            start[j] = at = i[hits[np.searchsorted(hits, first)]]
            low, high, least, most = (np.concatenate(v) for v in ((low, j + 1), (j - 1, high), (least, at), (at, most)))
            some = low <= high
            low, high, least, most = (v[some] for v in (low, high, least, most))
        cuts.append(start)
        best = new
    bounds, j = [], n
    for start in reversed(cuts):
        bounds.append(int(x[j - 1]))
        j = int(start[j])
        if j == 0:
            break
    if j:
        bounds.append(int(x[j - 1]))
    return sorted(set(bounds))


def histogram(lengths: DataFrame, column: str = "n_tokens") -> tuple[np.ndarray, np.ndarray]:
    """Each length that occurs, and its rows."""
    rows = lengths.groupBy(column).agg(F.count(F.lit(1))).collect()
    return tuple(np.array([r[k] for r in rows], np.int64) for k in (0, 1))


def pack(docs: DataFrame, n_buckets: int = N_BUCKETS, budget: int = TOKEN_BUDGET, length: Column | None = None, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, bucket, bound, batch (numbered in its bucket), slot, n_padding. `length` stands in for the count of tokens."""
    lot = F.md5(F.concat_ws("/", F.col("doc_id").cast("string"), F.xxhash64("text").cast("string"), place_of("doc_id")).cast("binary")).alias("lot")
    bare = docs.select("doc_id", lot, "text", *([] if length is None else [length.cast("long").alias("n_tokens")]))
    with batches_of(docs.sparkSession):
        rows = written(with_token_counts(bare, path, keep_text=False, ranks=True) if length is None else bare.drop("text"), "lengths")
    lengths, counts = histogram(rows)
    bounds = best_bounds(lengths, counts, n_buckets)
    pieces = max(256, int(counts.sum()) // BUCKET_ROWS)
    bucket = sum((F.when(F.col("n_tokens") > b, 1).otherwise(0) for b in bounds), F.lit(0)).cast("int")
    bound = F.element_at(F.array(*[F.lit(b).cast("long") for b in bounds]), F.col("bucket") + 1) if bounds else F.lit(0).cast("long")
    placed = ranked(rows.withColumn("bucket", bucket).withColumn("coarse", fine_bucket(F.col("lot"), pieces)), ["bucket"], "coarse", ["lot", "doc_id", "n_tokens"], "r", "n")
    held = F.greatest(F.lit(1), F.expr(f"{budget} div greatest(bound, 1)"))
    return placed.withColumn("bound", bound).withColumn("held", held.cast("long")).select(
        "doc_id",
        "n_tokens",
        "bucket",
        "bound",
        F.expr("r div held").cast("long").alias("batch"),
        F.expr("r % held").cast("long").alias("slot"),
        (F.col("bound") - F.col("n_tokens")).cast("long").alias("n_padding"),
    )
