"""Compiled language models: sorted keys and probabilities of every order as arrays, small enough to be sent to every worker."""

from __future__ import annotations

import gzip
import json
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from segsieve.functions.alphabet import ALPHABETS, LEXICAL, PAD, Alphabet
from segsieve.operators import gold, ngrams

FLOOR = -1e9
DEFAULTS, TUNED = (3, 0.5), (6, 0.6)
BASE = 256
DENSE_ORDER = 3

COUNTS = T.StructType([T.StructField("hist", T.StringType()), T.StructField("ch", T.StringType()), T.StructField("raw", T.LongType()), T.StructField("gold", T.LongType())])


def _keys(texts: pd.Series, n: int) -> np.ndarray:
    """Each n-gram as a number, the first character highest."""
    raw = np.frombuffer("".join(texts).encode("latin-1", "replace"), np.uint8).reshape(-1, n).astype(np.uint64)
    key = np.zeros(len(raw), np.uint64)
    for k in range(n):
        key = key * np.uint64(BASE) + raw[:, k]
    return key


@dataclass
class Model:
    """One model: for each order its sorted n-gram numbers and their probabilities; at order 1 an entry for every byte."""

    n: int
    q: float
    size: int
    keys: list[np.ndarray]
    probs: list[np.ndarray]
    single: np.ndarray
    unseen: str = "zero"
    table: np.ndarray | None = None

    @classmethod
    def of(cls, grams: np.ndarray, counts: np.ndarray, n: int, q: float, size: int, unseen: str = "zero") -> Model:
        counts = counts.astype(np.float64)
        keys, probs = [], []
        for k in range(2, n + 1):
            uniq, at = np.unique(grams % np.uint64(BASE**k) if k < 8 else grams, return_inverse=True)
            c = np.bincount(at, counts, len(uniq))
            _, h = np.unique(uniq // np.uint64(BASE), return_inverse=True)
            keys.append(uniq)
            probs.append(c / np.bincount(h, c)[h])
        c1 = np.bincount((grams % np.uint64(BASE)).astype(np.int64), counts, BASE)
        model = cls(n, q, size, keys, probs, (c1 + 1) / (c1.sum() + size), unseen)
        return model

    def found(self, gram: np.ndarray, k: int) -> np.ndarray:
        """Probability at order k, without interpolation; 0 where unseen."""
        key, p = self.keys[k - 2], self.probs[k - 2]
        part = gram % np.uint64(BASE**k) if k < 8 else gram
        at = np.minimum(np.searchsorted(key, part), len(key) - 1)
        return np.where(key[at] == part, p[at], 0.0)

    def prob(self, gram: np.ndarray, found: list[np.ndarray | None] | None = None) -> np.ndarray:
        """Interpolated probability of the last character of each n-gram number; `found` has what the orders from 2 on give, where it is known."""
        w = ngrams.weights(self.n, self.q)
        out = w[-1] * self.single[(gram % np.uint64(BASE)).astype(np.int64)]
        mass = np.full(len(gram), w[-1])
        for j in range(self.n - 1):
            k = self.n - j
            key = self.keys[k - 2]
            if not len(key):
                continue
            part = gram % np.uint64(BASE**k) if k < 8 else gram
            out += w[j] * (self.found(gram, k) if found is None else found[k - 2])
            if self.unseen == "renorm":
                hist = key // np.uint64(BASE)
                h = np.minimum(np.searchsorted(hist, part // np.uint64(BASE)), len(hist) - 1)
                mass += np.where(hist[h] == part // np.uint64(BASE), w[j], 0.0)
        return out / mass if self.unseen == "renorm" else out

    def logs(self, gram: np.ndarray, found: list[np.ndarray | None] | None = None) -> np.ndarray:
        p = self.prob(gram, found)
        return np.where(p > 0, np.log(np.where(p > 0, p, 1.0)), FLOOR)


_CODES = np.full(BASE, 95, np.int64)
_CODES[32:127] = np.arange(95)


def dense(model: Model) -> np.ndarray:
    """Logarithms for every n-gram over printable ASCII and the pad, as one table for order 3 at most."""
    symbols = np.concatenate([np.arange(32, 127), [2]]).astype(np.uint64)
    gram = np.zeros(1, np.uint64)
    for _ in range(model.n):
        gram = (gram[:, None] * np.uint64(BASE) + symbols[None, :]).ravel()
    return model.logs(gram)


@dataclass
class Pair:
    """The clean and the dirty model of one alphabet."""

    clean: Model
    dirty: Model
    alphabet: str
    n: int
    q: float
    n_clamped: int = 0

    def __post_init__(self) -> None:
        self.tables = None

    def compiled(self) -> Pair:
        if self.tables is None and self.n <= DENSE_ORDER and self.alphabet != "latin1":
            self.tables = dense(self.clean), dense(self.dirty)
        return self

    def __getstate__(self) -> dict:
        return {**self.__dict__, "tables": None}

    def score(self, folded: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Log-probabilities of segments under both models."""
        pad = PAD * (self.n - 1)
        x = np.frombuffer((pad + pad.join(folded)).encode("latin-1", "replace"), np.uint8)
        sizes = np.array([len(s) for s in folded], np.int64)
        out = np.zeros(len(folded)), np.zeros(len(folded))
        if not sizes.sum():
            return out
        last = np.flatnonzero(x != ord(PAD))
        if self.compiled().tables is not None:
            code = _CODES[x]
            index = code[last]
            for back in range(1, self.n):
                index = index + code[last - back] * 96**back
            logs = [t[index] for t in self.tables]
        else:
            gram = np.zeros(len(last), np.uint64)
            for back in range(self.n - 1, -1, -1):
                gram = gram * np.uint64(BASE) + x[last - back].astype(np.uint64)
            logs = [m.logs(gram) for m in (self.clean, self.dirty)]
        some = np.flatnonzero(sizes)
        starts = np.concatenate([[0], np.cumsum(sizes[some])[:-1]])
        for o, v in zip(out, logs, strict=True):
            o[some] = np.add.reduceat(v, starts)
        return out


def scores_of(pairs: list[Pair], folded: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
    """What `Pair.score` gives for each pair, in one pass: n-grams are cut once an order, each distinct one is scored, and pairs that differ in q alone look up once."""
    out, sizes = {}, np.array([len(s) for s in folded], np.int64)
    some = np.flatnonzero(sizes)
    starts = np.concatenate([[0], np.cumsum(sizes[some])[:-1]])
    for n in {p.n for p in pairs}:
        pad = PAD * (n - 1)
        x = np.frombuffer((pad + pad.join(folded)).encode("latin-1", "replace"), np.uint8)
        last = np.flatnonzero(x != ord(PAD))
        gram = np.zeros(len(last), np.uint64)
        for back in range(n - 1, -1, -1):
            gram = gram * np.uint64(BASE) + x[last - back].astype(np.uint64)
        gram, at = np.unique(gram, return_inverse=True)
        found = {}
        for i, p in enumerate(pairs):
            if p.n != n:
                continue
            out[i] = np.zeros(len(folded)), np.zeros(len(folded))
            for o, m in zip(out[i], (p.clean, p.dirty), strict=True):
                if id(m.keys) not in found:
                    found[id(m.keys)] = [m.found(gram, k) if len(m.keys[k - 2]) else None for k in range(2, n + 1)]
                if len(some):
                    o[some] = np.add.reduceat(m.logs(gram, found[id(m.keys)])[at], starts)
    return [out[i] for i in range(len(pairs))]


def pairs_of(counts: pd.DataFrame, most: int, ns: list[int], qs: list[float], alphabet: Alphabet = LEXICAL) -> dict[tuple[int, float], Pair]:
    """Pairs for all orders and weights from the counts of the highest order: a lower order's are sums of these, and those of one order share their arrays."""
    keys = _keys(counts["hist"] + counts["ch"], most) if len(counts) else np.zeros(0, np.uint64)
    sides, out = [counts[c].to_numpy(np.int64) for c in ("raw", "gold")], {}
    for n in ns:
        uniq, at = np.unique(keys % np.uint64(BASE**n) if n < 8 else keys, return_inverse=True)
        raw, clean = (np.bincount(at, c, len(uniq)).astype(np.int64) for c in sides)
        dirty = raw - clean
        one = [Model.of(uniq[c > 0], c[c > 0], n, qs[0], alphabet.size) for c in (clean, np.maximum(dirty, 0))]
        for q in qs:
            out[n, q] = Pair(replace(one[0], q=q), replace(one[1], q=q), alphabet.name, n, q, int((dirty < 0).sum()))
    return out


def pair_of(counts: pd.DataFrame, n: int, q: float, alphabet: Alphabet = LEXICAL, unseen: str = "zero") -> Pair:
    """Both models from (hist, ch, raw, gold) counts."""
    keys = _keys(counts["hist"] + counts["ch"], n) if len(counts) else np.zeros(0, np.uint64)
    clean = counts["gold"].to_numpy(np.int64)
    dirty = counts["raw"].to_numpy(np.int64) - clean
    made = [Model.of(keys[c > 0], c[c > 0], n, q, alphabet.size, unseen) for c in (clean, np.maximum(dirty, 0))]
    return Pair(made[0], made[1], alphabet.name, n, q, int((dirty < 0).sum()))


def training_pages(pages: DataFrame, n_pages: int | None = None, first: int = 0, last: int = 4, seed: str = "") -> DataFrame:
    """All pages of some folds; where a number is given, so many of them in the order of a seeded hash of their ids. Only ids are sorted."""
    some = pages.where(gold.fold(F.col("page_id")).between(first, last))
    if n_pages is None:
        return some
    return some.join(F.broadcast(training_order(some, seed, n_pages, first, last)), "page_id", "left_semi")


def training_order(pages: DataFrame, seed: str, n_pages: int, first: int = 0, last: int = 4) -> DataFrame:
    """page_id of the first pages of some folds in the order of a seeded hash."""
    lot = F.md5(F.concat(F.lit(seed), F.col("page_id").cast("string")).cast("binary"))
    return pages.where(gold.fold(F.col("page_id")).between(first, last)).select("page_id").orderBy(lot).limit(n_pages)


def train(pages: DataFrame, n: int = 3, q: float = 0.5, alphabet: Alphabet = LEXICAL, unseen: str = "zero") -> Pair:
    """Both models from pages with their gold. Spark counts; the driver gets one row for each distinct n-gram, which alphabet and order bound."""
    return pair_of(ngrams.count_pair(ngrams.corpus_segments(pages, alphabet), n).toPandas(), n, q, alphabet, unseen)


def train_folds(pages: DataFrame, n: int = 3, q: float = 0.5, alphabet: Alphabet = LEXICAL, k: int = gold.FOLDS) -> dict[str, Pair]:
    """A pair for each fold, trained on all others, from one count by fold."""
    by = ngrams.count_pair(ngrams.corpus_segments(pages, alphabet, k), n, ["fold"]).toPandas()
    whole = by.groupby(["hist", "ch"], as_index=False)[["raw", "gold"]].sum()
    out = {}
    for f in range(k):
        own = by[by.fold == f]
        left = whole.merge(own[["hist", "ch", "raw", "gold"]], on=["hist", "ch"], how="left", suffixes=("", "_own")).fillna(0)
        left["raw"] -= left["raw_own"]
        left["gold"] -= left["gold_own"]
        out[str(f)] = pair_of(left[(left.raw > 0) | (left.gold > 0)], n, q, alphabet)
    return out


def train_explicit(pages: DataFrame, n: int = 3, q: float = 0.5, alphabet: Alphabet = LEXICAL) -> Pair:
    """The dirty model from the segments outside the gold, which the differential one approximates."""
    rows = gold.inside_gold(pages)
    segs = rows.select(F.when(F.col("in_gold"), "gold").otherwise("dirty").alias("corpus"), alphabet.fold(F.col("text")).alias("folded"))
    counts = ngrams.split_gram(segs.select("corpus", F.explode(ngrams.grams(F.col("folded"), n)).alias("g")).groupBy("g").agg(F.count(F.when(F.col("corpus") == "dirty", 1)).alias("d"), F.count(F.when(F.col("corpus") == "gold", 1)).alias("gold")), n)
    return pair_of(counts.select("hist", "ch", (F.col("d") + F.col("gold")).alias("raw"), "gold").toPandas(), n, q, alphabet)


def save(counts: DataFrame, path: str, n: int, q: float, alphabet: Alphabet = LEXICAL, words: int = 0) -> None:
    """Counts as parquet, with what they were made under beside them."""
    counts.select("hist", "ch", "raw", "gold").coalesce(1).write.mode("overwrite").parquet(f"{path}/counts")
    meta = json.dumps({"alphabet": alphabet.name, "size": alphabet.size, "n": n, "q": q, "unseen": "zero", "pad": "start", "words": words})
    counts.sparkSession.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def load(spark: SparkSession, path: str) -> Pair:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    counts = spark.read.schema(COUNTS).parquet(f"{path}/counts").toPandas()
    return pair_of(counts, meta["n"], meta["q"], ALPHABETS[meta["alphabet"]], meta["unseen"])


def export_text(counts: pd.DataFrame) -> tuple[str, int, int]:
    """A readable table of the counts, its bytes, and its bytes when compressed."""
    text = counts.sort_values(["hist", "ch"]).to_csv(index=False, sep="\t")
    raw = text.encode()
    return text, len(raw), len(gzip.compress(raw, mtime=0))
