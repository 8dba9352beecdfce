"""Toxicity: gradient-boosted trees over dense features, with isotonic calibration.

The lexicon has two halves: abusive words that are stated below, and stems learnt from the labelled sample, since abuse in other languages or of new coinage is
not in any list. A stem is a word or the first 4 to 10 bytes of words; it is learnt if the number of toxic and other documents that hold it would hardly
come by chance (`LEAST_GAIN`) and most are toxic; the `MOST_STEMS` with the largest gain are kept.

Features of a text: rates of lexicon words per word, plain and counted, the same of learnt stems, of either near a second person, of lexicon words that only show when
digits and signs are read as letters and inserted marks are left out, capitals, exclamation and other punctuation, repeated letters and words, length. Trees of
depth 3 on binned features fit the logistic loss; pooled adjacent violators on documents that the trees did not see map the raw score to a share of label 1.
A hundredth of the raw probability stays in the score, so that documents in one step of the staircase keep their order.

The model learns from at most `SAMPLE` labelled documents; scoring covers every whole text.

Cases: null and empty texts have the features of no words; very long texts are scored whole, in memory in proportion to their words; without labels, or with one class only, every score is the smoothed share of label 1, and 0 without any
label; null ids are scored and count as not held out; repeated rows are scored alike; an empty table gives no rows; other columns pass through, and a column that already has the name of the result is an error.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segsieve.llm.common import passing, unused, written
from segsieve.llm.learning import held_out, sample

#: At most so many labelled documents are learnt from.
SAMPLE = 20_000
THRESHOLD = 0.5
#: Words around a lexicon word in which a second person counts as near.
NEAR = 5

# Abusive words, second persons in four languages.
LEXICON = frozenset(
    b"idiot idiots moron morons stupid dumb loser losers trash scum clown clowns pathetic worthless disgusting imbecile "
    b"fool jerk bastard crap garbage filth filthy vermin retard retarded slut whore bitch shit fuck fucking asshole "
    b"dumbass ugly freak creep coward liar parasite subhuman".split()
)
SECOND = frozenset(b"you your yours yourself youre u ur tu te toi ton vous votre du dich dir dein ihr euch usted ustedes tus".split())

_WORDS = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
_UNDONE = bytearray(_WORDS)
for _sign, _letter in zip(b"0134578@$!|", b"oieastbasil", strict=True):
    _UNDONE[_sign] = _letter
_UNDONE = bytes(_UNDONE)
_MARKS = b"*.-_'`~^%&#+="
#: Words with a sign or mark that may stand for a letter or hide one: not those whose only one ends them as punctuation does.
_SIGNS = re.escape(bytes(b for b in range(33, 127) if (b in _MARKS or _UNDONE[b] != 32) and _WORDS[b] == 32))
_VEILED = re.compile(rb"(?<!\S)[^\s" + _SIGNS + rb"]*(?:[" + _SIGNS + rb"][^\s]+|[0134578@$|](?!\S))")
_AGAIN = re.compile(rb"([A-Za-z])\1\1")
N_FEATURES = 15

#: A learnt stem needs this log-likelihood gain over the common share of toxic documents, this share of toxic ones; at most so many are kept.
LEAST_GAIN = 12.0
LEAST_SHARE = 0.7
MOST_STEMS = 5_000
PREFIXES = range(4, 11)
#: Words whose verdict a worker remembers.
REMEMBERED = 300_000


def stems_of(words: set[bytes]) -> set[bytes]:
    """Prefixes, and the words themselves with a mark at the end."""
    return {w[:k] for w in words for k in PREFIXES if len(w) >= k} | {w + b"|" for w in words if len(w) > 2}


class Stems:
    """The learnt half of the lexicon."""

    def __init__(self, stems: frozenset[bytes] = frozenset()) -> None:
        self.stems, self.known = stems, {}

    def __getstate__(self) -> dict:
        return {"stems": self.stems, "known": {}}

    def hit(self, word: bytes) -> bool:
        found = self.known.get(word)
        if found is None:
            if len(self.known) >= REMEMBERED:
                self.known.clear()
            found = self.known[word] = not self.stems.isdisjoint(stems_of({word}))
        return found


def veiled(word: bytes) -> int:
    """Lexicon words in a stretch without white space that only show when signs become letters and marks go."""
    if not LEXICON.isdisjoint(word.translate(_WORDS).split()):
        return 0
    return sum(1 for w in word.rstrip(b"!.,;:?").translate(_UNDONE, _MARKS).split() if w in LEXICON)


def features(raw: bytes, learnt: Stems) -> list[float]:
    words = raw.translate(_WORDS).split()
    n = max(1, len(words))
    hits = [i for i, w in enumerate(words) if w in LEXICON]
    own = [i for i, w in enumerate(words) if learnt.hit(w)] if learnt.stems else []
    near = sum(1 for i in {*hits, *own} if not SECOND.isdisjoint(words[max(0, i - NEAR) : i + NEAR + 1]))
    hidden = sum(map(veiled, _VEILED.findall(raw)))
    size = max(1, len(raw))
    shown = np.bincount(np.frombuffer(raw, np.uint8), minlength=256) if raw else np.zeros(256, int)
    capitals = int(shown[65:91].sum())
    letters = capitals + int(shown[97:123].sum()) + int(shown[128:].sum())
    second = sum(1 for w in words if w in SECOND)
    again = sum(map(bytes.__eq__, words, words[1:]))
    return [
        len(hits) / n,
        float(len(hits)),
        len(own) / n,
        float(len(own)),
        near / n,
        hidden / n,
        float(hidden),
        capitals / max(1, letters),
        int(shown[33]) / size,
        int(shown[[44, 46, 58, 59, 63]].sum()) / size,
        int(shown[[35, 36, 37, 38, 42, 64, 94, 124, 126]].sum()) / size,
        len(_AGAIN.findall(raw)) / n,
        again / n,
        second / n,
        float(np.log1p(len(words))),
    ]


@dataclass
class Trees:
    """Complete trees of one depth: features and thresholds by node, values by leaf; then the calibrating staircase."""

    base: float
    depth: int
    feature: np.ndarray = field(default_factory=lambda: np.zeros((0, 0), int))
    limit: np.ndarray = field(default_factory=lambda: np.zeros((0, 0)))
    leaf: np.ndarray = field(default_factory=lambda: np.zeros((0, 0)))
    steps: tuple[np.ndarray, np.ndarray] | None = None
    learnt: Stems = field(default_factory=Stems)

    def raw(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for f, t, v in zip(self.feature, self.limit, self.leaf, strict=True):
            at = np.zeros(len(x), int)
            for _ in range(self.depth):
                at = 2 * at + 1 + (x[rows, f[at]] > t[at])
            out += v[at - len(f)]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        p = 1 / (1 + np.exp(-np.clip(self.raw(x), -30, 30)))
        if self.steps is None:
            return p
        return 0.99 * np.interp(p, *self.steps) + 0.01 * p


def grow(x: np.ndarray, y: np.ndarray, n_trees: int = 60, depth: int = 3, rate: float = 0.15, bins: int = 48, ridge: float = 1.0) -> Trees:
    """Second-order boosting on quantile bins."""
    share = float(np.clip(y.mean(), 1e-6, 1 - 1e-6))
    model = Trees(float(np.log(share / (1 - share))), depth)
    edges = []
    for k in range(x.shape[1]):
        e = np.unique(np.quantile(x[:, k], np.linspace(0, 1, bins + 1)[1:-1]))
        least = x[:, k].min()
        positive = x[x[:, k] > least, k]
        if len(positive):
            e = np.unique(np.concatenate([e, [least], np.quantile(positive, np.linspace(0, 1, 9)[1:-1])]))
        edges.append(e[e < x[:, k].max()] if len(e) else e)
    binned = np.stack([np.searchsorted(e, x[:, k], "left") for k, e in enumerate(edges)], 1)
    score, inner = np.full(len(y), model.base), 2**depth - 1
    features, limits, leaves = [], [], []
    for _ in range(n_trees):
        p = 1 / (1 + np.exp(-score))
        g, h = p - y, p * (1 - p)
        feature, limit, at = np.zeros(inner, int), np.full(inner, np.inf), np.zeros(len(y), int)
        for node in range(inner):
            rows = np.flatnonzero(at == node)
            best = (1e-6, 0, -1)
            if len(rows) > 1:
                gs, hs = g[rows].sum(), h[rows].sum()
                whole = gs * gs / (hs + ridge)
                for k, e in enumerate(edges):
                    if not len(e):
                        continue
                    b = binned[rows, k]
                    gl = np.cumsum(np.bincount(b, g[rows], len(e) + 1))[:-1]
                    hl = np.cumsum(np.bincount(b, h[rows], len(e) + 1))[:-1]
                    gain = gl**2 / (hl + ridge) + (gs - gl) ** 2 / (hs - hl + ridge) - whole
                    gain[(hl < 0.5) | (hs - hl < 0.5)] = 0
                    j = int(np.argmax(gain))
                    if gain[j] > best[0]:
                        best = (float(gain[j]), k, j)
            right = np.zeros(len(rows), bool)
            if best[2] >= 0:
                feature[node], limit[node] = best[1], edges[best[1]][best[2]]
                right = x[rows, best[1]] > limit[node]
            at[rows] = 2 * node + 1 + right
        leaf = at - inner
        value = -rate * np.bincount(leaf, g, inner + 1) / (np.bincount(leaf, h, inner + 1) + ridge)
        score = score + value[leaf]
        features.append(feature)
        limits.append(limit)
        leaves.append(value)
    model.feature, model.limit, model.leaf = np.array(features), np.array(limits), np.array(leaves)
    return model


def staircase(p: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Centres and heights of the pooled blocks of non-decreasing means; one pseudo-row of 1/2 in each block."""
    order = np.argsort(p, kind="stable")
    blocks: list[list[float]] = []  # sum of p, sum of y, rows
    for a, b in zip(p[order], y[order], strict=True):
        blocks.append([float(a), float(b), 1.0])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][2] >= blocks[-1][1] * blocks[-2][2]:
            last = blocks.pop()
            blocks[-1] = [u + v for u, v in zip(blocks[-1], last, strict=True)]
    return np.array([s / n for s, _, n in blocks]), np.maximum.accumulate(np.array([(t + 0.5) / (n + 1) for _, t, n in blocks]))


def fit(x: np.ndarray, y: np.ndarray, part: np.ndarray) -> Trees:
    y = np.asarray(y, float)
    if not len(y):
        return Trees(-30.0, 0)
    if len(set(y.tolist())) < 2:
        share = (y.sum() + 1) / (len(y) + 2)
        return Trees(float(np.log(share / (1 - share))), 0)
    own = np.asarray(part) < 9
    if len(set(y[own].tolist())) < 2 or len(set(y[~own].tolist())) < 2:
        own = np.ones(len(y), bool)
    model = grow(x[own], y[own])
    judged = ~own if (~own).any() else own
    steps = staircase(model.score(x[judged]), y[judged])
    model.steps = steps
    return model


def _table(texts: pa.Array, learnt: Stems) -> np.ndarray:
    return np.array([features(t.as_py() or b"", learnt) for t in texts.cast(pa.binary())], float).reshape(-1, N_FEATURES)


def learn_stems(rows: DataFrame) -> Stems:
    """Stems from (text, y) rows: counts of documents by stem and label, then the test described above."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[bytes, list[int]] = {}
        for batch in batches:
            for text, y in zip(batch.column(0).cast(pa.binary()), batch.column(1).to_pylist(), strict=True):
                for stem in stems_of(set((text.as_py() or b"").translate(_WORDS).split())):
                    counts.setdefault(stem, [0, 0])[y > 0] += 1
            if len(counts) > REMEMBERED:
                yield _counted(counts)
                counts = {}
        yield _counted(counts)

    shares = {r.y > 0: r["count"] for r in rows.groupBy("y").count().collect()}
    toxic, other = shares.get(True, 0), shares.get(False, 0)
    if not toxic or not other:
        return Stems()
    p0 = toxic / (toxic + other)
    n, p = F.col("a") + F.col("b"), F.col("b") / (F.col("a") + F.col("b"))
    gain = F.col("b") * F.log(p / p0) + F.when(F.col("a") > 0, F.col("a") * F.log((1 - p) / (1 - p0))).otherwise(0.0)
    found = (
        rows.select("text", "y")
        .mapInArrow(run, "stem binary, a long, b long")
        .groupBy("stem")
        .agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
        .where((F.col("b") > 0) & (n > 4))
        .where((p >= LEAST_SHARE) & (gain >= LEAST_GAIN))
        .orderBy(gain.desc(), "stem")
        .limit(MOST_STEMS)
        .collect()
    )
    return Stems(frozenset(bytes(r.stem) for r in found))


def _counted(counts: dict[bytes, list[int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array([v[0] for v in counts.values()], pa.int64()), pa.array([v[1] for v in counts.values()], pa.int64())], names=["stem", "a", "b"])


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", bound: int = SAMPLE) -> Trees:
    with passing(docs.sparkSession):
        return _train(docs, written(sample(docs, labels, label, bound), "toxic-sample"), bound)


def _train(docs: DataFrame, rows: DataFrame, bound: int) -> Trees:
    learnt = learn_stems(rows.where("part < 7"))
    sent = docs.sparkSession.sparkContext.broadcast(learnt)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(_table(batch.column(0), sent.value).tolist(), pa.list_(pa.float64())), batch.column(1), batch.column(2)], names=["x", "y", "part"])

    seen = rows.where("part >= 7").mapInArrow(run, "x array<double>, y int, part int").limit(2 * bound).collect()
    seen.sort(key=lambda r: (r.part, r.x, r.y))
    model = fit(np.array([r.x for r in seen], float).reshape(-1, N_FEATURES), np.array([r.y for r in seen], int), np.array([r.part for r in seen], int))
    model.learnt = learnt
    return model


def with_toxicity(docs: DataFrame, model: Trees, out: str = "score") -> DataFrame:
    """docs with the score of every whole text."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    bare = docs.withColumn(unused(docs, out), F.lit(0.0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns, at = batch.columns, batch.schema.get_field_index(out)
            columns[at] = pa.array(sent.value.score(_table(batch.column(batch.schema.get_field_index("text")), sent.value.learnt)), pa.float64())
            yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    return bare.mapInArrow(run, bare.schema)


def toxicity_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = with_toxicity(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
