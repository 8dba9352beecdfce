"""Quality classifier: naive Bayes support vectors over n-gram indicators.

Indicators of byte n-grams of one to three bytes, and of repeated neighbours among words, are hashed to 65,536 places. Each present indicator is
scaled by the log ratio of its smoothed counts in the two classes; a linear model with the hinge loss is fitted to the scaled indicators by
dual coordinate descent, then mixed with the mean weight. A logistic curve, fitted to documents that the fit did not see, turns margins into scores.

The model learns from at most `SAMPLE` labelled documents; scoring covers every whole text.

Cases: null and empty texts have no indicators and get the score of the bias alone; very long texts are hashed whole, a stretch at a time; without labels, or with one class only, every score is the smoothed share of
label 1; null ids are scored and count as not held out; repeated rows are scored alike; an empty table gives no rows; other columns pass through, and a column that already has the name of the result is an error.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segsieve.llm.common import batches_of, free, tidied, unused, written
from segsieve.llm.learning import held_out, sample

#: At most so many labelled documents are learnt from.
SAMPLE = 4_000
PLACES = 1 << 16
#: Bytes of a text that are hashed at once.
STRETCH = 1 << 20
THRESHOLD = 0.3


def by_stretch(raw: bytes, size: int = STRETCH) -> Iterator[bytes]:
    """The bytes in order, cut before the first plain space after each `size`."""
    start = 0
    while len(raw) - start > size and (cut := raw.find(b" ", start + size)) > 0:
        yield raw[start:cut]
        start = cut
    yield raw[start:]


def indicators(raw: bytes) -> np.ndarray:
    """The places that a text's n-grams hit, increasing."""
    seen = np.zeros(PLACES, bool)
    for start in range(0, len(raw), STRETCH):
        x = np.frombuffer(raw[max(0, start - 2) : start + STRETCH], np.uint8).astype(np.uint32)
        seen[x] = True
        two = (x[:-1] << 8 | x[1:]) * np.uint32(2654435761)
        seen[two >> 16] = True
        three = ((x[:-2] << 16 | x[1:-1] << 8 | x[2:]) * np.uint32(2246822519)) ^ np.uint32(0x9E3779B9)
        seen[(three * np.uint32(3266489917)) >> 16] = True
    same, words, last = 0, 0, b""
    for part in by_stretch(raw):
        found = part.split()
        same += sum(map(bytes.__eq__, found, found[1:])) + bool(found and found[0] == last)
        words, last = words + len(found), found[-1] if found else last
    if same:
        share = 8 * same // max(1, words - 1)
        seen[[256 + k for k in range(share + 1)]] = True
    return np.flatnonzero(seen)


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    slope: float
    shift: float

    def margin(self, places: np.ndarray) -> float:
        return float(self.weights[places].sum() / np.sqrt(max(1, len(places))) + self.bias)

    def score(self, places: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * self.margin(places) + self.shift, -500, 500))))


def descend(rows: list[np.ndarray], y: np.ndarray, ratio: np.ndarray, cost: float, epochs: int, seed: int = 7) -> tuple[np.ndarray, float]:
    """Weights and bias that minimise |w|^2 / 2 + cost * sum of hinge losses, one dual variable at a time; classes weigh alike."""
    values = [ratio[r] / np.sqrt(max(1, len(r))) for r in rows]
    square = np.array([v @ v + 1.0 for v in values])
    most = np.where(y > 0, cost * len(y) / (2 * (y > 0).sum()), cost * len(y) / (2 * (y < 0).sum()))
    w, b, alpha = np.zeros(PLACES), 0.0, np.zeros(len(y))
    order, rng = np.arange(len(y)), np.random.default_rng(seed)
    for _ in range(epochs):
        rng.shuffle(order)
        moved = 0.0
        for i in order:
            gradient = y[i] * (w[rows[i]] @ values[i] + b) - 1
            new = min(max(alpha[i] - gradient / square[i], 0.0), most[i])
            if new != alpha[i]:
                step = (new - alpha[i]) * y[i]
                w[rows[i]] += step * values[i]
                b += step
                moved = max(moved, abs(new - alpha[i]) / most[i])
                alpha[i] = new
        if moved < 1e-3:
            break
    return w, b


def logistic(margins: np.ndarray, y: np.ndarray, steps: int = 50) -> tuple[float, float]:
    """Slope and shift of the curve, by Newton's method; targets are drawn in by one pseudo-document a class."""
    target = np.where(y > 0, ((y > 0).sum() + 1) / ((y > 0).sum() + 2), 1 / ((y < 0).sum() + 2))
    a, b = 1.0, 0.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -30, 30)))
        g = np.array([(p - target) @ margins + 1e-3 * a, (p - target).sum()])
        v = p * (1 - p)
        h = np.array([[v @ margins**2 + 1e-3, v @ margins], [v @ margins, v.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        a, b = a - np.clip(step[0], -2, 2), b - np.clip(step[1], -2, 2)
        if abs(step).max() < 1e-9:
            break
    return max(float(a), 1e-3), float(b)


def fit(rows: list[np.ndarray], y01: np.ndarray, part: np.ndarray, cost: float = 1.0, epochs: int = 30, mix: float = 0.25, smooth: float = 1.0) -> Model:
    y = np.where(np.asarray(y01) > 0, 1, -1)
    if len(set(y.tolist())) < 2:
        share = ((y > 0).sum() + 1) / (len(y) + 2)
        return Model(np.zeros(PLACES), 0.0, 1.0, float(np.log(share / (1 - share))))
    own = np.asarray(part) < 9
    if len(set(y[own].tolist())) < 2 or len(set(y[~own].tolist())) < 2:
        own = np.ones(len(y), bool)
    p, q = np.full(PLACES, smooth), np.full(PLACES, smooth)
    for r, sign in zip((rows[i] for i in np.flatnonzero(own)), y[own], strict=True):
        (p if sign > 0 else q)[r] += 1
    ratio = np.log((p / p.sum()) / (q / q.sum()))
    w, b = descend([rows[i] for i in np.flatnonzero(own)], y[own].astype(float), ratio, cost, epochs)
    w = ((1 - mix) * np.abs(w).mean() + mix * w) * ratio
    model = Model(w, b * mix, 1.0, 0.0)
    judged = ~own if (~own).any() else own
    margins = np.array([model.margin(rows[i]) for i in np.flatnonzero(judged)])
    model.slope, model.shift = logistic(margins, y[judged])
    return model


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", bound: int = SAMPLE) -> Model:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [indicators(t.as_py() or b"").astype(np.uint16).tobytes() for t in batch.column(0).cast(pa.binary())]
            yield pa.RecordBatch.from_arrays([pa.array(made, pa.binary()), batch.column(1), batch.column(2)], names=["places", "y", "part"])

    with batches_of(docs.sparkSession):
        rows = sample(docs, labels, label, bound).mapInArrow(tidied(run), "places binary, y int, part int").limit(2 * bound).collect()
    rows.sort(key=lambda r: (r.part, bytes(r.places), r.y))
    return fit([np.frombuffer(r.places, np.uint16).astype(np.int64) for r in rows], np.array([r.y for r in rows], int), np.array([r.part for r in rows], int))


def with_quality(docs: DataFrame, model: Model, out: str = "score") -> DataFrame:
    """docs with the score of every whole text."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    bare = docs.withColumn(unused(docs, out), F.lit(0.0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns, at = batch.columns, batch.schema.get_field_index(out)
            texts = batch.column(batch.schema.get_field_index("text")).cast(pa.binary())
            columns[at] = pa.array([sent.value.score(indicators(t.as_py() or b"")) for t in texts], pa.float64())
            yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    return bare.mapInArrow(tidied(run), bare.schema)


def quality_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = with_quality(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def accepted(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that score `threshold` or more, with their own columns; written at once, in small batches, since whole rows go to Python and back."""
    score = free(docs, "score")
    with batches_of(docs.sparkSession):
        return written(with_quality(docs, train(docs, labels), score).where(F.col(score) >= threshold).drop(score), "accepted")
