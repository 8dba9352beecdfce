"""Held-out cross-entropy over (n, q) at orders to 8, from n-grams as numbers.

`tune.grid` makes a row of every n-gram of every fold at every order, and joins them. Here each task counts the n-grams of the highest order in its own text
and packs them; they are shuffled once, dealt by the last characters of their histories, so that all longer histories of a group meet in one place and each
order is summed there from the one above it. Orders to 3, which the alphabet bounds, are known to every task.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segsieve.functions.alphabet import PAD
from segsieve.operators import gold, ngrams

ORDER, LOW = 8, 3
#: A character has 7 bits, a fold 4. A number holds the history from its end to its start, then the last character, then the fold.
CHAR, FOLD = 7, 4
MOST = (1 << CHAR) - 1
#: N-grams that a task holds before it counts and sends them; least number of groups.
HELD, GROUPS = 8_000_000, 96
SENT = "part int, grams binary, low binary"
POINTS = "n int, q double, fold int, bits double, weight double, zeros double"


def numbers(folded: list[str], folds: np.ndarray) -> np.ndarray:
    """The n-grams of order 8 that end at each character, with pads before the first. Characters are ASCII, as the alphabets with tildes give them."""
    pad = PAD * (ORDER - 1)
    x = np.frombuffer((pad + pad.join(folded)).encode("ascii"), np.uint8).astype(np.uint64)
    ends = len(x) - ORDER + 1
    if ends <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(ends, np.uint64)
    for back in (*range(1, ORDER), 0):
        out <<= np.uint64(CHAR)
        out |= x[ORDER - 1 - back : ORDER - 1 - back + ends]
    out = out[x[ORDER - 1 :] != ord(PAD)]
    out <<= np.uint64(FOLD)
    out |= np.repeat(folds.astype(np.uint64), [len(s) for s in folded])
    return out


def starts(ordered: np.ndarray) -> np.ndarray:
    """Where runs of equal values begin."""
    return np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]])) if len(ordered) else np.zeros(0, np.int64)


def runs(ordered: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where runs begin, and the number of the run that each value is in."""
    at = starts(ordered)
    return at, np.repeat(np.arange(len(at)), np.diff(at, append=len(ordered)))


def packed(keys: np.ndarray, counts: np.ndarray) -> bytes:
    """Ascending numbers as differences, byte by byte, with a byte for each count and eight for those that need more; compressed."""
    steps = np.diff(keys, prepend=np.uint64(0))
    large = counts[counts >= 255].astype(np.int64)
    body = steps.view(np.uint8).reshape(-1, 8).T.tobytes() + np.minimum(counts, 255).astype(np.uint8).tobytes() + large.tobytes()
    return np.array([len(keys), len(large)], np.int64).tobytes() + pa.Codec("zstd", 1).compress(body, asbytes=True)


def unpacked(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    n, m = map(int, np.frombuffer(data, np.int64, 2))
    body = np.frombuffer(pa.Codec("zstd").decompress(data[16:], 9 * n + 8 * m, asbytes=True), np.uint8)
    keys = np.cumsum(np.ascontiguousarray(body[: 8 * n].reshape(8, n).T).view(np.uint64).ravel(), dtype=np.uint64)
    counts = body[8 * n : 9 * n].astype(np.int64)
    counts[counts == 255] = np.frombuffer(body[9 * n :].tobytes(), np.int64)
    return keys, counts


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each number once, ascending, with the sum of its counts."""
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    at = starts(keys)
    return (keys[at], np.add.reduceat(counts[order], at)) if len(at) else (keys, counts)


def low_counts(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same for order 3, folds apart, from ascending numbers of order 8: one last character of the history after another."""
    tops, out = (keys >> np.uint64(FOLD + CHAR * (ORDER - 1))), []
    at = starts(tops)
    for a, b in zip(at, np.append(at[1:], len(keys)), strict=True):
        own, last = keys[a:b], np.uint64((1 << (CHAR + FOLD)) - 1)
        short = ((own >> np.uint64(FOLD + CHAR * (ORDER - 2)) & np.uint64(MOST)) << np.uint64(CHAR + FOLD)) | (own & last)
        sums = np.bincount(short.astype(np.int64), counts[a:b])
        some = np.flatnonzero(sums)
        out.append(((tops[a] << np.uint64(2 * CHAR + FOLD)) | some.astype(np.uint64), sums[some].astype(np.int64)))
    return np.concatenate([x[0] for x in out]), np.concatenate([x[1] for x in out])


def dealt(keys: np.ndarray, parts: int) -> np.ndarray:
    """The group of each number, by the three last characters of its history."""
    tail = (keys >> np.uint64(FOLD + CHAR * (ORDER - LOW))).astype(np.uint32)
    return (((tail * np.uint32(2654435761)) >> np.uint32(12)) % np.uint32(parts)).astype(np.uint16 if parts <= 1 << 16 else np.uint32)


def sender(parts: int, none: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Texts to packed counts. `none` stands for rows without a fold: they count for all folds and are held out of none."""

    def sent(held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        keys = np.concatenate(held)
        held.clear()
        keys.sort()
        at = starts(keys)
        if not len(at):
            return
        keys, counts = keys[at], np.diff(at, append=len(keys))
        part = dealt(keys, parts)
        low = packed(*low_counts(keys, counts))
        order = np.argsort(part, kind="stable")
        keys, counts, part = keys[order], counts[order], part[order]
        at = starts(part)
        yield pa.record_batch([pa.array([int(part[0])], pa.int32()), pa.array([None], pa.binary()), pa.array([low], pa.binary())], ["part", "grams", "low"])
        for a, b in zip(at, np.append(at[1:], len(keys)), strict=True):
            yield pa.record_batch([pa.array([int(part[a])], pa.int32()), pa.array([packed(keys[a:b], counts[a:b])], pa.binary()), pa.array([None], pa.binary())], ["part", "grams", "low"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        for b in batches:
            held.append(numbers([s or "" for s in b.column("folded").to_pylist()], b.column("fold").fill_null(none).to_numpy(zero_copy_only=False)))
            if sum(map(len, held)) >= HELD:
                yield from sent(held)
        if held:
            yield from sent(held)

    return run


def low_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """key, cnt of order 3, summed over a task."""
    keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    for b in batches:
        for data in b.column("low").to_pylist():
            k, c = unpacked(data)
            keys, counts = summed(np.concatenate([keys, k]), np.concatenate([counts, c]))
    yield pa.record_batch([pa.array(keys.astype(np.int64)), pa.array(counts)], ["key", "cnt"])


def by_fold(keys: np.ndarray, counts: np.ndarray, folds: int) -> tuple[np.ndarray, np.ndarray]:
    """Each n-gram once, and its counts: a row for each fold, and one for no fold."""
    grams = keys >> np.uint64(FOLD)
    at, run = runs(grams)
    out = np.zeros((folds + 1, len(at)), np.int64)
    out[(keys & np.uint64((1 << FOLD) - 1)).astype(np.int64), run] = counts
    return grams[at], out


def ratio(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.divide(a, b, out=np.zeros(len(a)) if a.ndim == 1 else np.zeros(a.shape), where=b > 0)


class Low:
    """Orders 1 to 3: `own` and `p` have for each order a row a fold and a column an n-gram; `keys` are the n-grams of order 3, the others stand at their own numbers."""

    def __init__(self, keys: np.ndarray, counts: np.ndarray, folds: int, size: int) -> None:
        self.keys, three = by_fold(keys, counts, folds)
        last, before = (self.keys & np.uint64(MOST)).astype(np.int64), (self.keys >> np.uint64(2 * CHAR)).astype(np.int64)
        two = np.stack([np.bincount(before << CHAR | last, row, 1 << 2 * CHAR) for row in three]).astype(np.int64)
        one = two.reshape(folds + 1, -1, MOST + 1).sum(1)
        at, run = runs(self.keys >> np.uint64(CHAR))
        totals = [one.sum(1, keepdims=True), np.repeat(two.reshape(folds + 1, -1, MOST + 1).sum(2), MOST + 1, 1), np.add.reduceat(three, at, axis=1)[:, run]]
        rest = [(c.sum(0) - c)[:folds] for c in (one, two, three)]
        other = [(t.sum(0) - t)[:folds] for t in totals]
        self.own = [c[:folds] for c in (one, two, three)]
        self.p = [(rest[0] + 1) / (other[0] + size), ratio(rest[1], other[1]), ratio(rest[2], other[2])]

    def below(self, keys: np.ndarray, q: float) -> np.ndarray:
        """The three estimates of n-grams of order 3, those that drop more history weighing less by a factor q each."""
        return self.p[2][:, np.searchsorted(self.keys, keys)] + q * self.lower(keys, q)

    def lower(self, keys: np.ndarray, q: float) -> np.ndarray:
        last, before = (keys & np.uint64(MOST)).astype(np.int64), (keys >> np.uint64(2 * CHAR)).astype(np.int64)
        return self.p[1][:, before << CHAR | last] + q * self.p[0][:, last]

    def points(self, ns: list[int], qs: list[float]) -> list[tuple]:
        """Rows of POINTS for the orders to 3."""
        pairs = np.arange(1 << 2 * CHAR)
        out = []
        for q in qs:
            of = {1: self.p[0], 2: self.p[1] + q * self.p[0][:, pairs & MOST], 3: self.below(self.keys, q)}
            for n in (n for n in ns if n <= LOW):
                fold, at = np.nonzero(self.own[n - 1])
                out += point_rows(n, q, fold, self.own[n - 1][fold, at], of[n][fold, at], len(self.own[0]))
        return out


def point_rows(n: int, q: float, fold: np.ndarray, own: np.ndarray, mixed: np.ndarray, folds: int) -> list[tuple]:
    """Rows of POINTS; `mixed` is the probability but for the sum of the weights."""
    none = mixed <= 0
    zeros = np.bincount(fold[none], minlength=folds) if none.any() else np.zeros(folds)
    logs = np.log(np.where(none, 1.0, mixed)) / np.log(2) + np.log2(ngrams.weights(n, q)[0])
    bits, weight = np.bincount(fold, own * -logs, folds), np.bincount(fold, own, folds)
    return [(n, float(q), f, float(bits[f]), float(weight[f]), float(zeros[f])) for f in range(folds) if weight[f]]


def group_points(keys: np.ndarray, counts: np.ndarray, low: Low, ns: list[int], qs: list[float], folds: int) -> list[tuple]:
    """Rows of POINTS for the orders above 3 from all n-grams of a group."""
    keys, own = by_fold(keys, counts, folds)
    levels = []
    for k in range(ORDER, LOW, -1):
        at, run = runs(keys >> np.uint64(CHAR))
        total = np.add.reduceat(own, at, axis=1)
        fold, gram = np.nonzero(own[:folds])
        mine = own[fold, gram]
        p = ratio(own.sum(0)[gram] - mine, (total.sum(0) - total)[fold, run[gram]])
        shorter = (keys >> np.uint64(2 * CHAR) << np.uint64(CHAR)) | (keys & np.uint64(MOST))
        order = np.argsort(shorter, kind="stable")
        at, run = runs(shorter[order])
        up = np.empty(len(order), np.int64)
        up[order] = run
        levels.append((k, fold, gram, mine, p, up[gram], own.shape[1]))
        keys, own = shorter[order][at], np.add.reduceat(own[:, order], at, axis=1)
    chain, place, width = [], None, len(keys)
    for k, fold, gram, mine, p, up, own_width in reversed(levels):
        at = fold * width + up
        chain.append((k, fold, mine, p, at if place is None else place[at]))
        place, width = np.zeros(folds * own_width, np.int64), own_width
        place[fold * width + gram] = np.arange(len(gram))
    out = []
    for q in qs:
        mixed = low.below(keys, q).ravel()
        for k, fold, mine, p, at in chain:
            mixed = p + q * mixed[at]
            if k in ns:
                out += point_rows(k, q, fold, mine, mixed, folds)
    return out


def grid(segs: DataFrame, ns: list[int], qs: list[float], size: int, folds: int = gold.FOLDS) -> DataFrame:
    """n, q, fold, xent in bits a character, as `tune.grid` gives them, from segs (fold, folded). Orders to 3 are settled at once, the rest when the result is read.

    The packed counts lie in the shuffle and, as far as memory goes, in the cache; what the cache drops is read from the shuffle again.
    """
    if not all(1 <= n <= ORDER for n in ns) or folds >= 1 << FOLD:
        raise ValueError(f"orders are 1 to {ORDER}, folds {(1 << FOLD) - 1} at most")
    spark = segs.sparkSession
    parts = max(GROUPS, int(spark.conf.get("spark.sql.shuffle.partitions")))
    sent = segs.select("fold", "folded").mapInArrow(sender(parts, folds), SENT).repartition("part").persist(StorageLevel.MEMORY_ONLY)
    found = sent.where("low is not null").select("low").mapInArrow(low_rows, "key long, cnt long").groupBy("key").agg(F.sum("cnt").alias("cnt")).toPandas().sort_values("key")
    if not len(found):
        return spark.createDataFrame([], "n int, q double, fold int, xent double")
    low = Low(found["key"].to_numpy(np.uint64), found["cnt"].to_numpy(np.int64), folds, size)
    shared = spark.sparkContext.broadcast(low)

    def of_group(table: pa.Table) -> pa.Table:
        both = [unpacked(x) for x in table.column("grams").to_pylist()]
        rows = group_points(*summed(np.concatenate([x[0] for x in both]), np.concatenate([x[1] for x in both])), shared.value, ns, qs, folds)
        return pa.table([pa.array(list(x), t) for x, t in zip(zip(*rows, strict=True), TYPES, strict=True)] if rows else [pa.array([], t) for t in TYPES], names=NAMES)

    points = spark.createDataFrame(low.points(ns, qs), POINTS)
    if max(ns) > LOW:
        points = points.unionByName(sent.where("grams is not null").select("part", "grams").groupBy("part").applyInArrow(of_group, POINTS))
    sums = points.groupBy("n", "q", "fold").agg(*[F.sum(c).alias(c) for c in ("bits", "weight", "zeros")])
    return sums.select("n", "q", "fold", F.when(F.col("zeros") == 0, F.col("bits") / F.col("weight")).alias("xent"))


NAMES = [x.split()[0] for x in POINTS.split(", ")]
TYPES = [pa.int32(), pa.float64(), pa.int32(), pa.float64(), pa.float64(), pa.float64()]
