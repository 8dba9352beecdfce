"""N-gram Jaccard join by multiple-global-order filtering.

Documents with one set of shingles form a class; the join links classes whose sets have a Jaccard similarity of `num` / `den` or more.
Under any total order of tokens, two such sets share a token among the first `n - ceil(n * num / den) + 1` of each, their
prefixes. Several orders are used: all put frequent tokens last, by counts over the whole table, and shuffle the rest in their own way.

1. Token counts over all rows, in 2^23 cells: what is sent back is of fixed size.
2. For each class its prefixes under three orders, and the number of its tokens in each of 128 cells. Where cells hold so many tokens that frequent ones get
   into prefixes, the `KNOWN` most frequent of these are counted exactly and put last, and prefixes are made anew.
3. Stars: classes with one first token under an order are tried against the class with the smallest doc_id there; then, within tokens of
   many classes, each class against the one that seems closest. Links that hold give labels: two classes with one label
   are known to be connected and need no further look, so a large group of copies costs a few links for each copy.
4. Classes with different labels that share a prefix token of the first order become pairs if sizes and positions allow it. Tokens of up to `FEW`
   classes are joined; those of more are cut into blocks, and each two blocks are compared in numpy, which lets a pair
   through only if cell counts do not rule it out: no row is made for the others, and no group lands in one task.
5. Pairs must also pass the cell counts and share prefix tokens under the other orders; the rest are verified on whole sets.
6. Components of all links.

`near_duplicates` stops when every component is connected; `all_links` returns every link between classes, and members of classes, for whoever needs the join
itself. Every filter is exact: no pair of similar sets is lost, however frequent a token or large a group. Classes are told apart by 128 bits, texts by
as many. Tokens are 64-bit hashes, two sets in a pair agree falsely on a token with a chance of about 1e-14.

Cases: null and empty texts, and texts of white space, have the empty set and link with nothing; texts of fewer than three words have their
whole sequence as one shingle; very long texts are hashed a stretch at a time and travel as sets in pieces; equal and repeated rows are one class; a null
doc_id gets the smallest id of its component, null if there is none; an empty table gives no rows; other columns, whatever their names, are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segsieve.llm.common import batches_of, free, mark_of, passing, tidied, written
from segsieve.llm.components import components
from segsieve.llm.shingles import mixed, set_key, shingles

WIDTH = 3
NUM, DEN = 9, 10
#: Cells of the token counts; cells of the counts kept for each set.
LEVEL_BITS = 23
LEVEL_CELLS = 1 << LEVEL_BITS
SET_CELLS = 128
#: Counters in one row when counts are added up; tokens that a task counts at once.
CHUNK = 1 << 15
HELD = 1 << 18
ORDERS = 3
#: A token in the prefixes of up to so many classes is joined; beyond it blocks of `BLOCK` classes are compared.
FEW = 24
BLOCK = 256
#: Earlier tokens of that kind that tell whether a pair has met before.
BACK = 16
#: Tables of keys of at most so many rows are sent to all executors; larger ones are joined by shuffle.
SENT_ROWS = 200_000
#: Tokens of a set in one row, about.
PIECE = 256
#: Classes that a worker remembers as having sent already.
REMEMBERED = 500_000
#: Frequent tokens that are put last by exact counts, and the comparisons a class that call for it.
KNOWN = 1 << 18
COMPARISONS = 5_000
#: Bits of the first half of a class's key that are used: all, but in tests.
KEY_BITS = 64

_U = np.uint64


def levels(docs: DataFrame, width: int = WIDTH) -> np.ndarray:
    """log2 of the number of tokens in each cell, over all rows."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, held, size = np.zeros(LEVEL_CELLS, np.uint32), [], 0

        def settle() -> None:
            places, counts = np.unique(np.concatenate(held), return_counts=True)
            total[places] += counts.astype(np.uint32)
            held.clear()

        for batch in batches:
            for text in batch.column(0).cast(pa.binary()):
                held.append(cell(shingles(text.as_py() or b"", width, False)))
                size += len(held[-1])
                if size > HELD:
                    settle()
                    size = 0
        if held:
            settle()
        for k in range(0, LEVEL_CELLS, CHUNK):
            part = total[k : k + CHUNK]
            if (most := part.max()) > 0:
                yield pa.RecordBatch.from_pydict({"chunk": [k], "counts": [part.astype(np.uint8 if most < 256 else np.uint32).tobytes()]})

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                one = np.frombuffer(raw, np.uint8 if len(raw) == CHUNK else np.uint32).astype(np.int64)
                sums[k] = sums[k] + one if k in sums else one
        for k, v in sums.items():
            yield pa.RecordBatch.from_pydict({"chunk": [k], "level": [np.log2(v + 1).astype(np.uint8).tobytes()]})

    parts = docs.select("text").mapInArrow(tidied(count), "chunk long, counts binary").repartition(F.col("chunk")).mapInArrow(tidied(add), "chunk long, level binary").collect()
    out = np.zeros(LEVEL_CELLS, np.uint8)
    for k, raw in parts:
        out[k : k + CHUNK] = np.frombuffer(bytes(raw), np.uint8)
    return out


def cell(tokens: np.ndarray) -> np.ndarray:
    return (tokens >> _U(64 - LEVEL_BITS)).astype(np.int64)


def prefix_size(n: int, num: int = NUM, den: int = DEN) -> int:
    return n - -(-n * num // den) + 1 if n else 0


@dataclass
class Frequency:
    """log2 of the counts of cells; and tokens known to be frequent, increasing, with places behind all cells."""

    cells: np.ndarray
    known: np.ndarray
    place: np.ndarray

    def of(self, tokens: np.ndarray) -> np.ndarray:
        out = self.cells[cell(tokens)].astype(_U)
        if len(self.known):
            at = np.minimum(np.searchsorted(self.known, tokens), len(self.known) - 1)
            out = np.where(self.known[at] == tokens, self.place[at], out)
        return out


def frequency(level: np.ndarray, known: list[tuple[int, int]] = ()) -> Frequency:
    """known: (token, classes) pairs."""
    tokens = np.array([t for t, _ in known], np.int64).view(_U)
    order = np.argsort(tokens)
    return Frequency(level, tokens[order], 44 + np.minimum(np.log2([m + 1 for _, m in known]), 19).astype(_U)[order])


def prefixes(tokens: np.ndarray, rate: Frequency, num: int, den: int) -> list[np.ndarray]:
    """The first tokens of a set under each order, in that order: rarer cells first, then by a hash of the order's own.

    Of the later orders half of each token's bits are kept: prefixes that meet still meet.
    """
    p = prefix_size(len(tokens), num, den)
    high = rate.of(tokens) << _U(58)
    out = []
    for k in range(ORDERS):
        key = high | (mixed(tokens, 21 + k) >> _U(6))
        first = np.argpartition(key, p - 1)[:p] if p < len(key) else np.arange(len(key))
        out.append(tokens[first[np.argsort(key[first])]].view(np.int64))
    return [out[0], *(x.astype(np.int32) for x in out[1:])]


def set_cells(tokens: np.ndarray) -> bytes:
    """Tokens in each of the cells, as 16-bit numbers; at the top of the range all stand for that many or more."""
    counts = np.bincount((mixed(tokens, 31) >> _U(57)).astype(np.int64), minlength=SET_CELLS)
    return np.minimum(counts, 65_535).astype("<u2").tobytes()


def may_link(n_a: np.ndarray, n_b: np.ndarray, apart: np.ndarray, num: int, den: int) -> np.ndarray:
    """Whether sets of these sizes that differ in `apart` tokens at least can be similar: intersection <= (n_a + n_b - apart) / 2."""
    whole = n_a + n_b
    return (whole - apart) * den >= (whole + apart) * num


INFO = "doc_id long, mark binary, n long, c long, e long, cells binary, p1 array<long>, p2 array<int>, p3 array<int>"


def class_key(tokens: np.ndarray, bits: int) -> tuple[int, int]:
    """c, the name of a set's class, and e, which tells classes of one name apart."""
    c, e = set_key(tokens)
    return c >> (64 - bits), e


def described(docs: DataFrame, rate: Frequency, width: int, num: int, den: int) -> DataFrame:
    """A row per document; cells and prefixes only once for each class and task."""
    sent, bits = docs.sparkSession.sparkContext.broadcast(rate), KEY_BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        kinds = [pa.list_(pa.int64())] + [pa.list_(pa.int32())] * (ORDERS - 1)
        for batch in batches:
            ids, marks, texts = (batch.column(k) for k in range(3))
            for at in range(0, len(batch), 256):
                n, c, e, cells, first = [], [], [], [], ([], [], [])
                for text in texts.slice(at, 256).cast(pa.binary()):
                    tokens = shingles(text.as_py() or b"", width)
                    n.append(len(tokens))
                    key = class_key(tokens, bits) if len(tokens) else None
                    c.append(key and key[0])
                    e.append(key and key[1])
                    fresh = key is not None and key not in seen
                    if fresh:
                        if len(seen) >= REMEMBERED:
                            seen.clear()
                        seen.add(key)
                    cells.append(set_cells(tokens) if fresh else None)
                    for column, made in zip(first, prefixes(tokens, sent.value, num, den) if fresh else (None,) * ORDERS, strict=True):
                        column.append(made)
                yield pa.RecordBatch.from_arrays([ids.slice(at, 256), marks.slice(at, 256), pa.array(n, pa.int64()), pa.array(c, pa.int64()), pa.array(e, pa.int64()), pa.array(cells, pa.binary()), *[pa.array(x, kind) for x, kind in zip(first, kinds, strict=True)]], names=["doc_id", "mark", "n", "c", "e", "cells", "p1", "p2", "p3"])

    return docs.select(F.col("doc_id").cast("long"), mark_of("text").alias("mark"), "text").mapInArrow(tidied(run), INFO)


class Names:
    """Classes that share a name by chance get names made of both halves of their keys, until no two share one."""

    def __init__(self, info: DataFrame) -> None:
        self.shared: list[DataFrame] = []
        while True:
            again = written(self.of(info).where("c is not null").groupBy("c").agg(F.min("e").alias("low"), F.max("e").alias("high")).where("low <> high").select("c"), "shared-names")
            if not again.limit(1).count():
                break
            self.shared.append(again)

    def of(self, rows: DataFrame) -> DataFrame:
        for k, names in enumerate(self.shared):
            told = names.select("c", F.lit(True).alias("_again"))
            rows = rows.join(_sent(told), "c", "left").withColumn("c", F.when(F.col("_again"), F.xxhash64("c", "e", F.lit(k))).otherwise(F.col("c"))).drop("_again")
        return rows


def _sent(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= SENT_ROWS else df


def _ids(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.explode(F.array("a", "b")).alias("c")).distinct()


def _facts(pairs: DataFrame, info: DataFrame, columns: list[str], name: str) -> DataFrame:
    """pairs with columns of both classes, as k_a and k_b."""
    wanted = _sent(written(_ids(pairs), f"{name}-ids"))
    facts = written(info.where("cells is not null").select("c", *columns).join(wanted, "c", "left_semi").dropDuplicates(["c"]), name)

    def side(end: str) -> DataFrame:
        return facts.select(F.col("c").alias(end), *[F.col(k).alias(f"{k}_{end}") for k in columns])

    return pairs.join(side("a"), "a").join(side("b"), "b")


def passed(pairs: DataFrame, info: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs whose cell counts do not rule out a link and whose prefixes meet under every other order. The lighter filter comes first."""

    def screen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not len(batch):
                continue
            a, b, n_a, n_b = (batch.column(k).to_numpy() for k in range(4))
            x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), "<u2").reshape(-1, SET_CELLS).astype(np.int32) for k in (4, 5))
            keep = may_link(n_a, n_b, np.abs(x - y).sum(axis=1), num, den)
            yield pa.RecordBatch.from_arrays([pa.array(a[keep]), pa.array(b[keep])], names=["a", "b"])

    both = _facts(pairs, info, ["n", "cells"], "cells").where(_sizes(F.col("n_a"), F.col("n_b"), num, den))
    close = written(both.select("a", "b", "n_a", "n_b", "cells_a", "cells_b").mapInArrow(tidied(screen), "a long, b long"), "close")
    return _facts(close, info, ["p2", "p3"], "prefixes").where(F.arrays_overlap("p2_a", "p2_b") & F.arrays_overlap("p3_a", "p3_b")).select("a", "b")


def pieces_of(tokens: np.ndarray) -> tuple[int, list[tuple[int, np.ndarray]]]:
    """Bits, and the parts of an increasing set by its tokens' top bits, about `PIECE` tokens each."""
    bits = max(0, (len(tokens) - 1).bit_length() - PIECE.bit_length() + 1) if len(tokens) else 0
    if not bits:
        return 0, [(0, tokens)]
    top = tokens >> _U(64 - bits)
    cuts = np.searchsorted(top, np.arange(2**bits + 1, dtype=_U))
    return bits, [(k, tokens[cuts[k] : cuts[k + 1]]) for k in range(2**bits) if cuts[k] < cuts[k + 1]]


def verified(pairs: DataFrame, docs: DataFrame, info: DataFrame, names: Names, width: int, num: int, den: int) -> DataFrame:
    """The pairs whose whole sets are similar. Sets travel in pieces, so that a row stays small however long a text is."""
    key_bits = KEY_BITS
    wanted = written(_ids(pairs), "verify")
    marks = written(info.select("c", "mark").join(_sent(wanted), "c", "left_semi").groupBy("c").agg(F.min("mark").alias("mark")), "marks")
    schema = pa.schema([("c", pa.int64()), ("e", pa.int64()), ("n", pa.int64()), ("bits", pa.int32()), ("piece", pa.int32()), ("tokens", pa.binary())])

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in batches:
            for text in batch.column(0).cast(pa.binary()):
                tokens = shingles(text.as_py() or b"", width)
                if len(tokens):
                    bits, parts = pieces_of(tokens)
                    c, e = class_key(tokens, key_bits)
                    held += [(c, e, len(tokens), bits, k, part.tobytes()) for k, part in parts]
                if len(held) >= 1024:
                    yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)
                    held = []
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)

    texts = docs.select("text", mark_of("text").alias("mark")).join(_sent(marks.select("mark").distinct()), "mark", "left_semi").dropDuplicates(["mark"]).select("text")
    sets = written(names.of(texts.mapInArrow(tidied(whole), "c long, e long, n long, bits int, piece int, tokens binary")), "sets")
    heads = sets.select("c", "n", "bits").distinct()

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            common = [len(np.intersect1d(np.frombuffer(x.as_py(), _U), np.frombuffer(y.as_py(), _U), assume_unique=True)) for x, y in zip(batch.column(4), batch.column(5), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(common, pa.int64())], names=["a", "b", "n_a", "n_b", "common"])

    def ends(end: str) -> DataFrame:
        return heads.select(F.col("c").alias(end), F.col("n").alias(f"n_{end}"), F.col("bits").alias(f"bits_{end}"))

    def side(end: str, tokens: str) -> DataFrame:
        return sets.select(F.col("c").alias(end), F.col("piece").alias(f"piece_{end}"), F.col("tokens").alias(tokens))

    each = pairs.join(ends("a"), "a").join(ends("b"), "b").withColumn("piece", F.explode(F.sequence(F.lit(0), F.expr("shiftleft(1, greatest(bits_a, bits_b)) - 1"))))
    each = each.select("a", "b", "n_a", "n_b", *[F.expr(f"shiftright(piece, greatest(bits_a, bits_b) - bits_{e})").alias(f"piece_{e}") for e in "ab"])
    rows = each.join(side("a", "x"), ["a", "piece_a"]).join(side("b", "y"), ["b", "piece_b"]).select("a", "b", "n_a", "n_b", "x", "y")
    found = rows.mapInArrow(tidied(check), "a long, b long, n_a long, n_b long, common long").groupBy("a", "b", "n_a", "n_b").agg(F.sum("common").alias("common"))
    return found.where(F.col("common") * den >= (F.col("n_a") + F.col("n_b") - F.col("common")) * num).select("a", "b")


def stars(info: DataFrame) -> DataFrame:
    """Pairs of a class and the one with the smallest doc_id among those with the same first token, for each order."""
    firsts = info.where("cells is not null").select("c", "doc_id", F.posexplode(F.array(*[F.element_at(f"p{k + 1}", 1).cast("long") for k in range(ORDERS)])).alias("k", "token"))
    centre = firsts.groupBy("k", "token").agg(F.min(F.struct(F.coalesce("doc_id", F.lit(2**63 - 1)).alias("d"), "c"))["c"].alias("centre"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    return firsts.join(centre, ["k", "token"]).where("c <> centre").select(F.least("c", "centre").alias("a"), F.greatest("c", "centre").alias("b")).distinct()


def _sizes(n_a: Column, n_b: Column, num: int, den: int) -> Column:
    return (F.least(n_a, n_b) * den >= F.greatest(n_a, n_b) * num)


def _positions(i: Column, j: Column, n_a: Column, n_b: Column, num: int, den: int) -> Column:
    """Common tokens are at most those before both positions, the one there, and those after both."""
    most = F.least(i, j) + 1 + F.least(n_a - i, n_b - j) - 1
    return most * (num + den) >= (n_a + n_b) * num


def shared_tokens(info: DataFrame) -> DataFrame:
    """token, c, n, i, m: prefix tokens of the first order that m > 1 classes have."""
    tokens = info.where("p1 is not null").select("c", "n", F.posexplode("p1").alias("i", "token")).repartition(F.col("token"))
    each = tokens.groupBy("token", "c").agg(F.min("n").alias("n"), F.min("i").alias("i"))
    return each.withColumn("m", F.count(F.lit(1)).over(Window.partitionBy("token"))).where("m > 1")


def labelled(rows: DataFrame, labels: DataFrame | None) -> DataFrame:
    if labels is None:
        return rows.withColumn("label", F.col("c"))
    return rows.join(labels.select(F.col("v").alias("c"), "label"), "c", "left").withColumn("label", F.coalesce("label", "c"))


def few_pairs(shared: DataFrame, labels: DataFrame | None, num: int, den: int) -> DataFrame:
    """Pairs with different labels within tokens of up to `FEW` classes."""
    few = written(labelled(shared.where(F.col("m") <= FEW), labels), "few")
    left, right = (few.select("token", *[F.col(k).alias(f"{k}_{s}") for k in ("c", "n", "i", "label")]) for s in ("a", "b"))
    joined = left.join(right, (left["token"] == right["token"]) & (F.col("c_a") < F.col("c_b")) & (F.col("label_a") != F.col("label_b")) & _sizes(F.col("n_a"), F.col("n_b"), num, den) & _positions(F.col("i_a"), F.col("i_b"), F.col("n_a"), F.col("n_b"), num, den))
    return joined.select(F.col("c_a").alias("a"), F.col("c_b").alias("b"))


def block_pairs(shared: DataFrame, info: DataFrame, labels: DataFrame | None, num: int, den: int, nearest: bool) -> DataFrame:
    """Pairs with different labels within tokens of more classes: each two blocks of a token's classes meet in one task, as arrays.

    nearest: for each class only the one in a block that seems closest. Otherwise all pairs that may link, but not where both have an earlier
    token of this kind in common, among the last `BACK`: they meet there too. A token all of whose classes have one label is left out.
    """
    earlier = F.collect_list("token").over(Window.partitionBy("c").orderBy("i").rowsBetween(-BACK, -1))
    hot = written(labelled(shared.where(F.col("m") > FEW).withColumn("earlier", earlier), labels), "hot-tokens")
    apart = written(hot.groupBy("token").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high").select("token"), "apart")
    hot = hot.join(_sent(apart), "token", "left_semi")
    facts = info.where("cells is not null").select("c", "cells").join(_sent(written(hot.select("c").distinct(), "hot")), "c", "left_semi").dropDuplicates(["c"])
    n_blocks = F.ceil(F.col("m") / BLOCK).cast("int")
    dealt = (
        hot.join(facts, "c")
        .withColumn("own", F.pmod(F.xxhash64("c"), n_blocks).cast("int"))
        .withColumn("other", F.explode(F.sequence(F.lit(0), n_blocks - 1)))
        .select("token", F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"), "own", "c", "n", "i", "label", "cells", "earlier")
    )

    def meet(key: tuple, table: pa.Table) -> pa.Table:
        low, high = key[1].as_py(), key[2].as_py()
        c, n, i, label, own = (table.column(k).to_numpy() for k in ("c", "n", "i", "label", "own"))
        cells = np.frombuffer(b"".join(table.column("cells").to_pylist()), "<u2").reshape(-1, SET_CELLS).astype(np.int16 if n.max() < 32_768 else np.int32)
        past = np.zeros((len(c), BACK), np.int64)
        for k, tokens in enumerate(table.column("earlier").to_pylist()):
            past[k, : len(tokens)] = tokens
        left, right = np.flatnonzero(own == low), np.flatnonzero(own == high)
        out_a, out_b = [], []
        for x in left:
            y = right if low != high else right[c[right] > c[x]]
            y = y[(label[y] != label[x]) & (np.minimum(n[y], n[x]) * den >= np.maximum(n[y], n[x]) * num)]
            most = np.minimum(i[y], i[x]) + np.minimum(n[y] - i[y], n[x] - i[x])
            y = y[most * (num + den) >= (n[y] + n[x]) * num]
            if not len(y):
                continue
            apart = np.abs(cells[y] - cells[x]).sum(axis=1, dtype=np.int64)
            good = may_link(n[y], n[x], apart, num, den)
            if nearest and good.any():
                y = y[good][[int(np.argmin(apart[good]))]]
            elif len(y := y[good]):
                y = y[~np.isin(past[y], past[x][past[x] != 0]).any(axis=1)]
            out_a.append(np.minimum(c[y], c[x]))
            out_b.append(np.maximum(c[y], c[x]))
        a, b = (np.concatenate(v) if v else np.zeros(0, np.int64) for v in (out_a, out_b))
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return dealt.groupBy("token", "low", "high").applyInArrow(meet, "a long, b long")


def prepared(docs: DataFrame, width: int, num: int, den: int) -> tuple[DataFrame, Names, DataFrame]:
    """Documents with their classes and prefixes, names of classes, shared tokens; frequent tokens are moved to the end if they cost too much."""
    level, known, before, names = levels(docs, width), [], None, None
    while True:
        made = written(described(docs, frequency(level, known), width, num, den), "sets-described")
        names = names or Names(made)
        info = names.of(made)
        shared = written(shared_tokens(info), "shared-tokens")
        heavy = shared.where(F.col("m") > FEW).groupBy("token").agg(F.max("m").alias("m"))
        planned = heavy.agg(F.coalesce(F.sum(F.col("m").cast("double") * F.col("m") / 2), F.lit(0.0))).first()[0]
        if planned <= COMPARISONS * max(1, info.where("cells is not null").count()) or (before is not None and planned > before / 2):
            return info, names, shared
        known += [(r.token, r.m) for r in heavy.orderBy(F.desc("m"), "token").limit(KNOWN).collect()]
        before = planned


def similar(docs: DataFrame, width: int = WIDTH, num: int = NUM, den: int = DEN, every: bool = False) -> tuple[DataFrame, DataFrame]:
    """(documents: doc_id, mark, n, c; links: a, b): each document's class, and enough verified links to connect every component, or every link."""
    with batches_of(docs.sparkSession):
        info, names, shared = prepared(docs, width, num, den)

        def linked(pairs: DataFrame, name: str) -> DataFrame:
            some = written(passed(written(pairs.distinct(), f"{name}-pairs"), info, num, den), f"{name}-passed")
            return written(verified(some, docs, info, names, width, num, den), f"{name}-links")

        if every:
            return info, linked(few_pairs(shared, None, num, den).unionByName(block_pairs(shared, info, None, num, den, False)), "every")
        links = linked(stars(info), "star")
        labels = components(links)
        links = links.unionByName(linked(block_pairs(shared, info, labels, num, den, True), "nearest"))
        labels = components(links)
        return info, links.unionByName(linked(few_pairs(shared, labels, num, den).unionByName(block_pairs(shared, info, labels, num, den, False)), "other"))


def grouped(docs: DataFrame, width: int = WIDTH, num: int = NUM, den: int = DEN) -> DataFrame:
    """doc_id, mark, n_shingles, label (of the component, null for an empty set), first_id, first_mark (of the component's first document), alone."""
    with passing(docs.sparkSession) as kept:
        info, first = _first_of_each(docs, width, num, den, kept)
    return info.join(_sent(first), "c", "left").select("doc_id", "mark", F.col("n").alias("n_shingles"), F.when(F.col("c").isNotNull(), F.coalesce("label", "c")).alias("label"), "first_id", "first_mark", F.col("label").isNull().alias("alone"))


def _first_of_each(docs: DataFrame, width: int, num: int, den: int, kept: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, DataFrame]:
    info, links = similar(docs, width, num, den)
    info = kept(written(info.select("doc_id", "mark", "n", "c"), "documents-classes"))
    reach = components(links)
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "mark")
    classes = info.where("c is not null").groupBy("c").agg(F.min(place).alias("least"), F.count(F.lit(1)).alias("rows"))
    joined = written(classes.join(reach.select(F.col("v").alias("c"), "label"), "c", "left").withColumn("label", F.coalesce("label", "c")), "classes")
    by_label = joined.groupBy("label").agg(F.min("least").alias("first"), F.sum("rows").alias("rows")).where("rows > 1")
    named = joined.select("c", "label").join(by_label, "label").select("c", "label", F.col("first.doc_id").alias("first_id"), F.col("first.mark").alias("first_mark"))
    return info, kept(written(named, "components"))


def near_duplicates(docs: DataFrame, width: int = WIDTH, num: int = NUM, den: int = DEN) -> DataFrame:
    """doc_id, mark, n_shingles, component_id for every row."""
    return grouped(docs, width, num, den).select("doc_id", "mark", "n_shingles", F.coalesce("first_id", "doc_id").alias("component_id"))


def near_report(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs).select("doc_id", "n_shingles", "component_id")


def all_links(docs: DataFrame, width: int = WIDTH, num: int = NUM, den: int = DEN) -> tuple[DataFrame, DataFrame]:
    """(members: doc_id, mark, class, n_links; links: a, b): every link between different classes; copies share a class and are not spelled out."""
    info, links = similar(docs, width, num, den, every=True)
    number = links.select(F.explode(F.array("a", "b")).alias("c")).groupBy("c").agg(F.count(F.lit(1)).alias("n_links"))
    members = info.select("doc_id", "mark", "c").join(number, "c", "left")
    return members.select("doc_id", "mark", F.col("c").alias("class"), F.coalesce("n_links", F.lit(0)).alias("n_links")), links


def one_of_each(docs: DataFrame, width: int = WIDTH, num: int = NUM, den: int = DEN) -> DataFrame:
    """One document of each component, the one with the smallest id and, among equal ids or none, the smallest digest of its text, with its own columns.

    Rows equal in id and text count as copies too: one stays. Documents with an empty set all stay.
    """
    with passing(docs.sparkSession) as kept:
        return _one_of_each(docs, width, num, den, kept)


def _one_of_each(docs: DataFrame, width: int, num: int, den: int, kept: Callable[[DataFrame], DataFrame]) -> DataFrame:
    found = written(grouped(docs, width, num, den).where("not alone"), "near-copies")
    first = F.col("doc_id").eqNullSafe(F.col("first_id")) & (F.col("mark") == F.col("first_mark"))
    one, mark, many = (free(docs, k) for k in ("id", "mark", "many"))
    twice = found.where(first).groupBy("doc_id", "mark").count().where("count > 1").select("doc_id", "mark", F.lit(True).alias(many))
    gone = found.where(~first).select("doc_id", "mark", F.lit(False).alias(many)).distinct().unionByName(twice)
    judged = _sent(kept(written(gone.select(F.col("doc_id").alias(one), F.col("mark").alias(mark), many), "judged")))
    told = docs.join(judged, F.col("doc_id").eqNullSafe(F.col(one)) & (mark_of("text") == F.col(mark)), "left")
    if not twice.limit(1).count():
        return told.where(F.col(many).isNull()).select(docs.columns)
    return told.where(F.col(many).isNull()).unionByName(told.where(F.col(many)).dropDuplicates([one, mark])).select(docs.columns)
