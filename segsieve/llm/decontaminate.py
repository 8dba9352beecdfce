"""Benchmark decontamination: one Aho-Corasick automaton over windows of benchmark words, each text scanned once.

Words are maximal runs of ASCII letters (lower-cased A-Z), digits and non-ASCII characters. A window is `width` consecutive
words of an item; an item with fewer words, but at least one, is a single window. Texts are normalised bytewise by a
256-entry table that keeps every byte in its place, so a hit's position in the original text is known without a search.

A benchmark of any size is scanned for in blocks of `BLOCK_BYTES`, one pass over the documents for each; its blocks come to the driver one at a time.

Cases: a null or empty text has no words and no hits; very long texts are scanned whole, in memory in proportion to their bytes; an item without words or
text has no windows; one without an id hits words but is in no list of items; repeated rows are judged alike; an empty benchmark leaves every document
clean; other columns of the documents pass through, and a column that already has the name of the result is an error.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from segsieve.llm.common import batches_of, free, tidied, unused, written

#: Text bytes of the items that one automaton may hold; a larger benchmark is scanned for in several passes.
BLOCK_BYTES = 2_000_000

_KEPT = [b if b >= 128 or chr(b).isalnum() else 32 for b in range(256)]
TABLE = bytes(b + 32 if 65 <= b <= 90 else b for b in _KEPT)

SPAN = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))
FOUND = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("hit_words", T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("last", T.LongType())]))),
        T.StructField("items", T.ArrayType(T.StringType())),
        T.StructField("spans", SPAN),
    ]
)


def normalise(raw: bytes) -> bytes:
    """Words with one space before, between and after them; a single space if there are none."""
    text = b" " + raw.translate(TABLE) + b" "
    while b"  " in text:
        text = text.replace(b"  ", b" ")
    return text


def windows(raw: bytes, width: int) -> Iterator[tuple[bytes, int]]:
    words = normalise(raw).split()
    size = min(width, len(words))
    if size:
        for i in range(len(words) - size + 1):
            yield b" " + b" ".join(words[i : i + size]) + b" ", size


def patterns(items: list[tuple[str | None, bytes]], width: int) -> list[tuple[bytes, int, tuple[str, ...]]]:
    """Each distinct window with its number of words and the items that hold it."""
    owners: dict[bytes, tuple[int, set[str]]] = {}
    for item, raw in items:
        for window, size in windows(raw, width):
            owners.setdefault(window, (size, set()))[1].update(() if item is None else (item,))
    return [(w, size, tuple(sorted(who))) for w, (size, who) in owners.items()]


_AUTOMATA: dict[str, ahocorasick.Automaton] = {}


def automaton(found: list[tuple[bytes, int, tuple[str, ...]]], key: str) -> ahocorasick.Automaton:
    """Built once in a worker process. Bytes stand as the characters of the same number."""
    if key not in _AUTOMATA:
        _AUTOMATA.clear()
        a = ahocorasick.Automaton()
        for window, size, who in found:
            a.add_word(window.decode("latin-1"), (size, who))
        if len(a):
            a.make_automaton()
        _AUTOMATA[key] = a
    return _AUTOMATA[key]


def merged(runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for first, last in sorted(runs):
        if out and first <= out[-1][1] + 1:
            out[-1][1] = max(out[-1][1], last)
        else:
            out.append([first, last])
    return [(a, b) for a, b in out]


def places(raw: bytes, runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Character offsets, start and end, in the original text of runs of words."""
    there = np.frombuffer(b" " + raw.translate(TABLE) + b" ", np.uint8) != 32
    edge = np.diff(there.astype(np.int8))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    chars = np.concatenate([[0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)])
    return [(int(chars[starts[a]]), int(chars[ends[b]])) for a, b in runs]


def scan(raw: bytes, a: ahocorasick.Automaton) -> tuple[int, list[tuple[int, int]], set[str]]:
    """Number of words, merged runs of hit words, items found."""
    text = normalise(raw)
    runs: list[tuple[int, int]] = []
    items: set[str] = set()
    if len(a) and (hits := list(a.iter(text.decode("latin-1")))):
        spaces = np.flatnonzero(np.frombuffer(text, np.uint8) == 32)
        last = np.searchsorted(spaces, [end for end, _ in hits]) - 1
        for at, (_, (size, who)) in zip(last.tolist(), hits, strict=True):
            runs.append((at - size + 1, at))
            items.update(who)
    return max(0, text.count(b" ") - 1), merged(runs), items


def _blocks(benchmark: DataFrame, block_bytes: int) -> Iterator[list[tuple[str | None, bytes]]]:
    rows = benchmark.where("text is not null").select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("binary").alias("raw"))
    held, size, some = [], 0, False
    for item, raw in rows.toLocalIterator():
        held.append((item, bytes(raw)))
        size += len(raw)
        if size > block_bytes:
            yield held
            held, size, some = [], 0, True
    if held or not some:
        yield held


def decontaminate(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_bytes: int = BLOCK_BYTES, out: str = "found") -> DataFrame:
    """docs with a struct column `out`: n_words, hit_words (runs of word numbers), items, spans (character offsets)."""
    sc = docs.sparkSession.sparkContext
    marked = docs.withColumn(unused(docs, out), F.lit(None).cast(FOUND))
    arrow = pa.struct(
        [
            ("n_words", pa.int64()),
            ("hit_words", pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))),
            ("items", pa.list_(pa.string())),
            ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))),
        ]
    )
    for block in _blocks(benchmark, block_bytes):
        sent, key = sc.broadcast(patterns(block, width)), uuid.uuid4().hex

        def run(batches: Iterator[pa.RecordBatch], sent=sent, key=key) -> Iterator[pa.RecordBatch]:
            a = automaton(sent.value, key)
            for batch in batches:
                at = batch.schema.get_field_index(out)
                earlier = batch.column(at).to_pylist() if batch.column(at).null_count < len(batch) else [None] * len(batch)
                made = []
                for raw, past in zip(batch.column(batch.schema.get_field_index("text")).cast(pa.binary()), earlier, strict=True):
                    raw = raw.as_py() or b""
                    n, runs, items = scan(raw, a)
                    if past:
                        runs = merged([*runs, *((r["first"], r["last"]) for r in past["hit_words"])])
                        items |= set(past["items"])
                    spans = [{"start": s, "end": e} for s, e in places(raw, runs)] if runs else []
                    made.append({"n_words": n, "hit_words": [{"first": x, "last": y} for x, y in runs], "items": sorted(items), "spans": spans})
                columns = batch.columns
                columns[at] = pa.array(made, arrow)
                yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

        marked = marked.mapInArrow(tidied(run), marked.schema)
    return marked


def _hit_words(out: str) -> Column:
    return F.aggregate(f"{out}.hit_words", F.lit(0).cast("long"), lambda n, r: n + r["last"] - r["first"] + 1)


def _contaminated(out: str, per: int) -> Column:
    return (_hit_words(out) > 0) & (_hit_words(out) * per >= F.col(f"{out}.n_words"))


def report(docs: DataFrame, benchmark: DataFrame, width: int = 13, per: int = 20) -> DataFrame:
    """One row per document: counts of words, of words hit and of items found, and whether 1 / per of its words or more are hit."""
    found = decontaminate(docs.select("doc_id", "text"), benchmark, width)
    return found.select(
        "doc_id",
        F.col("found.n_words").alias("n_words"),
        _hit_words("found").alias("n_hit"),
        F.size("found.items").cast("long").alias("n_items"),
        F.sha2(F.array_join("found.items", ","), 256).alias("items_sha256"),
        _contaminated("found", per).alias("contaminated"),
    )


def clean(docs: DataFrame, benchmark: DataFrame, width: int = 13, per: int = 20) -> DataFrame:
    """The documents that are not contaminated, with their own columns; written at once, in small batches, since whole rows go to Python and back."""
    out = free(docs, "found")
    with batches_of(docs.sparkSession):
        return written(decontaminate(docs, benchmark, width, out=out).where(~_contaminated(out, per)).drop(out), "clean")
