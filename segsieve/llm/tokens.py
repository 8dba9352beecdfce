"""Token counts: pieces of texts are encoded in batches inside Arrow functions, and only lengths come back.

A text is cut into pieces, each a stretch of white space and what follows up to the next: the byte-level pattern never joins a visible character to white space
after it, so the counts of the pieces add up to the count of the whole. Each piece that a worker does not remember goes to the vocabulary's library, in
batches of about `BATCH` bytes. Texts are taken in stretches of about `STRETCH` characters that end at such a boundary or, in scripts without
spaces, between a full-width mark and a letter; a stretch without either is encoded whole, alone, in memory in proportion to its length.

With `ranks`, off by default, stretches of Latin letters and common punctuation go whole to the library of the .tiktoken file beside the .json file, which holds the same
vocabulary and gives the same tokens there (tests compare both) in less time: `packing` measures lengths so.

Cases: null and empty texts have 0 tokens; strings of special tokens inside a text are one token each, the library's default; very long
texts are counted whole, a stretch at a time; repeated texts count alike; an empty table gives no rows; other columns pass through, and a column that
already has the name of the result is an error.
"""

from __future__ import annotations

import base64
import os
import re
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from segsieve.llm.common import tidied, unused

#: Characters after which a text is cut at the next safe boundary.
STRETCH = 500_000
#: UTF-8 bytes that are given to the encoder at once, and bytes of texts that are counted together.
BATCH = 400_000
#: Pieces whose counts a worker remembers, and the longest of them in characters.
REMEMBERED = 400_000
SHORT = 64
VOCABULARY = "byte_bpe_50k.json"

_PIECE = re.compile(r"\s*\S+|\s+")
_SAFE = re.compile(r"(?<=\S)(?=[ \t\r\n])|(?<=[、。，．！？；：])(?=[ぁ-ゖァ-ヺ一-龥가-힣])")
#: White space to Python but not to the byte-level pattern.
_ODD = re.compile("[\x1c-\x1f]")
#: Stretches on which both libraries' patterns rest on the same character classes.
_LATIN = re.compile("[^\x00-\u024f\u2010-\u201f]")
_ENCODERS: dict[str, tuple[object, dict[str, int]]] = {}
_RANKS: dict[str, object] = {}


def default_path(name: str = VOCABULARY) -> str:
    from segsieve import _tokenizer_assets

    return _tokenizer_assets.path(name)


def stretches(text: str, size: int = STRETCH) -> Iterator[str]:
    """The text in order, cut at the first safe boundary after each `size` characters."""
    start = 0
    while len(text) - start > size and (cut := _SAFE.search(text, start + size)):
        yield text[start : cut.start()]
        start = cut.start()
    yield text[start:]


def pieces(stretch: str) -> list[str]:
    """The stretch in pieces that are encoded on their own; whole if it holds separators on whose class the patterns differ."""
    return [stretch] if _ODD.search(stretch) else _PIECE.findall(stretch)


def encoder(path: str) -> tuple[object, dict[str, int]]:
    """The library's encoder, read once in a worker process, and what it said of short pieces. One thread, as Spark runs a worker on each core."""
    if path not in _ENCODERS:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        _ENCODERS[path] = Tokenizer.from_file(path), {}
    return _ENCODERS[path]


def ranks_encoder(path: str):
    """The encoder of the .tiktoken file beside the .json file, None if there is none."""
    twin = re.sub(r"\.json$", ".tiktoken", path)
    if twin not in _RANKS:
        _RANKS[twin] = None
        if twin != path and os.path.exists(twin):
            from segsieve import _tokenizer_assets
            import tiktoken

            with open(twin, "rb") as lines:
                table = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
            _RANKS[twin] = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})
    return _RANKS[twin]


def encoded(new: list[str], path: str, batch: int = BATCH) -> dict[str, int]:
    """Tokens of each piece, by batches of about so many bytes."""
    encode, out = encoder(path)[0].encode_batch_fast, {}
    held: list[str] = []
    size = 0
    for k, piece in enumerate(new):
        held.append(piece)
        size += len(piece.encode())
        if size >= batch or k == len(new) - 1:
            out.update(zip(held, map(len, encode(held, add_special_tokens=False)), strict=True))
            held, size = [], 0
    return out


def lengths(texts: list[str | None], path: str, batch: int = BATCH, ranks: bool = False) -> list[int]:
    """Tokens of each text."""
    counts, quick = [0] * len(texts), ranks_encoder(path) if ranks else None
    held: list[tuple[int, list[str]]] = []
    size = 0

    def settle() -> None:
        if not held:
            return  # a worker that needs the other library only does not load this one
        known = encoder(path)[1]
        every = set().union(*(p for _, p in held))
        if len(known) + len(every) > REMEMBERED:
            known.clear()
        made = {p: known[p] for p in every if p in known}
        fresh = encoded([p for p in every if p not in made], path, batch)
        known.update((p, n) for p, n in fresh.items() if len(p) <= SHORT)
        made |= fresh
        for owner, parts in held:
            counts[owner] += sum(map(made.__getitem__, parts))
        held.clear()

    for i, text in enumerate(texts):
        for stretch in stretches(text) if text else ():
            if quick and "<|" not in stretch and not _LATIN.search(stretch):
                counts[i] += len(quick.encode_ordinary(stretch))
                continue
            held.append((i, pieces(stretch)))
            size += len(stretch)
            if size >= 4 * batch:
                settle()
                size = 0
    settle()
    return counts


def groups(sizes: list[int], most: int) -> Iterator[tuple[int, int]]:
    """Start and number of neighbouring rows that hold about `most` bytes together; a longer row stands alone."""
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if held and held + n > most:
            yield start, i - start
            start, held = i, 0
        held += n
    if len(sizes) > start:
        yield start, len(sizes) - start


def with_token_counts(docs: DataFrame, path: str | None = None, column: str = "text", out: str = "n_tokens", keep_text: bool = True, ranks: bool = False) -> DataFrame:
    """docs with their numbers of tokens, the text left out if it is not wanted. `path` is the vocabulary file; by default the installed one, looked up on each executor."""
    kept = [f for f in docs.schema.fields if keep_text or f.name != column]
    schema = T.StructType([*kept, T.StructField(unused(docs, out), T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        file = path or default_path()
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(column))
            bytes_ = pc.fill_null(pc.binary_length(texts.cast(pa.large_binary())), 0).to_pylist()
            for start, n in groups(bytes_, 4 * BATCH):
                part = batch.slice(start, n)
                made = pa.array(lengths(texts.slice(start, n).to_pylist(), file, ranks=ranks), pa.int64())
                yield pa.RecordBatch.from_arrays([*(part.column(batch.schema.get_field_index(f.name)) for f in kept), made], names=schema.names)

    return docs.mapInArrow(tidied(run), schema)


def token_report(docs: DataFrame, path: str | None = None, limit: int = 1024) -> DataFrame:
    rows = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    return with_token_counts(rows, path, keep_text=False).withColumn("over_limit", F.col("n_tokens") > limit)
