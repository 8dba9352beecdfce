"""A second renderer over the standard library's HTML parser, for comparison with the native columns."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from segsieve.functions import html

_BLOCKS = frozenset([*html.BLOCKS.split("|"), "br", "h1", "h2", "h3", "h4", "h5", "h6"])
_SKIPPED = frozenset(["script", "style", "noscript", "head", "title"])


class _Text(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.out: list[str] = []
        self.inside: list[str] = []

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in _SKIPPED:
            self.inside.append(tag)
        elif tag == "body":
            self.inside.clear()
        if tag == "li":
            self.out.append("\n\n* ")
        elif tag in _BLOCKS:
            self.out.append("\n\n")

    def handle_endtag(self, tag: str) -> None:
        if tag in self.inside:
            del self.inside[self.inside.index(tag) :]
        if tag in _BLOCKS or tag == "li":
            self.out.append("\n\n")

    def handle_data(self, data: str) -> None:
        if not self.inside:
            self.out.append((" " if data[:1].isspace() else "") + " ".join(data.split()) + (" " if data[-1:].isspace() else ""))


def render(page: str | None) -> str:
    """Paragraphs between blank lines; an unclosed tag at the end is dropped."""
    p = _Text()
    p.feed(page or "")
    p.close()
    blocks = (" ".join(b.split()) for b in "".join(p.out).split("\n\n"))
    return "\n\n".join(b for b in blocks if b and b != "*")


def html_to_text_parser(df: DataFrame, column: str = "html") -> DataFrame:
    """df with `text`; the page itself is not carried along."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pdf.assign(text=pdf[column].map(render)).drop(columns=[column])

    kept = [f for f in df.schema.fields if f.name != column]
    return df.mapInPandas(run, T.StructType([*kept, T.StructField("text", T.StringType())]))
