"""Alphabets of the language models: how text is folded, and how many characters there are."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

# Latin letters with marks and the plain letters that stand for them.
MARKED = "àáâãäåçèéêëìíîïñòóôõöøùúûüýÿÀÁÂÃÄÅÇÈÉÊËÌÍÎÏÑÒÓÔÕÖØÙÚÛÜÝ"
PLAIN = "aaaaaaceeeeiiiinoooooouuuuyyAAAAAACEEEEIIIINOOOOOOUUUUY"
OTHER = r"[^\x20-\x7E]"
PAD = "\x02"


def fold_tilde(col: Column) -> Column:
    return F.regexp_replace(col, OTHER, "~")


def fold_translit(col: Column) -> Column:
    """Plain letters for marked ones, ss for ß, a tilde for the rest."""
    return fold_tilde(F.replace(F.translate(col, MARKED, PLAIN), F.lit("ß"), F.lit("ss")))


def fold_ranges(col: Column, ranges: str = r"\x{A1}-\x{FF}") -> Column:
    """Keeps the given range of code points beside ASCII."""
    return F.regexp_replace(col, rf"[^\x20-\x7E{ranges}]", "~")


def fold_none(col: Column) -> Column:
    return col


def fold_nonlexical(col: Column) -> Column:
    """Letters of any script become a, digits 0."""
    return fold_tilde(F.regexp_replace(F.regexp_replace(col, r"\p{L}", "a"), r"[0-9]", "0"))


@dataclass(frozen=True)
class Alphabet:
    name: str
    size: int
    fold: Callable[[Column], Column]


LEXICAL = Alphabet("lexical", 95, fold_tilde)
NONLEXICAL = Alphabet("nonlexical", 35, fold_nonlexical)
TRANSLIT = Alphabet("translit", 95, fold_translit)
LATIN1 = Alphabet("latin1", 190, fold_ranges)
ALPHABETS = {a.name: a for a in (LEXICAL, NONLEXICAL, TRANSLIT, LATIN1)}
