"""Stages 1 and 2: normalised HTML, then plain text, as chains of native columns.

Patterns avoid what Java's and RE2's regular expressions treat differently (look-around, back-references, \\s), and nested quantifiers.
Headings and list items are marked by private-use characters, which stage 3 turns into labels.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HEADING, ITEM = "", ""
MAX_CHARS = 2_000_000

# Patterns and replacements, applied in this order.
SCRIPTS = [
    (r"(?is)<script\b.*?</script[ \t\r\n]*>", ""),
    (r"(?is)<style\b.*?</style[ \t\r\n]*>", ""),
    (r"(?is)<noscript\b.*?</noscript[ \t\r\n]*>", ""),
    (r"(?is)<script\b.*$", ""),
]
COMMENTS = [(r"(?s)<!--.*?-->", "")]
IMAGES = [(r"(?i)<img\b[^>]*>", "")]
HEADINGS = [(r"(?i)<h[1-6]\b[^>]*>", "<p>" + HEADING), (r"(?i)</h[1-6][ \t\r\n]*>", "</p>")]
ITEMS = [(r"(?i)<li\b[^>]*>", "<p>" + ITEM), (r"(?i)</li[ \t\r\n]*>", "</p>")]
BREAKS = [(r"(?i)<br\b[^>]*>", "<p>")]
STAGE1 = SCRIPTS + COMMENTS + IMAGES + HEADINGS + ITEMS + BREAKS

BLOCKS = "address|article|aside|blockquote|body|center|dd|div|dl|dt|fieldset|figcaption|figure|footer|form|header|hr|html|main|nav|ol|p|pre|section|table|tbody|td|tfoot|th|thead|tr|ul"
HEAD = [(r"(?is)<head\b.*?</head[ \t\r\n]*>", ""), (r"(?is)<title\b.*?</title[ \t\r\n]*>", "")]
TAGS = [(r"[ \t\r\n\f]+", " "), (rf"(?i)</?({BLOCKS})\b[^>]*>", "\n\n"), (r"</?[a-zA-Z!?][^>]*>", "")]
SPACES = [("[ \t ]+", " "), ("\n ", "\n"), (" \n", "\n"), ("\n\n+", "\n\n"), ("^[ \n]+", ""), ("[ \n]+$", "")]
HIDDEN = [
    (r"(?is)<([a-z]+)\b[^>]*[ \t\r\n]hidden\b[^>]*>[^<]*</[a-z]+>", ""),
    (r"(?is)<([a-z]+)\b[^>]*display[ ]*:[ ]*none[^>]*>[^<]*</[a-z]+>", ""),
]

# Named entities. The ampersand comes last, for whoever replaces them one by one.
ENTITIES = [
    ("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&apos;", "'"), ("&copy;", "©"), ("&reg;", "®"), ("&trade;", "™"), ("&middot;", "·"), ("&bull;", "•"),
    ("&hellip;", "…"), ("&mdash;", "—"), ("&ndash;", "–"), ("&laquo;", "«"), ("&raquo;", "»"), ("&lsquo;", "‘"), ("&rsquo;", "’"), ("&ldquo;", "“"), ("&rdquo;", "”"), ("&euro;", "€"),
    ("&pound;", "£"), ("&yen;", "¥"), ("&sect;", "§"), ("&deg;", "°"), ("&times;", "×"), ("&auml;", "ä"), ("&ouml;", "ö"), ("&uuml;", "ü"), ("&Auml;", "Ä"), ("&Ouml;", "Ö"),
    ("&Uuml;", "Ü"), ("&szlig;", "ß"), ("&eacute;", "é"), ("&egrave;", "è"), ("&ecirc;", "ê"), ("&agrave;", "à"), ("&acirc;", "â"), ("&ccedil;", "ç"), ("&ntilde;", "ñ"), ("&aacute;", "á"),
    ("&iacute;", "í"), ("&oacute;", "ó"), ("&uacute;", "ú"), ("&amp;", "&"),
]


_SPECIAL = frozenset("\\^$.|?*+()[]{}")


def replaced(col: Column, steps: list[tuple[str, str]]) -> Column:
    """The replacements in order; patterns without special characters need no regular expression."""
    return reduce(lambda c, s: F.regexp_replace(c, s[0], s[1]) if _SPECIAL & set(s[0]) else F.replace(c, F.lit(s[0]), F.lit(s[1])), steps, col)


def strip_images(col: Column) -> Column:
    return replaced(col, IMAGES)


def strip_comments(col: Column) -> Column:
    return replaced(col, COMMENTS)


def strip_scripts(col: Column) -> Column:
    """Scripts, styles and noscript blocks; an unclosed script takes the rest of the page."""
    return replaced(col, SCRIPTS)


def mark_headings(col: Column) -> Column:
    return replaced(col, HEADINGS)


def mark_list_items(col: Column) -> Column:
    return replaced(col, ITEMS)


def breaks_to_paragraphs(col: Column) -> Column:
    return replaced(col, BREAKS)


def normalise(col: Column) -> Column:
    """Stage 1: scripts go before any tag is looked at, since script text may hold tags."""
    return replaced(col, STAGE1)


def once(col: Column, f: Callable[[Column], Column]) -> Column:
    """f of a column that is computed once, however often f uses it: below functions of arrays Spark finds no common parts."""
    return F.transform(F.array(col), f)[0]


def decode_entities(col: Column, numeric: bool = True) -> Column:
    """Named, decimal and hexadecimal references, each decoded once: a piece after `&` gives its character and what follows, or stays as it is."""
    names = F.create_map(*[F.lit(x) for name, char in ENTITIES for x in (name[1:-1], char)])

    def piece(p: Column) -> Column:
        named = F.try_element_at(names, F.regexp_extract(p, "^([a-zA-Z]{2,6});", 1))
        if numeric:
            digits = F.regexp_extract(p, "^#([0-9]{1,7}|[xX][0-9a-fA-F]{1,6});", 1)
            hexed = F.lower(F.substring(digits, 1, 1)) == "x"
            code = F.when(hexed, F.conv(F.substring(digits, 2, 7), 16, 10)).otherwise(F.conv(digits, 10, 10)).cast("long")
            good = (digits != "") & (code > 0) & (code < 0x110000) & ~code.between(0xD800, 0xDFFF)
            char = F.decode(F.unhex(F.lpad(F.hex(F.when(good, code).otherwise(F.lit(32).cast("long"))), 8, "0")), "UTF-32")
            named = F.coalesce(named, F.when(good, char))
        return F.transform(F.array(named), lambda c: F.when(c.isNull(), F.concat(F.lit("&"), p)).otherwise(F.concat(c, F.regexp_replace(p, "^[^;]*;", ""))))[0]

    def pieced(parts: Column) -> Column:
        return F.concat(F.get(parts, F.lit(0)), F.array_join(F.transform(F.slice(parts, F.lit(2), F.greatest(F.size(parts) - 1, F.lit(0))), piece), ""))

    def decoded(t: Column) -> Column:
        return F.when(F.contains(t, F.lit("&")), once(F.split(t, "&", -1), pieced)).otherwise(t)

    return once(col, decoded)


def drop_hidden(col: Column) -> Column:
    """Innermost elements marked as hidden."""
    return replaced(col, HIDDEN)


def to_text(col: Column, hidden: bool = True) -> Column:
    """Stage 2: blocks become paragraphs, other tags vanish, entities become characters, spaces shrink. hidden: keep hidden text."""
    col = replaced(col if hidden else drop_hidden(col), HEAD + TAGS)
    return F.trim(replaced(decode_entities(col), SPACES[:-2]), F.lit(" \n"))


def plain_dump(text: Column) -> Column:
    """The text as a browser would show it: bullets in place of the item marks, no heading marks."""
    return F.replace(F.replace(text, F.lit(ITEM), F.lit("* ")), F.lit(HEADING), F.lit(""))


def charset(raw: Column) -> Column:
    """The charset a page declares in its first kilobyte; UTF-8 if none."""
    head = F.decode(F.substring(raw, 1, 1024), "ISO-8859-1")
    found = F.upper(F.regexp_extract(head, "(?i)charset[ ]*=[ ]*[\"']?([a-z0-9_-]+)", 1))
    return F.when(found == "", F.lit("UTF-8")).otherwise(found)


# What stands at 0x80 to 0x9F in Windows-1252, which leaves five places free; and where ISO-8859-15 differs from ISO-8859-1.
WINDOWS = {0x80: "€", 0x82: "‚", 0x83: "ƒ", 0x84: "„", 0x85: "…", 0x86: "†", 0x87: "‡", 0x88: "ˆ", 0x89: "‰", 0x8A: "Š", 0x8B: "‹", 0x8C: "Œ", 0x8E: "Ž",
           0x91: "‘", 0x92: "’", 0x93: "“", 0x94: "”", 0x95: "•", 0x96: "–", 0x97: "—", 0x98: "˜", 0x99: "™", 0x9A: "š", 0x9B: "›", 0x9C: "œ", 0x9E: "ž", 0x9F: "Ÿ"}
LATIN9 = {0xA4: "€", 0xA6: "Š", 0xA8: "š", 0xB4: "Ž", 0xB8: "ž", 0xBC: "Œ", 0xBD: "œ", 0xBE: "Ÿ"}


def decode_bytes(raw: Column, declared: Column | None = None) -> Column:
    """Bytes to text by the declared charset: UTF-8 or UTF-16, Latin-1 and ASCII as their superset Windows-1252 by the browsers' rule, Latin-9. Any other counts as UTF-8."""
    declared = charset(raw) if declared is None else declared
    single = F.decode(raw, "ISO-8859-1")

    def moved(table: dict[int, str]) -> Column:
        return F.translate(single, "".join(map(chr, table)), "".join(table.values()))

    windows = declared.isin("ISO-8859-1", "LATIN1", "LATIN-1", "WINDOWS-1252", "CP1252", "US-ASCII", "ASCII")
    out = F.when(windows, moved(WINDOWS)).when(declared.isin("ISO-8859-15", "LATIN-9", "LATIN9"), moved(LATIN9))
    for name in ("UTF-16", "UTF-16LE", "UTF-16BE"):
        out = out.when(declared == name, F.decode(raw, name))
    return out.otherwise(F.decode(raw, "UTF-8"))


def normalise_html(df: DataFrame, column: str = "html") -> DataFrame:
    return df.withColumn(column, normalise(F.col(column)))


def html_to_text(df: DataFrame, column: str = "html", out: str = "text") -> DataFrame:
    return df.withColumn(out, to_text(F.col(column)))


def guard_pages(df: DataFrame, max_chars: int = MAX_CHARS, column: str = "html") -> tuple[DataFrame, DataFrame]:
    """Pages to process, and pages set aside because they are null or too long."""
    ok = F.coalesce(F.length(column) <= max_chars, F.lit(False))
    return df.where(ok), df.where(~ok)
