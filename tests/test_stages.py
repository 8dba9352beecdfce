"""Stages 1 to 3, alphabets and gold, on handmade inputs."""

import html as std
import re

import pytest
from pyspark.sql import functions as F

from segsieve.functions import alphabet, html, parser
from segsieve.operators import baselines, gold, model, score, segments
from segsieve.sources import tables


def one(spark, value, fn):
    return spark.createDataFrame([(value,)], "x string").select(fn(F.col("x")).alias("y")).first().y


def page(spark, *bodies):
    return spark.createDataFrame([(i, "http://h/x", b) for i, b in enumerate(bodies)], tables.SCHEMAS["pages"])


def segs(spark, body, **kw):
    return [(s.kind, s.text) for s in segments.page_segments(page(spark, body), **kw).first().segs]


def test_scripts_go_before_tags(spark):
    got = one(spark, "a<script>var x='</p><b>';<!-- y --></script>b<STYLE>p{}</STYLE>c<!-- <i>d</i> -->e<noscript>f</noscript>g", html.normalise)
    assert got == "abceg"
    assert one(spark, "a<script>never closed <p>b", html.normalise) == "a"


def test_images(spark):
    assert one(spark, 'a<img src="x" alt="y">b<IMG/>c<img>d<imgx>', html.strip_images) == "abcd<imgx>"


def test_headings_lists_breaks(spark):
    got = segs(spark, "<body><h1 class=a>Title</H1><ul><li>one<li>two</li></ul>text<br>more<BR/>end<br />x<h7>y")
    assert got == [("h", "Title"), ("l", "one"), ("l", "two"), ("p", "text"), ("p", "more"), ("p", "end"), ("p", "xy")]
    assert segs(spark, "<header>no heading</header><link rel=x>p") == [("p", "no heading"), ("p", "p")]


def test_entities_are_decoded_once(spark):
    for raw in ("&amp;lt;", "&copy; 2007 &middot; &#228;&#xE9;&#x1F600; &quot;", "a &amp; b &amp;#65;", "&#xZZ; &# &#0;", "no entity", "a &#38;lt;b&#38;gt; c", "&#x26;amp; &amp;#38; &&amp;&", "&euro;&Uuml; R&D; &nosuch; &amp"):
        want = std.unescape(raw) if "ZZ" not in raw and "R&D" not in raw else raw.replace("&euro;&Uuml;", "€Ü")
        assert one(spark, raw, html.decode_entities) == want


def test_broken_markup(spark):
    assert segs(spark, "<html><body><p><b>bold<p>next<div>open <i>end") == [("p", "bold"), ("p", "next"), ("p", "open end")]
    assert segs(spark, "1 < 2 and 3 > 2") == [("p", "1 < 2 and 3 > 2")]


def test_hidden(spark):
    raw = '<p>a</p><div hidden>b</div><p style="display: none">c</p><p>d</p>'
    assert one(spark, raw, lambda c: html.to_text(c, hidden=False)) == "a\n\nd"
    assert one(spark, raw, html.to_text) == "a\n\nb\n\nc\n\nd"


def test_bytes(spark):
    raw = '<meta charset="ISO-8859-1"><p>Müller</p>'
    df = spark.createDataFrame([(bytearray(raw.encode("latin-1")),), (bytearray("<p>Müller</p>".encode()),)], "b binary")
    assert [r.t for r in df.select(html.decode_bytes(F.col("b")).alias("t")).collect()] == [raw, "<p>Müller</p>"]


def test_charsets(spark):
    every = bytes(b for b in range(32, 256) if b not in (0x81, 0x8D, 0x8F, 0x90, 0x9D))
    cases = [("ISO-8859-1", "cp1252", every), ("Windows-1252", "cp1252", every), ("us-ascii", "cp1252", every), ("ISO-8859-15", "iso-8859-15", bytes(range(0xA0, 256)))]
    for declared, codec, body in cases:
        raw = f'<meta charset="{declared}">'.encode() + body
        df = spark.createDataFrame([(bytearray(raw),)], "b binary")
        assert df.select(html.decode_bytes(F.col("b")).alias("t")).first().t == raw.decode(codec), declared
    for name in ("UTF-16", "UTF-16LE", "UTF-16BE"):
        df = spark.createDataFrame([(bytearray("Müller €".encode(name)),)], "b binary")
        assert df.select(html.decode_bytes(F.col("b"), F.lit(name)).alias("t")).first().t == "Müller €"


def test_guard(spark):
    ok, no = html.guard_pages(page(spark, "short", "x" * 50, None), 10)
    assert [r.page_id for r in ok.collect()] == [0] and sorted(r.page_id for r in no.collect()) == [1, 2]


def test_invalid_characters(spark):
    assert one(spark, "a\x00b\tc\x1b�d\n\U0001f600", segments.strip_invalid) == "ab\tcd\n\U0001f600"
    assert one(spark, "a\U0001f600é", alphabet.fold_tilde) == "a~~"


def test_lists(spark):
    for text, want in (("* a", "l"), ("- a", "l"), ("• a", "l"), ("1. a", "l"), ("12) a", "l"), ("(a) b", "l"), ("a - b", "p"), ("1.5 a", "p"), ("*a", "p"), ("o well", "l")):
        assert one(spark, text, segments.label) == want


def test_segmentation(spark):
    text = " first line\nwrapped  on\n \n\t\nsecond\n\n\n"
    got = {b: spark.createDataFrame([(text,)], "x string").select(segments.pieces(F.col("x"), b).alias("y")).first().y for b in ("blank", "line", "auto")}
    assert got["blank"] == got["auto"] == ["first line wrapped on", "second"]
    assert got["line"] == ["first line", "wrapped on", "second"]
    for empty in ("", "  \n ", None):
        assert spark.createDataFrame([(empty,)], "x string").select(segments.pieces(F.col("x"), "auto").alias("y")).first().y == []


def test_bars_and_rules(spark):
    body = "<p>Home | About | Contact<p>a | b in prose<p>Copyright 2007 X<p>All Rights Reserved.<p>kept"
    assert [t for _, t in segs(spark, body, heuristics=True)] == ["a | b in prose", "kept"]


def test_folds(spark):
    assert one(spark, "Ab1é~Ω", alphabet.fold_nonlexical) == "aa0a~a"
    assert one(spark, "Straße é Ω", alphabet.fold_translit) == "Strasse e ~"
    assert one(spark, "é Ω", alphabet.fold_ranges) == "é ~"


def test_stages_are_idempotent(spark):
    raw = "<h1>A</h1><p>b<br>c<script>x</script>"
    once = one(spark, raw, html.normalise)
    assert one(spark, once, html.normalise) == once
    text = one(spark, raw, lambda c: html.to_text(html.normalise(c)))
    assert one(spark, text, lambda c: segments.strip_invalid(c)) == text


def test_parser_agrees_on_given_pages(spark):
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    native = {r.page_id: r.t.split() for r in pages.select("page_id", html.plain_dump(html.to_text(html.normalise(F.col("html")))).alias("t")).collect()}
    assert native == {r.page_id: r.text.split() for r in parser.html_to_text_parser(pages).collect()}


def test_verdicts_ignore_page_structure(spark):
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    pair = model.train(model.training_pages(pages))
    renamed = pages.withColumn("html", F.regexp_replace(F.regexp_replace(F.regexp_replace("html", "(?i)<(article|nav|footer)\\b", "<section"), "(?i)</(article|nav|footer)>", "</section>"), ' class="[^"]*"', ""))
    a, b = (sorted(map(tuple, score.sieve_html(p, pair).collect())) for p in (pages, renamed))
    assert a == b


def test_adjudication(spark):
    schema = "doc_id long, seg_no int, keep boolean"
    a, b, c = (spark.createDataFrame(x, schema) for x in ([(1, 1, True), (1, 2, True), (1, 3, False)], [(1, 1, True), (1, 2, False), (1, 4, True)], [(1, 2, False), (1, 3, True)]))
    assert {r.seg_no: r.keep for r in gold.adjudicate(a, b, c).collect()} == {1: True, 2: False, 3: True, 4: None}


def test_link_density(spark):
    kept = baselines.link_density(page(spark, '<ul><li><a href="x">Home</a><li><a>News today</a></ul><p>A long text with <a>one link</a> in it.')).first().segs
    assert [s.text for s in kept] == ["A long text with one link in it."]


@pytest.mark.parametrize("form", ["parquet", "json", "text"])
def test_sinks(spark, tmp_path, form):
    df = spark.createDataFrame([(1, "en", "a\nb"), (2, "de", "c")], "doc_id long, lang string, text string")
    tables.write_clean(df, str(tmp_path / form), form, None if form == "text" else ["lang"])
    if form == "text":
        assert sorted(r.text for r in tables.text_files(spark, str(tmp_path / form), False).collect()) == ["a", "b", "c"]
    else:
        assert spark.read.format(form).load(str(tmp_path / form)).count() == 2


def test_sources(spark, tmp_path):
    (tmp_path / "a.html").write_bytes('<meta charset=latin1><p>é'.encode("latin-1"))
    assert tables.byte_pages(spark, str(tmp_path / "*.html")).first().html.endswith("é")
    (tmp_path / "p.json").write_text('{"page_id": 1, "url": "u", "html": "<p>x"}\n')
    (tmp_path / "p.csv").write_text('page_id,url,html\n1,u,"<p>""x"""\n')
    assert tables.json_pages(spark, str(tmp_path / "p.json")).first().html == "<p>x"
    assert tables.csv_pages(spark, str(tmp_path / "p.csv")).first().html == '<p>"x"'
    assert re.search("a.html$", tables.text_files(spark, str(tmp_path / "a.html")).first().doc)
