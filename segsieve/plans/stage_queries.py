"""Queries of the stages, alphabets and language models."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segsieve.functions import alphabet, html
from segsieve.operators import gold, model, ngrams, score, segments
from segsieve.plans import sql as Q
from segsieve.plans.registry import query
from segsieve.sources.tables import spread, table

TRAIN, TEST = "page_id % 10 < 5", "page_id % 10 >= 5"
N, QQ, SIZE = 3, 0.5, 95


def pages_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spread(table(spark, sf_dir, "pages"))


def _html(steps_sql: str, fn) -> tuple[str, object]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return table(spark, sf_dir, "pages").select("page_id", fn(F.col("html")).alias("html"))

    return f"select page_id, {steps_sql} as html from pages", run


for _name, _fn, _sql in (
    ("h_strip_images", html.strip_images, Q.replaced("html", html.IMAGES)),
    ("h_strip_comments", html.strip_comments, Q.replaced("html", html.COMMENTS)),
    ("h_strip_scripts", html.strip_scripts, Q.replaced("html", html.SCRIPTS)),
    ("h_mark_headings", html.mark_headings, Q.replaced("html", html.HEADINGS)),
    ("h_mark_items", html.mark_list_items, Q.replaced("html", html.ITEMS)),
    ("h_breaks", html.breaks_to_paragraphs, Q.replaced("html", html.BREAKS)),
    ("stage1_normalise", html.normalise, Q.normalise("html")),
    ("h_entities", html.decode_entities, Q.entities("html")),
):
    _s, _f = _html(_sql, _fn)
    query(_s, _name)(_f)


@query("select page_id, length(html)::bigint as n_chars, coalesce(length(html) <= 3000, false) as accepted from pages")
def q_guard(spark, sf_dir):
    ok, no = html.guard_pages(table(spark, sf_dir, "pages"), 3000)
    return ok.select("page_id", F.length("html").cast("long").alias("n_chars"), F.lit(True).alias("accepted")).unionByName(no.select("page_id", F.length("html").cast("long").alias("n_chars"), F.lit(False).alias("accepted")))


@query(f"select page_id, {Q.to_text(Q.normalise('html'))} as text from pages")
def stage2_text(spark, sf_dir):
    return html.html_to_text(html.normalise_html(table(spark, sf_dir, "pages"))).select("page_id", "text")


@query(r"""select page_id, case when c = '' then 'UTF-8' else upper(c) end as charset from
(select page_id, regexp_extract(substring(html, 1, 1024), '(?i)charset[ ]*=[ ]*["'']?([a-z0-9_-]+)', 1) as c from pages)""")
def q_charset(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", html.charset(F.substring("html", 1, 1024).cast("binary")).alias("charset"))


@query(f"select doc_id, {Q.strip_invalid('text')} as text from documents")
def t_invalid(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", segments.strip_invalid(F.col("text")).alias("text"))


_LINES = Q.segment_rows("s", "documents", "doc_id", "text", "line", markers=False)


def _line_rows(spark, sf_dir):
    return segments.rows(segments.text_segments(table(spark, sf_dir, "documents")))


@query(f"with {_LINES} select doc_id, seg_no, {Q.bars('text')}::bigint as bars from s where {Q.bars('text')} >= 2")
def t_bar_blocks(spark, sf_dir):
    return _line_rows(spark, sf_dir).where(segments.is_bar_block(F.col("text"))).select("doc_id", F.col("seg_no").cast("long"), segments.count_bars(F.col("text")).cast("long").alias("bars"))


@query(f"with {_LINES} select doc_id, count(*) filter ({Q.known('text')})::bigint as n_known from s group by doc_id")
def t_rules(spark, sf_dir):
    return _line_rows(spark, sf_dir).groupBy("doc_id").agg(F.count_if(segments.is_known_block(F.col("text"))).alias("n_known"))


@query(f"with {_LINES} select regexp_matches(text, {Q.quoted(segments.BULLET)}) as bullet, regexp_matches(text, {Q.quoted(segments.ENUMERATED)}) as enumerated, count(*)::bigint as n from s group by all")
def t_items(spark, sf_dir):
    return _line_rows(spark, sf_dir).groupBy(segments.is_bullet(F.col("text")).alias("bullet"), segments.is_enumerated(F.col("text")).alias("enumerated")).agg(F.count(F.lit(1)).alias("n"))


@query(f"with {Q.page_rows('s')} select * from s")
def stage3_segments(spark, sf_dir):
    return segments.rows(segments.page_segments(table(spark, sf_dir, "pages"))).withColumn("seg_no", F.col("seg_no").cast("long"))


@query(f"with {Q.page_rows('s')} select kind, count(*)::bigint as n, sum(length(text))::bigint as n_chars from s group by kind")
def seg_kind_counts(spark, sf_dir):
    return segments.rows(segments.page_segments(table(spark, sf_dir, "pages"))).groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("n_chars"))


@query(f"with {_LINES} select kind, count(*)::bigint as n from s group by kind")
def seg_kind_counts_text(spark, sf_dir):
    return _line_rows(spark, sf_dir).groupBy("kind").agg(F.count(F.lit(1)).alias("n"))


def _marked(name: str) -> str:
    return f"with {Q.page_rows('s', heuristics=True)} select doc_id, string_agg('<' || kind || '> ' || text, chr(10) order by seg_no) as {name} from s group by doc_id"


@query(_marked("text"))
def render_clean(spark, sf_dir):
    return segments.page_segments(table(spark, sf_dir, "pages"), heuristics=True).select("doc_id", segments.rendered(F.col("segs"), True).alias("text"))


for _name, _fn, _sql in (
    ("fold_tilde", alphabet.fold_tilde, Q.fold_tilde("text")),
    ("fold_translit", alphabet.fold_translit, Q.fold_tilde(f"replace(translate(text, '{alphabet.MARKED}', '{alphabet.PLAIN}'), 'ß', 'ss')")),
    ("fold_latin1", alphabet.fold_ranges, r"regexp_replace(text, '[^\x20-\x7E\x{A1}-\x{FF}]', '~', 'g')"),
    ("fold_nonlexical", alphabet.fold_nonlexical, Q.fold_nonlexical("text")),
):

    def _run(spark, sf_dir, fn=_fn):
        return table(spark, sf_dir, "documents").select("doc_id", fn(F.col("text")).alias("folded"))

    query(f"select doc_id, {_sql} as folded from documents", _name)(_run)


_ALPHABETS = (
    ("full", alphabet.fold_none, "text"),
    ("latin1", alphabet.fold_ranges, r"regexp_replace(text, '[^\x20-\x7E\x{A1}-\x{FF}]', '~', 'g')"),
    ("tilde", alphabet.fold_tilde, Q.fold_tilde("text")),
    ("translit", alphabet.fold_translit, Q.fold_tilde(f"replace(translate(text, '{alphabet.MARKED}', '{alphabet.PLAIN}'), 'ß', 'ss')")),
    ("nonlexical", alphabet.fold_nonlexical, Q.fold_nonlexical("text")),
)


@query(f"with {Q.gold_rows('g')}, " + ", ".join(Q.grams(f"x_{a}", "g", "doc_id", f, 3) for a, _, f in _ALPHABETS) + " " + " union all ".join(f"select '{a}' as alphabet, count(distinct hist || ch)::bigint as n_grams, count(distinct ch)::bigint as n_chars, count(*)::bigint as n from x_{a}" for a, _, _ in _ALPHABETS))
def alphabet_sparseness(spark, sf_dir):
    """Distinct 3-grams under each alphabet: what folding saves against full Unicode."""
    segs, out = segments.rows(gold.gold_segments(table(spark, sf_dir, "pages"))), None
    for name, fold, _ in _ALPHABETS:
        counts = ngrams.count_grams(segs.withColumn("folded", fold(F.col("text"))), 3)
        one = counts.agg(F.count(F.lit(1)).alias("n_grams"), F.count_distinct("ch").alias("n_chars"), F.sum("cnt").alias("n")).select(F.lit(name).alias("alphabet"), "n_grams", "n_chars", "n")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"with {Q.page_rows('s')}, {Q.gold_rows('g')} select s.doc_id, s.seg_no, s.kind, s.text, exists(select 1 from g where g.doc_id = s.doc_id and g.text = s.text) as in_gold from s")
def gold_membership(spark, sf_dir):
    return gold.inside_gold(table(spark, sf_dir, "pages")).withColumn("seg_no", F.col("seg_no").cast("long"))


@query("select (page_id % 10)::bigint as fold, count(*)::bigint as n from pages group by all")
def fold_sizes(spark, sf_dir):
    return table(spark, sf_dir, "pages").groupBy(gold.fold(F.col("page_id")).cast("long").alias("fold")).agg(F.count(F.lit(1)).alias("n"))


# ---- n-grams and models -------------------------------------------------------------------------------------------------------


def _pair(spark, sf_dir, n=N, alphabet_=alphabet.LEXICAL, keep=False):
    counts = ngrams.count_pair(ngrams.corpus_segments(model.training_pages(pages_of(spark, sf_dir)), alphabet_), n)
    return counts.persist() if keep else counts


_PAIR = Q.pair("pc", N, TRAIN)
_CLEAN = f"{_PAIR}, cc as (select hist, ch, gold as cnt from pc where gold > 0)"
_DIRTY = f"{_PAIR}, cd as (select hist, ch, raw - gold as cnt from pc where raw > gold)"


@query(f"with {Q.gold_rows('g')}, {Q.grams('x', 'g', 'doc_id', Q.fold_tilde('text'), 3)} select doc_id, hist, ch, count(*)::bigint as n from x group by all")
def grams_n3(spark, sf_dir):
    segs = segments.rows(gold.gold_segments(pages_of(spark, sf_dir))).withColumn("folded", alphabet.fold_tilde(F.col("text")))
    return ngrams.explode_grams(segs, 3, ["doc_id"]).groupBy("doc_id", "hist", "ch").agg(F.count(F.lit(1)).alias("n"))


@query(f"with {_PAIR} select * from pc")
def gram_counts(spark, sf_dir):
    return _pair(spark, sf_dir)


@query("with " + ", ".join(Q.grams(f"x{n}", "g", "doc_id", Q.fold_tilde("text"), n) for n in (1, 2, 3, 4)).join([Q.gold_rows("g") + ", ", " "]) + " union all ".join(f"select {n}::bigint as n, count(distinct hist || ch)::bigint as n_grams from x{n}" for n in (1, 2, 3, 4)))
def gram_distinct(spark, sf_dir):
    segs = segments.rows(gold.gold_segments(pages_of(spark, sf_dir))).withColumn("folded", alphabet.fold_tilde(F.col("text")))

    def tagged_by(n):
        return F.transform(ngrams.grams(F.col("folded"), n), lambda g: F.struct(F.lit(n).cast("long").alias("n"), g.alias("g")))

    tagged = segs.select(F.explode(F.flatten(F.array(*map(tagged_by, (1, 2, 3, 4))))).alias("t"))
    return tagged.groupBy("t.n").agg(F.count_distinct("t.g").alias("n_grams"))


@query(f"with {_CLEAN}, {Q.orders('o', 'cc', N)} select k::bigint as k, hist, ch, cnt from o")
def gram_marginals(spark, sf_dir):
    return ngrams.orders(ngrams.clean_counts(_pair(spark, sf_dir)), N).withColumn("k", F.col("k").cast("long"))


@query(f"with {_CLEAN}, {Q.orders('o', 'cc', N)} select distinct k::bigint as k, hist, total from o")
def hist_totals(spark, sf_dir):
    return ngrams.with_history_totals(ngrams.orders(ngrams.clean_counts(_pair(spark, sf_dir)), N)).select(F.col("k").cast("long"), "hist", "total").distinct()


@query(f"with {_CLEAN}, {Q.orders('o', 'cc', N)} select hist, ch, round(cnt / total, 6) as p from o where k = {N}")
def mle_probs(spark, sf_dir):
    probs = ngrams.probabilities(ngrams.orders(ngrams.clean_counts(_pair(spark, sf_dir)), N), SIZE)
    return probs.where(F.col("k") == N).select("hist", "ch", F.round("p", 6).alias("p"))


@query(f"with {_CLEAN}, u as (select ch, sum(cnt) as c from cc group by ch), a as (select chr(i::int) as ch from range(32, 127) t(i)) select a.ch, round((coalesce(c, 0) + 1)::double / ((select sum(cnt) from cc) + {SIZE}), 6) as p from a left join u using (ch)")
def unigram_addone(spark, sf_dir):
    return ngrams.unigrams(ngrams.clean_counts(_pair(spark, sf_dir))).select("ch", F.round("p", 6).alias("p"))


def _smooth(name: str, n: int, q: float) -> None:
    sql = f"with {Q.pair('pc', n, TRAIN)}, cc as (select hist, ch, gold as cnt from pc where gold > 0), {Q.orders('o', 'cc', n)}, {Q.scored_grams('s', 'cc', 'o', n, q, SIZE)} select hist, ch, round(p, 6) as p from s"

    @query(sql, name)
    def run(spark, sf_dir):
        return ngrams.smoothed(ngrams.clean_counts(_pair(spark, sf_dir, n, keep=True)), n, q, SIZE).select("hist", "ch", F.round("p", 6).alias("p"))


for _a in (("smoothed_probs", 3, 0.5), ("smoothed_q0", 3, 0.0), ("smoothed_q1", 3, 1.0), ("smoothed_tuned", 6, 0.6), ("smoothed_unigram", 1, 0.5)):
    _smooth(*_a)


@query(f"with {_CLEAN}, {Q.orders('o', 'cc', N)}, {Q.scored_grams('s', 'cc', 'o', N, QQ, SIZE)} select hist, ch, cnt, round(p, 6) as p from s join cc using (hist, ch) where cnt >= 100")
def model_clean_top(spark, sf_dir):
    counts = ngrams.clean_counts(_pair(spark, sf_dir))
    return ngrams.smoothed(counts, N, QQ, SIZE).join(counts.where("cnt >= 100"), ["hist", "ch"]).select("hist", "ch", "cnt", F.round("p", 6).alias("p"))


@query(f"with {_DIRTY} select * from cd")
def dirty_diff_counts(spark, sf_dir):
    return ngrams.dirty_counts(_pair(spark, sf_dir))


@query(f"with {_PAIR} select count(*) filter (raw < gold)::bigint as n_clamped, coalesce(sum(gold - raw) filter (raw < gold), 0)::bigint as mass from pc")
def dirty_clamped(spark, sf_dir):
    return ngrams.clamped(_pair(spark, sf_dir))


@query(f"with {_DIRTY}, {Q.page_rows('s', where=TRAIN)}, {Q.gold_rows('g', where=TRAIN)}, o as (select text from s where not exists (select 1 from g where g.doc_id = s.doc_id and g.text = s.text)), {Q.grams('x', 'o', 'text', Q.fold_tilde('text'), N)}, e as (select hist, ch, count(*)::bigint as cnt from x group by all) select coalesce(a.hist, e.hist) as hist, coalesce(a.ch, e.ch) as ch, coalesce(a.cnt, 0)::bigint as differential, coalesce(e.cnt, 0)::bigint as explicit from cd a full join e on a.hist = e.hist and a.ch = e.ch where coalesce(a.cnt, 0) <> coalesce(e.cnt, 0)")
def dirty_explicit_gap(spark, sf_dir):
    pages = model.training_pages(pages_of(spark, sf_dir))
    outside = gold.inside_gold(pages).where("not in_gold").withColumn("folded", alphabet.fold_tilde(F.col("text")))
    explicit = ngrams.count_grams(outside, N).withColumnRenamed("cnt", "explicit")
    both = ngrams.dirty_counts(_pair(spark, sf_dir)).withColumnRenamed("cnt", "differential").join(explicit, ["hist", "ch"], "full")
    a, b = F.coalesce("differential", F.lit(0)), F.coalesce("explicit", F.lit(0))
    return both.where(a != b).select("hist", "ch", a.alias("differential"), b.alias("explicit"))


_SEGS = Q.page_rows("s", where=TEST)


@query(f"with {_SEGS}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)} select doc_id, seg_no, round(lp_clean, 6) as lp_clean, round(lp_dirty, 6) as lp_dirty from v")
def segment_logprob(spark, sf_dir):
    pages = pages_of(spark, sf_dir)
    pair = _pair(spark, sf_dir, keep=True)
    segs = segments.rows(segments.page_segments(pages.where(TEST))).withColumn("folded", alphabet.fold_tilde(F.col("text"))).withColumn("seg_no", F.col("seg_no").cast("long"))
    both = ngrams.log_probs(segs, {"lp_clean": ngrams.clean_counts(pair), "lp_dirty": ngrams.dirty_counts(pair)}, N, QQ, SIZE, ["doc_id", "seg_no"])
    return both.select("doc_id", "seg_no", F.round("lp_clean", 6).alias("lp_clean"), F.round("lp_dirty", 6).alias("lp_dirty"))


def _verdicts(spark, sf_dir, alphabet_=alphabet.LEXICAL, where=TEST):
    pages = pages_of(spark, sf_dir)
    pair = model.train(model.training_pages(pages), N, QQ, alphabet_)
    return score.verdicts(score.scored(segments.page_segments(pages.where(where)), pair)).withColumn("seg_no", F.col("seg_no").cast("long"))


@query(f"with {_SEGS}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)} select doc_id, seg_no, kind, text, round(lp_clean, 6) as lp_clean, round(lp_dirty, 6) as lp_dirty, lp_dirty > lp_clean as is_boilerplate from v join s using (doc_id, seg_no)")
def verdicts(spark, sf_dir):
    v = _verdicts(spark, sf_dir)
    return v.select("doc_id", "seg_no", "kind", "text", F.round("lp_clean", 6).alias("lp_clean"), F.round("lp_dirty", 6).alias("lp_dirty"), "is_boilerplate")


@query(f"with {_SEGS}, {Q.models(N, QQ, 35, TRAIN, 'nonlexical')}, {Q.verdicts('s', N, QQ, 35, 'nonlexical')} select doc_id, seg_no, round(lp_clean, 6) as lp_clean, round(lp_dirty, 6) as lp_dirty, lp_dirty > lp_clean as is_boilerplate from v")
def verdicts_nonlexical(spark, sf_dir):
    v = _verdicts(spark, sf_dir, alphabet.NONLEXICAL)
    return v.select("doc_id", "seg_no", F.round("lp_clean", 6).alias("lp_clean"), F.round("lp_dirty", 6).alias("lp_dirty"), "is_boilerplate")


TAUS = [0.0, 1.0, 2.0, 5.0, 10.0, 20.0]


@query(f"with {_SEGS}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)}, t as (select unnest({TAUS})::double as tau) select tau, count(*) filter (lp_dirty > lp_clean + tau)::bigint as n_dropped from v, t group by tau")
def tau_curve(spark, sf_dir):
    taus = spark.createDataFrame([(t,) for t in TAUS], "tau double")
    return _verdicts(spark, sf_dir).crossJoin(F.broadcast(taus)).groupBy("tau").agg(F.count_if(F.col("lp_dirty") > F.col("lp_clean") + F.col("tau")).alias("n_dropped"))


def _sieve_sql(fold: str, size: int, segs: str, source: str, key: str, where: str = TRAIN) -> str:
    return f"""with {segs}, {Q.models(N, QQ, size, where, fold)}, {Q.verdicts('s', N, QQ, size, fold)},
k as (select doc_id, string_agg(text, chr(10) order by seg_no) filter (lp_dirty <= lp_clean) as text, count(*) as n, count(*) filter (lp_dirty > lp_clean) as d from s join v using (doc_id, seg_no) group by doc_id)
select p.{key} as doc_id, coalesce(k.text, '') as text, coalesce(n, 0)::bigint as n_segments, coalesce(d, 0)::bigint as n_dropped from {source} p left join k on k.doc_id = p.{key}"""


def _longs(df: DataFrame) -> DataFrame:
    return df.withColumn("n_segments", F.col("n_segments").cast("long")).withColumn("n_dropped", F.col("n_dropped").cast("long"))


def _trained(spark, sf_dir, alphabet_=alphabet.LEXICAL):
    return model.train(model.training_pages(pages_of(spark, sf_dir)), N, QQ, alphabet_)


_H = Q.page_rows("s", heuristics=True)


@query(_sieve_sql("lexical", SIZE, _H, "pages", "page_id"))
def sieve_html(spark, sf_dir):
    return _longs(score.sieve_html(pages_of(spark, sf_dir), _trained(spark, sf_dir)))


@query(_sieve_sql("nonlexical", 35, _H, "pages", "page_id"))
def sieve_nonlexical_html(spark, sf_dir):
    return _longs(score.sieve_html(pages_of(spark, sf_dir), _trained(spark, sf_dir, alphabet.NONLEXICAL)))


@query(_sieve_sql("lexical", SIZE, _LINES, "documents", "doc_id"))
def sieve_text(spark, sf_dir):
    return _longs(score.sieve_text(spread(table(spark, sf_dir, "documents")), _trained(spark, sf_dir)))


@query(_sieve_sql("nonlexical", 35, _LINES, "documents", "doc_id"))
def sieve_nonlexical_text(spark, sf_dir):
    return _longs(score.sieve_text(spread(table(spark, sf_dir, "documents")), _trained(spark, sf_dir, alphabet.NONLEXICAL)))


@query(_sieve_sql("lexical", SIZE, _H, "pages", "page_id"))
def cleaned_pages(spark, sf_dir):
    """The relational path: verdicts as rows, then an ordered aggregation back to pages."""
    pages = pages_of(spark, sf_dir)
    pair = _pair(spark, sf_dir, keep=True)
    segs = segments.rows(segments.page_segments(pages, heuristics=True)).withColumn("folded", alphabet.fold_tilde(F.col("text")))
    keys = ["doc_id", "seg_no"]
    lp = ngrams.log_probs(segs, {"a": ngrams.clean_counts(pair), "b": ngrams.dirty_counts(pair)}, N, QQ, SIZE, keys)
    one = segs.join(lp, keys).groupBy("doc_id").agg(F.array_sort(F.collect_list(F.when(F.col("a") >= F.col("b"), F.struct("seg_no", "text")))).alias("t"), F.count(F.lit(1)).alias("n"), F.count_if(F.col("b") > F.col("a")).alias("d"))
    return pages.select(F.col("page_id").alias("doc_id")).join(one, "doc_id", "left").select("doc_id", F.coalesce(F.array_join("t.text", "\n"), F.lit("")).alias("text"), F.coalesce("n", F.lit(0)).alias("n_segments"), F.coalesce("d", F.lit(0)).alias("n_dropped"))


def _postings_sql() -> str:
    segs = Q.segment_rows("s", "(select conv_id * 1000 + turn as id, * from conversations)", "id", "text", "line", markers=False)
    return f"""with {segs}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)}
select role, count(*)::bigint as n_segments, count(*) filter (lp_dirty > lp_clean)::bigint as n_dropped from v join conversations c on c.conv_id * 1000 + c.turn = v.doc_id group by role"""


@query(_postings_sql())
def sieve_postings(spark, sf_dir):
    """Mailing lists and postings: share of dropped segments by role."""
    said = table(spark, sf_dir, "conversations").withColumn("id", F.col("conv_id") * 1000 + F.col("turn"))
    segmented = said.select(F.col("id").alias("doc_id"), "role", segments.nested(F.col("text"), "line", False).alias("segs"))
    out = score.assembled(score.scored(segmented, _trained(spark, sf_dir)), extra=["role"])
    return out.where("n_segments > 0").groupBy("role").agg(F.sum("n_segments").alias("n_segments"), F.sum("n_dropped").alias("n_dropped"))


_LANGUAGES = ("en", "fr", "de", "es")


def _by_lang_sql() -> str:
    """Each language's documents under the model of its own pages, all others under the model of all pages."""
    spoken = r"""lower(regexp_extract(html, '(?i)<html[^>]*[ ]lang[ ]*=[ ]*["'']?([a-z]+)', 1))"""
    named = ", ".join(f"'{x}'" for x in _LANGUAGES)
    parts = [(f"lang = '{x}'", f"{TRAIN} and {spoken} = '{x}'") for x in _LANGUAGES] + [(f"coalesce(lang not in ({named}), true)", TRAIN)]

    def one(which: str, where: str) -> str:
        source = f"(select * from documents where {which})"
        return "select * from (" + _sieve_sql("lexical", SIZE, Q.segment_rows("s", source, "doc_id", "text", "line", markers=False), source, "doc_id", where) + ")"

    return " union all ".join(one(*p) for p in parts)


@query(_by_lang_sql())
def sieve_by_lang(spark, sf_dir):
    """Separate lexical models by language; text mode, languages from the table."""
    pages = pages_of(spark, sf_dir)
    chosen = pages.withColumn("lang", score.page_language(F.col("html")))
    models = {lang: model.train(model.training_pages(chosen.where(F.col("lang") == lang).select("page_id", "url", "html"))) for lang in _LANGUAGES}
    models[score.DEFAULT] = _trained(spark, sf_dir)
    return _longs(score.sieve_text(spread(table(spark, sf_dir, "documents")), models, language="lang"))
