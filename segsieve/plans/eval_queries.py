"""Queries of the baselines, measures, tuning and the experiment workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segsieve.functions import alphabet, html
from segsieve.functions.ordered import hex_bucket, running
from segsieve.operators import baselines, evaluate, gold, held_out, model, ngrams, score, segments, tune
from segsieve.operators.baselines import System
from segsieve.plans import sql as Q
from segsieve.plans.registry import query
from segsieve.plans.stage_queries import N, QQ, SIZE, TEST, TRAIN, pages_of
from segsieve.sources.tables import table


def _pages(spark, sf_dir):
    return pages_of(spark, sf_dir)


# ---- systems ---------------------------------------------------------------------------------------------------------------


def _texts(kept: DataFrame) -> DataFrame:
    return kept.select("doc_id", segments.rendered(F.col("segs")).alias("text"))


def _system_sql(segs: str) -> str:
    return f"with {segs} select page_id as doc_id, coalesce(string_agg(text, chr(10) order by seg_no), '') as text from pages left join s on s.doc_id = page_id group by page_id"


@query(_system_sql(Q.page_rows("s")))
def sys_baseline(spark, sf_dir):
    return _texts(baselines.plain(_pages(spark, sf_dir)))


@query(_system_sql(Q.page_rows("s", heuristics=True)))
def sys_heuristics(spark, sf_dir):
    return _texts(baselines.heuristics_only(_pages(spark, sf_dir)))


def _model_sql(fold: str, size: int, segs: str, where: str = "true") -> str:
    return f"with {segs}, {Q.models(N, QQ, size, TRAIN, fold)}, {Q.verdicts('s', N, QQ, size, fold)}, k as (select doc_id, seg_no, text from s join v using (doc_id, seg_no) where lp_dirty <= lp_clean) select page_id as doc_id, coalesce(string_agg(text, chr(10) order by seg_no), '') as text from (select * from pages where {where}) left join k on k.doc_id = page_id group by page_id"


def _trained(spark, sf_dir, alphabet_=alphabet.LEXICAL, n=N, q=QQ):
    return model.train(model.training_pages(_pages(spark, sf_dir)), n, q, alphabet_)


@query(_model_sql("lexical", SIZE, Q.page_rows("s", heuristics=True, where=TEST), TEST))
def sys_full(spark, sf_dir):
    return _texts(baselines.full(_pages(spark, sf_dir).where(TEST), _trained(spark, sf_dir)))


@query(_model_sql("nonlexical", 35, Q.page_rows("s", heuristics=True, where=TEST), TEST))
def sys_nonlexical(spark, sf_dir):
    return _texts(baselines.full(_pages(spark, sf_dir).where(TEST), _trained(spark, sf_dir, alphabet.NONLEXICAL)))


def _dump_rows() -> str:
    text = f"replace(replace({Q.to_text(Q.normalise('html'))}, {Q.quoted(html.ITEM)}, '* '), {Q.quoted(html.HEADING)}, '')"
    return Q.segment_rows("s", f"(select * from pages where {TEST})", "page_id", text, markers=False)


@query(_model_sql("lexical", SIZE, _dump_rows(), TEST))
def sys_full_text(spark, sf_dir):
    return _texts(baselines.full_text(_pages(spark, sf_dir).where(TEST), _trained(spark, sf_dir)))


@query(_model_sql("nonlexical", 35, _dump_rows(), TEST))
def sys_nonlexical_text(spark, sf_dir):
    return _texts(baselines.full_text(_pages(spark, sf_dir).where(TEST), _trained(spark, sf_dir, alphabet.NONLEXICAL)))


def _link_sql() -> str:
    marks = [(r"(?i)<a\b[^>]*>", "\x02"), (r"(?i)</a[ \t\r\n]*>", "\x03")]
    text = Q.to_text(Q.replaced(Q.normalise("html"), marks))
    tidy = "list_transform(string_split_regex(text, '\n[ \\t]*\n[ \\t\n]*'), lambda x: regexp_replace(regexp_replace(x, '[ \\t\n]+', ' ', 'g'), '^ +| +$', '', 'g'))"
    inside = "length(x) - length(regexp_replace(x, '\\x02[^\\x03]*\\x03', '', 'g')) - 2 * (length(x) - length(replace(x, chr(3), '')))"
    bare = f"translate({Q.BARE}, chr(2) || chr(3), '')"
    return f"""with t as (select page_id, {text} as text from pages), l as (select page_id, list_filter({tidy}, lambda x: x <> '') as l from t)
select page_id as doc_id, array_to_string(list_transform(list_filter(l, lambda x: {inside} <= 0.5 * length({bare})), lambda x: {bare}), chr(10)) as text from l"""


@query(_link_sql())
def sys_link_density(spark, sf_dir):
    return _texts(baselines.link_density(_pages(spark, sf_dir)))


@query(f"with {Q.page_rows('s')}, {Q.gold_rows('g')} select a.doc_id, 0::bigint as n_out, n_gold, 0::bigint as n_match from (select distinct doc_id from s) a join (select doc_id, count(*)::bigint as n_gold from g group by 1) b using (doc_id)")
def seg_baseline(spark, sf_dir):
    """A dump without marks: no segment mark is ever right."""
    pages = _pages(spark, sf_dir)
    both = baselines.compared("baseline", baselines.plain(pages), gold.gold_segments(pages), marks=True).withColumn("out_words", F.filter("out_words", lambda w: ~w.isin("<p>", "<h>", "<l>")))
    return evaluate.seg_bag(both).select("doc_id", "n_out", "n_gold", "n_match")


# ---- measures --------------------------------------------------------------------------------------------------------------


@query(f"with {Q.gold_rows('g')} select doc_id, sum(len({Q.words('text')}))::bigint as n_words from g group by doc_id")
def word_counts(spark, sf_dir):
    return gold.gold_segments(_pages(spark, sf_dir)).select("doc_id", F.size(evaluate.words(segments.rendered(F.col("segs")))).cast("long").alias("n_words"))


def _systems(spark, sf_dir) -> DataFrame:
    """system, doc_id, out_words, gold_words of the plain dump, the heuristics and the full system, on the test half."""
    systems = [System("baseline"), System("heuristics", heuristics=True), System("full", _trained(spark, sf_dir), True)]
    return baselines.side_by_side(_pages(spark, sf_dir).where(TEST), systems)


_BAG = f"""with {Q.page_rows('s', where=TEST)}, {Q.page_rows('hs', heuristics=True, where=TEST)}, {Q.gold_rows('g', where=TEST)},
{Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('hs', N, QQ, SIZE)},
o as (select 'baseline' as system, doc_id, text from s union all select 'heuristics', doc_id, text from hs union all select 'full', doc_id, text from hs join v using (doc_id, seg_no) where lp_dirty <= lp_clean),
a as (select system, doc_id, w, count(*) as a from (select system, doc_id, unnest({Q.words('text')}) as w from o) group by all),
b as (select system, doc_id, w, count(*) as b from (select system, doc_id, unnest({Q.words('text')}) as w from g, (values ('baseline'), ('heuristics'), ('full')) y(system)) group by all),
c as (select coalesce(a.system, b.system) as system, coalesce(a.doc_id, b.doc_id) as doc_id, coalesce(a, 0) as a, coalesce(b, 0) as b from a full join b on a.system = b.system and a.doc_id = b.doc_id and a.w = b.w),
f as (select system, doc_id, sum(a)::bigint as n_out, sum(b)::bigint as n_gold, sum(least(a, b))::bigint as n_match from c group by all),
sc as (select *, case when n_out > 0 then n_match / n_out else 0 end as p, case when n_gold > 0 then n_match / n_gold else 0 end as r, case when n_out + n_gold > 0 then 2 * n_match / (n_out + n_gold) else 0 end as f from f)"""


def _bag_scores(spark, sf_dir):
    return evaluate.with_scores(evaluate.bag_overlap(_systems(spark, sf_dir)))


@query(f"{_BAG} select system, doc_id, n_out, n_gold, n_match from f")
def bag_prf(spark, sf_dir):
    return evaluate.bag_overlap(_systems(spark, sf_dir))


@query(f"{_BAG} select system, doc_id, n_out, n_gold, n_match, round(p, 6) as p, round(r, 6) as r, round(f, 6) as f from sc")
def file_prf(spark, sf_dir):
    return _rounded(_bag_scores(spark, sf_dir), "p", "r", "f")


def _rounded(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in columns})


@query(f"{_BAG}, m as (select system, sum(n_out)::bigint as n_out, sum(n_gold)::bigint as n_gold, sum(n_match)::bigint as n_match, count(*)::bigint as n_files from f group by system) select *, round(n_match / n_out, 6) as p, round(n_match / n_gold, 6) as r, round(2 * n_match / (n_out + n_gold), 6) as f from m")
def micro_scores(spark, sf_dir):
    return _rounded(evaluate.micro(_bag_scores(spark, sf_dir)), "p", "r", "f")


@query(f"{_BAG} select system, " + ", ".join(f"round(avg({c}), 6) as {c}_mean, round(stddev_samp({c}), 6) as {c}_sd" for c in "fpr") + ", count(*)::bigint as n_files from sc group by system")
def macro_scores(spark, sf_dir):
    return _rounded(evaluate.macro(_bag_scores(spark, sf_dir)), *[f"{c}_{k}" for c in "fpr" for k in ("mean", "sd")])


@query(f"{_BAG}, m as (select system, sum(n_match) / sum(n_out) as p from f group by system) select round((x.p - y.p) / (1 - y.p), 6) as reduction from m x, m y where x.system = 'full' and y.system = 'baseline'")
def error_reduction(spark, sf_dir):
    m = evaluate.micro(_bag_scores(spark, sf_dir)).groupBy().agg(F.max(F.when(F.col("system") == "baseline", F.col("p"))).alias("b"), F.max(F.when(F.col("system") == "full", F.col("p"))).alias("s"))
    return m.select(F.round(evaluate.error_reduction(F.col("b"), F.col("s")), 6).alias("reduction"))



def _diff(m: str) -> str:
    return f"{_BAG}, d as (select doc_id, x.{m} - y.{m} as d from sc x join sc y using (doc_id) where x.system = 'full' and y.system = 'baseline')"



@query(" union all ".join(f"select * from ({_diff(m)} select 'full' as a, 'baseline' as b, '{m}' as measure, round(avg(d) / (stddev_samp(d) / sqrt(count(*))), 6) as t, count(*)::bigint - 1 as df from d)" for m in "pf"))
def paired_t(spark, sf_dir):
    scores = _bag_scores(spark, sf_dir)
    both = evaluate.paired_t(scores, "full", "baseline", "p").unionByName(evaluate.paired_t(scores, "full", "baseline", "f"))
    return _rounded(both, "t")


@query(_diff("p") + " select floor(round(d / 0.02, 9))::bigint as bin, count(*)::bigint as n from d group by 1")
def gain_histogram(spark, sf_dir):
    return evaluate.gain_histogram(_bag_scores(spark, sf_dir), "full", "baseline", "p", 0.02).withColumn("bin", F.col("bin").cast("long"))


@query(_diff("p") + " select count(*)::bigint as n_files, count(*) filter (round(d, 9) > 0)::bigint as n_better, count(*) filter (round(d, 9) = 0)::bigint as n_same, count(*) filter (round(d, 9) < 0)::bigint as n_worse, count(*) filter (round(d, 9) > 0.1)::bigint as n_much_better from d")
def gain_summary(spark, sf_dir):
    return evaluate.gain_summary(_bag_scores(spark, sf_dir), "full", "baseline")


@query(f"{_BAG} select system, count(*) filter (p >= 0.95)::bigint as precise, count(*) filter (r >= 0.95)::bigint as complete, count(*)::bigint as n_files from sc group by system")
def share_of_good_files(spark, sf_dir):
    return _bag_scores(spark, sf_dir).groupBy("system").agg(F.count_if(F.col("p") >= 0.95).alias("precise"), F.count_if(F.col("r") >= 0.95).alias("complete"), F.count(F.lit(1)).alias("n_files"))


@query(f"{_BAG} select doc_id, round(max(f) filter (system = 'baseline'), 6) as baseline, round(max(f) filter (system = 'heuristics'), 6) as heuristics, round(max(f) filter (system = 'full'), 6) as \"full\" from sc group by doc_id")
def scores_pivot(spark, sf_dir):
    return _rounded(_bag_scores(spark, sf_dir).groupBy("doc_id").pivot("system", ["baseline", "heuristics", "full"]).agg(F.max("f")), "baseline", "heuristics", "full")


_MARKS = f"""with {Q.page_rows('s', where=TEST)}, {Q.gold_rows('g', where=TEST)},
a as (select doc_id, kind, count(*) as a from s group by all), b as (select doc_id, kind, count(*) as b from g group by all),
c as (select coalesce(a.doc_id, b.doc_id) as doc_id, coalesce(a, 0) as a, coalesce(b, 0) as b from a full join b on a.doc_id = b.doc_id and a.kind = b.kind)"""


@query(f"{_MARKS} select doc_id, sum(a)::bigint as n_out, sum(b)::bigint as n_gold, sum(least(a, b))::bigint as n_match from c group by doc_id")
def seg_bag_prf(spark, sf_dir):
    pages = _pages(spark, sf_dir).where(TEST)
    return evaluate.seg_bag(baselines.compared("plain", baselines.plain(pages), gold.gold_segments(pages), marks=True)).select("doc_id", "n_out", "n_gold", "n_match")


@query(f"with {Q.page_rows('s', where=TEST)}, {Q.gold_rows('g', where=TEST)}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)}, t as (select s.*, exists(select 1 from g where g.doc_id = s.doc_id and g.text = s.text) as in_gold from s) select in_gold, lp_dirty > lp_clean as dropped, count(*)::bigint as n, sum(length(text))::bigint as n_chars from t join v using (doc_id, seg_no) group by all")
def segment_confusion(spark, sf_dir):
    pages = _pages(spark, sf_dir).where(TEST)
    v = score.verdicts(score.scored(segments.page_segments(pages), _trained(spark, sf_dir)))
    return evaluate.confusion(v, gold.inside_gold(pages))


@query("""with t as (select page_id as doc_id, unnest(range(1, 6)) as seg_no from pages), x as (select doc_id, seg_no::bigint as seg_no, (doc_id * 7 + seg_no * 3) % 5 <> 0 as a, (doc_id * 11 + seg_no) % 4 <> 0 as b, (doc_id + seg_no) % 3 <> 0 as c from t)
select doc_id, seg_no, case when a = b then a else c end as keep from x""")
def adjudicate(spark, sf_dir):
    """Three synthetic annotators over five segments a page; the third decides where the first two differ."""
    t = _pages(spark, sf_dir).select(F.col("page_id").alias("doc_id"), F.explode(F.sequence(F.lit(1).cast("long"), F.lit(5).cast("long"))).alias("seg_no"))

    def said(keep: str) -> DataFrame:
        return t.select("doc_id", "seg_no", F.expr(keep).alias("keep"))

    return gold.adjudicate(said("(doc_id * 7 + seg_no * 3) % 5 <> 0"), said("(doc_id * 11 + seg_no) % 4 <> 0"), said("(doc_id + seg_no) % 3 <> 0"))


_AUC_LINES = Q.segment_rows("s", "documents", "doc_id", "text", "line", markers=False)


@query(f"""with {_AUC_LINES}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)},
x as (select doc_id, round(sum(lp_clean - lp_dirty) / sum(length(text)), 6) as score from v join s using (doc_id, seg_no) group by doc_id),
y as (select score, quality, rank() over (order by score) + (count(*) over (partition by score) - 1) / 2 as rk from x join labels using (doc_id))
select round((sum(rk) filter (quality = 1) - count(*) filter (quality = 1) * (count(*) filter (quality = 1) + 1) / 2) / (count(*) filter (quality = 1) * count(*) filter (quality = 0)), 6) as auc, count(*) filter (quality = 1)::bigint as n_positive, count(*) filter (quality = 0)::bigint as n_negative from y""")
def quality_auc(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    out = score.scored(segments.text_segments(docs), _trained(spark, sf_dir))

    def total(c: str):
        return F.aggregate(c, F.lit(0.0), lambda a, x: a + x)

    chars = F.aggregate("segs", F.lit(0).cast("long"), lambda a, s: a + F.length(s["text"]))
    scored = out.where(F.size("segs") > 0).select("doc_id", F.round((total("lp.clean") - total("lp.dirty")) / chars, 6).alias("score"))
    return _rounded(evaluate.auc(scored.join(labels, "doc_id"), "score", F.col("quality") == 1), "auc")


@query(f"with {Q.gold_rows('g')}, w as (select doc_id, sum(len({Q.words('text')})) as n from g group by doc_id) select doc_id, n::bigint as n_words, (sum(n) over (order by md5(doc_id::varchar) rows unbounded preceding))::bigint as running from w")
def train_prefixes(spark, sf_dir):
    """Words of the nested training prefixes, in the order of a hash of ids."""
    counts = gold.gold_segments(_pages(spark, sf_dir)).select("doc_id", F.size(evaluate.words(segments.rendered(F.col("segs")))).cast("long").alias("n_words"))
    lots = counts.withColumn("lot", F.md5(F.col("doc_id").cast("string").cast("binary")))
    return running(lots, hex_bucket("lot"), ["lot"], {"running": "n_words"}).drop("lot")


# ---- tuning ------------------------------------------------------------------------------------------------------------------

GRID_N = [1, 2, 3]


def _fold_counts(spark, sf_dir, n=3):
    """Kept while the query runs: pages are rendered once, though orders and folds read the counts several times. Alphabet and order bound them."""
    return tune.fold_counts(ngrams.corpus_segments(_pages(spark, sf_dir)), n).persist()


_FOLD = f"""{Q.page_rows('s')}, {Q.grams('x', 's', 'doc_id', Q.fold_tilde('text'), 3)},
fc as (select doc_id % 10 as fold, hist, ch, count(*)::bigint as cnt from x group by all),
{Q.orders('fo', 'fc', 3, 'fold')},
rc as (select fold, k, hist, ch, cnt, sum(cnt) over (partition by k, hist, ch) - cnt as rest, sum(cnt) over (partition by k, hist) - total as rest_total, sum(cnt) over (partition by k, hist, ch) as whole, sum(cnt) over (partition by k, hist) as whole_total from fo)"""


def _grid_sql(rest: str, total: str, ns: list[int]) -> str:
    points = ", ".join(f"({n}, {q!r}::double, {', '.join(repr(ngrams.weights(n, q)[n - k]) + '::double' if k <= n else '0::double' for k in (1, 2, 3))})" for n in ns for q in tune.QS)
    return f"""with {_FOLD}, pr as (select fold, k, hist, ch, cnt, case when k = 1 then ({rest} + 1) / ({total} + {SIZE}) when {total} > 0 then {rest} / {total} else 0 end as p from rc),
pts as (select * from (values {points}) t(n, q, w1, w2, w3)),
e as (select t.fold, t.k as n, t.cnt, coalesce(a.p, 0) as p1, coalesce(b.p, 0) as p2, coalesce(c.p, 0) as p3 from pr t
left join pr a on a.fold = t.fold and a.k = 1 and a.ch = t.ch
left join pr b on b.fold = t.fold and b.k = 2 and t.k >= 2 and b.hist = right(t.hist, 1) and b.ch = t.ch
left join pr c on c.fold = t.fold and c.k = 3 and t.k >= 3 and c.hist = right(t.hist, 2) and c.ch = t.ch),
x1 as (select n, q, fold, -sum(cnt * log2(w1 * p1 + w2 * p2 + w3 * p3)) / sum(cnt) as xent from e join pts using (n) group by all),
mx as (select n, q, avg(xent) as xent from x1 group by all)"""


_GRID = _grid_sql("rest", "rest_total", GRID_N)


def _grid(spark, sf_dir, in_sample=False):
    return tune.grid(_fold_counts(spark, sf_dir), 3, GRID_N, tune.QS, SIZE, in_sample)


@query(f"with {_FOLD} select fold::bigint as fold, k::bigint as k, hist, ch, cnt, rest::bigint as rest, rest_total::bigint as rest_total from rc")
def fold_complement(spark, sf_dir):
    return tune.complement(_fold_counts(spark, sf_dir), 3).withColumn("fold", F.col("fold").cast("long")).withColumn("k", F.col("k").cast("long"))


@query(f"{_GRID} select n::bigint as n, q, fold::bigint as fold, round(xent, 6) as xent from x1")
def xent_fold(spark, sf_dir):
    return _grid(spark, sf_dir).select(F.col("n").cast("long"), "q", F.col("fold").cast("long"), F.round("xent", 6).alias("xent"))


@query(f"{_GRID} select n::bigint as n, q, round(xent, 6) as xent from mx")
def xent_grid(spark, sf_dir):
    return tune.over_folds(_grid(spark, sf_dir)).select(F.col("n").cast("long"), "q", F.round("xent", 6).alias("xent"))


@query(f"{_GRID} select n::bigint as n, q, round(xent, 6) as xent from mx order by mx.xent, n, q limit 1")
def xent_best(spark, sf_dir):
    return tune.best(tune.over_folds(_grid(spark, sf_dir))).select(F.col("n").cast("long"), "q", F.round("xent", 6).alias("xent"))


@query(f"{_GRID} select n::bigint as n, first(q order by round(xent, 9), q) as q, round(min(xent), 6) as xent from mx group by n")
def xent_best_q(spark, sf_dir):
    return tune.best_q_per_n(tune.over_folds(_grid(spark, sf_dir))).select(F.col("n").cast("long"), "q", F.round("xent", 6).alias("xent"))


@query(f"{_grid_sql('whole', 'whole_total', GRID_N)} select n::bigint as n, q, round(xent, 6) as xent from mx")
def xent_insample(spark, sf_dir):
    return tune.over_folds(_grid(spark, sf_dir, True)).select(F.col("n").cast("long"), "q", F.round("xent", 6).alias("xent"))


@query()
def w2_tuning_grid(spark, sf_dir):
    """Orders to 8 over all pages, with the best q of each order marked."""
    ns, qs = [1, 2, 3, 4, 5, 6, 7, 8], [0.0, *tune.QS]
    means = tune.over_folds(held_out.grid(ngrams.raw_segments(_pages(spark, sf_dir)), ns, qs, SIZE)).persist()
    top = tune.best_q_per_n(means).select("n", F.col("q").alias("best_q"))
    return means.join(F.broadcast(top), "n").select("n", "q", "xent", (F.col("q") == F.col("best_q")).alias("best"))


# ---- workloads: alignment runs in Python, so these have no SQL --------------------------------------------------------------------


def all_systems(pages: DataFrame, lexical, nonlexical, key=None, text: bool = False, marks: bool = False) -> DataFrame:
    """system, doc_id, out_words, gold_words of the compared systems on pages."""
    systems = [System("baseline"), System("heuristics", heuristics=True), System("full", lexical, True), System("nonlexical", nonlexical, True)]
    if text:
        systems += [System("full_text", lexical, dump=True), System("nonlexical_text", nonlexical, dump=True)]
    return baselines.side_by_side(pages, systems, marks, key)


def internal_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """File scores of four systems by cross-validation: each page is scored by the models that did not see its fold, in one pass."""
    pages = _pages(spark, sf_dir)
    lexical, nonlexical = (model.train_folds(pages, N, QQ, a) for a in (alphabet.LEXICAL, alphabet.NONLEXICAL))
    own = gold.fold(F.col("page_id")).cast("string")
    return evaluate.with_scores(evaluate.aligned(all_systems(pages, lexical, nonlexical, own)))


@query()
def w3_internal(spark, sf_dir):
    s = internal_scores(spark, sf_dir)
    return evaluate.micro(s).join(evaluate.macro(s).drop("n_files"), "system")


@query()
def w4_significance(spark, sf_dir):
    s = internal_scores(spark, sf_dir)
    both = evaluate.paired_t(s, "full", "baseline", "f").unionByName(evaluate.paired_t(s, "nonlexical", "baseline", "p"))
    return both.withColumn("p", evaluate.p_value("t", "df"))


@query()
def w5_precision_gain(spark, sf_dir):
    return evaluate.gain_histogram(internal_scores(spark, sf_dir), "full", "baseline", "p", 0.02)


@query()
def w6_external(spark, sf_dir):
    """Five systems trained on folds 0 to 4 and scored on the rest; micro averages only."""
    pages = _pages(spark, sf_dir).where(TEST)
    pairs = [_trained(spark, sf_dir, a) for a in (alphabet.LEXICAL, alphabet.NONLEXICAL)]
    return evaluate.micro(evaluate.aligned(all_systems(pages, *pairs, text=True)))


@query()
def w6_other_renderer(spark, sf_dir):
    """The same systems against a gold that another renderer made, as an outside gold standard would be."""
    from segsieve.functions import parser

    pages = _pages(spark, sf_dir).where(TEST)
    pairs = [_trained(spark, sf_dir, a) for a in (alphabet.LEXICAL, alphabet.NONLEXICAL)]
    articles = parser.html_to_text_parser(pages.select("page_id", F.regexp_extract("html", gold.ARTICLE, 0).alias("html")))
    other = articles.select(F.col("page_id").alias("doc_id"), evaluate.words(F.col("text")).alias("gold_words"))
    return evaluate.micro(evaluate.aligned(all_systems(pages, *pairs, text=True).drop("gold_words").join(other, "doc_id")))


@query()
def w7_segmentation(spark, sf_dir):
    """Labelled and unlabelled accuracy of segment marks."""
    pages = _pages(spark, sf_dir).where(TEST)
    pairs = [_trained(spark, sf_dir, a) for a in (alphabet.LEXICAL, alphabet.NONLEXICAL)]
    both = all_systems(pages, *pairs, text=True, marks=True)
    return evaluate.micro(evaluate.segmentation(both)).withColumn("labelled", F.lit(True)).unionByName(evaluate.micro(evaluate.segmentation(both, False)).withColumn("labelled", F.lit(False)))


@query()
def w1_task_score(spark, sf_dir):
    """Text: one minus the edit distance of words over the longer sequence; segmentation: F of marks. Both averaged over files."""
    pages, full = _pages(spark, sf_dir).where(TEST), [System("full", _trained(spark, sf_dir), True)]
    text = evaluate.aligned(baselines.side_by_side(pages, full), evaluate.distance).select(F.avg(1 - F.col("n_match") / F.greatest("n_out", "n_gold")).alias("text"))
    seg = evaluate.with_scores(evaluate.segmentation(baselines.side_by_side(pages, full, True))).select(F.avg("f").alias("segmentation"))
    return text.crossJoin(seg)


@query()
def edit_distance_pages(spark, sf_dir):
    pages = _pages(spark, sf_dir).where(TEST)
    both = baselines.side_by_side(pages, [System("baseline")])
    return evaluate.aligned(both, evaluate.distance).select("doc_id", "n_out", "n_gold", F.col("n_match").alias("distance"))


@query()
def align_lcs(spark, sf_dir):
    pages = _pages(spark, sf_dir).where(TEST)
    both = baselines.side_by_side(pages, [System("full", _trained(spark, sf_dir), True)])
    a, b = evaluate.aligned(both), evaluate.aligned(both, evaluate.matched_lcs)
    return a.withColumnRenamed("n_match", "n_difflib").join(b.select("doc_id", F.col("n_match").alias("n_lcs")), "doc_id")


#: Numbers of pages; None stands for all.
LEARNING = [1, 2, 5, 10, 20, 40, 80, 400, None]


@query()
def w8_learning_curve(spark, sf_dir):
    """Micro scores against the number of training pages; each smaller set is part of the next."""
    pages = _pages(spark, sf_dir)
    systems = [System("all" if size is None else f"{size:04d}", model.train(model.training_pages(pages, size)), True) for size in LEARNING]
    scores = evaluate.micro(evaluate.aligned(baselines.side_by_side(pages.where(TEST), systems)))
    words = spark.createDataFrame([(s.name, _gold_words(model.training_pages(pages, size))) for s, size in zip(systems, LEARNING, strict=True)], "system string, n_words long")
    return scores.join(F.broadcast(words), "system").withColumnRenamed("system", "n_pages")


def _gold_words(pages: DataFrame) -> int:
    return gold.gold_segments(pages).agg(F.coalesce(F.sum(F.size(evaluate.words(segments.rendered(F.col("segs"))))), F.lit(0))).first()[0]


SEEDS, FEW = range(5), [1, 2, 5, 10, 30]


@query()
def w8_random_orders(spark, sf_dir):
    """How much very small training sets vary: n_pages taken in several random orders, with their words and the scores they lead to."""
    pages = _pages(spark, sf_dir)
    named, members = [], set()
    for seed in SEEDS:
        order = [r.page_id for r in model.training_order(pages.select("page_id"), f"order {seed}/", max(FEW)).collect()]
        for size in FEW:
            named.append((f"{seed}/{size}", seed, size))
            members |= {(i, f"{seed}/{size}") for i in order[:size]}
    parts = F.broadcast(spark.createDataFrame(sorted(members), "doc_id long, system string"))
    some = pages.join(F.broadcast(parts.select(F.col("doc_id").alias("page_id")).distinct()), "page_id", "left_semi")
    counts = ngrams.count_pair(ngrams.corpus_segments(some, ids=True).join(parts, "doc_id"), N, ["system"]).toPandas()
    pairs = {name: model.pair_of(counts[counts.system == name], N, QQ) for name, _, _ in named}
    n_words = F.size(evaluate.words(segments.rendered(F.col("segs"))))
    words = {r.system: r.n for r in gold.gold_segments(some).select("doc_id", n_words.alias("n")).join(parts, "doc_id").groupBy("system").agg(F.sum("n").alias("n")).collect()}
    table_ = spark.createDataFrame([(*x, words.get(x[0], 0)) for x in named], "system string, seed int, n_pages int, n_words long")
    scores = _pooled(pages.where(TEST), pairs)
    return scores.join(F.broadcast(table_), "system").select("seed", "n_pages", "n_words", "n_out", "n_gold", "n_match", "p", "r", "f")


def _pooled(pages: DataFrame, pairs: dict) -> DataFrame:
    """Micro scores of many full systems; each different result of a page is aligned once."""
    found = evaluate.aligned(baselines.many(pages, pairs), keys=["systems", "doc_id"])
    return evaluate.micro(found.withColumn("system", F.explode("systems")).drop("systems"))


def accuracy_grid(spark: SparkSession, sf_dir: str, ns: list[int], qs: list[float]) -> DataFrame:
    pages, most = _pages(spark, sf_dir), max(ns)
    counts = ngrams.count_pair(ngrams.corpus_segments(model.training_pages(pages)), most).toPandas()
    pairs = model.pairs_of(counts, most, ns, qs)
    scores = _pooled(pages.where(TEST), {f"{n}/{q}": p for (n, q), p in pairs.items()})
    return scores.select(F.split("system", "/")[0].cast("int").alias("n"), F.split("system", "/")[1].cast("double").alias("q"), "n_out", "n_gold", "n_match", "p", "r", "f")


@query()
def w9_accuracy_grid(spark, sf_dir):
    return accuracy_grid(spark, sf_dir, [1, 2, 3, 4, 5, 6], [0.1, 0.3, 0.5, 0.7, 0.9])


@query()
def w11_language_transfer(spark, sf_dir):
    """English models on pages of each language, lexical and non-lexical, beside models of the language itself."""
    pages = _pages(spark, sf_dir).withColumn("lang", score.page_language(F.col("html"))).where(F.col("lang").isin(LANGUAGES))
    training = model.training_pages(pages)
    own = {lang: model.train(training.where(F.col("lang") == lang)) for lang in LANGUAGES}
    english = model.train(training.where("lang = 'en'"), N, QQ, alphabet.NONLEXICAL)
    systems = [System("en_lexical", own["en"], True), System("en_nonlexical", english, True), System("own_lexical", own, True)]
    both = baselines.side_by_side(pages.where(TEST), systems, key=F.col("lang"), keep=["lang"])
    return evaluate.micro(evaluate.aligned(both.withColumn("system", F.concat_ws("/", "lang", "system"))))


LANGUAGES = ["en", "fr", "de", "es"]


def _pool_sql() -> str:
    return f"""with {_AUC_LINES}, {Q.page_rows('ps', where=TEST)}, {Q.gold_rows('g', where=TEST)},
pool as (select distinct text from ps where not exists (select 1 from g where g.doc_id = ps.doc_id and g.text = ps.text) and length(text) >= 20),
{Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)}
select text in (select text from pool) as in_pool, count(*)::bigint as n, count(*) filter (lp_dirty > lp_clean)::bigint as n_dropped from s join v using (doc_id, seg_no) group by 1"""


@query(_pool_sql())
def w12_text_corpus(spark, sf_dir):
    """Text mode on an existing corpus: how many of its lines that are known boilerplate of the pages are dropped, and of the others."""
    pages = _pages(spark, sf_dir)
    pool = gold.inside_gold(pages.where(TEST)).where("not in_gold").where(F.length("text") >= 20).select("text").distinct().withColumn("hit", F.lit(True))
    v = score.verdicts(score.scored(segments.text_segments(table(spark, sf_dir, "documents")), _trained(spark, sf_dir)))
    return v.join(pool, "text", "left").groupBy(F.coalesce("hit", F.lit(False)).alias("in_pool")).agg(F.count(F.lit(1)).alias("n"), F.count_if("is_boilerplate").alias("n_dropped"))


@query(f"""with {Q.page_rows('s', where=TEST)}, {Q.models(N, QQ, SIZE, TRAIN)}, {Q.verdicts('s', N, QQ, SIZE)},
t as (select lower(unnest({Q.words('text')})) as term, lp_dirty <= lp_clean as kept from s join v using (doc_id, seg_no))
select term, count(*)::bigint as n_before, count(*) filter (kept)::bigint as n_after, round(count(*) / nullif(count(*) filter (kept), 0), 6) as inflation from t group by term having count(*) >= 20""")
def w15_term_inflation(spark, sf_dir):
    """How much boilerplate inflates the counts of frequent terms."""
    v = score.verdicts(score.scored(segments.page_segments(_pages(spark, sf_dir).where(TEST)), _trained(spark, sf_dir)))
    terms = v.select(F.explode(evaluate.words(F.col("text"))).alias("w"), "is_boilerplate").groupBy(F.lower("w").alias("term")).agg(F.count(F.lit(1)).alias("n_before"), F.count_if(~F.col("is_boilerplate")).alias("n_after"))
    return terms.where("n_before >= 20").withColumn("inflation", F.round(F.col("n_before") / F.when(F.col("n_after") > 0, F.col("n_after")), 6))


@query()
def param_size(spark, sf_dir):
    """Bytes of the parameter file, readable and compressed."""
    counts = ngrams.count_pair(ngrams.corpus_segments(model.training_pages(_pages(spark, sf_dir))), N).toPandas()
    _, raw, packed = model.export_text(counts)
    return spark.createDataFrame([(len(counts), raw, packed)], "n_grams long, n_bytes long, n_compressed long")


@query()
def renderer_mismatch(spark, sf_dir):
    """The standard-library parser's text against the native one: words that both have, in order."""
    from segsieve.functions import parser

    pages = _pages(spark, sf_dir)
    native = pages.select(F.col("page_id").alias("doc_id"), evaluate.words(html.plain_dump(html.to_text(html.normalise(F.col("html"))))).alias("out_words"))
    other = parser.html_to_text_parser(pages).select(F.col("page_id").alias("doc_id"), evaluate.words(F.col("text")).alias("gold_words"))
    return evaluate.aligned(native.join(other, "doc_id").withColumn("system", F.lit("renderers")))
