"""The relational surface around the methods: joins, aggregations, windows, set operations and functions on the given tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from segsieve.functions import alphabet
from segsieve.operators import evaluate, gold, segments
from segsieve.plans import sql as Q
from segsieve.plans.registry import query
from segsieve.sources.tables import spread, table

_LINES = Q.segment_rows("s", "documents", "doc_id", "text", "line", markers=False)


def _lines(spark, sf_dir):
    return segments.rows(segments.text_segments(table(spark, sf_dir, "documents"))).withColumn("seg_no", F.col("seg_no").cast("long"))


@query("select page_id, url, length(html)::bigint as n_chars from pages")
def scan_pages(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", "url", F.length("html").cast("long").alias("n_chars"))


@query("select doc_id, lang, n_chars from documents where lang = 'de' and n_chars >= 500")
def docs_by_lang(spark, sf_dir):
    return table(spark, sf_dir, "documents").where("lang = 'de' and n_chars >= 500").select("doc_id", "lang", "n_chars")


@query("select lang, quality::bigint as quality, count(*)::bigint as n from documents join labels using (doc_id) group by all")
def docs_labels_smj(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "lang"), table(spark, sf_dir, "labels").select("doc_id", F.col("quality").cast("long"))
    return docs.hint("merge").join(labels, "doc_id").groupBy("lang", "quality").agg(F.count(F.lit(1)).alias("n"))


@query("select toxic::bigint as toxic, sum(n_chars)::bigint as n_chars from documents join labels using (doc_id) group by toxic")
def docs_labels_hash(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "n_chars"), table(spark, sf_dir, "labels").select("doc_id", F.col("toxic").cast("long"))
    return docs.join(labels.hint("shuffle_hash"), "doc_id").groupBy("toxic").agg(F.sum("n_chars").alias("n_chars"))


@query(f"with {Q.page_rows('s')}, {Q.gold_rows('g')} select s.doc_id, s.seg_no, s.text from s where not exists (select 1 from g where g.doc_id = s.doc_id and g.text = s.text)")
def segments_not_in_gold(spark, sf_dir):
    pages = table(spark, sf_dir, "pages")
    rows, truth = segments.rows(segments.page_segments(pages)), segments.rows(gold.gold_segments(pages)).select("doc_id", "text").distinct()
    return rows.join(truth, ["doc_id", "text"], "left_anti").select("doc_id", F.col("seg_no").cast("long"), "text")


@query("with b as (select distinct unnest(string_split(text, chr(10))) as line from benchmark), l as (select doc_id, unnest(string_split(text, chr(10))) as line from documents) select distinct doc_id from l semi join b on l.line = b.line and length(l.line) >= 40")
def docs_in_benchmark(spark, sf_dir):
    """Documents that hold a whole line of a benchmark passage."""
    passages = table(spark, sf_dir, "benchmark").select(F.explode(F.split("text", "\n", -1)).alias("line"))
    held = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n", -1)).alias("line")).where(F.length("line") >= 40)
    return held.join(passages, "line", "left_semi").select("doc_id").distinct()


BANDS = [(0, 200, "tiny"), (200, 1000, "short"), (1000, 5000, "middle"), (5000, 1_000_000_000, "long")]


@query("select band, count(*)::bigint as n, sum(n_chars)::bigint as n_chars from documents join (values (0, 200, 'tiny'), (200, 1000, 'short'), (1000, 5000, 'middle'), (5000, 1000000000, 'long')) b(lo, hi, band) on n_chars >= lo and n_chars < hi group by band")
def docs_len_bands(spark, sf_dir):
    bands = spark.createDataFrame(BANDS, "lo long, hi long, band string")
    docs = table(spark, sf_dir, "documents").select("n_chars")
    return docs.join(F.broadcast(bands), (F.col("n_chars") >= F.col("lo")) & (F.col("n_chars") < F.col("hi"))).groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("n_chars"))


@query("select p.event_id, p.user_id, max_by(v.event_id, (v.ts, v.event_id)) as view_id from events p left join events v on v.user_id = p.user_id and v.event_type = 'view' and (v.ts < p.ts or (v.ts = p.ts and v.event_id < p.event_id)) where p.event_type = 'purchase' group by all")
def events_asof(spark, sf_dir):
    """The user's last view before each purchase: a window over both kinds, in place of a range join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase"))
    return e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "user_id", "view_id")


@query("select p.event_id, count(v.event_id)::bigint as n_views from events p left join events v on v.user_id = p.user_id and v.event_type = 'view' and v.ts between p.ts - interval 1 hour and p.ts where p.event_type = 'purchase' group by p.event_id")
def events_interval(spark, sf_dir):
    """Views by the same user in the hour before each purchase: a range frame over seconds."""
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase")).withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    return e.withColumn("n_views", F.count(F.when(F.col("event_type") == "view", 1)).over(w)).where("event_type = 'purchase'").select("event_id", "n_views")


def _by_kind(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang")
    return _lines(spark, sf_dir).join(docs, "doc_id").select("lang", "kind", (F.length("text") > 80).alias("long"))


_KINDS = f"with {_LINES}, x as (select lang, kind, length(s.text) > 80 as long from s join documents using (doc_id))"


@query(f"{_KINDS} select lang, kind, count(*)::bigint as n from x group by rollup (lang, kind)")
def seg_rollup(spark, sf_dir):
    return _by_kind(spark, sf_dir).rollup("lang", "kind").agg(F.count(F.lit(1)).alias("n"))


@query(f"{_KINDS} select lang, long, count(*)::bigint as n from x group by cube (lang, long)")
def seg_cube(spark, sf_dir):
    return _by_kind(spark, sf_dir).cube("lang", "long").agg(F.count(F.lit(1)).alias("n"))


@query(f"{_KINDS} select lang, kind, long, count(*)::bigint as n from x group by grouping sets ((lang, kind), (long), ())")
def seg_gsets(spark, sf_dir):
    x = _by_kind(spark, sf_dir)
    return x.groupingSets([[x["lang"], x["kind"]], [x["long"]], []], "lang", "kind", "long").agg(F.count(F.lit(1)).alias("n"))


@query("select lang, count(*)::bigint as n, round(avg(n_chars), 6) as mean, round(stddev_samp(n_chars), 6) as sd, round(quantile_cont(n_chars, 0.5), 6) as median, round(quantile_cont(n_chars, 0.9), 6) as p90 from documents group by lang")
def len_percentiles(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("n_chars"), 6).alias("mean"), F.round(F.stddev_samp("n_chars"), 6).alias("sd"), F.round(F.percentile("n_chars", 0.5), 6).alias("median"), F.round(F.percentile("n_chars", 0.9), 6).alias("p90"))


@query(f"with {_LINES}, c as (select text, count(*)::bigint as n from s group by text) select text, n, rank() over (order by n desc)::bigint as rank, dense_rank() over (order by n desc)::bigint as dense from c order by n desc, text limit 50")
def top_lines(spark, sf_dir):
    """The most repeated lines: ranks over the 50 that are left after a distributed top-k."""
    top = _lines(spark, sf_dir).groupBy("text").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "text").limit(50)
    w = Window.orderBy(F.desc("n"))
    return top.select("text", "n", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"))


@query()
def lines_approx(spark, sf_dir):
    """Distinct lines of each source, exactly and by a sketch of fixed size."""
    return _lines(spark, sf_dir).join(table(spark, sf_dir, "documents").select("doc_id", "source"), "doc_id").groupBy("source").agg(F.count_distinct("text").alias("n_lines"), F.approx_count_distinct("text", 0.02).alias("about"))


@query("select source, doc_id, n_chars, row_number() over (partition by source order by n_chars desc, doc_id)::bigint as place, ntile(4) over (partition by source order by n_chars desc, doc_id)::bigint as quarter, round(percent_rank() over (partition by source order by n_chars), 6) as pr from documents qualify place <= 10")
def source_ranks(spark, sf_dir):
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    d = table(spark, sf_dir, "documents").select("source", "doc_id", "n_chars")
    ranked = d.select("*", F.row_number().over(w).cast("long").alias("place"), F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(Window.partitionBy("source").orderBy("n_chars")), 6).alias("pr"))
    return ranked.where("place <= 10")


@query(f"with {_LINES} select doc_id, seg_no, length(lag(text) over w)::bigint as before, length(lead(text) over w)::bigint as after from s window w as (partition by doc_id order by seg_no)")
def seg_neighbours(spark, sf_dir):
    w = Window.partitionBy("doc_id").orderBy("seg_no")
    return _lines(spark, sf_dir).select("doc_id", "seg_no", F.length(F.lag("text").over(w)).cast("long").alias("before"), F.length(F.lead("text").over(w)).cast("long").alias("after"))


@query(f"with {_LINES} select doc_id, seg_no, round(avg(length(text)) over (partition by doc_id order by seg_no rows between 1 preceding and 1 following), 6) as smooth from s")
def seg_context(spark, sf_dir):
    w = Window.partitionBy("doc_id").orderBy("seg_no").rowsBetween(-1, 1)
    return _lines(spark, sf_dir).select("doc_id", "seg_no", F.round(F.avg(F.length("text")).over(w), 6).alias("smooth"))


@query("select event_id, round(sum(value) over (partition by user_id order by event_id range between 100 preceding and current row), 4) as total from events")
def events_range_frame(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-100, 0)
    return table(spark, sf_dir, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("total"))


@query(f"with {Q.gold_rows('g')}, {Q.grams('x', 'g', 'doc_id', Q.fold_tilde('text'), 3)} select hist || ch as gram, count(*)::bigint as n from x group by all order by n desc, gram limit 100")
def top_grams(spark, sf_dir):
    from segsieve.operators import ngrams

    segs = segments.rows(gold.gold_segments(table(spark, sf_dir, "pages"))).withColumn("folded", alphabet.fold_tilde(F.col("text")))
    return ngrams.count_grams(segs, 3).select(F.concat("hist", "ch").alias("gram"), F.col("cnt").alias("n")).orderBy(F.desc("n"), "gram").limit(100)


_PAGE_LINES = Q.page_rows("p")


def _page_lines(spark, sf_dir):
    return segments.rows(segments.page_segments(table(spark, sf_dir, "pages"))).select("text")


@query(f"with {_LINES}, {_PAGE_LINES} select source, count(*)::bigint as n, sum(length(text))::bigint as n_chars from (select 'documents' as source, text from s union all select 'pages', text from p) group by source")
def lines_union(spark, sf_dir):
    both = _lines(spark, sf_dir).select(F.lit("documents").alias("source"), "text").unionByName(_page_lines(spark, sf_dir).withColumn("source", F.lit("pages")))
    return both.groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("n_chars"))


@query(f"with {_LINES}, {_PAGE_LINES} select text from s intersect select text from p")
def lines_common(spark, sf_dir):
    return _lines(spark, sf_dir).select("text").intersect(_page_lines(spark, sf_dir))


@query(f"with {_LINES}, {_PAGE_LINES} select text from p except select text from s")
def lines_only_pages(spark, sf_dir):
    return _page_lines(spark, sf_dir).subtract(_lines(spark, sf_dir).select("text"))


@query(f"with {_LINES}, {_PAGE_LINES} select text from p except all select text from s")
def lines_exceptall(spark, sf_dir):
    return _page_lines(spark, sf_dir).exceptAll(_lines(spark, sf_dir).select("text"))


@query(f"with {_LINES}, {_PAGE_LINES} select text from s intersect all select text from p")
def lines_intersectall(spark, sf_dir):
    return _lines(spark, sf_dir).select("text").intersectAll(_page_lines(spark, sf_dir))


@query("select min(doc_id) as doc_id, count(*)::bigint as copies from documents group by text")
def docs_exact_dedup(spark, sf_dir):
    """One document of each text, by a content hash: texts themselves are not shuffled."""
    return table(spark, sf_dir, "documents").groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("copies")).select("doc_id", "copies")


@query("select doc_id, round(ln(n_chars + 1), 6) as l, round(log2(n_chars + 1), 6) as l2, round(exp(-n_chars / 1000.0), 6) as e, round(pow(0.5, n_chars % 7), 6) as p, round(sqrt(n_chars), 6) as s, greatest(n_chars, 1000)::bigint as g, least(n_chars, 1000)::bigint as m from documents")
def model_math(spark, sf_dir):
    n = F.col("n_chars")
    return table(spark, sf_dir, "documents").select("doc_id", F.round(F.log(n + 1), 6).alias("l"), F.round(F.log2(n + 1), 6).alias("l2"), F.round(F.exp(-n / 1000.0), 6).alias("e"), F.round(F.pow(F.lit(0.5), n % 7), 6).alias("p"), F.round(F.sqrt(n), 6).alias("s"), F.greatest(n, F.lit(1000)).cast("long").alias("g"), F.least(n, F.lit(1000)).cast("long").alias("m"))


@query("with w as (select doc_id, string_split(text, ' ') as w from documents) select doc_id, len(w)::bigint as n, len(list_filter(w, lambda x: length(x) > 8))::bigint as n_long, coalesce(list_sum(list_transform(w[1:20], lambda x: length(x))), 0)::bigint as first20, list_max(list_transform(w, lambda x: length(x)))::bigint as longest, len(list_distinct(w))::bigint as n_distinct from w")
def arr_functions(spark, sf_dir):
    w = F.split("text", " ", -1)
    return table(spark, sf_dir, "documents").select("doc_id", w.alias("w")).select(
        "doc_id",
        F.size("w").cast("long").alias("n"),
        F.size(F.filter("w", lambda x: F.length(x) > 8)).cast("long").alias("n_long"),
        F.aggregate(F.slice("w", 1, 20), F.lit(0), lambda a, x: a + F.length(x)).cast("long").alias("first20"),
        F.array_max(F.transform("w", lambda x: F.length(x))).cast("long").alias("longest"),
        F.size(F.array_distinct("w")).cast("long").alias("n_distinct"),
    )


@query("select lang, source, count(*)::bigint as n from documents group by all")
def gram_map(spark, sf_dir):
    """Small counts as one map for each language, and back to rows."""
    counts = table(spark, sf_dir, "documents").groupBy("lang", "source").agg(F.count(F.lit(1)).alias("n"))
    maps = counts.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m"))
    return maps.select("lang", F.explode(F.map_filter("m", lambda k, v: v > 0)).alias("source", "n"))


@query("select event_id, json_extract_string(props, '$.page') as page from events")
def events_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.page").alias("page"))


@query("select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') as hour, event_type, count(*)::bigint as n from events group by all")
def events_hourly(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.window(F.col("ts"), "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("hour"), "event_type", "n")


@query("with w as (select ts, event_id, unnest([0, 15, 30, 45]) as back from events), x as (select event_id, ts, time_bucket(interval 15 minutes, ts) - to_minutes(back) as start from w) select strftime(start, '%Y-%m-%d %H:%M:%S') as start, count(*)::bigint as n from x where ts < start + interval 1 hour group by 1")
def events_sliding(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.window(F.col("ts"), "1 hour", "15 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("""with a as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minutes then 0 else 1 end as new from events),
b as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as s from a)
select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*)::bigint as n from b group by user_id, s""")
def events_sessions(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy("user_id", F.session_window(F.col("ts"), "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("select regexp_extract(url, '^https?://([^/]+)', 1) as host, count(*)::bigint as n from pages group by 1")
def pages_by_host(spark, sf_dir):
    return table(spark, sf_dir, "pages").groupBy(F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("select page_id from pages where page_id % 10 < 5 order by md5(page_id::varchar) limit 50")
def train_sample(spark, sf_dir):
    from segsieve.operators import model

    return model.training_pages(table(spark, sf_dir, "pages"), 50).select("page_id")


_FOLDED = Q.fold_tilde("text")


@query(f"with {_LINES} select doc_id, seg_no, levenshtein({_FOLDED}, reverse({_FOLDED}))::bigint as d from s")
def levenshtein_lines(spark, sf_dir):
    """Distance of every line of a document, in its whole length, to its reverse."""
    folded = alphabet.fold_tilde(F.col("text"))
    lines = segments.rows(segments.text_segments(spread(table(spark, sf_dir, "documents"))))

    @F.pandas_udf("long")
    def to_reverse(texts: pd.Series) -> pd.Series:
        return pd.Series(evaluate.mirror_distances(texts.tolist()))

    return lines.select("doc_id", F.col("seg_no").cast("long"), to_reverse(folded).alias("d"))


@query("select l_returnflag, l_linestatus, round(sum(l_quantity), 2) as sum_qty, round(sum(l_extendedprice * (1 - l_discount)), 2) as revenue, round(avg(l_discount), 6) as avg_disc, count(*)::bigint as n from lineitem where l_shipdate <= timestamp '1998-09-02' group by all")
def tpch_pricing(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").where(F.col("l_shipdate") <= F.lit("1998-09-02").cast("timestamp_ntz"))
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("sum_qty"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.round(F.avg("l_discount"), 6).alias("avg_disc"), F.count(F.lit(1)).alias("n"))


@query("select o_orderkey, o_custkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def tpch_top_orders(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("select r_name, n_name, round(sum(o_totalprice), 2) as total, count(*)::bigint as n from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by all")
def tpch_region_revenue(spark, sf_dir):
    t = {name: table(spark, sf_dir, name) for name in ("orders", "customer", "nation", "region")}
    joined = t["orders"].join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name", "n_name").agg(F.round(F.sum("o_totalprice"), 2).alias("total"), F.count(F.lit(1)).alias("n"))
