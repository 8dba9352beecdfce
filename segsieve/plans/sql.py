"""Pieces of DuckDB SQL for the checks: the same rules and formulas, said in SQL."""

from __future__ import annotations

from functools import reduce

from segsieve.functions import alphabet, html
from segsieve.operators import ngrams, segments


def quoted(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def replaced(expr: str, steps: list[tuple[str, str]]) -> str:
    return reduce(lambda e, s: f"regexp_replace({e}, {quoted(s[0])}, {quoted(s[1])}, 'g')", steps, expr)


def entities(expr: str) -> str:
    return reduce(lambda e, s: f"replace({e}, {quoted(s[0])}, {quoted(s[1])})", html.ENTITIES, expr)


def normalise(expr: str) -> str:
    return replaced(expr, html.STAGE1)


def to_text(expr: str) -> str:
    return replaced(entities(replaced(expr, html.HEAD + html.TAGS)), html.SPACES)


ARTICLE = r"regexp_extract(html, '(?is)<article\b.*?</article[ \t\r\n]*>', 0)"
BARE = f"translate(x, {quoted(html.HEADING + html.ITEM)}, '')"


def strip_invalid(expr: str) -> str:
    return f"regexp_replace({expr}, {quoted(segments.INVALID)}, '', 'g')"


def bars(expr: str) -> str:
    return f"(length({expr}) - length(replace({expr}, '|', '')))"


def known(expr: str) -> str:
    return "(" + " or ".join(f"regexp_matches({expr}, {quoted(p)})" for _, p in segments.RULES) + ")"


def listed(expr: str) -> str:
    return f"(regexp_matches({expr}, {quoted(segments.BULLET)}) or regexp_matches({expr}, {quoted(segments.ENUMERATED)}))"


def kind(expr: str, markers: bool = True) -> str:
    if not markers:
        return f"case when {listed(expr)} then 'l' else 'p' end"
    return f"case when starts_with({expr}, {quoted(html.HEADING)}) then 'h' when starts_with({expr}, {quoted(html.ITEM)}) or {listed(expr)} then 'l' else 'p' end"


def pieces(expr: str, break_on: str = "blank", heuristics: bool = False) -> str:
    clean = strip_invalid(f"coalesce({expr}, '')")
    split = f"string_split_regex({clean}, '\n[ \\t]*\n[ \\t\n]*')" if break_on == "blank" else f"string_split({clean}, '\n')"
    tidy = f"list_transform({split}, lambda x: regexp_replace(regexp_replace(x, '[ \\t\n]+', ' ', 'g'), '^ +| +$', '', 'g'))"
    out = f"list_filter({tidy}, lambda x: x <> '' and x <> {quoted(html.HEADING)} and x <> {quoted(html.ITEM)})"
    return f"list_filter({out}, lambda x: {bars(BARE)} < {segments.MIN_BARS} and not {known(BARE)})" if heuristics else out


def segment_rows(name: str, source: str, key: str, expr: str, break_on: str = "blank", heuristics: bool = False, markers: bool = True) -> str:
    """A CTE of (doc_id, seg_no, kind, text)."""
    return f"""{name}_l as (select {key} as doc_id, {pieces(expr, break_on, heuristics)} as l from {source}),
{name}_u as (select doc_id, unnest(l) as x, generate_subscripts(l, 1) as seg_no from {name}_l),
{name} as (select doc_id, seg_no::bigint as seg_no, {kind('x', markers)} as kind, {BARE} as text from {name}_u)"""


def page_rows(name: str, heuristics: bool = False, where: str = "true") -> str:
    return segment_rows(name, f"(select * from pages where {where})", "page_id", to_text(normalise("html")), heuristics=heuristics)


def gold_rows(name: str, where: str = "true") -> str:
    return segment_rows(name, f"(select * from pages where {where})", "page_id", to_text(normalise(ARTICLE)))


def fold_tilde(expr: str) -> str:
    return f"regexp_replace({expr}, '[^\\x20-\\x7E]', '~', 'g')"


def fold_nonlexical(expr: str) -> str:
    return fold_tilde(f"regexp_replace(regexp_replace({expr}, '\\p{{L}}', 'a', 'g'), '[0-9]', '0', 'g')")


FOLDS = {"lexical": fold_tilde, "nonlexical": fold_nonlexical}


def grams(name: str, source: str, keep: str, folded: str, n: int) -> str:
    """A CTE of (keep, hist, ch): one row per character."""
    pad = f"repeat({quoted(alphabet.PAD)}, {n - 1})"
    return f"""{name}_f as (select *, {folded} as _f from {source}),
{name}_i as (select {keep}, _f, unnest(range(1, length(_f) + 1)) as i from {name}_f),
{name}_g as (select {keep}, substring({pad} || _f, i, {n}) as g from {name}_i),
{name} as (select {keep}, substring(g, 1, {n - 1}) as hist, substring(g, {n}, 1) as ch from {name}_g)"""


def pair(name: str, n: int, where: str, fold: str = "lexical") -> str:
    """CTEs that end with (hist, ch, raw, gold) counts of the pages under a condition."""
    f = FOLDS[fold]("text")
    return f"""{page_rows('tr', where=where)}, {gold_rows('tg', where=where)},
tb as (select 1 as r, text from tr union all select 0, text from tg),
{grams('tgr', 'tb', 'r', f, n)},
{name} as materialized (select hist, ch, sum(r)::bigint as raw, sum(1 - r)::bigint as gold from tgr group by all)"""


def orders(name: str, source: str, n: int, by: str = "") -> str:
    """A CTE of (by, k, hist, ch, cnt, total) for orders 1 to n."""
    b = f"{by}, " if by else ""
    return f"""{name}_k as (select {b} hist, ch, cnt, unnest(range(1, {n + 1})) as k from {source}),
{name}_m as (select {b} k, right(hist, k - 1) as hist, ch, sum(cnt)::bigint as cnt from {name}_k group by all),
{name} as materialized (select {b} k, hist, ch, cnt, sum(cnt) over (partition by {b} k, hist)::bigint as total from {name}_m)"""


def scored_grams(name: str, wanted: str, ordered: str, n: int, q: float, size: int) -> str:
    """A CTE of (hist, ch, p) for wanted n-grams, seen or not."""
    joins, total = [], []
    for j, w in enumerate(ngrams.weights(n, q)):
        k = n - j
        joins.append(f"left join (select hist, ch, cnt, total from {ordered} where k = {k}) o{k} on o{k}.hist = w.h{k} and o{k}.ch = w.ch")
        total.append(f"{w!r}::double * (coalesce(o{k}.cnt, 0) + 1) / ((select coalesce(max(total), 0) from {ordered} where k = 1) + {size})" if k == 1 else f"{w!r}::double * coalesce(o{k}.cnt / o{k}.total, 0)")
    ends = ", ".join(f"right(hist, {k - 1}) as h{k}" for k in range(1, n + 1))
    return f"{name}_w as materialized (select hist, ch, {ends} from {wanted}), {name} as (select w.hist, w.ch, {' + '.join(total)} as p from {name}_w w {' '.join(joins)})"


def models(n: int, q: float, size: int, where: str, fold: str = "lexical") -> str:
    """CTEs oc and od: all orders of the clean and the dirty model."""
    return f"""{pair('pc', n, where, fold)},
cc as (select hist, ch, gold as cnt from pc where gold > 0), cd as (select hist, ch, raw - gold as cnt from pc where raw > gold),
{orders('oc', 'cc', n)}, {orders('od', 'cd', n)}"""


def verdicts(segs: str, n: int, q: float, size: int, fold: str = "lexical") -> str:
    """CTE `v` of (doc_id, seg_no, lp_clean, lp_dirty) over a CTE of segments, under oc and od."""
    return f"""{grams('sg', segs, 'doc_id, seg_no', FOLDS[fold]('text'), n)},
sw as (select distinct hist, ch from sg),
{scored_grams('pcl', 'sw', 'oc', n, q, size)}, {scored_grams('pdi', 'sw', 'od', n, q, size)},
v as (select doc_id, seg_no, sum(ln(pcl.p)) as lp_clean, sum(ln(pdi.p)) as lp_dirty from sg join pcl using (hist, ch) join pdi using (hist, ch) group by doc_id, seg_no)"""


def words(expr: str) -> str:
    return f"list_filter(string_split_regex(coalesce({expr}, ''), '[ \\t\\r\\n]+'), lambda w: w <> '')"
