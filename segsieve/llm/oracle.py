"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

from segsieve.llm import line_dedup, preference, sharding

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _lowered(expr: str) -> str:
    return f"translate(coalesce({expr}, ''), '{_UPPER}', '{_LOWER}')"


_WORDS = rf"regexp_extract_all({_lowered('text')}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP1 = f"""with dw as (select doc_id, {_WORDS} as w from documents),
bw as (select item_id::varchar as item, {_WORDS} as w from benchmark where item_id is not null),
bi as (select item, w, least(13, len(w)) as k, unnest(range(1, len(w) - least(13, len(w)) + 2)) as i from bw where len(w) > 0),
win as (select distinct item, k, array_to_string(w[i:i + k - 1], ' ') as win from bi),
di as (select doc_id, w, k, unnest(range(1, len(w) - k + 2)) as i from dw, (select distinct k from win) where len(w) >= k),
hits as (select doc_id, d.k, d.i, item from (select doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') as win from di) d join win using (k, win)),
hw as (select doc_id, count(distinct p)::bigint as n_hit from (select doc_id, unnest(range(i, i + k)) as p from hits) group by doc_id),
it as (select doc_id, count(*)::bigint as n_items, string_agg(item, ',' order by item) as ids from (select distinct doc_id, item from hits) group by doc_id)
select doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(n_items, 0)::bigint as n_items, sha256(coalesce(ids, '')) as items_sha256,
coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(w) as contaminated from dw left join hw using (doc_id) left join it using (doc_id)"""

#: crc32 over the bytes of a text, a byte at a time, by the 256-entry table that the polynomial gives.
_CRC = """ct as (select list(c order by i) as t from (select i, list_reduce([i] || range(8), lambda c, k: case when c % 2 = 1 then xor(c >> 1, 3988292384) else c >> 1 end) as c from range(256) r(i))),
cb as (select doc_id, coalesce(text, '') as text, hex(encode(coalesce(text, ''))) as h from documents),
cl as (select doc_id, text, list_transform(range(length(h) // 2), lambda k: ('0x' || substr(h, 2 * k + 1, 2))::bigint) as b from cb),
cr as (select doc_id, text, xor(list_reduce([4294967295::bigint] || b, lambda c, x: xor(c >> 8, t[(xor(c, x) & 255) + 1])), 4294967295) as crc, len(b) + 8 as size from cl, ct)"""

OP3 = f"""with {_CRC},
x as (select doc_id, size, crc, case when source is null then '0' else '1' || source end as stratum, source, md5('{sharding.SEED}/' || coalesce(doc_id::varchar, '') || '/' || crc::varchar) as lot from cr join documents using (doc_id)),
y as (select *, (row_number() over (partition by stratum order by lot, doc_id) - 1 + (('0x' || substr(md5(stratum), 1, 8))::bigint + 0.5::double) / 4294967296::double) / count(*) over (partition by stratum) as frac from x),
z as (select *, row_number() over (order by frac, stratum, lot, doc_id) - 1 as g, count(*) over () as n from y),
s as (select *, g * 24 // n as shard from z)
select doc_id, size::bigint as size, crc::bigint as text_crc32, 'rows' as law, shard::int as shard, (g - (shard * n + 23) // 24)::bigint as slot, null::int as grown_shard, source from s"""

_SHINGLED = rf"list_filter(string_split_regex({_lowered('text')}, '[\x20\x09-\x0D]+'), lambda x: x <> '')"

OP4 = f"""with recursive dw as (select doc_id, {_SHINGLED} as w from documents),
ds as (select doc_id, case when len(w) = 0 then [] when len(w) < 3 then [array_to_string(w, ' ')] else list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) end as s from dw),
n as (select doc_id, len(s) as n, unnest(s) as t from ds),
i as (select a.doc_id as a, b.doc_id as b, any_value(a.n) as na, any_value(b.n) as nb, count(*) as i from n a join n b on a.t = b.t and a.doc_id < b.doc_id where least(a.n, b.n) * 10 >= greatest(a.n, b.n) * 9 group by all),
e as (select a, b from i where 100 * i >= 90 * (na + nb - i)), ee as (select a, b from e union select b, a from e),
r as (select doc_id as d, doc_id as c from documents union select ee.b, r.c from r join ee on r.d = ee.a)
select doc_id, len(s)::bigint as n_shingles, c as component_id from ds join (select d, min(c) as c from r group by d) on d = doc_id"""

OP7 = f"""with t as (select conv_id, coalesce(turn, -1) as turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations where conv_id is not null),
h as (select conv_id, turn, role, text, md5('{preference.SEED}/' || conv_id::varchar) as lot from t qualify row_number() over (partition by conv_id order by role = 'assistant' desc, turn desc, role desc, text desc) = 1),
k as (select *, row_number() over (order by lot, conv_id) - 1 as g, count(*) over () as n from h),
o as (select a.conv_id, a.turn, a.role, a.text, b.text as other from k a join k b on b.g = (a.g + 1) % a.n),
m as (select t.*, o.other from t left join o using (conv_id, turn, role, text)),
s as (select conv_id, turn, role, 1 as side, text from m union all select conv_id, turn, role, 2, coalesce(other, text) from m),
w as (select conv_id, turn, list(role || '|' || text order by role, text) filter (side = 1) as a, list(role || '|' || text order by role, text) filter (side = 2) as b from s group by all),
f as (select conv_id, min(turn) as fork from w where a is distinct from b group by conv_id),
r as (select conv_id, turn, side, role, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) as shown, floor(turn / {preference.BLOCK})::bigint as part, fork is null or turn < fork as shared from s left join f using (conv_id)),
e as (select *, sum(length(shown)) over (partition by conv_id, part, side, shared order by turn, shown rows unbounded preceding) as till from r),
y as (select *, case when role = 'assistant' then (till - length(shown) + length(role) + 5)::varchar || '-' || till::varchar end as span from e)
select conv_id as pair_id, part, count(*) filter (shared and side = 1)::bigint as n_prompt, coalesce(string_agg(shown, '' order by turn, shown) filter (shared and side = 1), '') as prompt,
coalesce(string_agg(shown, '' order by turn, shown) filter (not shared and side = 1), '') as chosen, coalesce(string_agg(shown, '' order by turn, shown) filter (not shared and side = 2), '') as rejected,
coalesce(string_agg(span, ',' order by turn, shown) filter (not shared and side = 1), '') as chosen_spans, coalesce(string_agg(span, ',' order by turn, shown) filter (not shared and side = 2), '') as rejected_spans
from y group by conv_id, part"""


_COUNT = "(length(line) - length(replace(line, ' ', '')) + 1)"


def _family(k: int, window: int) -> str:
    v = "d % 65536" if k == 0 else "(d >> 16)"
    roll = " + ".join([v, *(f"{257**b} * coalesce(lag({v}, {b}) over w, 0)" for b in range(1, window))])
    return f"""a{k} as (select doc_id, i, line, words, ({roll}) % 8191 as v from l window w as (partition by doc_id order by i)),
b{k} as (select *, v < lag(v) over w and v <= lead(v) over w as ends from a{k} window w as (partition by doc_id order by i)),
c{k} as (select *, i = 0 or coalesce(lag(ends) over w, false) as begins from b{k} window w as (partition by doc_id order by i)),
e{k} as (select *, max(i) filter (begins) over w as since from c{k} window w as (partition by doc_id order by i rows unbounded preceding)),
u{k} as (select doc_id, min(i) as start, count(*) as size, string_agg(line, chr(10) order by i) as chunk from e{k} group by doc_id, since, (i - since) // {line_dedup.MOST_LINES} having count(*) > 1 and sum(words) >= {line_dedup.LEAST_WORDS})"""


def _lines() -> str:
    families = ",\n".join(_family(k, w) for k, w in enumerate(line_dedup.WINDOWS))
    union = " union ".join(f"select * from u{k}" for k in range(len(line_dedup.WINDOWS)))
    return f"""with l as (select doc_id, i, line, ('0x' || substr(md5(line), 1, 8))::bigint as d, {_COUNT} as words from (select doc_id, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) - 1 as i from documents)),
{families},
t as (select *, sum(words) over (partition by doc_id order by i) as till from l),
p as (select s.doc_id, s.i as a, e.i as b from t s join t e on e.doc_id = s.doc_id and e.i between s.i and s.i + {line_dedup.LONG} and e.till - s.till + s.words > {line_dedup.LONG}),
r as (select doc_id, a, min(b) as b from p group by doc_id, a union select doc_id, max(a), b from p group by doc_id, b),
rc as (select r.doc_id, a as start, b - a + 1 as size, string_agg(line, chr(10) order by i) as chunk from r join l on l.doc_id = r.doc_id and l.i between a and b group by r.doc_id, a, b),
g as ({union} union select * from rc),
f as (select chunk, arg_min(doc_id, (doc_id, start)) as first_id, min(start) filter (doc_id = least_id) as first_start from (select *, min(doc_id) over (partition by chunk) as least_id from g) group by chunk having count(*) > 1),
x as (select distinct doc_id, i from (select doc_id, first_id, first_start, size, start, unnest(range(start, start + size)) as i from g join f using (chunk)) where not (doc_id = first_id and i < first_start + size))
select d.doc_id, case when d.text is null then null else coalesce(k.text, '') end as text from documents d left join
(select l.doc_id, string_agg(line, chr(10) order by l.i) as text from l anti join x on x.doc_id = l.doc_id and x.i = l.i group by l.doc_id) k on k.doc_id = d.doc_id"""


OP8 = _lines()
