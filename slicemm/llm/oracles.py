"""SQL for the queries that SQL can express on whole tables."""

from __future__ import annotations

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
BLANK = r"[\x20\x09-\x0D]+"
WORDS = f"list_filter(regexp_split_to_array(t, '{BLANK}'), lambda x: x <> '')"
LOWERED = f"translate(coalesce(text, ''), '{UPPER}', '{UPPER.lower()}')"

OP1 = rf"""
with d as (select row_number() over () as r, doc_id, coalesce(source, '') as host, coalesce(text, '') as t from documents),
w as (select r, {WORDS} as ws from d),
runs as (select r, i, array_to_string(ws[i:i + 4], ' ') as k from w, unnest(range(1, len(ws) - 3)) u(i)),
again as (select r, i from (select r, i, count(*) over (partition by r, k) as n from runs) where n > 1),
covered as (select r, count(distinct i + j) as n from again, range(5) x(j) group by r),
lines as (select r, host, t, unnest(string_split(t, chr(10))) as line from d),
own as (select r, host, t, line, trim(regexp_replace(regexp_replace(lower(line), '[0-9]+', '0', 'g'), '{BLANK}', ' ', 'g')) as norm from lines where regexp_matches(line, '[^\x20\x09-\x0D]')),
dups as (select r, count(*) - count(distinct line) as n from own group by r),
sized as (select *, substr(md5(t), 1, 15) as id, len(string_split(norm, ' ')) as n from own),
texts as (select host, count(distinct t) as texts from d group by host),
counted as (select host, norm, count(distinct id) as n, min(id) as keeper from sized group by 1, 2),
frequent as (select host, norm, keeper from counted join texts using (host) where n > 10 and (n > 0.005 * texts or n > 1000)),
removed as (select r, sum(n) as n from sized join frequent using (host, norm) where id <> keeper group by r),
f as (select d.doc_id, cast(len(ws) as bigint) as n_words, cast(len(array_to_string(ws, '')) as bigint) as word_chars,
  cast(len(t) - len(translate(t, '#*$%&|<>', '')) as bigint) as n_symbols, cast(coalesce(dups.n, 0) as bigint) as n_dup_lines,
  cast(coalesce(covered.n, 0) as bigint) as n_repeat_words, cast(coalesce(removed.n, 0) as bigint) as removed_words
  from d join w using (r) left join covered using (r) left join dups using (r) left join removed using (r))
select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed,
  not (n_words < 10 or 100 * n_repeat_words > 20 * n_words) and n_words - removed_words >= 0.2 * n_words as kept from f
"""

OP2 = rf"""
with d as (select row_number() over () as r, doc_id, regexp_extract_all({LOWERED}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from documents),
b as (select cast(item_id as varchar) as item, regexp_extract_all({LOWERED}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from benchmark),
spans as (select item, least(10, len(ws)) as n, i, array_to_string(ws[i:i + least(10, len(ws)) - 1], ' ') as k from b, unnest(range(1, len(ws) - least(10, len(ws)) + 2)) u(i) where len(ws) > 0),
sizes as (select distinct n from spans),
own as (select r, n, i, array_to_string(ws[i:i + n - 1], ' ') as k from d, sizes, unnest(range(1, len(ws) - n + 2)) u(i)),
met as (select r, own.n, own.i, item, spans.i - own.i as diagonal from own join spans on own.k = spans.k and own.n = spans.n),
hit as (select r, count(distinct i + j) as n from met, unnest(range(met.n)) u(j) group by r),
items as (select r, count(*) as n, string_agg(item, ',' order by item) as ids from (select distinct r, item from met) group by r),
islands as (select r, item, n, diagonal, i - row_number() over (partition by r, item, n, diagonal order by i) as g from (select distinct * from met)),
longest as (select r, max(c) as n from (select r, count(*) + any_value(n) - 1 as c from islands group by r, item, n, diagonal, g) group by r)
select doc_id, cast(len(ws) as bigint) as n_words, coalesce(hit.n, 0) as n_hit, coalesce(items.n, 0) as n_items, sha256(coalesce(ids, '')) as items_sha256,
  hit.n is not null as contaminated, cast(coalesce(longest.n, 0) as int) as longest_match
from d left join hit using (r) left join items using (r) left join longest using (r)
"""

OP3 = rf"""
with d as (select row_number() over () as r, doc_id, {WORDS} as ws from (select doc_id, coalesce(text, '') as t from documents)),
spans as (select r, doc_id, i, md5(array_to_string(ws[i:i + 49], ' ')) as k from d, unnest(range(1, len(ws) - 48)) u(i)),
dup as (select r, i from (select r, doc_id, i, min(doc_id) over (partition by k) as least_doc from spans) where least_doc < doc_id),
gone as (select distinct r, i + j as p from dup, range(50) x(j)),
words as (select r, p, ws[p] as w from d, unnest(range(1, len(ws) + 1)) u(p)),
kept as (select r, string_agg(w, ' ' order by p) as t from words anti join gone using (r, p) group by r),
n as (select r, count(*) as n from gone group by r)
select doc_id, cast(len(ws) as bigint) as n_words, coalesce(n.n, 0) as n_removed, sha256(coalesce(t, '')) as kept_sha256 from d left join n using (r) left join kept using (r)
"""

OP8 = rf"""
with recursive d as (select doc_id, list_filter(regexp_split_to_array({LOWERED}, '{BLANK}'), lambda x: x <> '') as ws from documents),
s as (select distinct doc_id, array_to_string(ws[i:i + least(2, len(ws)) - 1], ' ') as k from d, unnest(range(1, greatest(2, len(ws)))) u(i) where len(ws) > 0),
n as (select doc_id, count(*) as n from s group by 1),
common as (select a.doc_id as u, b.doc_id as v, count(*) as c from s a join s b on a.k = b.k and a.doc_id < b.doc_id group by 1, 2),
links as (select u, v from common join n x on x.doc_id = u join n y on y.doc_id = v where 100 * c >= 80 * (x.n + y.n - c)),
both_ways as (select u, v from links union all select v, u from links),
reach(a, b) as (select doc_id, doc_id from d union select a, v from reach join both_ways on b = u)
select d.doc_id, coalesce(n.n, 0) as n_shingles, c.m as component_id, d.doc_id = c.m as kept from d join (select a, min(b) as m from reach group by a) c on d.doc_id = c.a left join n on n.doc_id = d.doc_id
"""

SQL: dict[str, str] = {"op1_quality_rules": OP1, "op2_decontaminate": OP2, "op3_substring_dedup": OP3, "op8_minhash_dedup": OP8}
