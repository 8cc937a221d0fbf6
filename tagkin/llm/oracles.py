"""DuckDB SQL for the operators that SQL can express on whole tables."""

LOWER = "translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP9 = rf"""
with d as (select doc_id, regexp_extract_all({LOWER.format("coalesce(text, '')")}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from documents),
b as (select item_id, regexp_extract_all({LOWER.format("coalesce(text, '')")}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from benchmark),
win as (select distinct item_id, least(len(w), 13) n, array_to_string(list_slice(w, i, i + least(len(w), 13) - 1), ' ') t
        from (select *, unnest(range(1, len(w) - least(len(w), 13) + 2)) i from b where len(w) > 0)),
places as (select doc_id, n, i, array_to_string(list_slice(w, i, i + n - 1), ' ') t
           from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) i from d, (select distinct n from win))),
hits as (select p.doc_id, p.n, p.i, win.item_id from places p join win on p.n = win.n and p.t = win.t),
covered as (select doc_id, count(*) n_hit from (select distinct doc_id, unnest(range(i, i + n)) x from hits) group by doc_id),
items as (select doc_id, count(*) n_items, string_agg(item, ',' order by item) s from (select distinct doc_id, cast(item_id as varchar) item from hits) group by doc_id)
select d.doc_id, cast(len(d.w) as bigint) n_words, cast(coalesce(n_hit, 0) as bigint) n_hit, cast(coalesce(n_items, 0) as bigint) n_items,
       sha256(coalesce(s, '')) items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(d.w) contaminated
from d left join covered using (doc_id) left join items using (doc_id)
"""

OP7 = rf"""
with u as (select page_id, case when coalesce(url, '') like '%://%' then substr(url, strpos(url, '://') + 3) end r from pages),
p as (select page_id, coalesce({LOWER.format("regexp_extract(r, '^([^/?#]*)', 1)")}, '') host, coalesce(regexp_extract(r, '(?s)^[^/?#]*([^?#]*)', 1), '') path from u),
rules(verdict, h, b) as (values ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
best as (select page_id, arg_max(h || b, length(h || b)) rule, arg_max(verdict, length(h || b)) verdict
         from p join rules on (host = h or host like '%.' || h) and starts_with(path, b) group by page_id)
select page_id, host, path, rule,
       coalesce(verdict, case when len(list_intersect(string_split(host, '.'), ['spam-farm', 'cheap-pills', 'free-bets', 'adult-x', 'casino-win'])) > 0 then 'block' else 'allow' end) verdict
from p left join best using (page_id)
"""

OP4 = r"""
with a as (select doc_id, text, string_split(text, chr(10)) ls from documents where text is not null),
l as (select doc_id, p - 1 p, ls[p] line, len(list_filter(string_split(ls[p], ' '), lambda x: x <> '')) w from (select doc_id, ls, unnest(range(1, len(ls) + 1)) p from a)),
d as (select doc_id, list(p order by p) ps, list(line order by p) ns, list(w order by p) ws from l where w > 0 group by doc_id),
pairs as (select doc_id, i, j, ps, ns, list_sum(list_slice(ws, i, j)) s, list_sum(list_slice(ws, i + 1, j)) s1, list_sum(list_slice(ws, i, j - 1)) s2
          from (select *, unnest(range(i, least(len(ps), i + 49) + 1)) j from (select *, unnest(range(1, len(ps) + 1)) i from d))),
win as (select doc_id, ps[i] a, ps[j] b, array_to_string(list_slice(ns, i, j), chr(10)) t from pairs where s >= 50 and (coalesce(s2, 0) < 50 or coalesce(s1, 0) < 50)),
firsts as (select t, min((doc_id, a)) f from win group by t),
gone as (select distinct doc_id, unnest(range(a, b + 1)) p from win join firsts using (t) where (doc_id, a) <> f),
per as (select doc_id, list(p order by p) removed from gone group by doc_id)
select o.doc_id, coalesce(cast(len(ls) as bigint), 0) n_lines, coalesce(cast(len(removed) as bigint), 0) n_removed, coalesce(array_to_string(removed, ','), '') removed,
       sha256(coalesce(case when removed is null then o.text
                       else array_to_string(list_transform(list_filter(range(0, len(ls)), lambda x: not list_contains(removed, x)), lambda x: ls[x + 1]), chr(10)) end, '')) text_sha256
from documents o left join a using (doc_id) left join per using (doc_id)
"""
