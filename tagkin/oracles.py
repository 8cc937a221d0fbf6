"""DuckDB SQL for the same results, from the raw tables."""

from __future__ import annotations

from tagkin.sources import planted

_BLANK = r"""regexp_replace(regexp_replace(regexp_replace(coalesce(html, ''), '(?s)<!--.*?-->', '', 'g'), '(?is)<script\b[^>]*>.*?</script\s*>', '<script></script>', 'g'), '(?is)<style\b[^>]*>.*?</style\s*>', '<style></style>', 'g')"""
_TOK = rf"list_transform(regexp_extract_all({_BLANK}, '<(/?[A-Za-z][A-Za-z0-9-]*)[^>]*>', 1), lambda x: lower(x))"
_FULL = rf"list_transform(regexp_extract_all({_BLANK}, '<(/?[A-Za-z][^>]*)>', 1), lambda x: lower(x))"
_HOST = r"lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]*)', 1))"
_SUFFIX = rf"array_to_string(list_slice(string_split({_HOST}, '.'), greatest(len(string_split({_HOST}, '.')) - 1, 1), len(string_split({_HOST}, '.'))), '.')"
_BINS = "list_transform(range(1, 12), lambda b: len(list_filter(tok, lambda t: least(length(replace(t, '/', '')), 11) = b)))"


def _store(provider: str = _HOST) -> str:
    return f"s as (select *, {_BINS} bins from (select *, len(tok) n from (select page_id, {provider} provider, {_TOK} tok from pages)))"


def _f(a: str, b: str) -> str:
    shared = f"list_sum(list_transform(range(1, 12), lambda q: least({a}.bins[q], {b}.bins[q])))"
    return f"case when greatest({a}.n, {b}.n) = 0 then 0.0 else 1 - {shared} / greatest({a}.n, {b}.n) end"


def _r(a: str, b: str) -> str:
    return f"case when greatest({a}.n, {b}.n) = 0 then 0.0 else 1 - least({a}.n, {b}.n) / greatest({a}.n, {b}.n) end"


def _lcs(a: str, b: str) -> str:
    """A fold over the rows of the matrix, each a running maximum."""
    rows = f"list_prepend(list_transform({a}, lambda x: 0), list_transform({b}, lambda y: list_transform({a}, lambda x: case when x = y then 1 else 0 end)))"
    step = "lambda p, e: list_transform(range(1, len(p) + 1), lambda i: list_max(list_transform(range(1, i + 1), lambda j: greatest(p[j], coalesce(p[j - 1], 0) + e[j]))))"
    return f"case when len({a}) = 0 or len({b}) = 0 then 0 else list_reduce({rows}, {step})[-1] end"


_PAIRS = f"{_store()}, p as (select a.page_id i, b.page_id j, a.provider, a.n na, b.n nb, a.tok ta, b.tok tb, {_r('a', 'b')} r, {_f('a', 'b')} f from s a join s b on a.provider = b.provider and a.page_id < b.page_id)"
_D = f"{_PAIRS}, dd as (select *, cast({_lcs('ta', 'tb')} as integer) lcs from p), d as (select *, case when greatest(na, nb) = 0 then 0.0 else 1 - lcs / greatest(na, nb) end d from dd)"
_TIER = "case when r > 0.25 then 'R' when f > 0.25 then 'F' else 'D' end"

TAG_HISTOGRAM = f"select tag, count(distinct page_id) n_pages, count(*) n_total from (select page_id, unnest({_TOK}) tag from pages) group by tag"
FINGERPRINTS = f"with {_store()} select page_id, n n_tags, " + ", ".join(f"bins[{b}] b{b}" for b in range(1, 12)) + " from s"
FULL_TOKENS = f"select page_id, len({_FULL}) n_full, len(list_filter({_TOK}, lambda t: t[1] <> '/')) n_open, md5(array_to_string({_FULL}, '|')) digest from pages"
SKELETON_COUNTS = f"with {_store()}, g as (select provider, tok, count(*) c from s group by all) select provider, cast(sum(c) as bigint) pages, count(*) distinct_skeletons, max(c) max_copies from g group by provider"
SCAN_FILTER = f"with {_store()} select page_id, provider, n n_tags from s where page_id < 100 and n >= 50"
PAIR_R = f"with {_PAIRS} select i, j, round(r, 6) r from p"
PAIR_F = f"with {_PAIRS} select i, j, round(f, 6) f from p"
PAIR_D = f"with {_D} select i, j, lcs, round(d, 6) d from d"
PAIR_CAPPED = f"with {_D} select i, j, round(case {_TIER} when 'R' then r when 'F' then f else d end, 6) capped, {_TIER} tier from d"
PAIR_CLOSER = f"with {_D} select i, j, round(case when d < 0.2 then d end, 6) closer from d"
BOUND_CHECK = f"with {_D} select count(*) pairs, cast(count(*) filter (r > f + 1e-12) as bigint) viol_rf, cast(count(*) filter (f > d + 1e-12) as bigint) viol_fd from d"
TIER_SHARES = f"with {_PAIRS} select provider, round(100.0 * count(*) filter ({_TIER} = 'R') / count(*), 6) pct_r, round(100.0 * count(*) filter ({_TIER} = 'F') / count(*), 6) pct_f, round(100.0 * count(*) filter ({_TIER} = 'D') / count(*), 6) pct_d, count(*) calls from p group by provider"
TIER_ROLLUP = f"with {_PAIRS}, c as (select coalesce(list_extract(string_split(provider, '.'), len(string_split(provider, '.')) - 2), '') brand, provider host, {_TIER} tier from p) select brand, host, tier, count(*) calls, cast(grouping(brand, host, tier) as bigint) gid from c group by rollup (brand, host, tier)"
BOUND_TIGHTNESS = f"with {_D} select round(avg(d - r), 6) slack_r, round(avg(d - f), 6) slack_f, round(100 * avg(case when r > 0.25 then 1.0 else 0 end), 6) by_r, round(100 * avg(case when r <= 0.25 and f > 0.25 then 1.0 else 0 end), 6) by_f, round(100 * avg(case when r <= 0.25 and f <= 0.25 then 1.0 else 0 end), 6) by_d from d"
SIZE_BAND_PAIRS = f"with {_store()} select a.page_id i, b.page_id j, round({_r('a', 'b')}, 6) r from s a join s b on a.page_id < b.page_id and {_r('a', 'b')} <= 0.25 + 1e-12"
NEAREST_CENTER = f"with {_store()}, u as (select distinct tok from s), c as (select page_id, tok, n from s where page_id < 8), x as (select u.tok, c.page_id center_id, case when greatest(len(u.tok), c.n) = 0 then 0.0 else 1 - {_lcs('u.tok', 'c.tok')} / greatest(len(u.tok), c.n) end d from u, c), m as (select tok, min((d, center_id)) z from x group by tok) select page_id, z[2] center_id, round(z[1], 6) d from s join m using (tok)".replace("z[2]", "struct_extract_at(z, 2)").replace("z[1]", "struct_extract_at(z, 1)")


def _one(store: str, extra: str = "") -> str:
    return f"{store}, c as (select provider, arg_min(page_id, page_id) cid, arg_min(n, page_id) n, arg_min(bins, page_id) bins from s group by provider), m as (select s.provider, s.page_id{extra}, {_f('s', 'c')} raw, round({_f('s', 'c')}, 6) dist from s join c on s.provider = c.provider)"


_SUFFIX_ONE = _one(_store(_SUFFIX))
FARTHEST_PAGES = f"with {_SUFFIX_ONE} select provider, rank, page_id, dist from (select *, row_number() over (partition by provider order by dist desc, page_id) rank from m) where rank <= 3"
MEMBER_RANK = f"with {_SUFFIX_ONE} select provider, page_id, dist, row_number() over w rank, round(percent_rank() over w, 6) percent_rank from m window w as (partition by provider order by dist, page_id)"
CLUSTERING_DIFF = f"with {_SUFFIX_ONE} select * from (select page_id, 'tight' side from (select page_id from m where dist < 0.1 except all select page_id from m where dist < 0.2)) union all (select page_id, 'wide' side from (select page_id from m where dist < 0.2 except all select page_id from m where dist < 0.1))"


def _furthest(k: int) -> str:
    """Furthest-first by fingerprint, one step per common table."""
    parts = [_store(_SUFFIX), "c1 as (select provider, min(page_id) center_id from s group by provider)"]
    parts.append(f"d1 as materialized (select s.provider, s.page_id, s.n, s.bins, {_f('s', 'x')} dist from s join c1 on s.provider = c1.provider join s x on x.page_id = c1.center_id)")
    for r in range(2, k + 1):
        parts.append(f"c{r} as (select provider, arg_max(page_id, (dist, -page_id)) center_id from d{r - 1} group by provider having max(dist) > 0)")
        parts.append(f"d{r} as materialized (select s.provider, s.page_id, s.n, s.bins, case when x.page_id is null then s.dist else least(s.dist, {_f('s', 'x')}) end dist from d{r - 1} s left join c{r} on s.provider = c{r}.provider left join d{r - 1} x on x.page_id = c{r}.center_id)")
    rows = " union all ".join(f"select c{r}.provider, {r - 1} rank, center_id, (select max(dist) from d{r} where d{r}.provider = c{r}.provider) radius from c{r}" for r in range(1, k + 1))
    return f"{', '.join(parts)}, steps as ({rows})"


FURTHEST_FIRST_K4 = f"with {_furthest(4)} select provider, rank, center_id, round(radius, 6) radius from steps"
RADIUS_DELTA = f"with {_furthest(4)} select provider, cast(rank + 1 as integer) k, round(lag(round(radius, 6)) over (partition by provider order by rank) - round(radius, 6), 6) drop from steps".replace(" drop from", ' "drop" from')

_PLANTED = f"pl as ({planted.page_sql(planted.DUCK_JOINED)}), s as (select *, {_BINS} bins from (select *, len(tok) n from (select page_id, provider, kind, truth, near_empty, {_TOK} tok from pl)))"

def _clusters(store: str, k: int, dist: str, every: bool = False) -> str:
    """Plain furthest-first over distinct skeletons, one step per common table; ends in m, the members. ``every``: keep the steps d1 to dk and u1 to uk."""
    r, f = _r("u", "x"), _f("u", "x")
    d = f"case when greatest(u.n, x.n) = 0 then 0.0 else 1 - {_lcs('u.tok', 'x.tok')} / greatest(u.n, x.n) end"
    value = {
        "F": f"{{'d': {f}, 't': 'F'}}",
        "capped": f"case when {r} > 0.25 then {{'d': {r}, 't': 'R'}} when {f} > 0.25 then {{'d': {f}, 't': 'F'}} else {{'d': {d}, 't': 'D'}} end",
    }[dist]
    parts = [store, "sk as materialized (select provider, tok, any_value(n) n, any_value(bins) bins, min(page_id) sid, count(*) weight from s group by provider, tok)", "pg as materialized (select s.provider, s.page_id, sk.sid from s join sk on s.provider = sk.provider and s.tok = sk.tok)"]
    for i in range(1, k + 1):
        parts.append(f"c{i} as materialized (select provider, " + ("min(sid) center_id from sk group by provider)" if i == 1 else f"arg_max(sid, (dist, -sid)) center_id from d{i - 1} group by provider having max(dist) > 0)"))
        parts.append(f"u{i} as materialized (select u.provider, u.sid, u.weight, {value} v from sk u join c{i} o using (provider) join sk x on x.provider = u.provider and x.sid = o.center_id)")
        if i == 1:
            parts.append("d1 as materialized (select u1.provider, u1.sid, u1.weight, v.d dist, case when sid = center_id then 'D' else v.t end tier, center_id, 0 \"cluster\" from u1 join c1 using (provider))")
            continue
        new = lambda x, y, z: f"case when u.v.d < o.dist then {x} else {y} end {z}"
        tier = f"case when o.sid = c{i}.center_id then 'D' when u.v.d < o.dist then u.v.t else o.tier end tier"
        parts.append(f"d{i} as materialized (select o.provider, o.sid, o.weight, {new('u.v.d', 'o.dist', 'dist')}, {tier}, {new(f'c{i}.center_id', 'o.center_id', 'center_id')}, {new(i - 1, 'o.\"cluster\"', '\"cluster\"')} from d{i - 1} o left join u{i} u on o.provider = u.provider and o.sid = u.sid left join c{i} on c{i}.provider = o.provider)")
    parts.append(f"m as (select pg.provider, pg.page_id, q.center_id, q.\"cluster\", q.dist, q.tier from pg join d{k} q on pg.provider = q.provider and pg.sid = q.sid)")
    return ", ".join(parts)


_PAGES_SUFFIX = _store(_SUFFIX)


def _members(k: int) -> str:
    return f'with {_clusters(_PAGES_SUFFIX, k, "capped")} select provider, "cluster", center_id, page_id, round(dist, 6) dist, tier from m'


CLUSTER_MEMBERS, CLUSTER_ROUNDS = _members(16), _members(6)
_STEPS = " union all ".join(f"select u{i}.provider, u{i}.sid, weight, v.t t from u{i} where sid not in (select center_id from c1 " + " ".join(f"union all select center_id from c{j}" for j in range(2, i + 1)) + ")" for i in range(1, 17))
TIER_COUNTS_PAGES = f"with {_clusters(_PAGES_SUFFIX, 16, 'capped')}, calls as ({_STEPS}) select provider, " + ", ".join(f"round(100.0 * sum(case when t = '{t}' then weight else 0 end) / sum(weight), 6) pct_{t.lower()}" for t in "RFD") + ", cast(sum(weight) as bigint) calls, count(*) executed from calls group by provider"
_CURVE_STEPS = " union all ".join(f'select provider, {k} k, sum(weight * dist) / sum(weight) radius, sum(weight * far) / sum(weight) radius_max from (select *, max(dist) over (partition by provider, "cluster") far from d{k}) group by provider' for k in (1, 2, 4, 8, 16))
RADIUS_CURVE_PAGES = f"with {_clusters(_PAGES_SUFFIX, 16, 'capped')}, cv as ({_CURVE_STEPS}) select provider, k, round(radius, 6) radius, round(radius_max, 6) radius_max from cv"


def _vectors(k: int, dist: str) -> str:
    parts = ["s as materialized (select vec_id id, cast(embedding as double[]) x, label from embeddings)"]
    for i in range(1, k + 1):
        parts.append(f"c{i} as materialized (select " + ("min(id) center_id from s)" if i == 1 else f"arg_max(id, (dist, -id)) center_id from d{i - 1} having max(dist) > 0)"))
        value = f"case when a.id = y.id then 0.0 else {dist} end"
        if i == 1:
            parts.append(f'd1 as materialized (select a.id, a.x, a.label, y.id center_id, 0 "cluster", {value} dist from s a, s y, c1 where y.id = c1.center_id)')
        else:
            parts.append(f'n{i} as materialized (select a.id, y.id center_id, {value} v from s a, s y, c{i} where y.id = c{i}.center_id)')
            parts.append(f'd{i} as materialized (select o.id, o.x, o.label, case when v < dist then n.center_id else o.center_id end center_id, case when v < dist then {i - 1} else "cluster" end "cluster", case when v < dist then v else dist end dist from d{i - 1} o left join n{i} n on n.id = o.id)')
    return f'with {", ".join(parts)}, g as (select "cluster", center_id, label, count(*) c, max(dist) far from d{k} group by all) select "cluster", center_id, cast(sum(c) as bigint) size, round(max(far), 6) radius, round(max(c) / sum(c), 6) purity from g group by "cluster", center_id'


KCENTER_VECTORS = _vectors(10, "list_distance(a.x, y.x)")
KCENTER_VECTORS_ANGULAR = _vectors(10, "acos(greatest(-1.0, least(1.0, list_cosine_similarity(a.x, y.x)))) / pi()")


def _verdicts(members: str, alike: str = "") -> str:
    """After the members: st (cluster figures), v (verdicts) and sc (sites with truth)."""
    return f"{members}{alike}, st as (select provider, \"cluster\", count(*) size, avg(dist) mean_dist, max(dist) max_dist from m group by all), v as (select *, case when mean_dist < 0.25 then 'spam' else 'regular' end verdict from st), sc as (select m.*, v.verdict predicted, s.truth, s.near_empty from m join v on m.provider = v.provider and m.\"cluster\" = v.\"cluster\" join s on s.page_id = m.page_id)"


_CELLS = "g as (select * from (values ('regular'), ('spam')) a(truth), (values ('regular'), ('spam')) b(predicted)), cf as (select g.truth, g.predicted, count(x.truth) n from g left join {0} x on g.truth = x.truth and g.predicted = x.predicted group by all)"
_SCORES = "c as (select {1} sum(n) filter (truth = 'spam' and predicted = 'spam') tp, sum(n) filter (truth = 'regular' and predicted = 'spam') fp, sum(n) filter (truth = 'spam' and predicted = 'regular') fn, sum(n) filter (truth = 'regular' and predicted = 'regular') tn from {0} {2}), e as (select *, (tp + tn) / (tp + fp + fn + tn) accuracy, case when 2 * tp + fp + fn > 0 then 2 * tp / (2 * tp + fp + fn) else 0.0 end f_spam, case when 2 * tn + fp + fn > 0 then 2 * tn / (2 * tn + fp + fn) else 0.0 end f_isp from c)"
_EVAL = "round(accuracy, 6) accuracy, round(f_spam, 6) f_spam, round(f_isp, 6) f_isp, round(((tp + fn) * f_spam + (tn + fp) * f_isp) / (tp + fp + fn + tn), 6) f_weighted, round((f_spam + f_isp) / 2, 6) f_macro"

CORPUS_PROFILE = f"with pl as ({planted.page_sql(planted.DUCK_JOINED)}) select kind, count(distinct provider) providers, count(*) pages, cast(count(*) filter (truth = 'spam') as bigint) spam_pages from pl group by kind"
_MAJORITY = "pv as (select provider, case when avg(case when predicted = 'spam' then 1.0 else 0 end) > 0.5 then 'spam' else 'regular' end predicted, case when avg(case when truth = 'spam' then 1.0 else 0 end) > 0.5 then 'spam' else 'regular' end truth, avg(case when predicted = 'spam' then 1.0 else 0 end) share from sc group by provider)"


def _forms(base: str) -> dict[str, str]:
    """The verdict queries over one clustering, by name."""
    sites, providers = _CELLS.format("sc"), f"{_MAJORITY}, {_CELLS.format('pv')}"
    return {
        "cluster_stats": f'with {base} select provider, "cluster", size, round(mean_dist, 6) mean_dist, round(max_dist, 6) max_dist from st',
        "cluster_verdict": f'with {base} select provider, "cluster", verdict from v',
        "site_confusion": f"with {base}, {sites} select truth, predicted, n, round(100.0 * n / sum(n) over (), 6) pct from cf",
        "site_eval": f"with {base}, {sites}, {_SCORES.format('cf', '', '')} select {_EVAL} from e",
        "provider_eval": f"with {base}, {providers}, {_SCORES.format('cf', '', '')} select {_EVAL} from e",
        "error_anatomy": f"with {base} select near_empty, truth, count(*) n from sc where truth <> predicted group by all",
        "blocklist": f"with {base}, {_MAJORITY} select provider, round(share, 6) spam_share, share < 1 mixed from pv where predicted = 'spam'",
    }


#: Brands of `pages` that serve as weak truth, a negative control as they do not differ in structure.
WEAK_SPAM = ["spam-farm", "cheap-pills", "free-bets", "adult-x", "casino-win"]
_BRAND = f"coalesce(list_extract(string_split({_HOST}, '.'), len(string_split({_HOST}, '.')) - 2), '')"
_PAGES_TRUTH = f"s as (select *, {_BINS} bins from (select *, len(tok) n from (select page_id, {_SUFFIX} provider, {_TOK} tok, case when {_BRAND} in ({', '.join(repr(x) for x in WEAK_SPAM)}) then 'spam' else 'regular' end truth, false near_empty from pages)))"
FINGERPRINT_FORMS = _forms(_verdicts(_clusters(_PLANTED, 16, "F")))
PAGES_FORMS = _forms(_verdicts(_clusters(_PAGES_TRUTH, 16, "capped")))
_NS = f"with {_verdicts(_clusters(_PLANTED, 16, 'F'))}, {_MAJORITY}, li as (select concat('park', provider, '.net') provider, concat('ns1.park', provider, '.net,ns2.park', provider, '.net') ns, round(share, 6) spam_share, share < 1 mixed from pv where predicted = 'spam')"
NS_BLOCKLIST = f"{_NS} select * from li"
NS_SCREEN = f"{_NS} select concat('site', page_id, '.example.org') \"domain\", concat('park', provider, '.net') provider, concat('park', provider, '.net') not in (select provider from li) fetched from s"
_LISTED = f"pl as ({planted.page_sql(planted.DUCK_JOINED)}), li as (select provider from pl group by provider having avg(case when truth = 'spam' then 1.0 else 0 end) > 0.5)"
SCREEN_SEMI = f"with {_LISTED} select page_id, provider from pl where provider in (select provider from li)"
SCREEN_ANTI = f"with {_LISTED} select page_id, provider from pl where provider not in (select provider from li)"
#: The parking providers that a hand-kept list knows; the planted corpus has two more.
KNOWN_PARKING = ["0", "5", "10"]
STATIC_LIST = f"with pl as ({planted.page_sql(planted.DUCK_JOINED)}), sc as (select truth, case when provider in ({', '.join(repr(x) for x in KNOWN_PARKING)}) then 'spam' else 'regular' end predicted from pl), {_CELLS.format('sc')} select truth, predicted, n, round(100.0 * n / sum(n) over (), 6) pct from cf"
REDIRECTS = f"with pl as ({planted.page_sql(planted.DUCK_JOINED, True)}) select page_id, concat('park', provider, '.example.net') target_host from pl where kind = 'parking' and page_id % 4 = 0"
REDIRECT_VERDICTS = f"with r as ({REDIRECTS}) select 'spam' predicted, count(*) n from r having count(*) > 0"
_SITE_TEXT = r"trim(regexp_replace(regexp_replace(coalesce(html, ''), '(?is)<(?:script|style)\b[^>]*>.*?</(?:script|style)\s*>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'))"
CONTENT_RULES = rf"with x as (select page_id, cast(len(regexp_extract_all(coalesce(html, ''), '(?i)<a[\s>]')) as bigint) links, case when {_SITE_TEXT} = '' then 0 else len(regexp_split_to_array({_SITE_TEXT}, '\s+')) end words from pages) select page_id, links, case when links / greatest(words, 1) > 0.5 then 'spam' else 'regular' end predicted from x"
#: Two cuts of links per word.
CUTS = [("half", 0.5), ("tenth", 0.1)]
PUBLISHED = rf"with x as (select case when {_BRAND} in ({', '.join(repr(x) for x in WEAK_SPAM)}) then 'spam' else 'regular' end truth, len(regexp_extract_all(coalesce(html, ''), '(?i)<a[\s>]')) links, case when {_SITE_TEXT} = '' then 0 else len(regexp_split_to_array({_SITE_TEXT}, '\s+')) end words from pages), v(method, cut) as (values {', '.join(f"('{m}', {c}::double)" for m, c in CUTS)}), cn as (select method, truth, case when links / greatest(words, 1) > cut then 'spam' else 'regular' end predicted, count(*) c from x, v group by all), t as (select method, truth, predicted, 100.0::double * c / sum(c) over (partition by method) n from cn union all select method, truth, predicted, 0.0::double from v, (values ('regular'), ('spam')) g1(truth), (values ('regular'), ('spam')) g2(predicted)), " + _SCORES.format("t", "method,", "group by method") + " select method, round(accuracy, 6) accuracy, round(((tp + fn) * f_spam + (tn + fp) * f_isp) / (tp + fp + fn + tn), 6) f_weighted from e"
JOIN_LABELS = "select source, quality, toxic, count(*) n from documents join labels using (doc_id) group by all"
EVENT_WINDOWS = "select time_bucket(interval 1 hour, ts, timestamp '1970-01-01') window_start, event_type, count(*) n from events group by all"
EVENT_WINDOWS_SLIDING = "select window_start, event_type, count(*) n from (select time_bucket(interval 1 hour, ts, timestamp '1970-01-01') - interval 1 hour * s window_start, event_type from events, (values (0), (1)) x(s)) group by all"
EVENT_PROPS = "select json_extract_string(props, '$.k') k, count(*) n from events group by all"
EVENT_SEQ = f"with e as (select user_id, event_type, row_number() over (partition by user_id order by ts, event_id) x from events where user_id <= 25), s as (select user_id, list(event_type order by x) tok from e where x <= 30 group by user_id), p as (select a.user_id u, b.user_id v, a.tok ta, b.tok tb from s a join s b on a.user_id < b.user_id), q as (select *, cast({_lcs('ta', 'tb')} as integer) lcs from p) select u, v, lcs, round(1 - lcs / greatest(len(ta), len(tb)), 6) d from q"
ORDER_SEQ = f"with t as (select o_custkey c, list(substr(o_orderpriority, 1, 1) order by o_orderdate, o_orderkey) tok from orders group by all), s as (select c_custkey c, c_nationkey g, c_mktsegment h, tok from customer join t on t.c = c_custkey), p as (select a.c u, b.c v, a.tok ta, b.tok tb from s a join s b on a.g = b.g and a.h = b.h and a.c < b.c), q as (select *, cast({_lcs('ta', 'tb')} as integer) lcs from p) select u, v, lcs, round(1 - lcs / greatest(len(ta), len(tb)), 6) d from q"
LABEL_AS_OF = "select o_orderkey, (select arg_max(event_id, (ts, event_id)) from events e where e.user_id = o.o_custkey and e.ts <= o.o_orderdate) event_id from orders o"
