"""DuckDB SQL for the operators that SQL can express: brute force over whole tables, without the operators' shortcuts."""

from __future__ import annotations

from hyperrel.llm import mixing, ngram_join, quality, urls

WS = r"[\t\n\x0B\f\r ]+"
BLANK = r"^[\t\x0B\f\r ]*$"


def _words(t: str) -> str:
    return f"list_filter(regexp_split_to_array(coalesce({t}, ''), '{WS}'), lambda w: w <> '')"


def quality_sql(src: str, p: str = "q") -> str:
    """CTEs ending in {p}_all (the columns of src, failed_rules, host_docs, host_rate, host_suspect, keep)."""
    count = lambda cls: f"(length(t) - length(regexp_replace(t, '{cls}', '', 'g')))"
    tests = {
        "empty": "n = 0",
        "symbols": "n > 0 and symbols / n > 0.5",
        "shouting": "n >= 5 and letters > 0 and upper_ / letters > 0.7",
        "stutter": "n >= 6 and stutters / n > 0.25",
        "pipes": "n >= 5 and pipes / n > 0.2",
        "word_length": "n > 0 and (chars / n < 2.0 or chars / n > 14.0)",
        "repeated_lines": "lines >= 4 and distinct_lines / lines < 0.6",
        "letters": "n >= 5 and (case when chars > 0 then letters / chars else 0 end) < 0.6",
    }
    names = ", ".join(f"case when {tests[r]} then '{r}' end" for r in quality.HARD + quality.SOFT)
    hard = " or ".join(f"({tests[r]})" for r in quality.HARD)
    return f"""{p}_1 as (select *, coalesce(text, '') as t, {_words('text')} as w, list_filter(string_split(coalesce(text, ''), chr(10)), lambda l: l <> '') as ls from {src}),
{p}_2 as (select *, len(w) as n, length(t) - {count('[\\t\\n\\x0B\\f\\r ]')} as chars, {count('[#$%&*<>{}^~\\\\]')} as symbols, {count('[|]')} as pipes, {count('\\p{Lu}')} as upper_, {count('\\p{L}')} as letters,
 len(ls) as lines, len(list_distinct(ls)) as distinct_lines, len(list_filter(range(1, len(w)), lambda i: w[i] = w[i + 1])) as stutters from {p}_1),
{p}_3 as (select *, array_to_string(list_filter([{names}], lambda x: x is not null), ',') as failed_rules, ({hard}) as hard, coalesce(source, '') as host from {p}_2),
{p}_h as (select host, count(*) as host_docs, sum((failed_rules <> '')::int) as f from {p}_3 group by host),
{p}_p as (select avg(f / host_docs) as m, var_pop(f / host_docs) as v from {p}_h),
{p}_s as (select m, case when v > 1e-12 then least(greatest(m * (1 - m) / v - 1, 1.0), 10000.0) else 10000.0 end as s from {p}_p),
{p}_r as (select host, host_docs, round((f + m * s) / (host_docs + s), 6) as host_rate from {p}_h, {p}_s),
{p}_all as (select a.*, host_docs, host_rate, host_rate > 0.25 as host_suspect, not (hard or (failed_rules <> '' and host_rate > 0.25)) as keep from {p}_3 a join {p}_r using (host))"""


def lines_sql(src: str, p: str = "l") -> str:
    """CTEs ending in {p}_out (doc_id, text, lang, source, n_chars). doc_id is taken as unique."""
    a, b = "x.line", "y.line"
    half = "(least(length(x.line), length(y.line)) // 2)"
    same = f"len(list_filter(range(1, length({a}) + 1), lambda i: substr({a}, 1, i - 1) || substr({a}, i + 1) = substr({b}, 1, i - 1) || substr({b}, i + 1))) > 0"
    less = f"len(list_filter(range(1, length({b}) + 1), lambda i: substr({b}, 1, i - 1) || substr({b}, i + 1) = {a})) > 0"
    near = f"((length({a}) = length({b}) and {same}) or (length({a}) + 1 = length({b}) and {less}))"
    return f"""{p}_1 as (select doc_id, unnest(range(len(string_split(text, chr(10))))) as line_no, unnest(string_split(text, chr(10))) as line from {src} where text is not null),
{p}_2 as (select * from {p}_1 where not regexp_matches(line, '{BLANK}')),
{p}_f as (select line, min({{'d': doc_id, 'n': line_no}}) as f, length(line) as len from {p}_2 group by line),
{p}_c as (select x.line as a, y.line as b, x.f as fa, y.f as fb from {p}_f x join {p}_f y on x.len = y.len and x.line < y.line where left(x.line, {half}) = left(y.line, {half}) or right(x.line, {half}) = right(y.line, {half})
 union all select x.line, y.line, x.f, y.f from {p}_f x join {p}_f y on x.len + 1 = y.len where left(x.line, {half}) = left(y.line, {half}) or right(x.line, {half}) = right(y.line, {half})),
{p}_n as (select x.line as a, y.line as b, fa, fb from (select a as line, b, fa, fb from {p}_c) x, lateral (select x.b as line) y where {near}),
{p}_m as (select a as line, min(fb) as g from {p}_n group by a union all select b, min(fa) from {p}_n group by b),
{p}_g as (select f.line, least(f.f, coalesce((select min(g) from {p}_m m where m.line = f.line), f.f)) as g from {p}_f f),
{p}_x as (select l.doc_id, l.line_no from {p}_2 l join {p}_g using (line) where {{'d': l.doc_id, 'n': l.line_no}} > g),
{p}_k as (select l.doc_id, string_agg(line, chr(10) order by line_no) as text, max((not regexp_matches(line, '{BLANK}'))::int) as ink from {p}_1 l where not exists (select 1 from {p}_x x where x.doc_id = l.doc_id and x.line_no = l.line_no) group by l.doc_id),
{p}_t as (select distinct doc_id from {p}_x),
{p}_out as (select d.doc_id, d.text, d.lang, d.source, d.n_chars from {src} d where d.doc_id not in (select doc_id from {p}_t)
 union all select d.doc_id, k.text, d.lang, d.source, length(k.text)::bigint from {src} d join {p}_t t using (doc_id) join {p}_k k using (doc_id) where k.ink = 1)"""


def near_sql(src: str, p: str = "n", gamma: float = ngram_join.GAMMA) -> str:
    """CTEs ending in {p}_g (doc_id, keep_id, group_size) for 2-grams; the statement needs WITH RECURSIVE."""
    return f"""{p}_1 as (select doc_id, {_words('lower(text)')} as w from {src}),
{p}_2 as (select distinct doc_id, unnest(case when len(w) = 1 then w else list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) end) as g from {p}_1 where len(w) > 0),
{p}_z as (select doc_id, count(*) as n from {p}_2 group by doc_id),
{p}_c as (select a.doc_id as a, b.doc_id as b, count(*) as c from {p}_2 a join {p}_2 b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
{p}_e as (select a, b from {p}_c join {p}_z x on x.doc_id = a join {p}_z y on y.doc_id = b where c / (x.n + y.n - c) >= {gamma} - 1e-12),
{p}_u as (select a, b from {p}_e union select b, a from {p}_e),
{p}_r as (select a as root, a as node from {p}_u union select r.root, u.b from {p}_r r join {p}_u u on r.node = u.a),
{p}_m as (select node, min(root) as keep_id, count(*) as group_size from {p}_r group by node),
{p}_g as (select node as doc_id, keep_id, group_size from {p}_m where node <> keep_id)"""


def repeats_sql(src: str = "documents", least: int = 50) -> str:
    return f"""with a as (select doc_id, {_words('lower(text)')} as w from {src}),
b as (select doc_id, unnest(range(1, len(w) - {least} + 2)) as s, w from a where len(w) >= {least}),
c as (select doc_id, s, md5(array_to_string(w[s:s + {least} - 1], ' ')) as h from b),
d as (select doc_id, s - 1 as s from (select doc_id, s, count(*) over (partition by h) as n from c) z where n > 1),
e as (select doc_id, s, case when s > lag(s) over w + {least} then 1 else 0 end as new from d window w as (partition by doc_id order by s)),
f as (select doc_id, s, sum(coalesce(new, 0)) over (partition by doc_id order by s) as i from e)
select doc_id, min(s) as start_word, max(s) + {least} - min(s) as n_words from f group by doc_id, i"""


def urls_sql(edges: str | None = None) -> str:
    host = lambda u: f"lower(regexp_extract({u}, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1))"
    bare = "regexp_replace(regexp_replace(%s, '^.*@', ''), ':[0-9]*$', '')"
    under = lambda h, hosts: "(" + " or ".join(f"{h} = '{x}' or suffix({h}, '.{x}')" for x in hosts) + ")"
    edges = edges or """select node as x, unnest(regexp_extract_all(html, '(?i)<link[^>]*rel="canonical"[^>]*href="(https?://[^" ]+)"', 1)) as y from n"""
    return f"""with recursive a as (select page_id, url, trim(coalesce(url, '')) as u, html from pages),
b as (select *, {bare % host('u')} as h, regexp_replace(regexp_replace(u, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*', ''), '#.*$', '') as rest from a),
c as (select *, regexp_replace(regexp_replace(regexp_replace(rest, '[?].*$', ''), '(/index)?[.](html|htm|php)$', ''), '/+$', '') as path,
 list_sort(list_filter(string_split(case when contains(rest, '?') then regexp_replace(rest, '^[^?]*[?]', '') else '' end, '&'), lambda x: x <> '' and not regexp_matches(x, '^{urls.TRACKING}='))) as kept from b),
n as (select *, case when h = '' then u else 'http://' || regexp_replace(h, '^(www|m)[.]', '') || path || case when len(kept) > 0 then '?' || array_to_string(kept, '&') else '' end end as node from c),
e as ({edges}),
r as (select node as root, node from n union select r.root, e.y from r join e on r.node = e.x),
g as (select node, min(root) as resource from r group by node),
bad as (select distinct resource from n join g using (node) where h <> '' and {under('h', urls.BLOCKED_HOSTS)})
select page_id, url, g.resource, case when h <> '' and {under('h', urls.ALLOWED_HOSTS)} then 'allow' when g.resource in (select resource from bad) then 'block' else 'pass' end as decision,
 case when h <> '' and {under('h', urls.ALLOWED_HOSTS)} then 'allow rule' when g.resource in (select resource from bad) and {under('h', urls.BLOCKED_HOSTS)} then 'block rule' when g.resource in (select resource from bad) then 'alias' else 'none' end as reason from n join g using (node)"""


def vectors_sql(cosine: float) -> str:
    fine = "coalesce(len(e) > 0 and len(list_filter(e, lambda z: z is null or isnan(z) or abs(z) >= 1e30)) = 0 and len(list_filter(e, lambda z: abs(z) > 1e-30)) > 0, false)"
    near = f"case when len(a.e) <> len(b.e) then false when a.e = b.e then true else list_cosine_similarity(a.e, b.e) >= {cosine} - 1e-9 end"
    return f"""with recursive t as (select vec_id, embedding::double[] as e from embeddings where vec_id is not null),
d as (select distinct vec_id, case when {fine} then e end as e from t), v as (select row_number() over (order by vec_id, e) as k, vec_id, e from d),
l as (select a.k as a, b.k as b, a.e = b.e as same from v a join v b on a.k <> b.k where a.e is not null and b.e is not null and {near}),
r as (select a as root, a as node from l union select r.root, l.b from r join l on r.node = l.a),
c as (select node, min(vec_id) as class_id from r join v on v.k = r.root group by node), n as (select a, count(*) as n_links, sum(same::int)::bigint as n_equal from l group by a)
select vec_id, coalesce(class_id, vec_id) as class_id, coalesce(n_links, 0) as n_links, coalesce(n_equal, 0) as n_equal from v left join c on c.node = v.k left join n on n.a = v.k"""


def mixing_sql(src: str = "documents", p: str = "m", supply: str = "repeat", seed: str = "mix") -> str:
    """CTEs ending in {p}_out (doc_id, source, tokens, epoch, position, o); o settles ties of position."""
    knots, powers = mixing.KNOTS, mixing.POWERS
    free = ", ".join(f"case when total > 0 then power(total::double, {x}) else 0 end as f{k}" for k, x in enumerate(powers))
    weight = ", ".join(f"f{k} / nullif(sum(f{k}) over (), 0) as w{k}" for k in range(len(powers)))
    area, d = "0.0", []
    for k in range(len(knots) - 1):
        d.append(f"({area}) * scale as d{k}")
        area += f" + (w{k} + w{k + 1}) * {float((knots[k + 1] - knots[k]) / 2)}"
    scale = "corpus::double" if supply == "repeat" else f"case when ({area}) > 0 then total / ({area}) else 0.0 end"
    at = "case when total <= 0 then 0.0 "
    for k in reversed(range(len(knots) - 1)):
        dt = float(knots[k + 1] - knots[k])
        slope, y = f"((w{k + 1} - w{k}) / {dt})", f"((x - d{k}) / scale)"
        u = f"2.0 * {y} / (w{k} + sqrt(greatest(w{k} * w{k} + 2.0 * {slope} * {y}, 0.0)))"
        at += f"when d{k} <= x then case when {y} <= 0 then {float(knots[k])} else {float(knots[k])} + least(greatest({u}, 0.0), {dt}) end "
    passes = "1" if supply == "match" else "case when total <= 0 then 1 when middle > demand then 0 else floor((demand - middle) / total) + 1 end"
    return f"""{p}_a as (select doc_id, source, coalesce(source, '') as k, len({_words('text')}) as tokens, md5('{seed}|' || coalesce(doc_id::varchar, '') || '|' || md5(coalesce(text, ''))) as o from {src}),
{p}_t as (select k, sum(tokens)::bigint as total from {p}_a group by k), {p}_f as (select k, total, sum(total) over () as corpus, {free} from {p}_t), {p}_w as (select *, {weight} from {p}_f),
{p}_v as (select *, {scale} as scale from {p}_w), {p}_s as (select *, {', '.join(d)}, ({area}) * scale as demand from {p}_v),
{p}_b as (select a.*, sum(tokens) over (partition by k order by o rows unbounded preceding) - tokens + tokens / 2.0 as middle from {p}_a a),
{p}_c as (select b.*, s.* exclude (k), {passes} as passes from {p}_b b join {p}_s s using (k)),
{p}_e as (select *, unnest(range(passes::bigint)) as epoch from {p}_c where passes > 0), {p}_x as (select *, middle + epoch * total as x from {p}_e),
{p}_out as (select doc_id, source, tokens, epoch, round({at} else 0.0 end, 9) as position, o from {p}_x)"""


#: The pipeline up to mixing, whose order packing follows. SQL can't count the BPE tokens that packing needs.
MIXED = f"""with recursive {quality_sql('documents')}, q_out as (select doc_id, text, lang, source, n_chars from q_all where keep),
{lines_sql('q_out')}, {near_sql('l_out')}, n_out as (select * from l_out where doc_id not in (select doc_id from n_g)), {mixing_sql('n_out', supply='match')}
select d.*, row_number() over (order by position, o) - 1 as rank from n_out d join m_out using (doc_id)"""


def all_sql() -> dict[str, str]:
    from hyperrel.llm import covertree

    return {
        "op1_quality_rules": f"with {quality_sql('documents')} select doc_id, source, failed_rules, host_docs, host_rate, host_suspect from q_all where keep",
        "op1_host_verdicts": f"with {quality_sql('documents')} select h.host, h.host_docs, h.f::bigint as host_failed, r.host_rate, r.host_rate > 0.25 as suspect from q_h h join q_r r using (host)",
        "op2_ngram_join": f"with recursive {near_sql('documents')} select * from n_g",
        "op3_suffix_dedup": repeats_sql(),
        "op5_url_filter": urls_sql(),
        "op1_bad_host": f"with bad as (select * replace (case when source = (select min(source) from documents) then text || repeat(chr(10) || 'same line', 6) else text end as text) from documents), {quality_sql('bad')} select doc_id, source, failed_rules, host_docs, host_rate, host_suspect, keep from q_all",
        "op5_redirects": urls_sql("select x, y from (select a.node as x, b.node as y from n a join n b on b.page_id = a.page_id - 1 where a.page_id % 3 <> 0) z union select y, x from (select a.node as x, b.node as y from n a join n b on b.page_id = a.page_id - 1 where a.page_id % 3 <> 0) z"),
        "op6_line_dedup": f"with {lines_sql('documents')} select * from l_out",
        "op7_embedding_pairs": vectors_sql(covertree.COSINE),
        "op9_mixing": f"with {mixing_sql()} select doc_id, source, tokens, epoch, position from m_out",
        "pipeline_mixed": MIXED,
    }
