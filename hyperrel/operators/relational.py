"""Relational, function and SQL-surface operators on the given tables, each with its DuckDB text.

An entry is (Spark SQL, DuckDB SQL or None for the same text). Tables are read from Parquet and bound by name, so
projections and filters reach the scan."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

#: lineitem as occurrences: t = part, h = supplier, pattern = line number, pld = the order's customer nation
SUR = """sur as (select l.l_partkey as t, l.l_suppkey as h, l.l_linenumber as p, c.c_nationkey as pld from lineitem l
 join orders o on l.l_orderkey = o.o_orderkey join customer c on o.o_custkey = c.c_custkey)"""
TUP = SUR + """, tup as (select t, h, count(*) as fr, count(distinct p) as pid, count(distinct pld) as pld from sur group by t, h)"""
PL = """pl as (select p_name as x, lower(p_type) || ' item' as y, p_partkey % 63 as p, p_brand as pld from part)"""
PT = PL + """, pt as (select x as t, y as h, count(*) as fr, count(distinct p) as pid, count(distinct pld) as pld from (select distinct x, y, p, pld from pl) d group by x, y)"""

#: Soundex by rule: letters to digits, runs of a digit to one, vowels out; h and w don't part a run
_RUNS = "translate(substr(w, 2), 'BFPVCGJKQSXZDTLMNRAEIOUYHW', '11112222222233455600000077')"
for _d in ("7", ""):
    _RUNS = f"replace({_RUNS}, '7', '')" if _d else _RUNS
_FIRST = "translate(left(w, 1), 'BFPVCGJKQSXZDTLMNRAEIOUYHW', '11112222222233455600000077')"
_CODE = f"{_FIRST} || {_RUNS}"
for _d in "0123456":
    _CODE = f"regexp_replace({_CODE}, '{_d}+', '{_d}', 'g')"
SOUNDEX = f"select p_partkey, left(w, 1) || left(replace(substr({_CODE}, 2), '0', '') || '000', 3) as x from (select p_partkey, upper(string_split(p_name, ' ')[2]) as w from part) z"

Q: dict[str, tuple[str, str | None]] = {
    # scans and filters
    "op_scan_prune": ("select page_id, url from pages where url like 'https://%'", None),
    "op_filter_thresholds": (f"with {TUP} select * from tup where fr between 2 and 9 and pid >= 2 and pld >= 1", None),
    "op_filter_like_rlike": ("select doc_id from documents where text like '% is a %' or text rlike '(was|were|are) a '", "select doc_id from documents where text like '% is a %' or regexp_matches(text, '(was|were|are) a ')"),
    "op_filter_null_safe": ("select d.doc_id from documents d left join labels l on d.doc_id = l.doc_id where l.quality <=> null", "select d.doc_id from documents d left join labels l on d.doc_id = l.doc_id where l.quality is not distinct from null"),
    "op_filter_in_subquery": ("select doc_id, lang from documents where doc_id in (select doc_id from labels where quality = 1)", None),
    "op_filter_exists_corr": (f"with {TUP} select distinct t from tup a where exists (select 1 from tup b where b.t = a.t and b.fr >= 2)", None),
    "op_scalar_subquery": (f"with {TUP} select t, h, fr from tup where fr > (select avg(fr) from tup)", None),
    "op_project_struct": ("select s.pre, s.head, s.post from (select named_struct('pre', split(p_name, ' ')[0], 'head', split(p_name, ' ')[1], 'post', '') as s from part) z", "select s.pre, s.head, s.post from (select {'pre': string_split(p_name, ' ')[1], 'head': string_split(p_name, ' ')[2], 'post': ''} as s from part) z"),
    # joins
    "op_join_inner_sortmerge": ("select /*+ merge(d) */ d.doc_id, d.lang, l.quality from documents d join labels l on d.doc_id = l.doc_id", "select d.doc_id, d.lang, l.quality from documents d join labels l on d.doc_id = l.doc_id"),
    "op_join_shuffle_hash": ("select /*+ shuffle_hash(l) */ d.doc_id, d.lang, l.toxic from documents d join labels l on d.doc_id = l.doc_id", "select d.doc_id, d.lang, l.toxic from documents d join labels l on d.doc_id = l.doc_id"),
    "op_join_left": ("select d.doc_id, l.quality from documents d left join labels l on d.doc_id = l.doc_id", None),
    "op_join_right": ("select l.doc_id, d.lang from documents d right join labels l on d.doc_id = l.doc_id", None),
    "op_join_full": ("select coalesce(d.doc_id, l.doc_id) as doc_id, d.lang, l.quality from documents d full join labels l on d.doc_id = l.doc_id + 7", None),
    "op_join_semi": (f"with {PT}, kg as (select n_name as term from nation union select p_name from part where p_size > 25) select distinct t from pt left semi join kg on t = term", f"with {PT}, kg as (select n_name as term from nation union select p_name from part where p_size > 25) select distinct t from pt where t in (select term from kg)"),
    "op_join_anti": (f"with {PT}, kg as (select n_name as term from nation union select p_name from part where p_size > 48) select distinct t from pt left anti join kg on t = term", f"with {PT}, kg as (select n_name as term from nation union select p_name from part where p_size > 48) select distinct t from pt where t not in (select term from kg)"),
    "op_join_cross": ("select r.r_name, g.lang from region r cross join (select distinct lang from documents) g", None),
    "op_join_self_chain": (f"with {TUP} select a.t, count(*) as paths, count(distinct b.h) as tops from tup a join tup b on a.h = b.t group by a.t", None),
    "op_join_theta": ("select p.p_partkey, s.w from part p join (select 'red' as w union all select 'old' union all select 'gear') s on p.p_name rlike s.w", "select p.p_partkey, s.w from part p join (select 'red' as w union all select 'old' union all select 'gear') s on regexp_matches(p.p_name, s.w)"),
    "op_join_range": (f"with {TUP}, b as (select 1 as lo, 2 as hi union all select 2, 4 union all select 4, 100) select b.lo, count(*) as n from tup join b on tup.fr >= b.lo and tup.fr < b.hi group by b.lo", None),
    "op_join_interval": ("select s.event_id as a, e.event_id as b from events s join events e on s.user_id = e.user_id and e.ts > s.ts and e.ts <= s.ts + interval 1 hour where s.event_type = 'signup' and e.event_type = 'click'", None),
    "op_join_asof": (
        """select event_id, last_view from (select event_id, event_type, last(case when event_type = 'view' then event_id end, true) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as last_view from events) z where event_type = 'purchase'""",
        """select event_id, last_view from (select event_id, event_type, last_value(case when event_type = 'view' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as last_view from events) z where event_type = 'purchase'""",
    ),
    "op_join_lateral": ("select n.n_name, s.s_name from nation n, lateral (select s_name from supplier where s_nationkey = n.n_nationkey order by s_acctbal desc, s_suppkey limit 2) s", None),
    "op_join_skew_salted": (
        "with salt as (select explode(sequence(0, 7)) as k) select d.source, d.lang, count(*) as n from (select source, lang, pmod(hash(doc_id), 8) as k from documents) d join (select s.*, salt.k from (select distinct source from documents) s cross join salt) s on d.source = s.source and d.k = s.k group by d.source, d.lang",
        "select source, lang, count(*) as n from documents group by source, lang",
    ),
    # aggregation
    "op_agg_hash": (f"with {SUR} select t, h, count(*) as fr from sur group by t, h", None),
    "op_agg_sort_object": (f"with {SUR} select t, h, array_join(array_sort(collect_set(p)), '|') as ps from sur group by t, h", f"with {SUR} select t, h, array_to_string(list_sort(list(distinct p)), '|') as ps from sur group by t, h"),
    "op_agg_partial_final": (f"with {SUR} select t, sum(n) as n, count(*) as hs from (select t, h, count(*) as n from sur group by t, h) a group by t", f"with {SUR} select t, count(*)::hugeint::bigint as n, count(distinct h) as hs from sur group by t"),
    "op_agg_bitmask": (f"with {SUR} select t, h, bit_count(bit_or(shiftleft(1L, p))) as pid from sur group by t, h", f"with {SUR} select t, h, bit_count(bit_or(1::bigint << p))::int as pid from sur group by t, h"),
    "op_agg_distinct_multi": (f"with {TUP} select t, h, pid, pld from tup", None),
    "op_agg_filter_clause": ("select lang, count(*) filter (where n_chars > 1000) as longer, count_if(n_chars < 200) as shorter from documents group by lang", "select lang, count(*) filter (where n_chars > 1000) as longer, count(*) filter (where n_chars < 200) as shorter from documents group by lang"),
    "op_agg_grouping_sets": ("select lang, source, count(*) as n from documents group by grouping sets ((lang), (source), ())", None),
    "op_agg_cube": ("select lang, source, count(*) as n from documents group by cube (lang, source)", None),
    "op_agg_rollup": ("select lang, source, grouping(source) as g, count(*) as n from documents group by rollup (lang, source)", None),
    "op_agg_pivot": ("select * from (select source, lang from documents) pivot (count(*) for lang in ('en' as en, 'fr' as fr, 'de' as de, 'es' as es))", "select source, nullif(count(*) filter (where lang = 'en'), 0) as en, nullif(count(*) filter (where lang = 'fr'), 0) as fr, nullif(count(*) filter (where lang = 'de'), 0) as de, nullif(count(*) filter (where lang = 'es'), 0) as es from documents group by source"),
    "op_agg_unpivot": ("select * from (select doc_id, quality, toxic from labels) unpivot (v for k in (quality, toxic))", "select doc_id, 'quality' as k, quality as v from labels union all select doc_id, 'toxic', toxic from labels"),
    "op_agg_max_by": (f"with {PT} select t, max_by(h, struct(fr, h)) as best from pt group by t", f"with {PT} select t, arg_max(h, {{'fr': fr, 'h': h}}) as best from pt group by t"),
    "op_agg_mode": ("select source, min(lang) as lang from (select source, lang, rank() over (partition by source order by n desc) as r from (select source, lang, count(*) as n from documents group by source, lang) a) b where r = 1 group by source", None),
    "op_agg_median": (f"with {TUP} select percentile(fr, 0.5) as median, percentile(pld, 0.9) as p90 from tup", f"with {TUP} select quantile_cont(fr, 0.5) as median, quantile_cont(pld, 0.9) as p90 from tup"),
    "op_agg_listagg": (f"with {PL} select x, y, listagg(distinct cast(p as string), ',') within group (order by cast(p as string)) as ps from pl group by x, y", f"with {PL} select x, y, string_agg(distinct cast(p as varchar), ',' order by cast(p as varchar)) as ps from pl group by x, y"),
    "op_agg_having": (f"with {SUR} select t, h, count(*) as fr from sur group by t, h having count(*) >= 2", None),
    # corr of a constant is NaN, where Spark's own divides by zero
    "op_agg_stats": (f"with {PT} select round(stddev(fr), 6) as sd, round(case when var_pop(fr) * var_pop(pld) = 0 then double('NaN') else try_divide(covar_pop(fr, pld), sqrt(var_pop(fr) * var_pop(pld))) end, 6) as r, round(var_pop(pid), 6) as v from pt", f"with {PT} select round(stddev(fr), 6) as sd, round(corr(fr, pld), 6) as r, round(var_pop(pid), 6) as v from pt"),
    # windows
    "op_win_row_number": (f"with {PT} select t, h, row_number() over (partition by t order by fr desc, h) as rn from pt", None),
    "op_win_rank": (f"with {PT} select t, h, rank() over (partition by t order by fr desc) as r from pt", None),
    "op_win_dense_rank": (f"with {PT} select t, h, dense_rank() over (partition by t order by fr desc) as r from pt", None),
    "op_win_ntile": (f"with {PT} select t, h, ntile(3) over (partition by t order by fr, h) as q from pt", None),
    "op_win_percent_rank": (f"with {PT} select t, h, round(percent_rank() over (partition by t order by fr), 6) as q from pt", None),
    "op_win_cume_dist": (f"with {PT} select t, h, round(cume_dist() over (partition by t order by fr), 6) as q from pt", None),
    "op_win_lag_lead": ("select event_id, lag(event_id) over w as before, lead(event_id) over w as after from events window w as (partition by user_id order by ts, event_id)", None),
    "op_win_first_last": ("select event_id, first_value(event_type) over w as f, last_value(event_type) over w as l from events window w as (partition by user_id order by ts, event_id rows between 2 preceding and 2 following)", None),
    "op_win_nth": ("select event_id, nth_value(event_type, 2) over w as n from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)", None),
    "op_win_rows_frame": ("select p_type, n, sum(n) over (order by n desc, p_type rows between unbounded preceding and current row) as run from (select p_type, count(*) as n from part group by p_type) a", "select p_type, n, (sum(n) over (order by n desc, p_type rows between unbounded preceding and current row))::bigint as run from (select p_type, count(*) as n from part group by p_type) a"),
    "op_win_range_frame": ("select event_id, count(*) over (partition by user_id order by unix_seconds(cast(ts as timestamp)) range between 3600 preceding and current row) as n from events", "select event_id, count(*) over (partition by user_id order by epoch(date_trunc('second', ts))::bigint range between 3600 preceding and current row) as n from events"),
    "op_win_sample_k": (f"with {PL} select x, y, p from (select x, y, p, row_number() over (partition by p order by md5(x || y || pld), x, y, pld) as rn from (select distinct x, y, p, pld from pl) d) z where rn <= 100", None),
    # order, sets, samples
    "op_topk_global": (f"with {TUP} select t, h, fr from tup order by fr desc, t, h limit 15", None),
    "op_topk_per_group": (f"with {PT} select t, h, fr from (select *, row_number() over (partition by t order by fr desc, h) as rn from pt) z where rn <= 2", None),
    "op_topk_offset": (f"with {PT} select t, h, fr from pt order by fr desc, t, h limit 10 offset 5", None),
    "op_sort_multi_nulls": ("select d.doc_id, l.quality from documents d left join labels l on d.doc_id = l.doc_id order by l.quality desc nulls last, d.doc_id nulls first", None),
    "op_set_union": (f"with {PT} select t as term from pt union select h from pt", None),
    "op_set_union_by_name": ("select r_name as name from region union all select n_name from nation", None),
    "op_set_intersect": ("select s_nationkey as k from supplier intersect select c_nationkey from customer", None),
    "op_set_intersect_all": ("select s_nationkey as k from supplier intersect all select c_nationkey from customer", None),
    "op_set_except": ("select p_name, p_type, p_brand from part except select p_name, p_type, p_brand from part where p_size > 10", None),
    "op_set_except_all": ("select p_name from part except all select p_name from part where p_size > 10", None),
    "op_distinct": ("select distinct lang, source from documents", None),
    "op_drop_duplicates": ("select md5(text) as digest, min(doc_id) as doc_id, count(*) as copies from documents group by md5(text)", None),
    "op_sample_hash": ("select doc_id from documents where conv(substr(md5(cast(doc_id as string)), 1, 8), 16, 10) % 100 = 0", "select doc_id from documents where ('0x' || substr(md5(cast(doc_id as varchar)), 1, 8))::bigint % 100 = 0"),
    "op_sample_stratified": ("select doc_id, lang from documents where conv(substr(md5(cast(doc_id as string)), 1, 8), 16, 10) % 100 < case lang when 'en' then 5 when 'fr' then 20 else 50 end", "select doc_id, lang from documents where ('0x' || substr(md5(cast(doc_id as varchar)), 1, 8))::bigint % 100 < case lang when 'en' then 5 when 'fr' then 20 else 50 end"),
    # functions
    "fn_string_norm": ("select p_partkey, translate(regexp_replace(trim(lower(concat('  ', p_name, '. '))), '[.]$', ''), 'aeiou', 'AEIOU') as x from part", None),
    "fn_string_split": ("select p_partkey, split(p_name, ' ')[1] as a, split_part(p_brand, '#', 2) as b from part", "select p_partkey, string_split(p_name, ' ')[2] as a, split_part(p_brand, '#', 2) as b from part"),
    "fn_string_extract_all": ("select page_id, array_join(regexp_extract_all(url, '([a-z]+)[.]', 1), ',') as x from pages", "select page_id, array_to_string(regexp_extract_all(url, '([a-z]+)[.]', 1), ',') as x from pages"),
    "fn_string_position": ("select p_partkey, cast(position(' ' in p_name) as bigint) as a, left(p_name, 3) as b, right(p_name, 3) as c from part", None),
    "fn_string_pad": ("select p_partkey, lpad(p_type, 10, '*') as a, rpad(p_type, 10, '-') as b, repeat('x', 3) as c, reverse(p_name) as d from part", None),
    "fn_string_overlay": ("select p_partkey, overlay(p_name placing '##' from 2 for 3) as x from part", "select p_partkey, left(p_name, 1) || '##' || substr(p_name, 5) as x from part"),
    "fn_string_soundex": ("select p_partkey, soundex(split(p_name, ' ')[1]) as x from part", SOUNDEX),
    "fn_string_initcap": ("select p_partkey, initcap(p_name) as x from part", "select p_partkey, array_to_string(list_transform(string_split(p_name, ' '), lambda w: upper(w[1]) || w[2:]), ' ') as x from part"),
    "fn_string_levenshtein": ("select a.n_nationkey as a, b.n_nationkey as b, cast(levenshtein(a.n_name, b.n_name) as bigint) as d from nation a join nation b on a.n_nationkey < b.n_nationkey", None),
    "fn_url": ("select page_id, parse_url(url, 'HOST') as h, parse_url(url, 'PATH') as p, parse_url(url, 'QUERY') as q from pages", "select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as h, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) as p, nullif(regexp_extract(url, '[?]([^#]*)', 1), '') as q from pages"),
    "fn_hash": ("select doc_id, md5(text) as a, sha2(text, 256) as b from documents", "select doc_id, md5(text) as a, sha256(text) as b from documents"),
    "fn_math": ("select p_partkey, round(ln(p_size + 1), 6) as a, round(exp(p_size / 50.0D), 6) as b, power(p_size, 2) as c, pmod(p_partkey, 7) as d, round(sqrt(p_size), 6) as e from part", "select p_partkey, round(ln(p_size + 1), 6) as a, round(exp(p_size / 50.0::double), 6) as b, power(p_size, 2) as c, p_partkey % 7 as d, round(sqrt(p_size), 6) as e from part"),
    "fn_date": ("select o_orderkey, year(o_orderdate) as y, date_format(o_orderdate, 'yyyy-MM') as ym, datediff(date'1999-01-01', o_orderdate) as d, unix_seconds(cast(o_orderdate as timestamp)) as u from orders", "select o_orderkey, year(o_orderdate)::int as y, strftime(o_orderdate, '%Y-%m') as ym, datediff('day', o_orderdate::date, date '1999-01-01')::int as d, epoch(o_orderdate)::bigint as u from orders"),
    "fn_interval_decimal": ("select cast(sum(cast(o_totalprice as decimal(18,2))) as decimal(28,2)) as s, max(o_orderdate + interval 1 month) as m from orders", "select sum(cast(o_totalprice as decimal(18,2)))::decimal(28,2) as s, max(o_orderdate + interval 1 month) as m from orders"),
    "fn_array_hof": ("select p_partkey, array_join(transform(filter(split(p_name, ' '), w -> length(w) > 3), w -> upper(w)), '|') as a, exists(split(p_name, ' '), w -> w = 'red') as b, forall(split(p_name, ' '), w -> length(w) > 2) as c, aggregate(split(p_name, ' '), 0L, (acc, w) -> acc + length(w)) as d from part", "select p_partkey, array_to_string(list_transform(list_filter(string_split(p_name, ' '), lambda w: length(w) > 3), lambda w: upper(w)), '|') as a, list_contains(string_split(p_name, ' '), 'red') as b, len(list_filter(string_split(p_name, ' '), lambda w: length(w) <= 2)) = 0 as c, list_sum(list_transform(string_split(p_name, ' '), lambda w: length(w)))::bigint as d from part"),
    "fn_array_sets": ("select p_partkey, array_join(array_sort(array_union(split(p_name, ' '), array(lower(p_type)))), '|') as u, array_join(array_except(split(p_name, ' '), array('red')), '|') as e, arrays_overlap(split(p_name, ' '), array('old', 'new')) as o, cast(array_position(split(p_name, ' '), 'gear') as bigint) as pos from part", "select p_partkey, array_to_string(list_sort(list_distinct(list_concat(string_split(p_name, ' '), [lower(p_type)]))), '|') as u, array_to_string(list_filter(string_split(p_name, ' '), lambda w: w <> 'red'), '|') as e, list_has_any(string_split(p_name, ' '), ['old', 'new']) as o, coalesce(list_position(string_split(p_name, ' '), 'gear'), 0)::bigint as pos from part"),
    "fn_array_vector": ("select vec_id, round(sqrt(aggregate(embedding, 0D, (a, x) -> a + cast(x as double) * x)), 4) as norm, cast(size(embedding) as bigint) as n from embeddings", "select vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::double * x))), 4) as norm, len(embedding)::bigint as n from embeddings"),
    "fn_array_explode": ("select p_partkey, pos, w from part lateral view posexplode(split(p_name, ' ')) e as pos, w", "select p_partkey, (u.i - 1)::int as pos, string_split(p_name, ' ')[u.i] as w from part, unnest(range(1, len(string_split(p_name, ' ')) + 1)) as u(i)"),
    "fn_map": ("select y, array_join(transform(array_sort(map_entries(map_filter(map_from_entries(collect_list(struct(x, n))), (k, v) -> v > 1))), e -> concat(e.key, '=', e.value)), ';') as m from (select x, y, count(*) as n from (select p_name as x, p_type as y from part) a group by x, y) b group by y", "select y, coalesce(string_agg(x || '=' || n, ';' order by x) filter (where n > 1), '') as m from (select x, y, count(*) as n from (select p_name as x, p_type as y from part) a group by x, y) b group by y"),
    "fn_json": ("select event_id, cast(get_json_object(props, '$.k') as bigint) as k, from_json(props, 'k long').k as k2 from events", "select event_id, (props->>'$.k')::bigint as k, (props->>'$.k')::bigint as k2 from events"),
    "fn_variant": ("select event_id, variant_get(parse_json(props), '$.k', 'bigint') as k from events", "select event_id, (props->>'$.k')::bigint as k from events"),
    "fn_conditional": ("select p_partkey, coalesce(nullif(p_type, 'PROMO'), 'none') as a, case when p_size > 25 then 'L' else 'S' end as b, greatest(p_size, 25) as c, least(p_size, 25) as d, try_cast(split_part(p_brand, '#', 2) as int) as e from part", None),
    # SQL surface
    "sql_cte": (f"with {PT}, top as (select t, max(fr) as m from pt group by t) select pt.t, pt.h, pt.fr from pt join top on pt.t = top.t and pt.fr = top.m", None),
    "sql_recursive": (
        "with recursive chain(k, depth) as (select cast(0 as bigint) as k, 0 as depth union all select k * 2 + 1, depth + 1 from chain where depth < 10) select k, depth from chain",
        "with recursive chain(k, depth) as (select 0::bigint as k, 0 as depth union all select k * 2 + 1, depth + 1 from chain where depth < 10) select k, depth from chain",
    ),
    # measures on the surrogate and planted truth
    "w29_aggregate_scale": (f"with {TUP} select t, h, fr, pid, pld from tup", None),
}


def query(name: str) -> Callable[[SparkSession, str], DataFrame]:
    sql = Q[name][0]
    used = [t for t in TABLES if re.search(rf"\b(from|join|,)\s+{t}\b", sql)]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        if not used:
            return spark.sql(sql)
        bound = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in used}
        # braces mark bound tables for Spark's SQL formatter
        text = re.sub(r"\b(from|join|,)(\s+)(" + "|".join(used) + r")\b", r"\1\2{\3}", sql)
        return spark.sql(text, **bound)

    run.__name__ = name
    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: query(name) for name in Q}


def oracle_sql() -> dict[str, str]:
    return {name: spark if duck is None else duck for name, (spark, duck) in Q.items()}
