"""DuckDB text of the whole extraction: all patterns, lists, complex phrases, with the switches of the pipeline."""

from __future__ import annotations

from hyperrel import chunk, match, normalize, tagger, text
from hyperrel.catalog import Pattern, all_patterns

COPULA = ("p8", "p8b", "p8c", "p8d")
DOCS = "select doc_id as doc_key, coalesce(source, '') as pld, text as body from documents"
ONCE = f"select * from ({DOCS}) a where doc_key in (select min(doc_key) from ({DOCS}) b group by md5(body))"
PHRASE = ["t_pre", "t_head", "t_post", "h_pre", "h_head", "h_post"]


def _q(x: str) -> str:
    return "'" + x.replace("'", "''") + "'"


def _sub(x: str, pattern: str, to: str) -> str:
    return f"regexp_replace({x}, {_q(pattern)}, {_q(to.replace('$', chr(92)))}, 'g')"


def sentences(pages: str = DOCS, mode: str = "split", z: str = "") -> str:
    """CTEs ending in {z}sn (doc_key, pld, sent_no, sentence)."""
    masked = "l"
    for regex, to in text.ABBREVIATIONS:
        masked = _sub(masked, regex, to)
    parts = f"regexp_split_to_array({masked}, '[.!?]+[ \\t\\r]+|[.!?]+$')"
    parts = {"split": parts, "off": "[l]", "long_only": f"case when length(l) > 100000 then {parts} else [l] end"}[mode]
    return f"""{z}pg as ({pages}),
{z}l1 as (select doc_key, pld, flatten(list_transform(string_split(body, chr(10)), lambda l: {parts})) as ss from {z}pg where body is not null),
{z}l3 as (select doc_key, pld, unnest(range(len(ss))) as sent_no, unnest(ss) as x from {z}l1),
{z}l4 as (select doc_key, pld, sent_no, trim(regexp_replace(replace(x, {_q(text.MASK)}, '.'), '[ \\t\\r]+', ' ', 'g'), ' ') as sentence from {z}l3),
{z}sn as materialized (select * from {z}l4 where sentence <> '')"""


def _tag(w: str) -> str:
    by: dict[str, list[str]] = {}
    for word, tag in tagger.WORDS.items():
        by.setdefault(tag, []).append(word)
    known = " ".join(f"when {w} in ({', '.join(map(_q, ws))}) then '{t}'" for t, ws in by.items())
    rules = " ".join(f"when regexp_matches({w}, {_q(r)}) then '{t}'" for r, t in tagger.RULES)
    return f"case {known} {rules} else 'N' end"


def _tags(words: str) -> str:
    return f"array_to_string(list_transform({words}, lambda w: {_tag('w')}), '')"


def _norm(x: str) -> str:
    x = _sub(_sub(f"lower({x})", "^[^\\p{L}\\p{N}]+", ""), "[^\\p{L}\\p{N}']+$", "")
    x = _sub(_sub(x, '["“”„«»`]', ""), "[’‘]", "'")
    x = _sub(x, "([\\p{L}])'(s?)( |$)", "$1‵$2$3")
    x = f"replace(replace({x}, '''', ''), '‵', '''')"
    x = _sub(x, "[.!?:;,]+( |$)", "$1")
    x = _sub(x, "(\\p{L})[.!?:;,]+(\\p{L})", "$1 $2")
    return f"trim({_sub(x, ' +', ' ')}, ' ')"


def _lemma(x: str) -> str:
    irregular = " ".join(f"when w = {_q(a)} then {_q(b)}" for a, b in normalize.IRREGULAR.items())
    word = f"case {irregular} when regexp_matches(w, '^.{{2,}}ies$') then regexp_replace(w, 'ies$', 'y') when regexp_matches(w, '(sses|xes|ches|shes)$') then regexp_replace(w, 'es$', '') when regexp_matches(w, '^.{{2,}}[^sui]s$') then regexp_replace(w, 's$', '') else w end"
    return f"case when {x} = '' then {x} else array_to_string(list_transform(string_split({x}, ' '), lambda w: {word}), ' ') end"


def _one(p: Pattern, z: str) -> str:
    """(…, pattern_no, pattern_id, slot_order, listed, hit_no, l, r): the hits of one pattern."""
    s, longer = "s", match.HIDES.get(p.cue, ())
    for x in longer:
        s = f"replace({s}, {_q(f' {x} ')}, {_q(' ' + x.replace(' ', match.HIDDEN) + ' ')})"
    literal = match._literal(p)
    pieces = f"string_split({s}, {_q(match.separator(p))})" if literal else f"regexp_split_to_array({s}, {_q(match.separator(p))})"
    has = f"contains(s, {_q(match.separator(p))})" if literal else f"regexp_matches(s, {_q(match.separator(p))})"
    show = (lambda x: f"replace({x}, {_q(match.HIDDEN)}, ' ')") if longer else (lambda x: x)
    ok, l, r = f"regexp_matches(l, {_q(match.ENDS)}) and regexp_matches(r, {_q(match.STARTS)})", "l", "r"
    if p.before:
        ok, l = f"{ok} and regexp_matches(l, {_q(match.opening(p))})", f"regexp_extract(l, {_q(match.opening(p))}, 1)"
    if p.after:
        ok, r = f"{ok} and regexp_matches(r, {_q(match.closing(p))})", f"regexp_extract(r, {_q(match.closing(p))}, 1)"
    if p.form == "adjacent":
        ok = f"regexp_matches(l, {_q(match.SPLIT_LAST)}) and not regexp_matches(r, {_q(match.STARTS)})"
        part = lambda k: f"case when regexp_matches(l, {_q(match.SPLIT_ADJACENT)}) then regexp_extract(l, {_q(match.SPLIT_ADJACENT)}, {k}) else regexp_extract(l, {_q(match.SPLIT_LAST)}, {k}) end"
        l, r = f"regexp_replace({part(1)}, {_q(match.EDGE_LEFT)}, '')", part(2)
    if p.id == "p40":
        ok += " and not regexp_matches(l, '(?:^| )such(?: [^ ]+){1,6}$')"
    return f"""select doc_key, pld, sent_no, {p.no} as pattern_no, {_q(p.id)} as pattern_id, {_q(p.order)} as slot_order, {str(p.listed).lower()} as listed, i - 1 as hit_no, {l} as l, {r} as r from (
 select * exclude (pieces), trim(regexp_replace({show('pieces[i]')}, {_q(match.EDGE_LEFT)}, ''), ' ') as l, trim(regexp_replace({show('pieces[i + 1]')}, {_q(match.EDGE_RIGHT)}, ''), ' ') as r from (
 select *, unnest(range(1, len(pieces))) as i from (select doc_key, pld, sent_no, {pieces} as pieces from {z}sp where {has}) a) b) c where {ok}"""


def _phrase(words: str, tags: str, side: str, phrases: str) -> str:
    """A struct (pre, head, post), or null."""
    if phrases != "tags":
        at = f"{words}[-1]" if side == "left" else f"{words}[1]"
        return f"case when len({words}) > 0 then {{'pre': '', 'head': {at}, 'post': ''}} end"
    regex, k = (chunk.LEFT, 1) if side == "left" else (chunk.RIGHT, 2)
    n = lambda i: f"length(regexp_extract({tags}, {_q(regex)}, {i}))"
    a, b = n(k), n(k + 1)
    first = f"(len({words}) - {a} - {b} + 1)" if side == "left" else f"({n(1)} + 1)"
    join = lambda lo, hi: f"array_to_string({words}[{lo}:{hi}], ' ')"
    return f"case when {a} > 0 then {{'pre': {join(first, f'{first} + {a} - 2')}, 'head': {words}[{first} + {a} - 1], 'post': {join(f'{first} + {a}', f'{first} + {a} + {b} - 1')}}} end"


def _near(ctx: str, side: str) -> str:
    w = f"list_filter(string_split({ctx}, ' '), lambda w: w <> '')"
    return f"{w}[-{chunk.WINDOW}:]" if side == "left" else f"{w}[1:{chunk.WINDOW}]"


def occurrences(ids: tuple[str, ...] | None = None, pages: str = DOCS, sentence_dedup: bool = True, domain_dedup: bool = True, max_entity_chars: int | None = 50, steps: bool = True, lemma: bool = True, policy: str = "first", phrases: str = "tags", mode: str = "split", z: str = "") -> str:
    """CTEs ending in {z}occ (doc_key, pld, sent_no, pattern_no, pattern_id, hit_no, item_no, t_pre … h_post)."""
    found = [_one(p, z) for p in all_patterns(ids=ids)]
    spaced = "trim(regexp_replace(regexp_replace(lower(sentence), '([,;:()\"!?])', ' \\1 ', 'g'), ' +', ' ', 'g'), ' ')"
    once = f"(select m.d as doc_key, pld, m.n as sent_no, sentence from (select pld, sentence, min({{'d': doc_key, 'n': sent_no}}) as m from {z}sn group by pld, sentence) a)" if sentence_dedup else f"{z}sn"
    nos = lambda k: ", ".join(map(str, chunk.GAP[k]))
    size = lambda c: f"len(list_filter(string_split({c}, ' '), lambda w: w <> '')) <= {chunk.WINDOW}"
    gap = "true"
    if phrases == "tags":
        gap = f"case when pattern_no in ({nos(0)}) then {size('l')} and regexp_matches({_tags(_near('l', 'left'))}, {_q(chunk.LEFT_GAP)}) when pattern_no in ({nos(1)}) then {size('r')} and regexp_matches({_tags(_near('r', 'right'))}, {_q(chunk.RIGHT_GAP)}) else true end"
    members = lambda c: f"regexp_split_to_array(' ' || {c} || ' ', {_q(chunk.LIST)})"
    two = lambda name, left: f"case when {left} then {_phrase(name + '_w', name + '_g', 'left', phrases)} else {_phrase(name + '_w', name + '_g', 'right', phrases)} end"
    words = lambda c, left: f"case when {left} then {_near(c, 'left')} else {_near(c, 'right')} end"
    inner = f"array_to_string(list_filter(f_w[2:len(f_w) - 1], lambda w: ({_tag('w')}) <> 'D'), ' ')"
    last = f"case when front.post <> '' and ({_tag('f_w[1]')}) = 'I' and len(f_w) > 1 then {{'pre': {inner}, 'head': f_w[-1], 'post': ''}} else front end"
    chosen = f"case when front.head in ({', '.join(map(_q, chunk.COLLECTIVE))}) then {last} else {last if policy == 'last' else 'front'} end"
    raw_key = ", ".join(["pld", *PHRASE, "pattern_no", "pattern_id"])
    o2 = f"select m.d as doc_key, m.s as sent_no, m.h as hit_no, m.i as item_no, {raw_key} from (select {raw_key}, min({{'d': doc_key, 's': sent_no, 'p': pattern_no, 'h': hit_no, 'i': item_no}}) as m from {z}o0 group by {raw_key}) a" if domain_dedup else f"select * from {z}o0"
    norm, lem = (_norm if steps else lambda c: c), (_lemma if lemma and steps else lambda c: c)
    whole = lambda s: f"array_to_string(list_filter([{s}_pre, {s}_head, {s}_post], lambda v: v <> ''), ' ')"
    limit = f"length({whole('t')}) <= {max_entity_chars} and length({whole('h')}) <= {max_entity_chars}" if max_entity_chars is not None else "true"
    part = lambda np, k: f"case when xy then {np[0]}.{k} else {np[1]}.{k} end"
    return f"""{sentences(pages, mode, z)},
{z}sp as materialized (select doc_key, pld, sent_no, ' ' || {spaced} || '  ' as s from {once}),
{z}h0 as ({' union all '.join(found)}),
{z}h1 as (select *, slot_order = 'xy' as xy from {z}h0 where {gap}),
{z}h2 as (select *, case when listed and xy then list_reverse({members('l')}) when listed then {members('r')} when xy then [l] else [r] end as xs, {words("case when xy then r else l end", 'not xy')} as y_w from {z}h1),
{z}h3 as (select *, {_tags('y_w')} as y_g from {z}h2),
{z}h4 as (select *, unnest(range(len(xs))) as item_no, unnest(xs) as x_t from (select *, {two('y', 'not xy')} as y from {z}h3) a where y is not null),
{z}h5 as (select *, {words('x_t', 'xy')} as x_w from {z}h4),
{z}h6 as (select *, {_tags('x_w')} as x_g from {z}h5),
{z}h7 as (select *, case when xy then x else y end as front from (select *, {two('x', 'xy')} as x from {z}h6) a where x is not null),
{z}h8 as (select *, {chosen} as f from (select *, string_split(front.post, ' ') as f_w from {z}h7) a),
{z}o0 as (select doc_key, pld, sent_no, pattern_no, pattern_id, hit_no, item_no, {', '.join(f"{part(('f', 'x'), k)} as t_{k}" for k in ('pre', 'head', 'post'))}, {', '.join(f"{part(('y', 'f'), k)} as h_{k}" for k in ('pre', 'head', 'post'))} from {z}h8),
{z}o2 as ({o2}),
{z}o3 as (select doc_key, pld, sent_no, pattern_no, pattern_id, hit_no, item_no, {', '.join(f'{norm(c)} as {c}' for c in PHRASE)} from {z}o2),
{z}o4 as (select * from {z}o3 where {limit}),
{z}o5 as (select doc_key, pld, sent_no, pattern_no, pattern_id, hit_no, item_no, {', '.join(f'{lem(c)} as {c}' for c in PHRASE)} from {z}o4),
{z}occ as materialized (select * from {z}o5 where t_head <> '' and h_head <> '')"""


def tuples(z: str = "", **options) -> str:
    return occurrences(z=z, **options) + f""",
{z}tup as (select t_head as t, h_head as h, count(*) as fr, count(distinct pattern_no) as pid, count(distinct pld) as pld from {z}occ group by t_head, h_head)"""
