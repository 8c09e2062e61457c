"""Pattern matching: sentences to hits with the text on either side of each cue.

Engines agree row by row ('auto' takes 'alternation' for up to NATIVE_PATTERNS patterns and 'arrow' beyond, whose plan
doesn't grow with the catalog; sentences without any cue never reach Python): 'cue_split' compiles the whole catalog into
one projection (one scan, no join); 'alternation' adds a prefilter by one regex over all cues in front of the same
projection; 'nested_loop' joins every sentence with the broadcast catalog; 'arrow' runs a Python matcher over Arrow batches.

Cues are read in lower case; what lies between an opening and a cue, or a cue and a closing, may have any length, and must
be one phrase (`chunk` looks at that)."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel import text
from hyperrel.catalog import Pattern

NATIVE_PATTERNS = 8
#: Longer cues that hide a shorter one at the same place.
HIDES = {"as": ("such as",), "like": ("like other", "which look like", "which sound like"), "is a": (), "types": ()}
HIDDEN = "‗"
EDGE_LEFT, EDGE_RIGHT = '[ ,"]+$', '^[ "]+'
ENDS, STARTS = "[\\p{L}\\p{N}.]$", "^[\\p{L}\\p{N}]"
SPLIT_ADJACENT = "^(.*) (?:, the|, an|, a|the|an|a|,) ([^ ].*)$"
SPLIT_LAST = "^(.*) ([^ ]+)$"
HIT = "array<struct<pattern_no:int,pattern_id:string,slot_order:string,listed:boolean,hit_no:int,left_ctx:string,right_ctx:string>>"


def separator(p: Pattern) -> str:
    return f" {p.cue} "


def opening(p: Pattern) -> str:
    return f"^(?:.* )?(?:{p.before}) ([^ ].*)$"


def closing(p: Pattern) -> str:
    return f"^(.*?[^ ]) {p.after}(?: .*)?$"


def prefilter(cues: tuple[Pattern, ...]) -> str:
    return " (?:" + "|".join(sorted({p.cue for p in cues}, key=lambda c: (-len(c), c))) + ") "


def _literal(p: Pattern) -> str | None:
    return p.cue if re.fullmatch("[a-z, ]+", p.cue) else None


def _hits(s: Column, p: Pattern, suppress: bool) -> Column:
    masked = s
    if suppress:
        for longer in HIDES.get(p.cue, ()):
            masked = F.replace(masked, F.lit(f" {longer} "), F.lit(f" {longer.replace(' ', HIDDEN)} "))
    show = lambda x: F.replace(x, F.lit(HIDDEN), F.lit(" ")) if suppress and HIDES.get(p.cue) else x
    pieces = F.split(masked, separator(p), -1)

    def hit(i: Column) -> Column:
        left = F.trim(F.regexp_replace(show(F.element_at(pieces, i)), EDGE_LEFT, ""))
        right = F.trim(F.regexp_replace(show(F.element_at(pieces, i + 1)), EDGE_RIGHT, ""))
        ok = left.rlike(ENDS) & right.rlike(STARTS)
        if p.before:
            ok = ok & left.rlike(opening(p))
            left = F.regexp_extract(left, opening(p), 1)
        if p.after:
            ok = ok & right.rlike(closing(p))
            right = F.regexp_extract(right, closing(p), 1)
        if p.form == "adjacent":
            whole = left
            ok = whole.rlike(SPLIT_LAST) & ~right.rlike(STARTS)
            left = F.regexp_replace(F.when(whole.rlike(SPLIT_ADJACENT), F.regexp_extract(whole, SPLIT_ADJACENT, 1)).otherwise(F.regexp_extract(whole, SPLIT_LAST, 1)), EDGE_LEFT, "")
            right = F.when(whole.rlike(SPLIT_ADJACENT), F.regexp_extract(whole, SPLIT_ADJACENT, 2)).otherwise(F.regexp_extract(whole, SPLIT_LAST, 2))
        if p.id == "p40" and suppress:
            ok = ok & ~left.rlike("(?:^| )such(?: [^ ]+){1,6}$")
        return F.struct(F.lit(p.no).alias("pattern_no"), F.lit(p.id).alias("pattern_id"), F.lit(p.order).alias("slot_order"), F.lit(p.listed).alias("listed"), (i - 1).alias("hit_no"), F.when(ok, left).alias("left_ctx"), right.alias("right_ctx"))

    n = F.size(pieces)
    hits = F.when(n > 1, F.filter(F.transform(F.sequence(F.lit(1), n - 1), hit), lambda h: h["left_ctx"].isNotNull()))
    literal = _literal(p)
    if literal:
        hits = F.when(s.contains(f" {literal} "), hits)
    return F.coalesce(hits, F.array().cast(HIT))


def padded(sentence: Column) -> Column:
    """The form that is matched: lower case, one space between tokens, spaces around."""
    return F.concat(F.lit(" "), text.spaced(F.lower(sentence)), F.lit("  "))


def with_cue(sentences: DataFrame, catalog: tuple[Pattern, ...]) -> DataFrame:
    """The sentences that have any cue: a filter before whatever is costly."""
    return sentences.where(padded(F.col("sentence")).rlike(prefilter(catalog)))


def find(sentences: DataFrame, catalog: tuple[Pattern, ...], engine: str = "auto", suppress_overlap: bool = True) -> DataFrame:
    """Adds pattern_no, pattern_id, slot_order, listed, hit_no, left_ctx, right_ctx to (…, sentence), a row a hit."""
    if engine == "auto":
        engine = "alternation" if len(catalog) <= NATIVE_PATTERNS else "arrow"
    base = text.computed(sentences, s=padded(F.col("sentence")))
    cols = sentences.columns
    if engine == "arrow":
        base = base.where(F.col("s").rlike(prefilter(catalog)))
        return _arrow(base, cols, catalog, suppress_overlap)
    if engine == "nested_loop":
        spark = sentences.sparkSession
        table = spark.createDataFrame([(p.no, separator(p)) for p in catalog], "no int, sep string")
        pairs = base.join(F.broadcast(table), F.expr("s rlike sep"))
        case = F.array().cast(HIT)
        for p in catalog:
            case = F.when(F.col("no") == p.no, _hits(F.col("s"), p, suppress_overlap)).otherwise(case)
        return pairs.select(*cols, F.inline(case))
    if engine not in ("alternation", "cue_split"):
        raise ValueError("engine is alternation, cue_split, nested_loop or arrow")
    if engine == "alternation":
        base = base.where(F.col("s").rlike(prefilter(catalog)))
    return base.select(*cols, F.inline(F.flatten(F.array(*[_hits(F.col("s"), p, suppress_overlap) for p in catalog]))))


def match_python(s: str, catalog: tuple[Pattern, ...], suppress: bool = True) -> list[tuple]:
    """(pattern_no, id, order, listed, hit_no, left, right) of one padded sentence."""
    out = []
    word = lambda c: c.isalpha() or c.isnumeric()
    for p in catalog:
        m = s
        hides = HIDES.get(p.cue, ()) if suppress else ()
        for longer in hides:
            m = m.replace(f" {longer} ", f" {longer.replace(' ', HIDDEN)} ")
        literal = _literal(p)
        if literal and f" {literal} " not in m:
            continue
        pieces = re.split(separator(p), m)
        for i in range(len(pieces) - 1):
            left, right = (x.replace(HIDDEN, " ") if hides else x for x in pieces[i : i + 2])
            left, right = re.sub(EDGE_LEFT, "", left).strip(" "), re.sub(EDGE_RIGHT, "", right).strip(" ")
            if p.form == "adjacent":
                split = re.search(SPLIT_ADJACENT, left) or re.search(SPLIT_LAST, left)
                if not split or right and word(right[0]):
                    continue
                left, right = re.sub(EDGE_LEFT, "", split[1]), split[2]
            else:
                if not left or not right or not (word(left[-1]) or left[-1] == ".") or not word(right[0]):
                    continue
                if p.before:
                    found = re.search(opening(p), left)
                    if not found:
                        continue
                    left = found[1]
                if p.after:
                    found = re.search(closing(p), right)
                    if not found:
                        continue
                    right = found[1]
            if p.id == "p40" and suppress and re.search("(?:^| )such(?: [^ ]+){1,6}$", left):
                continue
            out.append((p.no, p.id, p.order, p.listed, i, left, right))
    return out


def _arrow(base: DataFrame, cols: list[str], catalog: tuple[Pattern, ...], suppress: bool) -> DataFrame:
    names = ["pattern_no", "pattern_id", "slot_order", "listed", "hit_no", "left_ctx", "right_ctx"]
    types = [pa.int32(), pa.string(), pa.string(), pa.bool_(), pa.int32(), pa.string(), pa.string()]
    gate = re.compile(prefilter(catalog))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, hits = [], []
            for r, s in enumerate(b.column("s").to_pylist()):
                if s and gate.search(s):
                    found = match_python(s, catalog, suppress)
                    rows += [r] * len(found)
                    hits += found
            kept = b.select(cols).take(pa.array(rows, pa.int64()))
            new = [pa.array([h[k] for h in hits], t) for k, t in enumerate(types)]
            yield pa.RecordBatch.from_arrays([*kept.columns, *new], [*cols, *names])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in base.select(cols).schema)
    return base.mapInArrow(run, schema + ", pattern_no int, pattern_id string, slot_order string, listed boolean, hit_no int, left_ctx string, right_ctx string")
