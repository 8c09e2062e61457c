"""Noun phrases next to a cue, read off the tag string, and list expansion."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel import tagger
from hyperrel.catalog import all_patterns
from hyperrel.text import computed

WINDOW = 16
GAP = tuple(p.no for p in all_patterns() if p.before), tuple(p.no for p in all_patterns() if p.after or p.form == "adjacent")


def _times(most: int | None) -> str:
    return "*" if most is None else f"{{0,{most}}}"


def left_regex(max_pre: int | None = None, max_prep: int = 1) -> str:
    """Premodifiers and head, then prepositional groups; the phrase ends at the cue."""
    return f"([NJSP]{_times(max_pre)}N)((?:I[DM]*[JSPGNC]*N){{0,{max_prep}}})$"


def right_regex(max_pre: int | None = None, max_post: int | None = None) -> str:
    """Determiners, degree words and numbers are skipped; a postmodifier never ends in a preposition or determiner."""
    return f"^([DMC]*)([NJSP]{_times(max_pre)}N)([JSPGNICD]{_times(None if max_post is None else max_post - 1)}[JSPGNC])?"


LEFT, RIGHT = left_regex(), right_regex()
#: what lies between an opening and a cue, and between a cue and a closing, is one phrase
LEFT_GAP, RIGHT_GAP = "^[DMC]*" + LEFT, RIGHT + "$"
LIST = " (?:, and|, or|,|and|or) "
COLLECTIVE = tuple("variety number range set group list series collection kind type sort form couple lot array selection class family bunch pair majority plethora host multitude".split())
NP = "struct<pre:string,head:string,post:string>"


def _join(tokens: Column, start: Column, n: Column) -> Column:
    return F.array_join(F.slice(tokens, start, n), " ")


def noun_phrase(words: Column, side: str, tags: Column | None = None, max_pre: int | None = None, max_post: int | None = None, max_prep: int = 1) -> Column:
    """struct(pre, head, post) of the phrase that ends (side='left') or starts (side='right') at the cue; null if none.

    words: array of tokens, cut to the WINDOW nearest to the cue by `near`."""
    tags = tagger.tags(words) if tags is None else tags
    if side == "left":
        regex = left_regex(max_pre, max_prep)
        a, b = F.length(F.regexp_extract(tags, regex, 1)), F.length(F.regexp_extract(tags, regex, 2))
        first = F.size(words) - a - b + 1
    else:
        regex = right_regex(max_pre, max_post)
        skip = F.length(F.regexp_extract(tags, regex, 1))
        a, b = F.length(F.regexp_extract(tags, regex, 2)), F.length(F.regexp_extract(tags, regex, 3))
        first = skip + 1
    made = F.struct(_join(words, first, a - 1).alias("pre"), F.element_at(words, first + a - 1).alias("head"), _join(words, first + a, b).alias("post"))
    return F.when(a > 0, made)


def adjacent_words(words: Column, side: str) -> Column:
    """Baseline without tags: the word next to the cue."""
    w = F.element_at(words, -1 if side == "left" else 1)
    return F.when(F.size(words) > 0, F.struct(F.lit("").alias("pre"), w.alias("head"), F.lit("").alias("post")))


def near(context: Column, side: str) -> Column:
    words = F.filter(F.split(context, " "), lambda w: w != "")
    return F.slice(words, F.greatest(F.size(words) - WINDOW + 1, F.lit(1)), WINDOW) if side == "left" else F.slice(words, 1, WINDOW)


def items(context: Column, side: str, most: int | None = None) -> Column:
    """List members of a context, nearest to the cue first; all of them without `most`."""
    parts = F.split(F.concat(F.lit(" "), context, F.lit(" ")), LIST)
    parts = F.reverse(parts) if side == "left" else parts
    return parts if most is None else F.slice(parts, 1, most)


def last_noun(np: Column) -> Column:
    """The phrase of the last noun: a prepositional group becomes the phrase itself."""
    w = F.split(np["post"], " ")
    inner = F.filter(F.slice(w, 2, F.greatest(F.size(w) - 2, F.lit(0))), lambda x: tagger.tag_of(x) != "D")
    made = F.struct(F.array_join(inner, " ").alias("pre"), F.element_at(w, -1).alias("head"), F.lit("").alias("post"))
    return F.when((np["post"] != "") & (tagger.tag_of(F.element_at(w, 1)) == "I") & (F.size(w) > 1), made).otherwise(np)


def resolve_complex(np: Column, policy: str = "first", collective: tuple[str, ...] = COLLECTIVE) -> Column:
    """Array of the readings of a phrase in front of a cue. A leading collective noun always goes, with its preposition;
    otherwise 'first' keeps the first noun, 'last' takes the last, 'both' gives both; 'off' changes nothing."""
    if policy == "off":
        return F.array(np)
    last = last_noun(np)
    other = {"first": F.array(np), "last": F.array(last), "both": F.array_distinct(F.array(np, last))}[policy]
    return F.when(np["head"].isin(*collective), F.array(last)).otherwise(other)


def in_gap(hits: DataFrame, tags: Callable[[Column], Column] = tagger.tags) -> DataFrame:
    """Without the hits of two-part patterns whose parts have more, or something else, than one phrase between them."""

    def fills(context: str, side: str, regex: str) -> Column:
        words = F.filter(F.split(context, " "), lambda w: w != "")
        return (F.size(words) <= WINDOW) & tags(near(F.col(context), side)).rlike(regex)

    left, right = GAP
    ok = F.when(F.col("pattern_no").isin(*left), fills("left_ctx", "left", LEFT_GAP)).when(F.col("pattern_no").isin(*right), fills("right_ctx", "right", RIGHT_GAP))
    return hits.where(F.coalesce(ok, F.lit(True)))


def occurrences(hits: DataFrame, expand_lists: bool = True, max_items: int | None = None, policy: str = "first", phrases: str = "tags", max_pre: int | None = None, max_post: int | None = None, max_prep: int = 1, tags: Callable[[Column], Column] | None = None) -> DataFrame:
    """Hits to occurrences: (…, pattern_id, pattern_no, hit_no, item_no, t_pre, t_head, t_post, h_pre, h_head, h_post).

    max_pre, max_post, max_prep: premodifiers, postmodifiers behind a cue and prepositional groups in front of one, at most.
    tags: a function from an array of tokens to its tag letters, instead of the lexicon."""
    limits, tags = (max_pre, max_post, max_prep), tags or tagger.tags
    if phrases == "tags":
        hits = in_gap(hits, tags)
    before = F.col("slot_order") == "xy"  # the hyponym stands in front of the cue
    lists = F.lit(expand_lists) & F.col("listed")

    def np(df: DataFrame, name: str, left: Column) -> DataFrame:
        """Adds the phrase of the words in column {name}_words."""
        words = F.col(f"{name}_words")
        if phrases != "tags":
            return computed(df, **{name: F.when(left, adjacent_words(words, "left")).otherwise(adjacent_words(words, "right"))}).where(F.col(name).isNotNull())
        df = computed(df, **{f"{name}_tags": tags(words)}) if tags is tagger.tags else df.withColumn(f"{name}_tags", tags(words))
        t = F.col(f"{name}_tags")
        return computed(df, **{name: F.when(left, noun_phrase(words, "left", t, *limits)).otherwise(noun_phrase(words, "right", t, *limits))}).where(F.col(name).isNotNull())

    x_items = F.when(lists & before, items(F.col("left_ctx"), "left", max_items)).when(lists, items(F.col("right_ctx"), "right", max_items)).otherwise(F.when(before, F.array("left_ctx")).otherwise(F.array("right_ctx")))
    y_words = F.when(before, near(F.col("right_ctx"), "right")).otherwise(near(F.col("left_ctx"), "left"))
    base = np(computed(hits, x_items=x_items, y_words=y_words), "y", ~before)
    keep = [c for c in hits.columns if c not in ("left_ctx", "right_ctx", "slot_order", "listed")]
    one = base.select(*keep, "slot_order", "y", F.posexplode(F.coalesce("x_items", F.array().cast("array<string>"))).alias("item_no", "x_text"))
    one = computed(one, x_words=F.when(before, near(F.col("x_text"), "left")).otherwise(near(F.col("x_text"), "right")))
    one = np(one, "x", before)
    # only the phrase in front of the cue is read again
    front = computed(one, front=resolve_complex(F.when(before, F.col("x")).otherwise(F.col("y")), policy))
    ready = front.select(*keep, "item_no", before.alias("hyponym_first"), "x", "y", F.explode("front").alias("front"))
    t, h = F.when(F.col("hyponym_first"), F.col("front")).otherwise(F.col("x")), F.when(F.col("hyponym_first"), F.col("y")).otherwise(F.col("front"))
    ready = computed(ready, t=t, h=h)
    return ready.select(*keep, "item_no", *[F.col(f"{s}.{k}").alias(f"{s}_{k}") for s in "th" for k in ("pre", "head", "post")])
