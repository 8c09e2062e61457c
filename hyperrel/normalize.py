"""Normalisation of phrases: case, quotes, punctuation, length, lemmas."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel.text import computed

PHRASE = [f"{s}_{k}" for s in "th" for k in ("pre", "head", "post")]
IRREGULAR = {"men": "man", "women": "woman", "children": "child", "people": "person", "mice": "mouse", "feet": "foot", "teeth": "tooth", "data": "datum", "criteria": "criterion", "media": "medium", "physics": "physic", "gases": "gas", "buses": "bus", "lenses": "lens"}


def case_trim(x: Column) -> Column:
    """i: lower case, no punctuation at the ends."""
    return F.regexp_replace(F.regexp_replace(F.lower(x), "^[^\\p{L}\\p{N}]+", ""), "[^\\p{L}\\p{N}']+$", "")


def quotes(x: Column, keep_genitive: bool = True) -> Column:
    """ii: no quotation marks and apostrophes, but for the genitive."""
    x = F.regexp_replace(x, '["“”„«»`]', "")
    x = F.regexp_replace(x, "[’‘]", "'")
    if keep_genitive:
        x = F.regexp_replace(x, "([\\p{L}])'(s?)( |$)", "$1‵$2$3")
    return F.replace(F.replace(x, F.lit("'"), F.lit("")), F.lit("‵"), F.lit("'"))


def inner_punct(x: Column, glued: str = "space") -> Column:
    """iii: no full stop, comma, colon and the like at word ends; between letters it becomes a space (or goes)."""
    x = F.regexp_replace(x, "[.!?:;,]+( |$)", "$1")
    x = F.regexp_replace(x, "(\\p{L})[.!?:;,]+(\\p{L})", "$1 $2" if glued == "space" else "$1$2")
    return F.trim(F.regexp_replace(x, " +", " "))


def lemma_word(w: Column) -> Column:
    """iv: singular of a noun by rule."""
    out = F.when(F.lit(False), w)
    for plural, single in IRREGULAR.items():
        out = out.when(w == plural, F.lit(single))
    out = out.when(w.rlike("^.{2,}ies$"), F.regexp_replace(w, "ies$", "y")).when(w.rlike("(sses|xes|ches|shes)$"), F.regexp_replace(w, "es$", ""))
    return out.when(w.rlike("^.{2,}[^sui]s$"), F.regexp_replace(w, "s$", "")).otherwise(w)


def lemma_python(w: str | None) -> str | None:
    """The same for one word in Python."""
    if w is None or w in IRREGULAR:
        return IRREGULAR.get(w)
    if re.search("^.{2,}ies$", w):
        return re.sub("ies$", "y", w)
    if re.search("(sses|xes|ches|shes)$", w):
        return re.sub("es$", "", w)
    return re.sub("s$", "", w) if re.search("^.{2,}[^sui]s$", w) else w


def fold(term: str) -> str:
    """A term as the store has it: lower case, single spaces, each word a lemma."""
    return " ".join(lemma_python(w) for w in term.lower().split())


def lemma(x: Column) -> Column:
    return F.when(x == "", x).otherwise(F.array_join(F.transform(F.split(x, " "), lemma_word), " "))


def normalize(occ: DataFrame, steps: tuple[str, ...] = ("i", "ii", "iii", "iv"), max_entity_chars: int | None = 50, keep_genitive: bool = True) -> DataFrame:
    """The steps in order; the length check stands between iii and iv; tuples without a head go."""
    text_steps = {"i": case_trim, "ii": lambda x: quotes(x, keep_genitive), "iii": inner_punct}

    def stage(df: DataFrame, changed: dict[str, Column]) -> DataFrame:
        out = computed(df, **{f"{c}__new": e for c, e in changed.items()})
        return out.select(*[F.col(f"{c}__new").alias(c) if c in changed else c for c in df.columns])

    for s in ("i", "ii", "iii"):
        if s in steps:
            occ = stage(occ, {c: text_steps[s](F.col(c)) for c in PHRASE})
    if max_entity_chars is not None:
        occ = occ.where((F.length(phrase("t")) <= max_entity_chars) & (F.length(phrase("h")) <= max_entity_chars))
    if "iv" in steps:
        occ = stage(occ, {c: lemma(F.col(c)) for c in PHRASE})
    return occ.where("t_head <> '' and h_head <> ''")


def phrase(side: str) -> Column:
    return F.concat_ws(" ", *[F.when(F.col(f"{side}_{k}") != "", F.col(f"{side}_{k}")) for k in ("pre", "head", "post")])
