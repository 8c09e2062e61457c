"""A lexicon tagger: one letter a token. N noun, J adjective, S superlative, P past participle, G gerund, I preposition,
C number, D determiner or quantifier, K conjunction, Z comma, M degree word, O anything else. Total and deterministic."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

CLOSED = {
    "D": "the a an this that these those each every either neither both all some any no another certain several many various other such few different my your his her its our their",
    "I": "of in on at by with from for to into onto over under between among through during about against without within across behind beyond near since until upon per via than as like",
    "K": "and or but nor so yet",
    "M": "most least more less very",
    "O": "is was are were be been being am has have had do does did will would can could may might shall should must not it he she they we you i him them us me who whom which what when where why how if because while then there here also only just too ever never often always usually mainly mostly notably particularly principally especially including except e.g. i.e. whether compared compare",
    "J": "red blue green black white small large big new old good bad hot cold fast slow light dark young high low long short great little same own useful fine smooth rough shiny dull heavy cheap basic",
    "S": "best worst",
    "C": "one two three four five six seven eight nine ten hundred thousand million",
}
WORDS = {w: tag for tag, ws in CLOSED.items() for w in ws.split()}
#: (regex, tag), first match wins
RULES = (("^,$", "Z"), ("^[^a-z0-9\\x{80}-\\x{10FFFF}]+$", "O"), ("^[0-9][0-9.,]*$", "C"), ("^[a-z]{3,}ing$", "G"), ("^[a-z]{3,}ed$", "P"), ("^[a-z]{2,}est$", "S"), ("^[a-z]{3,}(ous|ful|able|ible|ive|ic)$", "J"), ("^[a-z]{3,}ly$", "O"))


def tag_of(token: Column) -> Column:
    by: dict[str, list[str]] = {}
    for w, t in WORDS.items():
        by.setdefault(t, []).append(w)
    out = F.when(F.lit(False), F.lit("N"))
    for t, ws in by.items():
        out = out.when(token.isin(*ws), F.lit(t))  # a constant set, looked up by hash
    for regex, tag in RULES:
        out = out.when(token.rlike(regex), F.lit(tag))
    return out.otherwise(F.lit("N"))


def tags(tokens: Column) -> Column:
    """The tag string of an array of tokens."""
    return F.array_join(F.transform(tokens, tag_of), "")


#: Letters of the Penn Treebank tags; what is not listed is O.
PENN = {"NN": "N", "NNS": "N", "NNP": "N", "NNPS": "N", "JJ": "J", "JJR": "J", "JJS": "S", "VBN": "P", "VBG": "G", "IN": "I", "CD": "C", "DT": "D", "PDT": "D", "CC": "K", ",": "Z", "RBR": "M", "RBS": "M"}


def external(load: Callable[[], Callable[[list[str]], list[str]]]) -> Callable[[Column], Column]:
    """A tag function of an outside model for `pipeline.options(tags=…)`. load() runs once a worker and gives a function from
    the tokens of a phrase to their Penn tags; batches come by Arrow."""

    @F.pandas_udf("string")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        model = load()
        for s in batches:
            yield s.map(lambda ws: None if ws is None else "".join(PENN.get(t, "O") for t in model(list(ws))))

    return run


def tag_word(token: str) -> str:
    """The same for one token in Python."""
    import re

    if token in WORDS:
        return WORDS[token]
    for regex, tag in RULES:
        if re.search(regex.replace("\\x{80}-\\x{10FFFF}", "\x80-\U0010ffff"), token):
            return tag
    return "N"
