"""The 63 lexico-syntactic patterns: id, slot order, cue words, precision, family."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SUPERLATIVE = "(?:[a-z]+est|best|worst|most [a-z]+|least [a-z]+)"
SHORT = "(?:[a-z]+est|best|worst)"
MOST = "(?:most|least) [a-z]+"


@dataclass(frozen=True)
class Pattern:
    """order: 'xy' = hyponym left of the cue, 'yx' = right. cue splits a sentence; before = words that must open the left
    phrase; after = words that must close the right phrase; form: plain, adjacent (both phrases left of the cue),
    sup_left (a superlative opens the left phrase)."""

    no: int
    id: str
    order: str
    cue: str
    precision: float
    family: str
    listed: bool = False
    before: str = ""
    after: str = ""
    form: str = "plain"
    template: str = ""


def _rows() -> list[tuple]:
    xy, yx = "xy", "yx"
    # id, order, cue regex, precision, family, list side, before, after, form, template
    return [
        ("p1", xy, "and other", 0.70, "and_other", 1),
        ("p2", yx, "especially", 0.19, "especially", 1),
        ("p3a", yx, "including", 0.44, "including", 1),
        ("p4", xy, "or other", 0.70, "or_other", 1),
        ("p5", yx, "such as", 0.58, "such_as", 1),
        ("p6", xy, "and any other", 0.76, "and_any_other", 1),
        ("p7", xy, "and some other", 0.54, "and_some_other", 1),
        ("p8", xy, "is a", 0.44, "is_a"),
        ("p8b", xy, "was a", 0.39, "is_a"),
        ("p8c", xy, "are a", 0.57, "is_a"),
        ("p8d", xy, "were a", 0.42, "is_a"),
        ("p9", yx, "like", 0.17, "like_except", 1),
        ("p10", yx, "as", 0.58, "such_y_as", 1, "such"),
        ("p11", xy, "like other", 0.31, "like_other"),
        ("p12a", xy, ", one of the", 0.38, "one_of"),
        ("p12b", xy, ", one of these", 0.13, "one_of"),
        ("p12c", xy, ", one of those", 0.15, "one_of"),
        ("p13", yx, "is", 0.33, "examples_of", 0, "examples of"),
        ("p14", yx, "are", 0.45, "examples_of", 0, "examples of"),
        ("p15a", xy, "are examples of", 0.20, "examples_of"),
        ("p15b", xy, "is example of", 0.36, "examples_of"),
        ("p16", yx, "for example", 0.31, "for_example", 1),
        ("p20a", xy, f"is (?:the )?{SHORT}", 0.63, "be_sup", 0, "", "", "plain", "is the finest"),
        ("p20b", xy, f"are (?:the )?{SHORT}", 0.41, "be_sup", 0, "", "", "plain", "are the finest"),
        ("p20c", xy, f"is (?:the )?{MOST}", 0.63, "be_sup", 0, "", "", "plain", "is the most useful"),
        ("p20d", xy, f"are (?:the )?{MOST}", 0.49, "be_sup", 0, "", "", "plain", "are the most useful"),
        ("p21a", yx, "is", 0.25, "sup_be", 0, SHORT, "", "sup_left", "finest"),
        ("p21b", yx, "are", 0.19, "sup_be", 0, SHORT, "", "sup_left", "finest"),
        ("p21c", yx, "is", 0.31, "sup_be", 0, MOST, "", "sup_left", "most useful"),
        ("p21d", yx, "are", 0.21, "sup_be", 0, MOST, "", "sup_left", "most useful"),
        ("p22a", xy, "which is called", 0.50, "named"),
        ("p22b", xy, "which is named", 0.26, "named"),
        ("p23a", yx, "mainly", 0.22, "adverb", 1),
        ("p23b", yx, "mostly", 0.16, "adverb", 1),
        ("p23c", yx, "notably", 0.28, "adverb", 1),
        ("p23d", yx, "particularly", 0.19, "adverb", 1),
        ("p23e", yx, "principally", 0.26, "adverb", 1),
        ("p24", yx, "in particular", 0.25, "in_particular", 1),
        ("p25", yx, "except", 0.22, "like_except", 1),
        ("p26", yx, "other than", 0.44, "other_than", 1),
        ("p27a", yx, "e[.]g[.]", 0.33, "eg", 1, "", "", "plain", "e.g."),
        ("p27b", yx, "i[.]e[.]", 0.29, "ie", 1, "", "", "plain", "i.e."),
        ("p28a", xy, ", a kind of", 0.18, "kind_of"),
        ("p28b", xy, ", kinds of", 0.45, "kind_of"),
        ("p28c", xy, ", a form of", 0.18, "form_of"),
        ("p28d", xy, ", forms of", 0.33, "form_of"),
        ("p29a", xy, "which look like", 0.13, "look_like"),
        ("p29c", xy, "which sound like", 0.18, "look_like"),
        ("p30a", yx, "which are similar to", 0.28, "similar_to"),
        ("p30b", yx, "which is similar to", 0.29, "similar_to"),
        ("p31a", yx, "example of this is", 0.25, "example_of_this"),
        ("p31b", yx, "examples of this are", 0.18, "example_of_this"),
        ("p34", yx, "types", 0.17, "types"),
        ("p35", xy, "types", 0.12, "types_after", 0, "", "", "adjacent"),
        ("p36", yx, "whether", 0.13, "whether", 0, "", "or"),
        ("p37", xy, "with", 0.16, "compare", 0, "compare"),
        ("p38", yx, "compared to", 0.17, "compared_to"),
        ("p39", yx, "among them", 0.23, "among_them", 1),
        ("p40", xy, "as", 0.17, "as"),
        ("p41", yx, "for instance", 0.13, "for_instance", 0, "", "", "adjacent"),
        ("p42", xy, "or the many", 0.31, "or_the_many", 1),
        ("p43", xy, "sort of", 0.18, "sort_of"),
        ("p44", xy, "sorts of", 0.14, "sort_of"),
    ]


def all_patterns(reading: str = "symmetric", ids: tuple[str, ...] | None = None, min_precision: float = 0.0) -> tuple[Pattern, ...]:
    """The catalog. reading='printed' keeps three pairs with equal wording: p21c/d as p21a/b and p44 as p43."""
    if reading not in ("symmetric", "printed"):
        raise ValueError("reading is symmetric or printed")
    out = []
    for no, (i, order, cue, precision, family, *more) in enumerate(_rows()):
        listed, before, after, form, template = (*more, *(0, "", "", "plain", "")[len(more) :])
        if reading == "printed":
            if i in ("p21c", "p21d"):
                before, template = SHORT, "finest"
            if i == "p44":
                cue = "sort of"
        if (ids is None or i in ids) and precision >= min_precision:
            out.append(Pattern(no, i, order, cue, precision, family, bool(listed), before, after, form, template))
    return tuple(out)


def patterns(spark: SparkSession, **options) -> DataFrame:
    """The catalog as rows (63, so it may always be broadcast). origin, the publication a pattern was taken from, is null
    where it isn't known; `origins` gives those that are."""
    origins = options.pop("origins", {})
    rows = [(p.no, p.id, p.order, p.cue, p.precision, p.family, p.listed, p.before, p.after, p.form, origins.get(p.id)) for p in all_patterns(**options)]
    return spark.createDataFrame(rows, "pattern_no int, pattern_id string, slot_order string, cue string, precision double, family string, listed boolean, opening string, closing string, form string, origin string")


def exclude(catalog: DataFrame, precision: DataFrame, min_precision: float) -> DataFrame:
    """The patterns whose estimated precision reaches min_precision. precision: (pattern_id, precision)."""
    return catalog.join(precision.where(F.col("precision") >= min_precision).select("pattern_id"), "pattern_id", "left_semi")


def render(p: Pattern, x: str, y: str) -> str:
    """A sentence that the pattern matches, with x as hyponym and y as hypernym."""
    cue = p.template if p.template and p.form == "plain" else p.cue
    if p.id == "p10":
        return f"such {y} as {x}."
    if p.id in ("p13", "p14"):
        return f"examples of {y} {cue} {x}."
    if p.form == "sup_left":
        return f"the {p.template} {y} {cue} {x}."
    if p.id == "p35":
        return f"{x} , the {y} types."
    if p.id == "p41":
        return f"{y} , the {x} for instance."
    if p.id == "p36":
        return f"{y} , whether {x} or not."
    if p.id == "p37":
        return f"compare {x} with {y}."
    left, right = (x, y) if p.order == "xy" else (y, x)
    return f"{left} {cue} {right}."
