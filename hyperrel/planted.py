"""A planted corpus with known truth, rendered from the part table by fixed rule."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel.catalog import Pattern, all_patterns, render


WRONG = "odd matter"


def _template(p: Pattern, x: Column, y: Column) -> Column:
    parts = render(p, "\x00", "\x01").replace("\x00", "\x02\x00\x02").replace("\x01", "\x02\x01\x02").split("\x02")
    return F.concat(*[x if q == "\x00" else y if q == "\x01" else F.lit(q) for q in parts if q])


def sentence(no: Column, x: Column, y: Column, reading: str = "symmetric") -> Column:
    catalog = all_patterns(reading)
    return F.element_at(F.array(*[_template(p, x, y) for p in catalog]), no + 1)


def planted(part: DataFrame, variant: str = "plain") -> DataFrame:
    """(doc_key, url, pld, body): a page a part. X = p_name, Y = type and 'item', pattern = p_partkey mod 63, domain from
    the brand. Variants: 'lists' (list patterns, three members), 'decoys' (every tenth page states a wrong relation), 'long'
    (X padded to 49, 50, 51 or 80 characters), 'complex' (three kinds of phrases with several nouns before the cue), 'noise'
    (capitals and quotes), 'dups' (one to three copies)."""
    x, y = F.col("p_name"), F.concat(F.lower("p_type"), F.lit(" item"))
    no = (F.col("p_partkey") % 63).cast("int")
    pld = F.concat(F.regexp_replace(F.lower("p_brand"), "#", ""), F.lit(".example.com"))
    if variant == "lists":
        listed = [p.no for p in all_patterns() if p.listed]
        no = F.element_at(F.array(*[F.lit(n) for n in listed]), (F.col("p_partkey") % len(listed)).cast("int") + 1)
        order = F.element_at(F.array(*[F.lit(p.order == "yx") for p in all_patterns()]), no + 1)
        names = part.select(F.col("p_partkey").alias("k"), F.col("p_name").alias("n"))
        part = part.join(names.select((F.col("k") - 1).alias("p_partkey"), F.col("n").alias("n1")), "p_partkey").join(names.select((F.col("k") - 2).alias("p_partkey"), F.col("n").alias("n2")), "p_partkey")
        x = F.when(order, F.concat_ws(" ", "p_name", F.lit(","), "n1", F.lit("and"), "n2")).otherwise(F.concat_ws(" ", "p_name", F.lit(","), "n1", F.lit(","), "n2"))
    if variant == "long":
        size = F.element_at(F.array(*[F.lit(n) for n in (49, 50, 51, 80)]), (F.col("p_partkey") % 4).cast("int") + 1)
        x, no = F.concat(F.lit("small "), F.rpad(F.lit("q"), 80, "q").substr(F.lit(1), size - 6)), F.lit(7)
    if variant == "complex":
        # a collective noun leads; the last noun is right; the first noun is right
        kind = F.col("p_partkey") % 3
        y, no = F.when(kind == 0, F.concat(F.lit("a variety of "), y)).when(kind == 1, F.concat(F.lit("works of "), y)).otherwise(F.concat(y, F.lit(" of gears"))), F.lit(4)
    if variant == "decoys":
        y = F.when(F.col("p_partkey") % 10 == 0, F.lit(WRONG)).otherwise(y)
    if variant == "noise":
        x, y = F.concat(F.upper(F.substring(x, 1, 1)), F.expr("substring(p_name, 2)")), F.initcap(y)
    body = sentence(no, x, y)
    if variant == "noise":
        body = F.concat(F.lit('"'), F.upper(F.substring(body, 1, 1)), F.expr("''"), body.substr(F.lit(2), F.length(body)), F.lit('"'))
    if variant == "dups":
        body = F.array_join(F.array_repeat(body, (F.col("p_partkey") % 3).cast("int") + 1), "\n")
    return part.select(F.col("p_partkey").alias("doc_key"), F.concat(F.lit("https://www."), pld, F.lit("/p/"), F.col("p_partkey").cast("string")).alias("url"), pld.alias("pld"), body.alias("body"))


def truth(part: DataFrame, grain: str = "phrase") -> DataFrame:
    """(t, h, fr, pid, pld) of the plain variant by one GROUP BY on part, counted once a domain and pattern."""
    t = F.col("p_name") if grain == "phrase" else F.substring_index("p_name", " ", -1)
    h = F.concat(F.lower("p_type"), F.lit(" item")) if grain == "phrase" else F.lit("item")
    full = part.select(t.alias("t"), h.alias("h"), "p_name", "p_type", (F.col("p_partkey") % 63).alias("p"), "p_brand").distinct()
    return full.groupBy("t", "h").agg(F.count(F.lit(1)).alias("fr"), F.count_distinct("p").alias("pid"), F.count_distinct("p_brand").alias("pld"))


def sql(part: str = "part", y: str = "lower(p_type) || ' item'") -> str:
    """DuckDB text of the plain variant."""
    def text(p: Pattern) -> str:
        parts = render(p, "\x00", "\x01").replace("\x00", "\x02\x00\x02").replace("\x01", "\x02\x01\x02").split("\x02")
        return " || ".join({"\x00": "p_name", "\x01": f"({y})"}.get(q, f"'{q}'") for q in parts if q)

    cases = " ".join(f"when {p.no} then {text(p)}" for p in all_patterns())
    return f"select p_partkey as doc_key, replace(lower(p_brand), '#', '') || '.example.com' as pld, case p_partkey % 63 {cases} end as body from {part}"
