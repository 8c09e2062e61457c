"""Occurrences to tuples: frequency, patterns and domains of each pair of heads.

The pattern set is a bit mask (63 patterns fit a BIGINT), so no distinct aggregate and no Expand is planned: rows are
counted by (pair, pattern, domain) first, then rolled up by (pair, domain), then by pair, each with map-side combine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperrel.normalize import phrase


def keyed(occ: DataFrame, grain: str = "head") -> DataFrame:
    """Adds t and h: heads, or whole phrases (grain='phrase')."""
    if grain == "head":
        return occ.withColumns({"t": F.col("t_head"), "h": F.col("h_head")})
    return occ.withColumns({"t": phrase("t"), "h": phrase("h")})


def links(occ: DataFrame, grain: str = "head") -> DataFrame:
    """(t, h, pattern_no, pld, n)."""
    return keyed(occ, grain).groupBy("t", "h", "pattern_no", F.coalesce("pld", F.lit("")).alias("pld")).agg(F.count(F.lit(1)).alias("n"))


def roll_up(link: DataFrame, *keys: str) -> DataFrame:
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("pattern_no"))
    by_domain = link.groupBy(*keys, "pld").agg(F.sum("n").alias("n"), F.bit_or(bit).alias("m"))
    g = by_domain.groupBy(*keys).agg(F.sum("n").alias("fr"), F.bit_or("m").alias("pattern_mask"), F.count(F.lit(1)).alias("pld"))
    return g.select(*keys, F.col("fr").cast("long").alias("fr"), F.bit_count("pattern_mask").cast("long").alias("pid"), F.col("pld").cast("long").alias("pld"), "pattern_mask")


def tuples(occ: DataFrame, grain: str = "head") -> DataFrame:
    """(tuple_id, t, h, fr, pid, pld, pattern_mask)."""
    return roll_up(links(occ, grain), "t", "h").select(F.md5(F.concat_ws("\x1f", "t", "h")).alias("tuple_id"), "t", "h", "fr", "pid", "pld", "pattern_mask")


def tuples_simple(occ: DataFrame, grain: str = "head") -> DataFrame:
    """The same by distinct counts: the small-data reference."""
    g = keyed(occ, grain).groupBy("t", "h")
    return g.agg(F.count(F.lit(1)).alias("fr"), F.count_distinct("pattern_no").alias("pid"), F.count_distinct(F.coalesce("pld", F.lit(""))).alias("pld"))


MODS = ("t", "h", "t_pre", "t_post", "h_pre", "h_post")


def modifications(occ: DataFrame) -> DataFrame:
    """Tuples with the same heads and other modifiers, each with its own counts."""
    o = keyed(occ).groupBy(*MODS, "pattern_no", F.coalesce("pld", F.lit("")).alias("pld")).agg(F.count(F.lit(1)).alias("n"))
    return roll_up(o, *MODS).withColumns({"tuple_id": F.md5(F.concat_ws("\x1f", "t", "h")), "mod_id": F.md5(F.concat_ws("\x1f", *MODS))})


def evidence(occ: DataFrame) -> DataFrame:
    """(tuple_id, t, h, pattern_id, pld, sentence, n): where each pair was read."""
    o = keyed(occ).groupBy("t", "h", "pattern_id", F.coalesce("pld", F.lit("")).alias("pld"), "sentence").agg(F.count(F.lit(1)).alias("n"))
    return o.withColumn("tuple_id", F.md5(F.concat_ws("\x1f", "t", "h")))
