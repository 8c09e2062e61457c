"""Duplicate removal: pages, sentences, and tuples inside a domain."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperrel.normalize import PHRASE


def dedup_pages(pages: DataFrame) -> DataFrame:
    """One page for each body: the one with the smallest doc_key. Only 16-byte digests and keys are shuffled."""
    first = pages.groupBy(F.md5("body").alias("digest")).agg(F.min("doc_key").alias("doc_key"))
    return pages.join(first.select("doc_key"), "doc_key", "left_semi")


def dedup_sentences(sentences: DataFrame, scope: str = "pld") -> DataFrame:
    """Exact copies of a sentence go, inside a domain ('pld') or everywhere ('global'); the first by (doc_key, sent_no)
    stays. 'off' keeps all. The keys are 128-bit digests; the text goes along once for each of them and map task."""
    if scope == "off":
        return sentences
    s = sentences.withColumns({"p": F.coalesce("pld", F.lit("")), "d1": F.xxhash64("sentence"), "d2": F.xxhash64(F.lit(7), "sentence")})
    keys = ["d1", "d2"] if scope == "global" else ["p", "d1", "d2"]
    others = [c for c in sentences.columns if c != "sentence"]
    first = s.groupBy(*keys).agg(F.min(F.struct("doc_key", "sent_no", *[c for c in others if c not in ("doc_key", "sent_no")])).alias("m"), F.first("sentence").alias("sentence"))
    return first.select(*[F.col("m")[c].alias(c) for c in others], "sentence").select(*sentences.columns)


def dedup_domain(occ: DataFrame, key_pattern: bool = True, keep: str = "one") -> DataFrame:
    """A full tuple counts once in a domain; keep='none' drops all copies of a repeated one."""
    keys = ["p", *PHRASE, *(["pattern_id"] if key_pattern else [])]
    o = occ.withColumn("p", F.coalesce("pld", F.lit("")))
    others = [c for c in occ.columns if c not in keys]
    order = ["doc_key", "sent_no", *[c for c in ("pattern_no", "hit_no", "item_no") if c in others]]
    value = F.struct(*order, *[c for c in others if c not in order])
    g = o.groupBy(*keys).agg(F.min(value).alias("m"), F.count(F.lit(1)).alias("n"))
    if keep == "none":
        g = g.where("n = 1")
    return g.select(*[c if c in keys else F.col("m")[c].alias(c) for c in occ.columns])
