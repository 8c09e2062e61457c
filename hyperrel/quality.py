"""Studies of precision: per pattern, for over-long entities, for complex phrases; trade-off curves and recall."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperrel import chunk, normalize, pipeline, shared, stats


def sampled(key: str, fraction: float):
    """A reproducible sample by hash of the document: the same rows whatever the partitions."""
    return F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 8), 16, 10).cast("long") % 10_000 < int(round(fraction * 10_000))


def estimate_precision(judged: DataFrame, fraction: float = 0.01, per_pattern: int = 100) -> DataFrame:
    """(pattern_id, judged, right, precision) of occurrences with a boolean `right`, on a hash sample of the documents and
    at most per_pattern occurrences a pattern (the limit is pushed before the shuffle as a window group limit)."""
    s = judged.where(sampled("doc_key", fraction))
    order = Window.partitionBy("pattern_id").orderBy(F.md5(F.concat_ws("|", "doc_key", "sent_no", "hit_no", "item_no")), "doc_key", "sent_no", "hit_no", "item_no")
    k = s.withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= per_pattern)
    g = k.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("judged"), F.count_if("right").alias("right"))
    return g.withColumn("precision", F.round(F.col("right") / F.col("judged"), 6))


def length_histogram(pages: DataFrame, limit: int = 50) -> DataFrame:
    """(chars, n, dropped): tuples by the length of their longer entity, and whether the limit drops them."""
    occ = pipeline.occurrences(pages, pipeline.options(max_entity_chars=None))
    size = F.greatest(F.length(normalize.phrase("t")), F.length(normalize.phrase("h")))
    return occ.select(size.alias("chars")).groupBy("chars").agg(F.count(F.lit(1)).alias("n"), F.max((F.col("chars") > limit).cast("int")).alias("dropped"))


def length_study(judged: DataFrame, limit: int = 50, sample: int = 100) -> DataFrame:
    """(over, judged, right, share): of occurrences without a length limit and a boolean `right`, `sample` at most whose
    longer entity exceeds the limit and as many others."""
    size = F.greatest(F.length(normalize.phrase("t")), F.length(normalize.phrase("h")))
    order = Window.partitionBy("over").orderBy(F.md5(F.concat_ws("|", "doc_key", "sent_no", "hit_no", "item_no")), "doc_key", "sent_no", "hit_no", "item_no")
    k = judged.withColumn("over", size > limit).withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= sample)
    return k.groupBy("over").agg(F.count(F.lit(1)).alias("judged"), F.count_if("right").alias("right")).withColumn("share", F.round(F.col("right") / F.col("judged"), 6))


def complex_np_study(pages: DataFrame, truth: DataFrame) -> DataFrame:
    """(policy, tuples, right, share, collective_heads): readings by each policy of phrases with several nouns in front of
    the cue. truth: (doc_key, h_head). The hits are found once."""
    o = pipeline.options(dedup="none")
    found = shared.saved(pipeline.hits(pages, o), "complex")
    right = F.coalesce(F.col("h_head") == F.col("want"), F.lit(False))
    out = []
    for policy in ("off", "first", "last", "both"):
        occ = pipeline.from_hits(found, pipeline.options(dedup="none", policy=policy)).join(truth.toDF("doc_key", "want"), "doc_key", "left")
        one = occ.agg(F.lit(policy).alias("policy"), F.count(F.lit(1)).alias("tuples"), F.count_if(right).alias("right"), F.count_if(F.col("h_head").isin(*chunk.COLLECTIVE)).alias("collective_heads"))
        out.append(one.withColumn("share", F.round(F.col("right") / F.col("tuples"), 6)))
    return stats.union(out)


def tradeoff(tuples: DataFrame, truth: DataFrame, grid: tuple[tuple[int, int, int], ...] = ((1, 1, 1), (2, 1, 1), (1, 2, 1), (1, 1, 2), (2, 2, 2), (3, 2, 2))) -> DataFrame:
    """Kept tuples and share right at each point of a grid of client thresholds (fr, pid, pld), in one pass."""
    marked = tuples.join(truth.select("t", "h", F.lit(True).alias("ok")), ["t", "h"], "left").withColumn("ok", F.coalesce("ok", F.lit(False)))
    points = F.array(*[F.struct(F.lit(a).alias("min_fr"), F.lit(b).alias("min_pid"), F.lit(c).alias("min_pld")) for a, b, c in grid])
    x = marked.select("fr", "pid", "pld", "ok", F.inline(points)).where("fr >= min_fr and pid >= min_pid and pld >= min_pld")
    return x.groupBy("min_fr", "min_pid", "min_pld").agg(F.count(F.lit(1)).alias("kept"), F.count_if("ok").alias("right"))


def recall(tuples: DataFrame, truth: DataFrame) -> DataFrame:
    """(planted, found, recall): known pairs that were found."""
    x = truth.select("t", "h").join(tuples.select("t", "h", F.lit(1).alias("f")), ["t", "h"], "left")
    return x.agg(F.count(F.lit(1)).alias("planted"), F.count("f").alias("found")).withColumn("recall", F.round(F.col("found") / F.col("planted"), 6))
