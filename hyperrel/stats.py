"""Statistics of a relation set and of a run."""

from __future__ import annotations

import time
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperrel import aggregate, catalog, chunk, filters, match, normalize, pipeline, shared, text


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b.toDF(*a.columns)), parts)


def table3(tuples: DataFrame, exact: bool = True) -> DataFrame:
    """(metric, value): patterns, tuples, distinct terms, terms in both roles, means and maximum. exact=False takes
    sketches in one pass: HLL for the counts, theta sketches for the overlap."""
    if exact:
        one = tuples.agg(F.bit_count(F.bit_or("pattern_mask")).alias("patterns"), F.count(F.lit(1)).alias("tuples"), F.round(F.avg("pid"), 6).alias("mean_pid"), F.round(F.avg("pld"), 6).alias("mean_pld"), F.round(F.avg("fr"), 6).alias("mean_fr"), F.max("pid").alias("max_pid"))
        t, h = tuples.select("t").distinct(), tuples.select("h").distinct()
        both = t.join(h, t["t"] == h["h"], "left_semi").agg(F.count(F.lit(1)).alias("both_roles"))
        row = one.crossJoin(t.agg(F.count(F.lit(1)).alias("hyponyms"))).crossJoin(h.agg(F.count(F.lit(1)).alias("hypernyms"))).crossJoin(both)
    else:
        a = tuples.agg(F.bit_count(F.bit_or("pattern_mask")).alias("patterns"), F.count(F.lit(1)).alias("tuples"), F.round(F.avg("pid"), 6).alias("mean_pid"), F.round(F.avg("pld"), 6).alias("mean_pld"), F.round(F.avg("fr"), 6).alias("mean_fr"), F.max("pid").alias("max_pid"), F.hll_sketch_estimate(F.hll_sketch_agg("t")).alias("hyponyms"), F.hll_sketch_estimate(F.hll_sketch_agg("h")).alias("hypernyms"), F.theta_sketch_estimate(F.theta_intersection(F.theta_sketch_agg("t"), F.theta_sketch_agg("h"))).alias("both_roles"))
        row = a
    names = ["patterns", "tuples", "hyponyms", "hypernyms", "both_roles", "mean_pid", "mean_pld", "mean_fr", "max_pid"]
    return row.select(F.inline(F.array(*[F.struct(F.lit(n).alias("metric"), F.col(n).cast("double").alias("value")) for n in names])))


def top_families(occ: DataFrame, k: int = 10, family_scope: str = "copula") -> DataFrame:
    """Occurrences of each pattern family and its share. family_scope='exact' counts the first copula alone."""
    rows = [(p.id, p.id if family_scope == "exact" and p.family == "is_a" else p.family) for p in catalog.all_patterns()]
    fam = occ.sparkSession.createDataFrame(rows, "pattern_id string, family string")
    g = occ.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(fam), "pattern_id").groupBy("family").agg(F.sum("n").alias("n"))
    total = g.agg(F.sum("n").alias("total"))
    return g.crossJoin(F.broadcast(total)).select("family", "n", F.round(F.col("n") / F.col("total"), 6).alias("share")).orderBy(F.desc("n"), "family").limit(k)


def top_pairs(tuples: DataFrame, k: int = 1000) -> DataFrame:
    return tuples.select("t", "h", "fr").orderBy(F.desc("fr"), "t", "h").limit(k)


def top_domains(occ: DataFrame, k: int = 15) -> DataFrame:
    """Relations (distinct pairs) of each domain. The first step groups by pair and domain, so a hot domain is spread."""
    pairs = occ.groupBy("t_head", "h_head", "pld").agg(F.lit(1).alias("one"))
    return pairs.groupBy("pld").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "pld").limit(k)


def histogram(tuples: DataFrame) -> DataFrame:
    return tuples.groupBy("fr").agg(F.count(F.lit(1)).alias("n"))


def line_lengths(pages: DataFrame) -> DataFrame:
    n = F.length("line")
    bucket = F.when(n > 100_000, "over 100000").when(n > 10_000, "over 10000").when(n > 1_000, "over 1000").otherwise("up to 1000")
    return text.lines(pages.where("body is not null")).groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("lines"))


def coverage_vs(tuples: DataFrame, kg: DataFrame) -> DataFrame:
    """(terms, covered, uncovered): terms of the relations that a term list of a knowledge graph has. kg: (term)."""
    terms = tuples.select(F.col("t").alias("term")).union(tuples.select("h")).distinct()
    known = kg.select("term", F.lit(1).alias("k")).distinct()
    return terms.join(known, "term", "left").agg(F.count(F.lit(1)).alias("terms"), F.count("k").alias("covered"), F.count_if(F.col("k").isNull()).alias("uncovered"))


#: The families of the ten most frequent patterns.
FREQUENT = ("is_a", "including", "such_as", "and_other", "especially", "or_other", "adverb", "types", "sup_be", "like_except")
VARIANTS: dict[str, dict] = {
    "full": {}, "no_dedup": {"dedup": "none"}, "no_domain_dedup": {"dedup": "sentence"}, "no_sentence_dedup": {"dedup": "domain"},
    "no_normalisation": {"steps": ()}, "no_lemma": {"steps": ("i", "ii", "iii")}, "no_length_limit": {"max_entity_chars": None}, "last_noun": {"policy": "last"},
    "adjacent_words": {"phrases": "adjacent"}, "whole_lines": {"sentence_mode": "off"}, "split_long_lines": {"sentence_mode": "long_only"}, "replica_pages_out": {"page_dedup": True}, "raw": {"dedup": "none", "steps": (), "max_entity_chars": None},
    "copula_only": {"ids": tuple(p.id for p in catalog.all_patterns() if p.family == "is_a")},
    "frequent_families": {"ids": tuple(p.id for p in catalog.all_patterns() if p.family in FREQUENT)},
    "precise_half": {"ids": tuple(p.id for p in catalog.all_patterns() if p.precision >= 0.5)},
}


def ablate(pages: DataFrame, variants: dict[str, dict] = VARIANTS, truth: DataFrame | None = None, grain: str = "head") -> DataFrame:
    """(variant, occurrences, tuples, mean_fr) of each set of options; with a truth (t, h) also right, precision and recall.

    Variants that cut and match sentences alike share their hits, those that read phrases alike too share the occurrences
    before normalisation; both are written once. A set of patterns is a filter on the occurrences of all."""
    found: dict[tuple, DataFrame] = {}
    read: dict[tuple, DataFrame] = {}
    out = []
    for name, changes in variants.items():
        o = pipeline.options(**changes)
        key = (o.sentence_mode, o.dedup in ("both", "sentence"), o.sentence_scope, o.page_dedup)
        if key not in found:
            found[key] = shared.saved(pipeline.hits(pages, replace(o, ids=None)), "hits")
        phrases = (*key, o.policy, o.phrases, o.dedup)
        if phrases not in read:
            read[phrases] = shared.saved(pipeline.raw(found[key], replace(o, ids=None)).drop("sentence"), "occurrences")
        occ = read[phrases] if o.ids is None else read[phrases].where(F.col("pattern_id").isin(*o.ids))
        link = aggregate.links(pipeline.finish(occ, o), grain).groupBy("t", "h").agg(F.sum("n").alias("fr"))
        total = [F.lit(name).alias("variant"), F.coalesce(F.sum("fr"), F.lit(0)).alias("occurrences"), F.count(F.lit(1)).alias("tuples"), F.round(F.avg("fr"), 6).alias("mean_fr")]
        if truth is None:
            out.append(link.agg(*total))
            continue
        known = truth.select("t", "h").distinct().withColumn("known", F.lit(1))
        one = link.join(known, ["t", "h"], "left").agg(*total, F.count("known").alias("right")).crossJoin(known.agg(F.count(F.lit(1)).alias("of")))
        out.append(one.withColumns({"precision": F.round(F.col("right") / F.col("tuples"), 6), "recall": F.round(F.col("right") / F.col("of"), 6)}).drop("of"))
    return union(out)


def stage_yield(pages: DataFrame, o: pipeline.Options) -> DataFrame:
    """(stage, n): rows after each stage. The texts are read twice, once to count and once to match; what has a cue is
    written, and the later stages start from there."""
    cues = catalog.all_patterns(o.reading, o.ids, o.min_precision)
    s = text.sentences(pages, mode=o.sentence_mode, max_line_chars=o.max_line_chars)
    has = match.padded(F.col("sentence")).rlike(match.prefilter(cues))
    counted = s.agg(F.count(F.lit(1)).alias("sentences"), F.count_if(has).alias("with_cue"))
    once = shared.saved(filters.dedup_sentences(match.with_cue(s, cues), o.sentence_scope), "once")
    found = shared.saved(match.find(once, cues, o.engine, o.suppress_overlap), "hits")
    occ = chunk.occurrences(found)
    dedup = filters.dedup_domain(occ)
    normal = shared.saved(normalize.normalize(dedup), "normal")
    first = counted.select(F.inline(F.array(*[F.struct(F.lit(c).alias("stage"), F.col(c).alias("n")) for c in ("sentences", "with_cue")])))
    stages = [("pages", pages), ("distinct_with_cue", once), ("hits", found), ("occurrences", occ), ("distinct_occurrences", dedup), ("normalised", normal), ("tuples", aggregate.tuples(normal))]
    return union([first, *(df.agg(F.lit(name).alias("stage"), F.count(F.lit(1)).alias("n")) for name, df in stages)])


def throughput(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(metric, value) of a timed extraction over documents: what was read, with how many cores and how long, and pages and
    megabytes a core hour."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").alias("doc_key"), F.col("source").alias("pld"), F.col("text").alias("body"))
    began = time.time()
    tuples = pipeline.run(docs).count()
    seconds, cores = time.time() - began, spark.sparkContext.defaultParallelism
    hours = seconds / 3600 * cores
    files = docs.select(F.input_file_name().alias("f")).distinct().count()
    n, size = docs.agg(F.count(F.lit(1)), F.sum(F.octet_length("body"))).first()
    rows = [("files", float(files)), ("cores", float(cores)), ("elapsed_seconds", seconds), ("core_hours", hours), ("pages", float(n)), ("megabytes", size / 1e6), ("tuples", float(tuples)), ("pages_core_hour", n / hours), ("megabytes_core_hour", size / 1e6 / hours)]
    return spark.createDataFrame(rows, "metric string, value double")
