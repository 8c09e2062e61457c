"""The relation store: links, two sorted copies of the tuples, details, TSV, merge of releases.

Tables lie in hash buckets as directories (bucket = pmod(xxhash64(key), n)), so that a point query prunes to one bucket by
partition filter without a metastore; inside, files are sorted by key and Parquet statistics skip row groups. The link
table (t, h, pattern_no, pld, n) is what two releases are merged by. Domain links are spread over SPREAD buckets a domain,
as one domain may hold a large share of all relations."""

from __future__ import annotations

import os
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperrel import aggregate, catalog
from hyperrel.normalize import phrase

TUPLE_SCHEMA = "tuple_id string, t string, h string, fr long, pid long, pld long, pattern_mask long"
SPREAD = 16


@dataclass(frozen=True)
class Store:
    spark: SparkSession
    path: str
    buckets: int

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(os.path.join(self.path, name))

    def bucket(self, key: str) -> Column:
        return F.pmod(F.xxhash64(F.lit(key)), F.lit(self.buckets)).cast("int")

    def domain_buckets(self, pld: str) -> list[Column]:
        return [F.pmod(F.xxhash64(F.lit(pld), F.lit(k)), F.lit(self.buckets)).cast("int") for k in range(SPREAD)]


def _save(df: DataFrame, path: str, key: str, buckets: int, spread: Column | None = None) -> None:
    b = df.withColumn("bucket", F.pmod(F.xxhash64(key) if spread is None else F.xxhash64(key, spread), F.lit(buckets)).cast("int"))
    b.repartition(buckets, "bucket").sortWithinPartitions("bucket", key).write.mode("overwrite").partitionBy("bucket").parquet(path)


def write(occ: DataFrame, path: str, buckets: int = 256, grain: str = "head") -> Store:
    """Writes evidence, then from it links, tuples by t and by h, pattern and domain links, and modifications."""
    o = aggregate.keyed(occ, grain).withColumn("tuple_id", F.md5(F.concat_ws("\x1f", "t", "h")))
    parts = [f"{x}_{k}" for x in "th" for k in ("pre", "head", "post")]
    seen = o.groupBy("tuple_id", "t", "h", *parts, "pattern_no", "pattern_id", F.coalesce("pld", F.lit("")).alias("pld"), "sentence").agg(F.count(F.lit(1)).alias("n"))
    mod = F.md5(F.concat_ws("\x1f", "t", "h", "t_pre", "t_post", "h_pre", "h_post"))
    _save(seen.withColumns({"t_phrase": phrase("t"), "h_phrase": phrase("h"), "mod_id": mod}), os.path.join(path, "evidence"), "t", buckets)
    s = Store(occ.sparkSession, path, buckets)
    ev = s.table("evidence").drop("bucket")
    return _derived(s, ev.groupBy("t", "h", "pattern_no", "pld").agg(F.sum("n").alias("n")), ev)


def _derived(s: Store, link: DataFrame, ev: DataFrame) -> Store:
    """The tables that follow from links and evidence."""
    path, buckets = s.path, s.buckets
    _save(link, os.path.join(path, "link"), "t", buckets)
    link = s.table("link").drop("bucket").withColumn("tuple_id", F.md5(F.concat_ws("\x1f", "t", "h")))
    tuples = aggregate.roll_up(link, "tuple_id", "t", "h")
    _save(tuples, os.path.join(path, "tuple"), "t", buckets)
    _save(s.table("tuple").drop("bucket"), os.path.join(path, "tuple_by_h"), "h", buckets)
    names = F.broadcast(catalog.patterns(s.spark).select("pattern_no", "pattern_id"))
    _save(link.groupBy("tuple_id", "t", "pattern_no").agg(F.sum("n").alias("n")).join(names, "pattern_no"), os.path.join(path, "tuple_pattern"), "t", buckets)
    _save(link.groupBy("tuple_id", "t", "pld").agg(F.sum("n").alias("n")), os.path.join(path, "tuple_pld"), "pld", buckets, spread=F.pmod(F.xxhash64("tuple_id"), F.lit(SPREAD)).cast("int"))
    one = ev.groupBy("mod_id", "tuple_id", "t", "h", "t_pre", "t_post", "h_pre", "h_post", "t_phrase", "h_phrase", "pattern_no", "pld").agg(F.sum("n").alias("n"))
    _save(aggregate.roll_up(one, "mod_id", "tuple_id", "t", "h", "t_pre", "t_post", "h_pre", "h_post", "t_phrase", "h_phrase"), os.path.join(path, "modification"), "t", buckets)
    return s


def merge_stores(a: Store, b: Store, path: str) -> Store:
    """A store of two releases: counts add up, sets unite, and every table is derived again from links and evidence."""
    s = Store(a.spark, path, a.buckets)
    both = a.table("evidence").drop("bucket").unionByName(b.table("evidence").drop("bucket"))
    keys = [c for c in both.columns if c != "n"]
    _save(both.groupBy(*keys).agg(F.sum("n").alias("n")), os.path.join(path, "evidence"), "t", s.buckets)
    links = a.table("link").drop("bucket").unionByName(b.table("link").drop("bucket"))
    return _derived(s, links.groupBy("t", "h", "pattern_no", "pld").agg(F.sum("n").alias("n")), s.table("evidence").drop("bucket"))


def nested(s: Store, max_items: int | None = None) -> DataFrame:
    """The document view of a tuple: arrays of patterns, domains and (domain, sentence); all sentences without max_items."""
    documents = F.array_sort(F.collect_set(F.struct("pld", "sentence")))
    if max_items is not None:
        documents = F.slice(documents, 1, max_items)
    ev = s.table("evidence").groupBy("tuple_id").agg(F.array_sort(F.collect_set("pattern_id")).alias("patterns"), F.array_sort(F.collect_set("pld")).alias("domains"), documents.alias("documents"))
    return s.table("tuple").drop("bucket").join(ev, "tuple_id")


def modification_view(s: Store) -> DataFrame:
    """Each modification with its counts and its patterns, domains and (domain, sentence) documents."""
    ev = s.table("evidence").groupBy("mod_id").agg(F.array_sort(F.collect_set("pattern_id")).alias("patterns"), F.array_sort(F.collect_set("pld")).alias("domains"), F.array_sort(F.collect_set(F.struct("pld", "sentence"))).alias("documents"))
    return s.table("modification").drop("bucket").join(ev, "mod_id")


LAYOUTS = ("plain", "by_t", "by_h", "nested_json", "tsv")


def write_layouts(tuples: DataFrame, path: str, buckets: int = 16) -> dict[str, str]:
    """The same tuples in five layouts; the paths by layout."""
    at = {k: os.path.join(path, k) for k in LAYOUTS}
    tuples.write.mode("overwrite").parquet(at["plain"])
    written = tuples.sparkSession.read.parquet(at["plain"])
    _save(written, at["by_t"], "t", buckets)
    _save(written, at["by_h"], "h", buckets)
    written.groupBy("t").agg(F.collect_list(F.struct(*[c for c in written.columns if c != "t"])).alias("hypernyms")).write.mode("overwrite").option("compression", "gzip").json(at["nested_json"])
    to_tsv(written, at["tsv"])
    return at


def read_layout(spark: SparkSession, layout: str, path: str) -> DataFrame:
    if layout == "tsv":
        return from_tsv(spark, path)
    if layout == "nested_json":
        inner = TUPLE_SCHEMA.replace(" t string,", "").replace(" string", ":string").replace(" long", ":long")
        return spark.read.schema(f"t string, hypernyms array<struct<{inner}>>").json(path).select("t", F.inline("hypernyms"))
    return spark.read.parquet(path)


def layout_queries(df: DataFrame, layout: str, t: str, h: str, patterns: list[str], buckets: int = 16) -> dict[str, DataFrame]:
    """The usual queries on a layout; those that its key allows prune to one bucket."""
    b = lambda x: F.col("bucket") == F.pmod(F.xxhash64(F.lit(x)), F.lit(buckets)).cast("int")
    want = F.lit(pattern_bits(patterns)).cast("long")
    return {
        "by_hyponym": (df.where(b(t)) if layout == "by_t" else df).where(F.col("t") == t),
        "by_hypernym": (df.where(b(h)) if layout == "by_h" else df).where(F.col("h") == h),
        "thresholds": df.where("fr >= 2 and pid >= 2 and pld >= 2"),
        "contains_all": df.where(F.col("pattern_mask").bitwiseAND(want) == want),
        "scan": df,
    }


def to_tsv(tuples: DataFrame, path: str) -> None:
    tuples.write.mode("overwrite").option("sep", "\t").option("compression", "gzip").option("quote", "").option("emptyValue", "").csv(path)


def from_tsv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(TUPLE_SCHEMA).option("sep", "\t").option("quote", "").csv(path)


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Tuples of two releases from their links (t, h, pattern_no, pld, n): counts add up, sets unite."""
    return aggregate.roll_up(a.unionByName(b).groupBy("t", "h", "pattern_no", "pld").agg(F.sum("n").alias("n")), "t", "h")


def pattern_bits(ids: list[str]) -> int:
    numbers = {p.id: p.no for p in catalog.all_patterns()}
    return sum(1 << numbers[i] for i in ids)
