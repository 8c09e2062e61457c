"""Queries of the training-data operators over the whole tables, and their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperrel.llm import covertree, lines, mixing, ngram_join, oracles, packing, quality, secret_scan, suffix, toxicity, urls
from hyperrel.llm.common import read


def op1_quality_rules(spark: SparkSession, d: str) -> DataFrame:
    """The documents that rules and host verdicts keep, with their host's figures."""
    return quality.assess(read(spark, d, "documents")).where("keep").drop("keep")


def op2_ngram_join(spark: SparkSession, d: str) -> DataFrame:
    return ngram_join.near_documents(read(spark, d, "documents"))


def op3_suffix_dedup(spark: SparkSession, d: str) -> DataFrame:
    return suffix.repeated_passages(read(spark, d, "documents"))


def op4_packing(spark: SparkSession, d: str) -> DataFrame:
    return packing.pack(read(spark, d, "documents"))


def op5_url_filter(spark: SparkSession, d: str) -> DataFrame:
    return urls.decide(read(spark, d, "pages"))


def op6_line_dedup(spark: SparkSession, d: str) -> DataFrame:
    return lines.drop_near_lines(read(spark, d, "documents"))


def op7_embedding_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Each vector's class and its number of links; covertree.near_vectors lists the pairs."""
    return covertree.near_classes(read(spark, d, "embeddings"))


def op8_secret_scan(spark: SparkSession, d: str) -> DataFrame:
    return secret_scan.find_secrets(read(spark, d, "documents"))


def op9_mixing(spark: SparkSession, d: str) -> DataFrame:
    return mixing.positions(read(spark, d, "documents")).drop("order_key")


def op10_toxicity(spark: SparkSession, d: str) -> DataFrame:
    return toxicity.toxic_documents(read(spark, d, "documents"), read(spark, d, "labels"))


def host_verdicts(spark: SparkSession, d: str) -> DataFrame:
    """The host table behind op1."""
    return quality.hosts(read(spark, d, "documents"))


def bad_host(docs: DataFrame) -> DataFrame:
    """documents with a host to suspect: whatever the least source has ends in a line that is there six times."""
    least = docs.agg(F.min("source").alias("least_source"))
    text = F.when(F.col("source") == F.col("least_source"), F.concat("text", F.repeat(F.lit("\nsame line"), 6))).otherwise(F.col("text"))
    return docs.crossJoin(F.broadcast(least)).withColumn("text", text).drop("least_source")


def op1_bad_host(spark: SparkSession, d: str) -> DataFrame:
    """Verdicts where a host is suspect, on a table derived from documents."""
    return quality.assess(bad_host(read(spark, d, "documents")))


def op5_redirects(spark: SparkSession, d: str) -> DataFrame:
    """Decisions where pages are aliases: two of three pages name the one before as canonical, on a table derived from pages."""
    p = read(spark, d, "pages")
    before = p.select((F.col("page_id") + 1).alias("page_id"), F.replace("url", F.lit("&"), F.lit("&amp;")).alias("before"))
    link = F.concat(F.col("html"), F.lit("<link href='"), F.col("before"), F.lit("' rel='canonical'>"))
    return urls.decide(p.join(before, "page_id", "left").withColumn("html", F.when(F.col("page_id") % 3 != 0, F.coalesce(link, "html")).otherwise(F.col("html"))))


def pipeline(spark: SparkSession, d: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, d)


def pipeline_mixed(spark: SparkSession, d: str) -> DataFrame:
    """The documents that the pipeline's first four stages leave, with their place in the training order."""
    import corpus_pipeline

    docs = packing.row_order(corpus_pipeline.run(spark, d, corpus_pipeline.STAGES[:4]), "order_key")
    return mixing.running(docs.withColumn("all_rows", F.lit(0)), "all_rows", "order_key", F.lit(1).cast("long"), "rank", prefix=8).drop("all_rows", "order_key")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = [op1_quality_rules, op2_ngram_join, op3_suffix_dedup, op4_packing, op5_url_filter, op6_line_dedup, op7_embedding_pairs, op8_secret_scan, op9_mixing, op10_toxicity, pipeline]
    return {f.__name__: f for f in ops} | {"op1_host_verdicts": host_verdicts, "op1_bad_host": op1_bad_host, "op5_redirects": op5_redirects, "pipeline_mixed": pipeline_mixed}


def oracle_sql() -> dict[str, str]:
    return oracles.all_sql()
