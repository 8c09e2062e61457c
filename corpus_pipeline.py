"""The corpus pipeline: five stages over `documents`, each written as Parquet and read again by the next.

Quality rules, near-duplicate lines, near-duplicate documents, mixing along the curriculum, packing. STAGES lists them;
`run` applies them all. Packing counts BPE tokens, which SQL can't, so ORACLE_SQL is None: the first four stages are the
query pipeline_mixed, which has SQL, and the whole is tested against a version in plain Python.

Defined results, for each stage: null or empty text is rejected by the first; a null source is the source ''; a null
doc_id sorts last among copies; of repeated rows one stays from the third stage on; ties keep the smallest doc_id; an
empty table gives an empty result; other columns pass through the first four, whatever their names."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from hyperrel.llm import lines, mixing, ngram_join, packing, quality
from hyperrel.llm.common import fresh, shared_folder

__all__ = ["ORACLE_SQL", "STAGES", "run"]

ORACLE_SQL = None


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that neither a rule nor their host's verdict rejects."""
    return quality.keep_good(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that are within one edit of an earlier line."""
    return lines.drop_near_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return ngram_join.drop_near_documents(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in the order of the curriculum; each is placed once, none is left out. The order of the rows in the
    written files is the decision, which packing follows."""
    return mixing.mix(docs, supply="match")


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Power-of-two pieces of the documents' BPE tokens, in batches of equal length that follow the order of docs' rows."""
    (order,) = fresh(docs.columns, "order")
    return packing.pack(packing.row_order(docs, order), longest=2048, batch_tokens=16384, order=order)


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("mix_sources", mix_sources),
    ("pack_sequences", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str, stages: list = STAGES) -> DataFrame:
    """All stages over the documents of sf_dir. What a stage returns is written under spark.checkpoint.dir."""
    folder = f"{shared_folder(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for no, (name, stage) in enumerate(stages):
        path = f"{folder}/{no}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
