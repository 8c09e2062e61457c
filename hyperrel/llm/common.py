"""Shared helpers of the training-data operators: reliable checkpoints, collision-free names, document keys and
distributed connected components."""

from __future__ import annotations

import re
import tempfile

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WS = r"[\t\n\x0B\f\r ]+"  # ASCII white space, spelled out so that Java and RE2 agree


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the folder that the cluster names in spark.checkpoint.dir.

    Only where that setting is unset and the master is local (tests) a temporary folder of our own is used."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def shared_folder(spark: SparkSession) -> str:
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return folder or tempfile.mkdtemp(prefix="shared-")


def fresh(columns: list[str], *names: str) -> list[str]:
    """Names that no column of the input has (compared without case, as Spark resolves them)."""
    taken, out = {c.lower() for c in columns}, []
    for name in names:
        while name.lower() in taken:
            name = "_" + name
        taken.add(name.lower())
        out.append(name)
    return out


def once(df: DataFrame, **columns: Column) -> DataFrame:
    """Adds columns through a generator of one row: filters and projections above it can't copy its expressions, so each is
    evaluated once a row."""
    return df.select(*[F.col(f"`{c}`") for c in df.columns], F.inline(F.array(F.struct(*[c.alias(k) for k, c in columns.items()]))))


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def words(text: Column) -> Column:
    """Maximal runs of characters other than ASCII white space; null gives an empty array."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), WS), lambda w: w != "")


def n_words(text: Column) -> Column:
    """Number of such runs, without building them."""
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\t\n\x0B\f\r ]+")).cast("long")


SMALL_ROWS = 1_000_000


def small(df: DataFrame, most_rows: int = SMALL_ROWS) -> DataFrame:
    """A checkpoint of df, marked for broadcast if it has `most_rows` narrow rows at most; beyond, joins shuffle."""
    df = cut(df)
    return F.broadcast(df) if df.count() <= most_rows else df


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected edge list as (node, root), root = least node of the component.

    Alternates large-star and small-star contraction, each one shuffle of the edge list, until the edges no longer
    change; the number of rounds grows with the logarithm of the component diameter. Null ends and self-loops carry no
    information and are dropped. Nodes without an edge do not appear. Hubs are safe: a star step sends every edge to one
    of its ends and keeps only (neighbour, minimum) pairs, and the minimum is a map-side combined aggregate."""
    e = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u is not null and v is not null and u <> v")
    e = cut(e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    before = None
    for _ in range(max_rounds):
        # large star: every larger neighbour of u points to the least member of u's neighbourhood (u included)
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        big = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # small star: among the neighbours not larger than u, all point to their least
        low = big.groupBy("u").agg(F.min("v").alias("m"))
        e2 = big.join(low, "u")
        small = e2.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v")))
        e = cut(small.where("u <> v").distinct())
        now = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components not stable after {max_rounds} rounds")
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).union(e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
