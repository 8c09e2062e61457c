"""The query API over a store: by term, by pair, by thresholds, by required patterns and domains."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from hyperrel import catalog
from hyperrel.normalize import fold
from hyperrel.store import Store, pattern_bits


def all_tuples(s: Store) -> DataFrame:
    return s.table("tuple").drop("bucket")


def cursor(df: DataFrame) -> Iterator[Row]:
    """Rows one partition at a time; stopping early stops the work."""
    return df.toLocalIterator(prefetchPartitions=True)


def where(s: Store, t: str | None = None, h: str | None = None, min_fr: int | None = None, max_fr: int | None = None, min_pid: int | None = None, max_pid: int | None = None, min_pld: int | None = None, max_pld: int | None = None, pattern_ids: list[str] | None = None, pld_ids: list[str] | None = None) -> DataFrame:
    """The tuples that meet all conditions. A given t reads one bucket of the copy by t, a given h alone one of the copy
    by h; terms are folded to lower case and lemmas, as those of the store are."""
    t, h = (x if x is None else fold(x) for x in (t, h))
    if t is not None:
        df = s.table("tuple").where((F.col("bucket") == s.bucket(t)) & (F.col("t") == t))
    elif h is not None:
        df = s.table("tuple_by_h").where(F.col("bucket") == s.bucket(h))
    else:
        df = s.table("tuple")
    if h is not None:
        df = df.where(F.col("h") == h)
    for name, low, high in (("fr", min_fr, max_fr), ("pid", min_pid, max_pid), ("pld", min_pld, max_pld)):
        if low is not None:
            df = df.where(F.col(name) >= low)
        if high is not None:
            df = df.where(F.col(name) <= high)
    if pattern_ids:
        want = F.lit(pattern_bits(pattern_ids)).cast("long")
        df = df.where(F.col("pattern_mask").bitwiseAND(want) == want)
    if pld_ids:
        wanted = sorted(set(pld_ids))
        link = s.table("tuple_pld")
        # where the wanted domains lie: a driver-side expression over the few names of the query
        at = s.spark.range(1).select(F.array_distinct(F.array(*[c for p in wanted for c in s.domain_buckets(p)]))).first()[0]
        buckets = link.where(F.col("pld").isin(*wanted) & F.col("bucket").isin(*at))
        # relational division: link rows of the wanted domains, counted by tuple
        have = buckets.groupBy("tuple_id").agg(F.count(F.lit(1)).alias("k")).where(F.col("k") == len(wanted))
        df = df.join(have.select("tuple_id"), "tuple_id", "left_semi")
    return df.drop("bucket")


def is_a(s: Store, t: str, h: str) -> DataFrame:
    return where(s, t=t, h=h)


def expand(s: Store, tuples: DataFrame, what: str) -> DataFrame:
    """Details of tuples: 'modifications', 'patterns', 'plds' or 'documents'."""
    name = {"modifications": "modification", "patterns": "tuple_pattern", "plds": "tuple_pld", "documents": "evidence"}[what]
    return s.table(name).drop("bucket").join(tuples.select("tuple_id"), "tuple_id", "left_semi")


def expand_modifications(s: Store, modifications: DataFrame, what: str) -> DataFrame:
    """Details of modifications: 'patterns' and 'plds' with counts, or 'documents' (domain, sentence)."""
    ev = s.table("evidence").drop("bucket").join(modifications.select("mod_id"), "mod_id", "left_semi")
    by = {"patterns": ["pattern_id"], "plds": ["pld"], "documents": ["pld", "sentence"]}[what]
    return ev.groupBy("mod_id", *by).agg(F.sum("n").alias("n"))


def precision_filter(tuples: DataFrame, min_pid: int = 1, min_pld: int = 1, min_fr: int = 1, pattern_min_precision: float = 0.0, expected_precision: float = 0.0) -> DataFrame:
    """Trades coverage for precision on the metadata alone. confidence = 1 - product of (1 - precision) over the patterns
    of the tuple, those under pattern_min_precision left out."""
    miss = F.lit(0.0)
    for p in catalog.all_patterns(min_precision=pattern_min_precision):
        bit = F.lit(1 << p.no).cast("long")
        miss = miss + F.when(F.col("pattern_mask").bitwiseAND(bit) != 0, F.ln(F.lit(1 - p.precision))).otherwise(F.lit(0.0))
    out = tuples.where(f"pid >= {int(min_pid)} and pld >= {int(min_pld)} and fr >= {int(min_fr)}").withColumn("confidence", F.round(1 - F.exp(miss), 9))
    return out.where(F.col("confidence") >= expected_precision)
