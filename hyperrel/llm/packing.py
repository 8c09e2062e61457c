"""Packing by power-of-two decomposition.

The token count of a document is written in binary; each set bit is a piece of that length, largest first, and what
exceeds the longest length is cut into pieces of that length. A piece is a whole training sequence: every sequence of a
bucket has the bucket's length, none needs padding and none crosses documents. Inside a bucket the pieces are grouped into
batches of `batch_tokens` tokens, shuffled by a hash or in an order that the documents bring along.

Defined results: null or empty text has no tokens and no pieces; repeated rows give repeated pieces; an empty table
gives an empty result; other columns are ignored, whatever their names; texts of any length are cut whole."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel.llm.common import cut, n_words
from hyperrel.llm.mixing import running
from hyperrel.llm.tokens import with_token_counts


def pieces(n: Column, longest: int) -> Column:
    """array<struct<piece_no, start, length>> of n tokens."""
    if longest < 1 or longest & (longest - 1):
        raise ValueError("the longest length is a power of two")
    bits = [1 << b for b in range(longest.bit_length() - 2, -1, -1)]
    whole, rest = F.floor(n / longest).cast("long"), F.pmod(n, F.lit(longest)).cast("long")
    large = F.when(whole > 0, F.transform(F.sequence(F.lit(0).cast("long"), whole - 1), lambda i: F.struct((i * longest).alias("start"), F.lit(longest).cast("long").alias("length")))).otherwise(F.array().cast("array<struct<start:bigint,length:bigint>>"))
    # a smaller piece starts after all larger ones: at n with its own and the lower bits cleared
    small = [F.when(rest.bitwiseAND(F.lit(b).cast("long")) != 0, F.struct((n - F.pmod(n, F.lit(2 * b))).cast("long").alias("start"), F.lit(b).cast("long").alias("length"))) for b in bits]
    both = F.concat(large, F.filter(F.array(*small), lambda x: x.isNotNull())) if small else large
    return F.transform(both, lambda x, i: F.struct(i.cast("long").alias("piece_no"), x["start"].alias("start"), x["length"].alias("length")))


def row_order(docs: DataFrame, name: str) -> DataFrame:
    """Adds a string column that sorts as the rows stand: by file number and row number where docs is read from the files
    that a sorted DataFrame was written to (a scan itself doesn't keep their order), else by partition."""
    try:
        at = docs.select(*docs.columns, F.col("_metadata.file_name").alias(f"{name}_file"), F.col("_metadata.row_index").alias(f"{name}_row"))
    except AnalysisException:  # not a scan of files: there is no such column
        own = F.monotonically_increasing_id()
        return docs.withColumn(name, F.lpad(F.lower(F.hex(F.shiftright(own, 33))), 8, "0")).withColumn(name, F.concat(name, F.lpad(F.lower(F.hex(own)), 16, "0")))
    number = lambda regex: F.lpad(F.lower(F.hex(F.coalesce(F.regexp_extract(f"{name}_file", regex, 1).try_cast("long"), F.lit(0)))), 8, "0")
    key = F.concat(number(r"^part-(\d+)"), number(r"-c(\d+)\."), F.lpad(F.lower(F.hex(f"{name}_row")), 12, "0"))
    return at.withColumn(name, key).drop(f"{name}_file", f"{name}_row")


def pack(docs: DataFrame, longest: int = 8192, batch_tokens: int = 1 << 16, unit: str = "bpe", vocabulary: str | None = None, seed: str = "pack", order: str | None = None) -> DataFrame:
    """(doc_id, piece_no, start, length, batch_no). unit: 'bpe' tokens of `vocabulary`, or white-space 'words'.

    order: a hexadecimal string column of docs; the pieces of a length then fill its batches in that order (the curriculum's,
    say) instead of a pseudo-random one. Its first 8 characters should spread over many values, none with most rows."""
    rank = [] if order is None else [F.col(order).alias("order_key")]
    slim = docs.select("doc_id", *rank, "text")
    if unit == "words":
        counted = slim.withColumn("n", n_words(F.col("text"))).drop("text")
    elif unit == "bpe":
        counted = with_token_counts(slim, vocabulary).withColumnRenamed("n_tokens", "n")
    else:
        raise ValueError("unit is bpe or words")
    counted = cut(counted.where("n > 0"))  # tokens are counted once, for the pieces and for their ranks; these rows are narrow
    p = counted.select(*[c for c in counted.columns if c != "n"], F.inline(pieces(F.col("n"), longest)))
    if order is None:
        p = p.withColumn("order_key", F.md5(F.concat_ws("|", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), "piece_no", "length")))
    else:
        p = p.withColumn("order_key", F.concat("order_key", F.lpad(F.hex("piece_no"), 12, "0")))
    ranked = running(p, "length", "order_key", F.lit(1).cast("long"), "rank", prefix=3 if order is None else 8)
    batch = F.floor(F.col("rank") / F.greatest(F.lit(1), F.floor(F.lit(batch_tokens) / F.col("length")))).cast("long")
    return ranked.select("doc_id", "piece_no", "start", "length", batch.alias("batch_no"))
