"""Near-duplicate line removal by a deletion-neighbourhood join.

Two lines are near if their edit distance is at most `edits`. A line goes if an earlier line of the corpus is near to it;
earlier means smaller (doc_id, line number), a null doc_id last.

The join works on distinct lines. Deleting one character at position p gives the variants of a line; two lines at
distance 1 either have equal variants at the same p (substitution), or one line is a variant of the other (insertion).
So an aggregate by (variant, p) and one by variant alone find, for each line, its earliest near line without ever
listing the pairs of a group: the work is linear even when thousands of lines share a variant. Each variant is a
128-bit key, and the edit distance of each line and its earliest near line is then verified on the text.

For a bound of two or more, the variants are all that up to `edits` deletions leave, two near lines share one of them, and
the pairs that do are verified one by one: use a bound that fits the length of the lines, as a line of n characters has
about n^edits variants and the pairs of a group are listed.

Long lines have many variants, so an exact filter comes first: an edit leaves the first or the second half of a line
intact, and more edits leave one of edits + 1 pieces intact, moved by no more than that. Only lines that share a piece
with another distinct line emit their neighbourhood.

Defined results: blank lines are never removed nor counted; null text has no lines and stays null; a document whose
lines have all been removed is dropped, unless it had none; rows that repeat doc_id and text are one document, and all
its copies get the same outcome; an empty table gives an empty result; other columns pass through, whatever their
names. Lines of any length are handled whole."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hyperrel.llm import kernels as K
from hyperrel.llm.common import cut, fresh, small

BLANK = r"^[\t\x0B\f\r ]*$"


def _order(doc_id: Column, line_no: Column) -> Column:
    return F.struct(doc_id.isNull().cast("int").alias("last"), doc_id.alias("doc_id"), line_no.alias("line_no"))


def _hash(line: Column) -> dict[str, Column]:
    return {"hx": F.xxhash64(line), "hy": F.xxhash64(F.lit(7), line)}


def _variants(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(k1, k2, p, lid): keys of all variants with one character deleted, and of the line itself with p = -1."""
    for batch in batches:
        ids, texts = batch.column("lid").to_pylist(), batch.column("line").to_pylist()
        for lid, line in zip(ids, texts):
            points = np.frombuffer(line.encode("utf-32-le", "surrogatepass"), np.uint32).astype(K.U) + K.U(1)
            n, keys = len(points), []
            for base in (K.BASE, K.U(0xD1342543DE82EF95)):
                step = np.full(n + 1, base, K.U)
                step[0] = 1
                power = np.cumprod(step, dtype=K.U)
                left = np.concatenate([np.zeros(1, K.U), np.cumsum(points * power[:n], dtype=K.U)])
                # what follows the deleted character moves down by one place
                inverse = K.U(pow(int(base), -1, 1 << 64))
                without = left[:n] + (left[n] - left[1:]) * inverse
                keys.append(K.mix(np.concatenate([left[n:] + np.array([n], K.U) * base, without + np.array([n - 1], K.U) * base])))
            yield pa.RecordBatch.from_arrays([pa.array(keys[0].view(np.int64)), pa.array(keys[1].view(np.int64)), pa.array(np.arange(-1, n, dtype=np.int32)), pa.array(np.full(n + 1, lid, np.int64))], ["k1", "k2", "p", "lid"])


def _deletions(edits: int):
    """(k1, k2, lid): keys of all that up to `edits` deletions leave of a line."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lid, line in zip(batch.column("lid").to_pylist(), batch.column("line").to_pylist()):
                points = np.frombuffer(line.encode("utf-32-le", "surrogatepass"), np.uint32).astype(K.U) + K.U(1)
                n, bases = len(points), (K.BASE, K.U(0xD1342543DE82EF95))
                lefts = []
                for base in bases:
                    step = np.full(n + 1, base, K.U)
                    step[0] = 1
                    lefts.append(np.concatenate([np.zeros(1, K.U), np.cumsum(points * np.cumprod(step, dtype=K.U)[:n], dtype=K.U)]))
                for c in range(min(edits, n) + 1):
                    some = combinations(range(n), c)
                    while chunk := list(islice(some, 100_000)):
                        at = np.array(chunk, np.int64).reshape(len(chunk), c)
                        edge = np.concatenate([np.full((len(at), 1), -1), at, np.full((len(at), 1), n)], 1)
                        keys = []
                        for base, left in zip(bases, lefts):
                            inverse, moved, total = K.U(pow(int(base), -1, 1 << 64)), K.U(1), np.zeros(len(at), K.U)
                            for j in range(c + 1):  # what follows j deletions moves down by j places
                                total += (left[edge[:, j + 1]] - left[edge[:, j] + 1]) * moved
                                moved = moved * inverse
                            keys.append(K.mix(total + np.array([n - c], K.U) * base).view(np.int64))
                        yield pa.RecordBatch.from_arrays([pa.array(keys[0]), pa.array(keys[1]), pa.array(np.full(len(at), lid, np.int64))], ["k1", "k2", "lid"])

    return run


def removed_lines(docs: DataFrame, edits: int = 1) -> DataFrame:
    """(doc_id, text_hash, line_no, line_hash, first_doc_id, first_line_no) for each line with an earlier near line.

    line_no counts from 0; text_hash tells texts with the same doc_id apart; first_* is the earliest near line."""
    if edits < 0:
        raise ValueError("edits is 0 or more")
    line = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
    line = line.where(~F.col("line").rlike(BLANK))
    keyed = line.select("doc_id", "text_hash", "line_no", F.xxhash64("line_no", "line").alias("line_hash"), *[c.alias(k) for k, c in _hash(F.col("line")).items()])
    # One exchange by line finds the first of equal lines; the near ones are few, or joined by the same keys.
    keyed = keyed.repartition("hx", "hy").withColumn("first", F.min(_order(F.col("doc_id"), F.col("line_no"))).over(Window.partitionBy("hx", "hy")))
    if edits:
        keyed = keyed.join(small(_near(line, edits)), ["hx", "hy"], "left").withColumn("first", F.least(F.coalesce("near", "first"), "first"))
    gone = keyed.where(_order(F.col("doc_id"), F.col("line_no")) > F.col("first"))
    return gone.select("doc_id", "text_hash", "line_no", "line_hash", F.col("first.doc_id").alias("first_doc_id"), F.col("first.line_no").alias("first_line_no"))


def _halves(x: Column) -> Column:
    """Keys of the halves of a line as the shorter and as the longer of a pair; for odd lengths both are the same."""
    n = F.length(x)
    keys = []
    for length in (n, n - 1):
        a = F.floor(length / 2).cast("int")
        keys += [F.xxhash64(F.lit(0), a, F.substring(x, F.lit(1), a)), F.xxhash64(F.lit(1), a, F.substring(x, n - a + 1, a))]
    return F.when(n % 2 == 1, F.array(*keys[:2])).otherwise(F.array(*keys))


def _pieces(x: Column, edits: int) -> Column:
    """Keys of the edits + 1 pieces of a line, and of what may be those of an equal or shorter line near to it."""
    n, keys = F.length(x), []
    for less in range(edits + 1):
        m = n - less
        for i in range(edits + 1):
            a, b = (F.floor(m * k / (edits + 1)).cast("int") for k in (i, i + 1))
            for shift in range(-edits, edits + 1):
                at = a + shift
                fits = (m >= 0) & (at >= 0) & (at + (b - a) <= n)
                keys.append(F.when(fits, F.xxhash64(F.lit(i), m, F.substring(x, at + 1, b - a))))
    return F.array_distinct(F.array_compact(F.array(*keys)))


def _near(line: DataFrame, edits: int) -> DataFrame:
    """(hx, hy, near): lines with an earlier line that is `edits` edits away at most, and the earliest position of such."""
    x = F.col("line")
    lid = F.xxhash64("line")
    pieces = _halves if edits == 1 else lambda c: _pieces(c, edits)
    shared = line.select(lid.alias("lid"), F.explode(pieces(x)).alias("half")).groupBy("half").agg(F.min("lid").alias("lo"), F.max("lid").alias("hi")).where("lo <> hi").select("half")
    shared = small(shared)
    # Texts of the candidates alone, one row for each distinct line.
    probe = line.select("doc_id", "line_no", "line", F.explode(pieces(x)).alias("half")).join(shared, "half", "left_semi")
    picked = probe.groupBy(*[c.alias(k) for k, c in _hash(x).items()]).agg(F.min(_order(F.col("doc_id"), F.col("line_no"))).alias("first"), F.first("line").alias("line"))
    picked = cut(picked.withColumn("lid", F.xxhash64("hx", "hy")))
    if edits > 1:
        return _near_pairs(picked, edits)
    variants = picked.select("lid", "line").mapInArrow(_variants, "k1 long, k2 long, p int, lid long")
    # Nearly all variants are alone: those keys go before anything else is known of them.
    twice = small(variants.groupBy("k1").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("k1"))
    placed = cut(variants.join(twice, "k1", "left_semi").join(picked.select("lid", "first"), "lid"))
    least = placed.groupBy("k1", "k2", "p").agg(F.min(F.struct("first", "lid")).alias("m"), F.count(F.lit(1)).alias("c"))
    least = least.groupBy("k1", "k2").agg(F.collect_list(F.struct("p", "m", "c")).alias("at")).where((F.size("at") > 1) | (F.col("at")[0]["c"] > 1))
    met = F.filter("at", lambda z: (z["p"] == F.col("p")) | (z["p"] == -1) | (F.col("p") == -1))
    hit = placed.join(least, ["k1", "k2"]).select("lid", "first", F.array_min(F.transform(met, lambda z: z["m"])).alias("m"))
    best = hit.where(F.col("m.first") < F.col("first")).groupBy("lid").agg(F.min("m").alias("m")).select("lid", F.col("m.first").alias("near"), F.col("m.lid").alias("other"))
    # verify on the text
    texts = picked.select("lid", "hx", "hy", "line")
    both = best.join(texts, "lid").join(texts.select(F.col("lid").alias("other"), F.col("line").alias("other_line")), "other")
    return both.where(within_one(F.col("line"), F.col("other_line"))).select("hx", "hy", "near")


def _near_pairs(picked: DataFrame, edits: int) -> DataFrame:
    """(hx, hy, near) of the distinct lines (lid, hx, hy, line, first) for a bound of two or more."""
    variants = picked.select("lid", "line").mapInArrow(_deletions(edits), "k1 long, k2 long, lid long")
    twice = small(variants.groupBy("k1").agg(F.min("lid").alias("lo"), F.max("lid").alias("hi")).where("lo <> hi").select("k1"))
    met = cut(variants.join(twice, "k1", "left_semi").distinct())
    pairs = met.join(met.withColumnRenamed("lid", "other"), ["k1", "k2"]).where("lid < other").select("lid", "other").distinct()
    texts = picked.select("lid", "hx", "hy", "line", "first")
    both = pairs.join(texts, "lid").join(texts.toDF("other", "ox", "oy", "other_line", "other_first"), "other")
    both = both.where(F.levenshtein("line", "other_line", edits) >= 0)
    later = F.col("first") > F.col("other_first")
    near = both.select(F.when(later, F.col("hx")).otherwise(F.col("ox")).alias("hx"), F.when(later, F.col("hy")).otherwise(F.col("oy")).alias("hy"), F.least("first", "other_first").alias("near"))
    return near.groupBy("hx", "hy").agg(F.min("near").alias("near"))


def within_one(a: Column, b: Column) -> Column:
    """Edit distance of at most 1, in linear time: what follows the common prefix differs by one character at most."""
    short, long = F.when(F.length(a) <= F.length(b), a).otherwise(b), F.when(F.length(a) <= F.length(b), b).otherwise(a)
    return (F.length(long) - F.length(short) <= 1) & (F.levenshtein(short, long, 1) >= 0)


def drop_near_lines(docs: DataFrame, edits: int = 1) -> DataFrame:
    """The documents with their near-duplicate lines removed; `text` is rewritten and, where present, `n_chars`."""
    key, text_key, gone, parts = fresh(docs.columns, "key", "text_key", "gone", "parts")
    drops = removed_lines(docs.select("doc_id", "text"), edits)
    # One array a document, no longer than its lines; rows that share a doc_id are told apart by their text.
    drops = drops.groupBy(F.col("doc_id").alias(key), F.col("text_hash").alias(text_key)).agg(F.collect_set("line_hash").alias(gone))
    out = docs.join(drops, docs["doc_id"].eqNullSafe(drops[key]) & (F.xxhash64(docs["text"]) == drops[text_key]), "left").drop(key, text_key)
    kept = F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains(gone, F.xxhash64(i, x)))
    out = out.withColumn(parts, F.when(F.col(gone).isNotNull(), kept))
    out = out.where(F.col(parts).isNull() | F.exists(parts, lambda x: ~x.rlike(BLANK)))
    changed = {"text": F.when(F.col(parts).isNull(), F.col("text")).otherwise(F.array_join(parts, "\n"))}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col(parts).isNull(), F.col("n_chars")).otherwise(F.length(F.array_join(parts, "\n")).cast("long"))
    return out.withColumns(changed).select(*[F.col(f"`{c}`") for c in docs.columns])
