"""Secret scan by token efficiency.

A tokenizer's vocabulary holds what is common in text, so words, names and paths take few tokens for their length and
random strings many. Candidates are runs of key characters of at least `shortest` characters. The words around a secret
would dilute its ratio, so the parts of a run between separators, and what is left of it without leading and trailing
words, are scored beside the run itself; the part with the least characters a token is reported if that is less than
`ratio` under a tiktoken vocabulary, after known harmless kinds are excluded: hexadecimal digests of usual lengths,
UUIDs, plain numbers, and identifiers made of words, without a part as long as a secret. A digest or UUID that is assigned
to a key name (token = "...") is no known digest but a credential, and is scored. Letters of one case alone may be a word
of a language that the vocabulary hardly has (2.2 to 2.4 characters a token): they need less than WORD_RATIO, which 99 % of
random letters meet.

The found string itself is not written out: the result has its SHA-256, its first characters and its length.

Defined results: null and empty texts have no candidates; a string that occurs again in a document is one row with its
count; repeated rows of the table are one document; an empty table gives an empty result; other columns are ignored,
whatever their names. Texts are read whole; a run of any length is one candidate."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel.llm.common import once
from hyperrel.llm.tokens import count_tokens

RUN = r"[A-Za-z0-9+/_=.\-]"
SHORTEST, RATIO, WORD_RATIO = 16, 2.4, 2.2
DIGESTS = (32, 40, 48, 56, 64, 96, 128)
#: a key name and an assignment, up to the value
KEY = r"""(?i:token|secret|passw(?:or)?d|passphrase|pwd|api[_\-]?key|(?:access|auth|private|account|client)[_\-]?key|credentials?|bearer)["']?[\t ]*(?:=>|:=|[=:])[\t ]*["']?"""


def _bare(found: Column, shortest: int) -> Column:
    """Without surrounding punctuation."""
    bare = F.transform(found, lambda x: F.regexp_replace(x, r"^[+/_.\-]+|[/_.\-]+$", ""))
    return F.filter(bare, lambda x: F.length(x) >= shortest)


def candidates(docs: DataFrame, shortest: int = SHORTEST) -> DataFrame:
    """(doc_id, text_hash, s, keyed): the candidate strings of each text. keyed: a digest or UUID assigned to a key name.

    The runs are found once a text; key names are looked for only in texts that have a digest or UUID."""
    t = F.coalesce(F.col("text"), F.lit(""))
    found = once(docs.select("doc_id", "text"), runs=_bare(F.regexp_extract_all(t, F.lit(RUN + "{" + str(shortest) + ",}"), F.lit(0)), shortest)).where(F.size("runs") > 0)
    looks = F.exists("runs", lambda x: x.rlike("[0-9a-f]{32}|[0-9A-F]{32}|(?i:[0-9a-f]{8}-[0-9a-f]{4}-)"))
    named = F.filter(_bare(F.regexp_extract_all(t, F.lit(KEY + "(" + RUN + "{" + str(shortest) + ",})"), F.lit(1)), shortest), digest)
    found = once(found, named=F.coalesce(F.when(looks, named), F.array().cast("array<string>")))
    # such a value inside a longer run (token=...) is none of that run's parts, which leave digests out: it stands for the run
    inner = F.filter("named", lambda x: ~F.array_contains("runs", x))
    runs = F.filter("runs", lambda x: ~F.exists(inner, lambda y: F.contains(x, y)))
    struct = lambda s, k: F.struct(s.alias("s"), k.alias("keyed"))
    every = F.concat(F.transform(runs, lambda x: struct(x, F.array_contains("named", x))), F.transform(inner, lambda x: struct(x, F.lit(True))))
    return found.select("doc_id", F.xxhash64("text").alias("text_hash"), F.inline(every))


def parts(s: Column, shortest: int = SHORTEST) -> Column:
    """A candidate, its parts between separators, and the candidate without words at its start and at either end."""
    word = r"([A-Z]?[a-z]+|[A-Z]+)"
    tail = F.regexp_replace(s, rf"^({word}[+/_=.\-]+)+", "")
    inner = F.regexp_replace(tail, rf"([+/_=.\-]+{word})+$", "")
    cuts = [F.split(s, by) for by in ("=+", "[=/.]+", r"[+/_=.\-]+")]
    return F.filter(F.array_distinct(F.concat(F.array(s, tail, inner), *cuts)), lambda x: F.length(x) >= shortest)


def digest(s: Column) -> Column:
    hexadecimal = (s.rlike("^[0-9a-f]+$") | s.rlike("^[0-9A-F]+$")) & F.length(s).isin(*DIGESTS)
    return hexadecimal | s.rlike("(?i)^[0-9a-f]{8}(-[0-9a-f]{4}){3}-[0-9a-f]{12}$")


def harmless(s: Column, shortest: int = SHORTEST) -> Column:
    """Digests, UUIDs, numbers and identifiers: kinds that are no secrets although they may look random."""
    number = s.rlike(r"^[0-9+/_=.\-]+$")
    # words of one case or capitalised words, joined by separators, each with a few digits at the end at most
    identifier = s.rlike(r"^([A-Z]?[a-z]{2,}|[A-Z]{2,}|[0-9]{1,8})([+/_=.\-]?([A-Z][a-z]+|[A-Z]{2,}|(?<=[+/_=.\-])[a-z]+|[0-9]{1,4}(?=$|[+/_=.\-])))*$") & ~s.rlike("[0-9][A-Za-z]")
    # what has no separator over the length of a secret may be one: its tokens decide
    short = ~s.rlike(f"[A-Za-z0-9]{{{shortest},}}")
    return digest(s) | number | (identifier & short)


def find_secrets(docs: DataFrame, vocabulary: str | None = None, shortest: int = SHORTEST, ratio: float = RATIO) -> DataFrame:
    """(doc_id, secret_sha256, preview, n_chars, n_tokens, chars_per_token, occurrences)."""
    found = candidates(docs, shortest).where(F.col("keyed") | ~harmless(F.col("s"), shortest))
    # repeated rows: the count of one of them
    found = found.groupBy("doc_id", "text_hash", "s").agg(F.count(F.lit(1)).alias("n"))
    rows = docs.select("doc_id", F.xxhash64("text").alias("text_hash")).groupBy("doc_id", "text_hash").agg(F.count(F.lit(1)).alias("rows")).where("rows > 1")
    found = found.join(rows.toDF("r_id", "r_hash", "rows"), F.col("doc_id").eqNullSafe(F.col("r_id")) & (F.col("text_hash") == F.col("r_hash")), "left")
    found = found.groupBy("doc_id", "s").agg(F.sum((F.col("n") / F.coalesce("rows", F.lit(1))).cast("long")).alias("occurrences"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n = count_tokens(b.column("part"), vocabulary)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(n.astype(np.int64))], [*b.schema.names, "n_tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    split = found.withColumn("part", F.explode(parts(F.col("s"), shortest))).where((F.col("part") == F.col("s")) | ~harmless(F.col("part"), shortest))
    scored = split.select("doc_id", "s", "occurrences", "part").mapInArrow(run, f"doc_id {kind}, s string, occurrences long, part string, n_tokens long")
    per = F.length("part") / F.col("n_tokens")
    word = F.col("part").rlike("^([A-Z]?[a-z]+|[A-Z]+)$")
    low = scored.where(per < F.when(word, F.least(F.lit(WORD_RATIO), F.lit(ratio))).otherwise(F.lit(ratio))).groupBy("doc_id", "s", "occurrences").agg(F.min(F.struct(per.alias("per"), F.length("part").alias("n_chars"), "part", "n_tokens")).alias("m"))
    found = low.groupBy("doc_id", F.col("m.part").alias("s"), F.col("m.n_tokens").alias("n_tokens")).agg(F.sum("occurrences").alias("occurrences"))
    return found.select("doc_id", F.sha2("s", 256).alias("secret_sha256"), F.substring("s", 1, 4).alias("preview"), F.length("s").cast("long").alias("n_chars"), "n_tokens", F.round(F.length("s") / F.col("n_tokens"), 4).alias("chars_per_token"), "occurrences")
