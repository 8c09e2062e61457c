"""User functions: lemma and tagger UDFs, noisy-or aggregate, table functions, and the SQL surface."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hyperrel import catalog, match, tagger
from hyperrel.normalize import lemma_python


lemma_udf = F.udf(lemma_python, T.StringType(), useArrow=False)


@F.pandas_udf(T.StringType())
def lemma_arrow(words: pd.Series) -> pd.Series:
    return words.map(lemma_python)


@F.pandas_udf(T.StringType())
def tag_iterator(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    """Tag strings of sentences; whatever model is plugged in is loaded once a worker, before the first batch."""
    tag = tagger.tag_word
    for s in batches:
        yield s.map(lambda x: "".join(tag(w) for w in x.split(" ")) if x is not None else None)


@F.pandas_udf(T.DoubleType())
def noisy_or(precision: pd.Series) -> float:
    return float(1 - (1 - precision).prod())


@F.udtf(returnType=T.StructType([T.StructField(n, T.StringType()) for n in ("pattern_id", "left_ctx", "right_ctx")]))
class PatternHits:
    """pattern_hits(sentence): the hits of all patterns in a sentence."""

    def eval(self, sentence: str):
        import re

        if sentence is None:
            return
        s = re.sub(" +", " ", re.sub('([,;:()"!?])', r" \1 ", sentence.lower())).strip(" ")
        for _, i, _, _, _, left, right in match.match_python(f" {s}  ", catalog.all_patterns()):
            yield i, left, right


@F.udtf(returnType=T.StructType([T.StructField("position", T.IntegerType()), T.StructField("word", T.StringType()), T.StructField("tag", T.StringType())]))
class NpParts:
    """np_parts(text): words with their tag letters."""

    def eval(self, text: str):
        for i, w in enumerate((text or "").split(" ")):
            if w:
                yield i, w, tagger.tag_word(w)


def register(spark: SparkSession, tuples: DataFrame | None = None) -> None:
    """Registers the table functions and, over a relation set, hypernyms_of, hyponyms_of and is_a as SQL functions."""
    spark.udtf.register("pattern_hits", PatternHits)
    spark.udtf.register("np_parts", NpParts)
    if tuples is not None:
        tuples.createOrReplaceTempView("hyperrel_tuples")
        spark.sql("create or replace temporary function hypernyms_of(x string) returns table (h string, fr bigint) return select h, fr from hyperrel_tuples where hyperrel_tuples.t = x")
        spark.sql("create or replace temporary function hyponyms_of(x string) returns table (t string, fr bigint) return select t, fr from hyperrel_tuples where hyperrel_tuples.h = x")
        spark.sql("create or replace temporary function is_a(x string, y string) returns boolean return exists(select 1 from hyperrel_tuples where hyperrel_tuples.t = x and hyperrel_tuples.h = y)")
