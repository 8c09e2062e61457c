"""Quality rules with host verdicts.

Every document is tested against a fixed set of rules. Failures are added up by host (`source`), the failure rate of
each host is shrunk towards the corpus with a beta prior fitted to all hosts by moments, and the host's verdict goes
back to its documents: a hard failure rejects a document anywhere, a soft failure only on a suspect host. A document
that fails no rule is never rejected.

Defined results: null or empty text fails `empty` (hard); a null source is the host ''; an empty table gives an empty
result; repeated rows count as often as they occur and share one outcome; other columns are ignored whatever their
names. Texts are read whole."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel.llm.common import cut, fresh, n_words, once

BROADCAST_HOSTS = 100_000  # more suspect hosts are joined by a shuffle
HARD = ("empty", "symbols", "shouting", "stutter", "pipes")
SOFT = ("word_length", "repeated_lines", "letters")


def _ratio(part: Column, whole: Column) -> Column:
    return F.when(whole > 0, part / whole).otherwise(F.lit(0.0))


def measured(docs: DataFrame, text: str, measures: str, parts: str) -> DataFrame:
    """Adds the struct column `measures`. Pieces of the text are made once, whatever is filtered above."""
    t = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda x: x != "")
    count = lambda cls: F.regexp_count(t, F.lit(cls))
    split = once(docs, **{parts: F.struct(n_words(F.col(text)).alias("n"), lines.alias("l"), count(r"[\t\n\x0B\f\r ]").alias("blank"), count(r"[^\p{L}\t\n\x0B\f\r ]").alias("other"))})
    lines = F.col(f"{parts}.l")
    m = {
        "words": F.col(f"{parts}.n"),
        "chars": F.length(t) - F.col(f"{parts}.blank"),
        "symbols": count(r"[#$%&*<>{}^~\\]"),
        "pipes": count(r"[|]"),
        "upper": count(r"\p{Lu}"),
        "letters": F.length(t) - F.col(f"{parts}.blank") - F.col(f"{parts}.other"),
        "lines": F.size(lines),
        "distinct_lines": F.size(F.array_distinct(lines)),
        # words that the same word follows
        "stutters": count(r"(?:^|[\t\n\x0B\f\r ])([^\t\n\x0B\f\r ]++)(?=[\t\n\x0B\f\r ]+\1(?:[\t\n\x0B\f\r ]|$))"),
    }
    return once(split, **{measures: F.struct(*[c.alias(k) for k, c in m.items()])}).drop(parts)


def rules(measures: str) -> dict[str, Column]:
    """Each rule as a boolean, true where the document fails it."""
    m = {k: F.col(f"{measures}.{k}") for k in ("words", "chars", "symbols", "pipes", "upper", "letters", "lines", "distinct_lines", "stutters")}
    n = m["words"]
    return {
        "empty": n == 0,
        "symbols": _ratio(m["symbols"], n) > 0.5,
        "shouting": (n >= 5) & (_ratio(m["upper"], m["letters"]) > 0.7),
        "stutter": (n >= 6) & (_ratio(m["stutters"], n) > 0.25),
        "pipes": (n >= 5) & (_ratio(m["pipes"], n) > 0.2),
        "word_length": (n > 0) & ((_ratio(m["chars"], n) < 2.0) | (_ratio(m["chars"], n) > 14.0)),
        "repeated_lines": (m["lines"] >= 4) & (_ratio(m["distinct_lines"], m["lines"]) < 0.6),
        "letters": (n >= 5) & (_ratio(m["letters"], m["chars"]) < 0.6),
    }


def host_rates(failures: DataFrame, max_rate: float = 0.25) -> DataFrame:
    """(host, host_docs, host_failed, host_rate, suspect) from (host, failed 0/1).

    Prior Beta(m*s, (1-m)*s): m = mean and s = m(1-m)/var - 1 of the raw rates of all hosts, s kept in [1, 10000];
    without spread (one host, equal rates) s = 10000. host_rate is the posterior mean."""
    hosts = failures.groupBy("host").agg(F.count(F.lit(1)).alias("host_docs"), F.sum("failed").cast("long").alias("host_failed"))
    p = F.col("host_failed") / F.col("host_docs")
    prior = hosts.agg(F.avg(p).alias("m"), F.var_pop(p).alias("v"))
    s = F.when(F.col("v") > 1e-12, F.least(F.greatest(F.col("m") * (1 - F.col("m")) / F.col("v") - 1, F.lit(1.0)), F.lit(10000.0))).otherwise(F.lit(10000.0))
    rated = hosts.crossJoin(F.broadcast(prior.select("m", s.alias("s"))))  # one row
    rate = (F.col("host_failed") + F.col("m") * F.col("s")) / (F.col("host_docs") + F.col("s"))
    return rated.select("host", "host_docs", "host_failed", F.round(rate, 6).alias("host_rate"), (F.round(rate, 6) > max_rate).alias("suspect"))


def _flagged(docs: DataFrame, text: str, source: str, failed: str, hard: str, host: str) -> DataFrame:
    measures, parts = fresh([*docs.columns, failed, hard, host], "measures", "parts")
    tests = rules(measures)
    names = F.concat_ws(",", *[F.when(tests[r], F.lit(r)) for r in HARD + SOFT])
    out = once(measured(docs, text, measures, parts), **{failed: names, host: F.coalesce(F.col(source), F.lit(""))}).drop(measures)
    return out.withColumn(hard, F.col(failed).rlike("(^|,)(" + "|".join(HARD) + ")(,|$)"))


def hosts(docs: DataFrame, max_rate: float = 0.25) -> DataFrame:
    """The host table: (host, host_docs, host_failed, host_rate, suspect)."""
    base = _flagged(docs.select("source", "text"), "text", "source", "failed_rules", "hard", "host")
    return host_rates(base.select("host", (F.col("failed_rules") != "").cast("int").alias("failed")), max_rate)


def assess(docs: DataFrame, max_rate: float = 0.25) -> DataFrame:
    """(doc_id, source, failed_rules, host_docs, host_rate, host_suspect, keep), one row for each input row."""
    base = _flagged(docs.select("doc_id", "source", "text"), "text", "source", "failed_rules", "hard", "host").drop("text")
    base = cut(base)  # the texts are read and tested once; these rows are narrow
    hosts = host_rates(base.select("host", (F.col("failed_rules") != "").cast("int").alias("failed")), max_rate)
    # The host table grows with the corpus: no broadcast hint, adaptive execution decides from its real size.
    return base.join(hosts, "host").select("doc_id", "source", "failed_rules", "host_docs", "host_rate", F.col("suspect").alias("host_suspect"), _keep("failed_rules", "hard", "suspect").alias("keep"))


def _keep(failed: str, hard: str, suspect: str) -> Column:
    return ~(F.col(hard) | ((F.col(failed) != "") & F.col(suspect)))


def keep_good(docs: DataFrame, max_rate: float = 0.25) -> DataFrame:
    """The documents that the rules and host verdicts do not reject, with the input's columns.

    Only counts by host are shuffled: where no host is suspect or the table of the suspect ones is small, the texts stay
    where they are."""
    failed, hard, host, suspect = fresh(docs.columns, "failed", "hard", "host_key", "suspect")
    flagged = _flagged(docs, "text", "source", failed, hard, host)
    hosts = host_rates(flagged.select(F.col(host).alias("host"), (F.col(failed) != "").cast("int").alias("failed")), max_rate)
    bad = cut(hosts.where("suspect").select(F.col("host").alias(host), F.col("suspect").alias(suspect)))
    good = flagged.where(~F.col(hard))
    if bad.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        bad = F.broadcast(bad)
    return good.join(bad, host, "left").where((F.col(failed) == "") | F.col(suspect).isNull()).select(*[F.col(f"`{c}`") for c in docs.columns])
