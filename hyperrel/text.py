"""Text stages: visible text of HTML, lines, sentences, tokens, pay-level domains."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Names under which the public registers, in the notation of the public suffix list; a whole list is read by `suffix_list`.
SUFFIXES = tuple(f"{a}.{b}" for b, tops in (("uk", "co ac gov org me net"), ("au", "com net org edu gov"), ("jp", "co ac ne or go"), ("br", "com net org gov edu"), ("nz", "co ac net org govt"), ("za", "co ac org"), ("in", "co net org ac gov"), ("kr", "co or ac go"), ("mx", "com org gob"), ("ar", "com org gob"), ("tr", "com org gov edu"), ("cn", "com net org gov edu"), ("tw", "com org edu"), ("il", "co org ac")) for a in tops.split())
PRIVATE = ("example.com", "example.net", "example.org")
MASK = "․"  # stands for a full stop that ends no sentence
#: (regex, replacement) of the full stops of abbreviations, in any case
ABBREVIATIONS = (("(?i) (e|i)[.](g|e)[.]", f" $1{MASK}$2{MASK}"), ("(?i) (etc|mr|dr|vs|no)[.]", f" $1{MASK}"))


def visible_text(html: Column, boilerplate: str = "keep") -> Column:
    """Text of HTML: without comments, scripts, styles and (boilerplate='drop') navigation and ads; blocks end lines."""
    x = F.coalesce(html, F.lit(""))
    gone = ["<!--.*?-->", "<script.*?</script>", "<style.*?</style>"]
    if boilerplate == "drop":
        gone += ["<nav.*?</nav>", "<footer.*?</footer>", '<div class="ad">.*?</div>']
    for g in gone:
        x = F.regexp_replace(x, "(?is)" + g, " ")
    x = F.regexp_replace(x, "(?i)</?(p|br|li|ul|ol|h[1-6]|div|article|tr|td|title|nav|footer)( [^<>]*)?/?>", "\n")
    x = F.regexp_replace(x, "<[^<>]*>", "")
    for name, c in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        x = F.replace(x, F.lit(name), F.lit(c))
    return F.trim(F.regexp_replace(F.regexp_replace(x, "[ \t\r]+", " "), "( ?\n ?)+", "\n"), F.lit(" \n"))


def computed(df: DataFrame, **columns: Column) -> DataFrame:
    """Adds columns through a generator of one row. Unlike aliases of a projection, what a generator gives is not
    substituted into later filters and projections, so each expression is evaluated once a row."""
    return df.select(*df.columns, F.inline(F.array(F.struct(*[c.alias(k) for k, c in columns.items()]))))


def lines(df: DataFrame, body: str = "body") -> DataFrame:
    """Rows (..., line_no, line) of each text."""
    keep = [c for c in df.columns if c != body]
    return df.select(*keep, F.posexplode(F.split(body, "\n")).alias("line_no", "line"))


def _masked(x: Column) -> Column:
    for regex, to in ABBREVIATIONS:
        x = F.regexp_replace(x, regex, to)
    return x


def sentence_array(body: Column, mode: str = "split", max_line_chars: int = 100_000) -> Column:
    """Sentences of a text in order, single-spaced and as they are written; empty ones keep their place.

    mode: 'split' cuts every line at end marks, 'long_only' only lines over max_line_chars, 'off' none. Sentences of any
    length stay whole."""
    if mode not in ("split", "long_only", "off"):
        raise ValueError("mode is split, long_only or off")

    def cut(line: Column) -> Column:
        return F.split(_masked(line), "[.!?]+[ \t\r]+|[.!?]+$")

    by_line = F.split(F.coalesce(body, F.lit("")), "\n")
    if mode == "off":
        pieces = F.transform(by_line, lambda x: F.array(x))
    elif mode == "long_only":
        pieces = F.transform(by_line, lambda x: F.when(F.length(x) > max_line_chars, cut(x)).otherwise(F.array(x)))
    else:
        pieces = F.transform(by_line, cut)
    flat = F.flatten(pieces)
    return F.transform(flat, lambda x: F.trim(F.regexp_replace(F.replace(x, F.lit(MASK), F.lit(".")), "[ \t\r]+", " ")))


def sentences(pages: DataFrame, **options) -> DataFrame:
    """(doc_key, pld, sent_no, sentence) of (doc_key, pld, body); numbers count the empty ones, which are left out."""
    s = pages.select("doc_key", "pld", F.posexplode(sentence_array(F.col("body"), **options)).alias("sent_no", "sentence"))
    return s.where("sentence <> ''")


def spaced(sentence: Column) -> Column:
    """Tokens with one space between: commas, brackets, quotes, colons and end marks stand alone."""
    x = F.regexp_replace(sentence, '([,;:()"!?])', " $1 ")
    return F.trim(F.regexp_replace(x, " +", " "))


def host(url: Column) -> Column:
    h = F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), "^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1))
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(h, "^.*@", ""), ":[0-9]*$", ""), "[.]$", "")


def suffix_list(path: str) -> tuple[str, ...]:
    """The rules of a file in the format of the public suffix list."""
    with open(path, encoding="utf-8") as f:
        return tuple(x.split()[0] for x in f if x.strip() and not x.startswith("//"))


def pay_level_domain(url: Column, suffixes: tuple[str, ...] = SUFFIXES, private_suffixes: tuple[str, ...] = ()) -> Column:
    """The registrable name: the longest matching suffix and one label more. Rules may hold a wildcard (*.x) or an exception
    (!y.x); where none matches, the last label is the suffix. An IPv4 address is itself; a host that is a suffix gives null.

    The rules are constant sets, looked up by hash for each ending of the host, so their number doesn't matter."""
    rules = {*suffixes, *private_suffixes}
    wild, free = sorted(r[2:] for r in rules if r.startswith("*.")), sorted(r[1:] for r in rules if r.startswith("!"))
    exact = sorted(r for r in rules if r[:1] not in "*!")
    h = host(url)
    labels = F.split(h, "[.]")
    n = F.size(labels)

    def is_suffix(i: Column) -> Column:
        end = lambda k: F.array_join(F.slice(labels, k + 1, F.greatest(n - k, F.lit(0))), ".")
        own, upper = end(i), end(i + 1)
        hit = (own.isin(*exact) if exact else F.lit(False)) | (i == n - 1)
        if wild:
            hit = hit | (upper.isin(*wild) & ~(own.isin(*free) if free else F.lit(False)))
        return hit

    first = F.array_min(F.filter(F.sequence(F.lit(0), n - 1), is_suffix))
    name = F.when(first > 0, F.array_join(F.slice(labels, first, n - first + 1), "."))
    return F.when(h.rlike("^[0-9]+([.][0-9]+){3}$"), h).when(h != "", name)
