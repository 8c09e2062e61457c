"""URL filters with redirect equivalence.

Pages that lead to one another are one resource: edges come from canonical links and refresh redirects in the HTML, from
declared redirects, and from the usual server redirects of a URL to its normal form (scheme, `www.`/`m.` host, default
page, trailing slash, fragment, tracking parameters). Connected components over these edges carry block decisions from
any alias to all others.

Targets are read as a browser reads them: attributes in any order and of any length, `canonical` among other rel words,
entities unescaped, relative and protocol-relative targets resolved against the page's base or URL.

Precedence: a URL that an allow rule names (itself or its host) is allowed, whatever its aliases; else it is blocked if
a rule blocks any URL of its component; else it passes. An allow never spreads to aliases.

Defined results: a null or unparsable URL has no host, matches no rule and passes alone; null HTML has no links;
repeated rows share a decision; an empty table gives an empty result; other columns are ignored, whatever their names."""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape
from urllib.parse import urljoin

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperrel.llm.common import connected_components

BLOCKED_HOSTS = ("casino-win.example.com", "free-bets.example.com", "spam-farm.example.com", "cheap-pills.example.com", "adult-x.example.net", "ads-track.example.com")
ALLOWED_HOSTS = ("blog.adult-x.example.net",)
TRACKING = "(utm_[a-z]+|ref|fbclid|gclid|sessionid)"


def host(url: Column) -> Column:
    h = F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))
    return F.regexp_replace(F.regexp_replace(h, r"^.*@", ""), r":[0-9]*$", "")


def normal(url: Column) -> Column:
    """Normal form of a URL; what has no host is returned trimmed."""
    u = F.trim(F.coalesce(url, F.lit("")))
    h = F.regexp_replace(host(u), r"^(www|m)\.", "")
    rest = F.regexp_replace(F.regexp_replace(u, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*", ""), "#.*$", "")
    path = F.regexp_replace(F.regexp_replace(F.regexp_replace(rest, r"\?.*$", ""), r"(/index)?\.(html|htm|php)$", ""), "/+$", "")
    query = F.when(rest.contains("?"), F.regexp_replace(rest, r"^[^?]*\?", "")).otherwise(F.lit(""))
    kept = F.array_sort(F.filter(F.split(query, "&"), lambda p: (p != "") & ~p.rlike(f"^{TRACKING}=")))
    tail = F.when(F.size(kept) > 0, F.concat(F.lit("?"), F.array_join(kept, "&"))).otherwise(F.lit(""))
    return F.when(h == "", u).otherwise(F.concat(F.lit("http://"), h, path, tail))


def _attribute(tag: Column, name: str) -> Column:
    """The value of an attribute as it is written, quoted or not; '' if there is none."""
    at = rf"""(?i)[\s"'/]{name}\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))"""
    return F.concat(*[F.regexp_extract(tag, at, k) for k in (1, 2, 3)])


def _tags(html: Column, name: str) -> Column:
    return F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit(rf"(?i)<{name}\b[^>]*>"), F.lit(0))


def links(html: Column) -> Column:
    """Targets of canonical links and the contents of refresh redirects, as they are written."""
    canonical = F.filter(_tags(html, "link"), lambda x: _attribute(x, "rel").rlike(r"(?i)(^|\s)canonical(\s|$)"))
    refresh = F.filter(_tags(html, "meta"), lambda x: _attribute(x, "http-equiv").rlike(r"(?i)^\s*refresh\s*$"))
    of_link = F.transform(canonical, lambda x: _attribute(x, "href"))
    # after the delay and a separator; the word url may be missing
    of_meta = F.transform(refresh, lambda x: F.regexp_extract(_attribute(x, "content"), r"(?is)^\s*[0-9.]*+(?:\s*[;,]|\s|^)\s*(?:url\s*=\s*)?(.*)$", 1))
    return F.filter(F.concat(of_link, of_meta), lambda x: x != "")


def resolve(target: str, url: str | None, base: str | None) -> str | None:
    """A target of a page as an absolute http(s) URL: unescaped, and joined to the page's base or its own URL."""
    t = re.sub(r"[\t\r\n]", "", unescape(target)).strip(" \f\"'").replace(" ", "%20")
    if not t:
        return None
    try:
        if not re.match(r"https?://", t, re.I):
            at = (url or "").strip()
            t = urljoin(urljoin(at, unescape(base).strip()) if base else at, t)
    except ValueError:
        return None
    return t if re.match(r"https?://[^/?#]", t, re.I) else None


def targets(page: DataFrame) -> DataFrame:
    """(a, to) of (node, url, base, to): an edge for each target that can be resolved."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [(n, x) for n, u, base, to in zip(*(b.column(c).to_pylist() for c in ("node", "url", "base", "to"))) for x in (resolve(t, u, base) for t in to) if x]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.string()) for k in (0, 1)], ["a", "to"])

    return page.select("node", "url", "base", "to").mapInArrow(run, "a string, to string")


def _endings(h: Column) -> Column:
    """The host and its parent domains."""
    labels = F.split(h, "[.]")
    return F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels) - i + 1), "."))


Rules = tuple[str, ...] | DataFrame


def _ruled(df: DataFrame, name: str, hosts: Rules, urls: Rules) -> DataFrame:
    """Adds the boolean column `name`: the row's host, a parent of it, or its url is named. Tuples are constant sets, looked
    up by hash; tables of rules (host) and (url), of any size, are joined on the distinct hosts and urls."""
    out, hit = df, F.lit(False)
    for rules, column in ((hosts, "host"), (urls, "url")):
        if isinstance(rules, DataFrame):
            mark = f"{name}_{column}"
            keys = df.select(column).where(F.col(column).isNotNull()).distinct()
            ends = keys.select(column, F.explode(_endings(F.col(column)) if column == "host" else F.array(column)).alias("ending"))
            named = ends.join(rules.select(F.lower(column).alias("ending") if column == "host" else F.col(column).alias("ending")).distinct(), "ending", "left_semi").select(column).distinct()
            out = out.join(named.withColumn(mark, F.lit(True)), column, "left")
            hit = hit | F.coalesce(F.col(mark), F.lit(False))
        elif rules:
            hit = hit | (F.exists(_endings(F.col("host")), lambda x: x.isin(*rules)) if column == "host" else F.coalesce(F.col("url").isin(*rules), F.lit(False)))
    return out.withColumn(name, hit & (F.col("host") != "")).select(*df.columns, name)


def decide(pages: DataFrame, redirects: DataFrame | None = None, blocked_hosts: Rules = BLOCKED_HOSTS, allowed_hosts: Rules = ALLOWED_HOSTS, blocked_urls: Rules = (), allowed_urls: Rules = ()) -> DataFrame:
    """(page_id, url, resource, decision, reason): decision = allow, block or pass; resource names the component.

    redirects: optional (source_url, target_url). Rules are tuples, or tables with a column host or url. Nodes of the graph
    are normal forms, so that a URL and its normal form are one node, and the graph to iterate over has only the edges that
    links and redirects add."""
    page = pages.select("page_id", "url", normal(F.col("url")).alias("node"), host(F.col("url")).alias("host"), F.when(F.lower("html").rlike(r"canonical|http-equiv"), links(F.col("html"))).alias("to"), F.when(F.lower("html").contains("<base"), _attribute(F.element_at(F.filter(_tags(F.col("html"), "base"), lambda x: _attribute(x, "href") != ""), 1), "href")).alias("base"))
    known = _ruled(_ruled(page.select("page_id", "url", "node", "host"), "own", blocked_hosts, blocked_urls), "allowed", allowed_hosts, allowed_urls)
    hops = targets(page.where(F.size("to") > 0)).select("a", normal(F.col("to")).alias("b"), host(F.col("to")).alias("hb"))
    if redirects is not None:
        r = redirects.where("source_url is not null and target_url is not null")
        hops = hops.unionByName(r.select(normal(F.col("source_url")).alias("a"), normal(F.col("target_url")).alias("b"), host(F.col("target_url")).alias("hb")))
    roots = connected_components(hops, "a", "b")
    led = _ruled(hops.select(F.col("b").alias("node"), F.col("hb").alias("host"), F.col("b").alias("url")).distinct(), "own", blocked_hosts, blocked_urls)
    blocked = known.where("own").select("node").union(led.where("own").select("node")).distinct()
    bad = blocked.join(roots, "node", "left").select(F.coalesce("root", "node").alias("resource")).distinct().withColumn("bad", F.lit(True))
    out = known.join(roots, "node", "left").withColumn("resource", F.coalesce("root", "node")).join(bad, "resource", "left")
    decision = F.when(F.col("allowed"), F.lit("allow")).when(F.col("bad"), F.lit("block")).otherwise(F.lit("pass"))
    reason = F.when(F.col("allowed"), F.lit("allow rule")).when(F.col("bad") & F.col("own"), F.lit("block rule")).when(F.col("bad"), F.lit("alias")).otherwise(F.lit("none"))
    return out.select("page_id", "url", "resource", decision.alias("decision"), reason.alias("reason"))
