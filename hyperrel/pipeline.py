"""The extraction pipeline as one lineage, every stage with its switch."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame

from hyperrel import aggregate, catalog, chunk, filters, match, normalize, text


@dataclass(frozen=True)
class Options:
    reading: str = "symmetric"
    ids: tuple[str, ...] | None = None
    min_precision: float = 0.0
    sentence_mode: str = "split"
    max_line_chars: int = 100_000
    sentence_scope: str = "pld"
    page_dedup: bool = False
    engine: str = "auto"
    suppress_overlap: bool = True
    expand_lists: bool = True
    max_pre: int | None = None
    max_post: int | None = None
    max_prep: int = 1
    tags: Callable[[Column], Column] | None = None
    policy: str = "first"
    phrases: str = "tags"
    dedup: str = "both"
    key_pattern: bool = True
    keep: str = "one"
    steps: tuple[str, ...] = ("i", "ii", "iii", "iv")
    max_entity_chars: int | None = 50
    keep_genitive: bool = True
    dedup_stage: str = "raw"
    grain: str = "head"


def options(**changes) -> Options:
    return replace(Options(), **changes)


def hits(pages: DataFrame, o: Options) -> DataFrame:
    """(doc_key, pld, body) to hits. Sentences without a cue go before anything is shuffled; equal ones share their cues."""
    if o.page_dedup:
        pages = filters.dedup_pages(pages)
    cues = catalog.all_patterns(o.reading, o.ids, o.min_precision)
    s = text.sentences(pages, mode=o.sentence_mode, max_line_chars=o.max_line_chars)
    if o.dedup in ("both", "sentence"):
        s = filters.dedup_sentences(match.with_cue(s, cues), o.sentence_scope)
    return match.find(s, cues, o.engine, o.suppress_overlap)


def occurrences(pages: DataFrame, o: Options | None = None) -> DataFrame:
    """Filtered occurrences."""
    o = o or Options()
    return from_hits(hits(pages, o), o)


def from_hits(found: DataFrame, o: Options) -> DataFrame:
    """The stages behind the matcher."""
    return finish(raw(found, o), o)


def raw(found: DataFrame, o: Options) -> DataFrame:
    """Hits to occurrences, each once a domain."""
    occ = chunk.occurrences(found, o.expand_lists, policy=o.policy, phrases=o.phrases, max_pre=o.max_pre, max_post=o.max_post, max_prep=o.max_prep, tags=o.tags)
    if o.dedup in ("both", "domain") and o.dedup_stage in ("raw", "both"):
        occ = filters.dedup_domain(occ, o.key_pattern, o.keep)
    return occ


def finish(occ: DataFrame, o: Options) -> DataFrame:
    """Normalised occurrences."""
    occ = normalize.normalize(occ, o.steps, o.max_entity_chars, o.keep_genitive)
    if o.dedup in ("both", "domain") and o.dedup_stage in ("normalized", "both"):
        occ = filters.dedup_domain(occ, o.key_pattern, o.keep)
    return occ


def run(pages: DataFrame, o: Options | None = None) -> DataFrame:
    """Pages to tuples."""
    o = o or Options()
    return aggregate.tuples(occurrences(pages, o), o.grain)


def two_phase(pages: DataFrame, path: str, o: Options | None = None) -> DataFrame:
    """Extraction to files, then a separate aggregation over them: a failed aggregation doesn't repeat the extraction."""
    o = o or Options()
    occurrences(pages, o).write.mode("overwrite").parquet(path)
    return aggregate.tuples(pages.sparkSession.read.parquet(path), o.grain)
