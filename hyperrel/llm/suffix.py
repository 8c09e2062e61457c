"""Repeated passages by suffix sorting.

A passage is repeated if its `least` words (50) in a row occur at two or more places of the corpus, in one document or in
several. Words are maximal runs without ASCII white space, compared in lower case.

One suffix array of the corpus can't be built in one place, so the text is first cut where it can't repeat: in every
window of `least` words the 8-gram with the least hash is its anchor (both copies of a passage choose the same), and only
anchors that occur twice or more can lie in a repeated passage (or once, in periodic text that overlaps itself). Around each such anchor a segment is taken that holds all
windows with this anchor; segments with the same anchor meet in one shard. Each shard sorts the suffixes of its segments
with the linear grouping construction below, and neighbours with a common prefix of `least` words or more are repeats.

The construction: suffixes are grouped by their Lyndon prefix. Groups are taken in descending order; a suffix's previous
smaller pointer names the one suffix whose Lyndon prefix continues with that of the group, which then moves to a new group
next to its own. No names are ever recomputed. Then the order inside the groups is emitted in one pass: each suffix, in
final order, releases the chain of previous smaller suffixes that end where it begins.

Defined results: null text, empty text and texts of less than `least` words have no passages; rows that repeat doc_id and
text are one document, which does not repeat itself; an empty table gives an empty result; other columns are ignored,
whatever their names. Texts are read whole."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperrel.llm import kernels as K
from hyperrel.llm.common import cut

LEAST, GRAM = 50, 8
SEGMENTS_A_SHARD = 3000


def suffix_array(text: list[int]) -> list[int]:
    """Start positions of the suffixes of a sequence of numbers, in ascending order, in linear time."""
    n = len(text) + 1  # with an end mark, lower than all
    if n == 1:
        return []
    symbols = np.append(np.unique(np.asarray(text), return_inverse=True)[1] + 1, 0)
    order = np.argsort(symbols, kind="stable")
    sa = order.tolist()
    place = np.empty(n, np.int64)
    place[order] = np.arange(n)
    at = place.tolist()
    sizes = np.bincount(symbols)
    first = np.cumsum(sizes) - sizes
    head = first[symbols].tolist()  # start of the suffix's group
    size = [0] * n
    for f, z in zip(first.tolist(), sizes.tolist()):
        size[f] = z
    back = [-1] * n  # previous smaller pointers
    end = n - 1
    while end > 0:
        start = head[sa[end]]
        if start == end:
            i = sa[end]
            p = i - 1
            while p >= 0 and at[p] >= start:
                p = back[p]
            back[i] = p
            if p >= 0:
                # alone in its group: the parent moves to the last place of its own group, as a group
                g = head[p]
                z = size[g]
                if z > 1:
                    last = g + z - 1
                    q = sa[last]
                    a = at[p]
                    sa[a], sa[last] = q, p
                    at[q], at[p] = a, last
                    size[g] = z - 1
                    head[p] = last
                    size[last] = 1
            end = start - 1
            continue
        members = sorted(sa[start : end + 1])
        times: dict[int, int] = {}
        for i in members:
            p = i - 1
            while p >= 0 and at[p] >= start:
                p = back[p]
            back[i] = p
            if p >= 0:
                times[p] = times.get(p, 0) + 1
        if times:
            counts = set(times.values())
            for c in sorted(counts, reverse=True):
                # those with more copies of this group's prefix are greater: they take the end of their groups first
                moved: dict[int, int] = {}
                for p in [q for q, m in times.items() if m == c] if len(counts) > 1 else times:
                    g = head[p]
                    k = moved.get(g, 0) + 1
                    moved[g] = k
                    last = g + size[g] - k
                    q = sa[last]
                    a = at[p]
                    if a != last:
                        sa[a], sa[last] = q, p
                        at[q], at[p] = a, last
                for g, k in moved.items():
                    z = size[g]
                    if k < z:
                        new = g + z - k
                        size[g] = z - k
                        size[new] = k
                        for x in range(new, g + z):
                            head[sa[x]] = new
        end = start - 1
    # emit: slots of each group from its start
    slot = list(range(n))
    out = [-1] * n
    done = [False] * n
    out[0] = n - 1
    done[n - 1] = True
    for r in range(n):
        j = out[r] - 1
        while j >= 0 and not done[j]:
            g = head[j]
            out[slot[g]] = j
            slot[g] += 1
            done[j] = True
            j = back[j]
    return out[1:]


def common_prefixes(text: list[int], order: list[int]) -> np.ndarray:
    """Length of the common prefix of each suffix in order with the one before it (0 for the first)."""
    n = len(text)
    rank = [0] * n
    for r, i in enumerate(order):
        rank[i] = r
    out, h = [0] * n, 0
    for i in range(n):
        r = rank[i]
        if r:
            j = order[r - 1]
            top = n - (i if i > j else j)
            while h < top and text[i + h] == text[j + h]:
                h += 1
            out[r] = h
            if h:
                h -= 1
        else:
            h = 0
    return np.array(out, np.int64)


def repeated_starts(segments: list[np.ndarray], places: np.ndarray, kinds: np.ndarray, least: int) -> list[np.ndarray]:
    """For each segment a mask of the starts whose `least` words occur at a second place in a segment of its kind.

    places: number of each segment's first word, unique in the corpus, so that a place seen in two segments is one."""
    lengths = np.array([len(s) for s in segments])
    total = int((lengths + 1).sum())
    text = np.empty(total, np.int64)
    flat = np.concatenate(segments).astype(K.U) * K.BASE + np.repeat(kinds.astype(K.U), lengths)  # kinds share no word
    symbols = np.unique(K.mix(flat), return_inverse=True)[1]
    ends = np.cumsum(lengths + 1)
    inner = np.ones(total, bool)
    inner[ends - 1] = False
    text[inner] = symbols + len(segments)
    text[ends - 1] = np.arange(len(segments))  # each end has a mark of its own
    numbers = text.tolist()
    order = suffix_array(numbers)
    lcp = common_prefixes(numbers, order)
    group = np.cumsum(lcp < least)
    starts = ends - lengths - 1
    place = (np.repeat(places - starts, lengths + 1) + np.arange(total))[order]
    # groups with two different places
    low, high = np.full(group[-1] + 1, np.iinfo(np.int64).max), np.full(group[-1] + 1, np.iinfo(np.int64).min)
    np.minimum.at(low, group, place)
    np.maximum.at(high, group, place)
    hit = np.zeros(total, bool)
    hit[np.array(order)] = (low < high)[group]
    return [hit[e - n - 1 : e - 1] for e, n in zip(ends.tolist(), lengths.tolist())]


def _slide(x: np.ndarray, width: int, op: np.ufunc) -> np.ndarray:
    """op over each `width` neighbours, by doubling."""
    have = 1
    while have * 2 <= width:
        x = op(x[: len(x) - have], x[have:])
        have *= 2
    return op(x[: len(x) - (width - have)], x[width - have :]) if have < width else x


def anchors(word: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Positions and hashes of the anchors of a text of at least `least` words; and whether the same gram is so near that
    windows with this very anchor can be equal (periodic text)."""
    grams = K.ngram_hashes(word, np.array([0, len(word)]), GRAM)[0]
    width = least - GRAM + 1
    bits = K.U(width.bit_length())
    mark = ((grams >> bits) << bits) | (np.arange(len(grams), dtype=K.U) % K.U(width))  # ties: one in `width` places
    least_in = _slide(mark, width, np.minimum)
    pad = np.zeros(width - 1, K.U)
    best = _slide(np.concatenate([pad, least_in, pad]), width, np.maximum)
    at = np.flatnonzero(best == mark)
    name = grams >> bits
    loop = np.zeros(len(at), bool)
    for k in range(1, width):
        ok = at + k < len(name)
        loop[ok] |= name[at[ok] + k] == name[at[ok]]
        ok = at >= k
        loop[ok] |= name[at[ok] - k] == name[at[ok]]
    return at, name[at], loop


def _texts(column: pa.Array, least: int) -> Iterator[tuple[int, np.ndarray]]:
    for i, _, offs, data in K.slices(column):
        starts, ends, bounds = K.word_spans(offs, data)
        rows = np.flatnonzero(np.diff(bounds) >= least)
        if len(rows):
            word = K.span_hashes(data, starts, ends)
            for r in rows.tolist():
                yield i + r, word[bounds[r] : bounds[r + 1]]


def _low(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.lower("text").alias("text"))


def anchor_rows(docs: DataFrame, least: int) -> DataFrame:
    """(doc_id, text_hash, anchor, pos, n_words, segment, periodic): each anchor, with length and hash of the segment around it."""
    before = least - GRAM

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, names, places, spans, around, loops = [], [], [], [], [], []
            for r, word in _texts(b.column("text"), least):
                at, name, loop = anchors(word, least)
                sums = np.concatenate([[K.U(0)], np.cumsum(word * K.powers(len(word)), dtype=K.U)])
                a, e = np.maximum(at - before, 0), np.minimum(at + least, len(word))
                h = K.mix((sums[e] - sums[a]) * K.powers(len(word) + 1, "inverse")[a] + (at - a).astype(K.U) * K.U(0x2545F4914F6CDD1D) + (e - a).astype(K.U))
                rows.append(np.full(len(at), r))
                names.append(name)
                places.append(at.astype(np.int32))
                spans.append((e - a).astype(np.int32))
                around.append(h)
                loops.append(loop)
            if not rows:
                continue
            at = pa.array(np.concatenate(rows), pa.int64())
            numbers = [np.concatenate(x) for x in (names, places, spans, around, loops)]
            columns = [pa.array(x.view(np.int64) if x.dtype == K.U else x) for x in numbers]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").take(at), b.column("text_hash").take(at), *columns], ["doc_id", "text_hash", "anchor", "pos", "n_words", "segment", "periodic"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return _low(docs).mapInArrow(run, f"doc_id {kind}, text_hash long, anchor long, pos int, n_words int, segment long, periodic boolean")


def _segments(docs: DataFrame, chosen: DataFrame, least: int) -> DataFrame:
    """(anchor, segment, place, words) of the chosen (doc_id, text_hash, picks: array of pos, anchor, segment)."""
    before = least - GRAM

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            picks, docs_ = b.column("picks").to_pylist(), b.column("doc").to_pylist()
            out: list[tuple] = []
            for r, word in _texts(b.column("text"), least):
                for p in picks[r]:
                    a, e = max(p["pos"] - before, 0), min(p["pos"] + least, len(word))
                    out.append((p["anchor"], p["segment"], docs_[r] & ~0xFFFFFFFF | a, word[a:e].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()))
            cols = zip(*out) if out else ([], [], [], [])
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.binary()))], ["anchor", "segment", "place", "words"])

    low = _low(docs)
    both = low.join(chosen.toDF("k_id", "k_hash", "picks"), low["doc_id"].eqNullSafe(F.col("k_id")) & (F.col("text_hash") == F.col("k_hash"))).select("text", "picks", F.xxhash64("doc_id", "text_hash").alias("doc"))
    return both.mapInArrow(run, "anchor long, segment long, place long, words binary")


def _sort_shard(table: pa.Table, least: int) -> pa.Table:
    """(anchor, segment, lo, hi): runs of repeated starts of each segment, counted from its first word."""
    names, segs = table.column("anchor").to_pylist(), table.column("segment").to_pylist()
    words = []
    for raw in table.column("words").to_pylist():
        six = np.zeros((len(raw) // 6, 8), np.uint8)
        six[:, :6] = np.frombuffer(raw, np.uint8).reshape(-1, 6)
        words.append(six.view("<i8").ravel())
    places, kinds = table.column("place").to_numpy(), table.column("anchor").to_numpy()
    masks = repeated_starts(words, places, kinds, least) if words else []
    keep = [(a, s, *runs_of(m)) for a, s, m in zip(names, segs, masks) if m.any()]
    cols = zip(*keep) if keep else ([], [], [], [])
    ints = pa.list_(pa.int32())
    return pa.table([pa.array(list(c), t) for c, t in zip(cols, (pa.int64(), pa.int64(), ints, ints))], names=["anchor", "segment", "lo", "hi"])


def runs_of(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last position of each run of true values."""
    step = np.diff(np.concatenate([[0], mask.astype(np.int8), [0]]))
    return np.flatnonzero(step == 1).astype(np.int32), (np.flatnonzero(step == -1) - 1).astype(np.int32)


def repeated_passages(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """(doc_id, start_word, n_words): the maximal stretches of each document that repeated passages cover."""
    if least < 2 * GRAM:
        raise ValueError(f"a passage has at least {2 * GRAM} words")
    # One exchange by anchor serves the removal of repeated rows and the count.
    found = anchor_rows(docs, least).repartition("anchor").dropDuplicates(["anchor", "doc_id", "text_hash", "pos"])
    many = cut(found.withColumn("places", F.count(F.lit(1)).over(Window.partitionBy("anchor"))).where("places > 1 or periodic").drop("places"))
    same = many.groupBy("anchor", "segment").agg(F.count(F.lit(1)).alias("copies"), F.bool_or("periodic").alias("periodic"), F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "text_hash", "pos")).alias("one"))
    same = cut(same)
    kinds = same.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds"), F.bool_or("periodic").alias("periodic")).where("kinds > 1 or periodic").select("anchor")
    # One segment of each kind is sorted; an anchor whose segments are all equal has nothing to sort.
    picks = same.join(kinds, "anchor", "left_semi").groupBy("one.doc_id", "one.text_hash").agg(F.collect_list(F.struct("one.pos", "anchor", "segment")).alias("picks"))
    shards = max(1, -(-same.count() // SEGMENTS_A_SHARD))
    shard = F.pmod(F.xxhash64("anchor"), F.lit(shards)).alias("shard")
    starts = _segments(docs, picks, least).groupBy(shard).applyInArrow(lambda t: _sort_shard(t, least), "anchor long, segment long, lo array<int>, hi array<int>")
    settled = same.where("copies > 1").select("anchor", "segment", F.lit(True).alias("whole"))
    first = F.greatest(F.col("pos") - (least - GRAM), F.lit(0))
    own = F.transform(F.arrays_zip("lo", "hi"), lambda z: F.struct((first + z["lo"]).alias("a"), (first + z["hi"] + least).alias("b")))
    # In a segment with a second copy every window repeats.
    runs = F.when(F.col("whole"), F.array(F.struct(first.alias("a"), (first + F.col("n_words")).alias("b")))).otherwise(own)
    marked = many.join(settled, ["anchor", "segment"], "left").join(starts, ["anchor", "segment"], "left")
    marked = marked.where(F.coalesce(F.col("whole") & (F.col("n_words") >= least), F.lit(False)) | F.col("lo").isNotNull())
    return _merge(marked.select("doc_id", "text_hash", F.inline(runs)))


def _merge(runs: DataFrame) -> DataFrame:
    """Union of the stretches [a, b) of each document."""
    doc = Window.partitionBy("doc_id", "text_hash").orderBy("a", "b")
    before = F.max("b").over(doc.rowsBetween(Window.unboundedPreceding, -1))
    new = runs.distinct().withColumn("new", F.coalesce((F.col("a") > before).cast("int"), F.lit(1)))
    island = new.withColumn("island", F.sum("new").over(doc))
    out = island.groupBy("doc_id", "text_hash", "island").agg(F.min("a").alias("start_word"), F.max("b").alias("end"))
    return out.select("doc_id", F.col("start_word").cast("long").alias("start_word"), (F.col("end") - F.col("start_word")).cast("long").alias("n_words"))
