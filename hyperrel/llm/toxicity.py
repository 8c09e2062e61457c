"""Toxicity with a factorisation machine over hashed terms.

score = sigmoid(b + sum w_i x_i + sum_{i<j} <v_i, v_j> x_i x_j): next to additive weights the machine learns which terms
are toxic together, such as an insult and the mention of a group. Terms are words in lower case and word beginnings of
five characters, hashed to `size` slots; x_i = 1 / sqrt(number of terms) for each distinct term of a passage. A document
is scored by passages of `passage` words, half overlapping, and has the score of its worst: a short insult in a long text
is not diluted.

Training takes a bounded sample of labelled rows: the `most_rows` labelled documents with the least hashes of doc_id.
Weights start from the log odds of significant terms; then each document teaches by its worst passage. The decision threshold is chosen on a held-out fifth of the sample. Scoring covers every document, whole.

Defined results: null and empty texts score 0; labels of unknown documents, null labels and repeated labels (any toxic
one counts) are handled; without toxic or without clean labelled rows nothing is flagged; repeated rows score alike; an
empty table gives an empty result; other columns are ignored, whatever their names."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperrel.llm import kernels as K

SIZE, RANK, PASSAGE, MOST_ROWS, SEED = 1 << 16, 8, 64, 12_000, 7


@dataclass
class Machine:
    bias: float
    w: np.ndarray
    v: np.ndarray
    threshold: float


def terms(offs: np.ndarray, data: np.ndarray, passage: int = PASSAGE, size: int = SIZE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of each passage, bounds of its terms, distinct slots of its terms)."""
    starts, ends, _ = K.word_spans(offs, data)
    # punctuation at either end of a word is no part of it
    letter = np.zeros(256, bool)
    letter[48:58] = letter[65:91] = letter[97:123] = letter[128:] = True
    at = np.flatnonzero(letter[data])
    lo, hi = np.searchsorted(at, starts), np.searchsorted(at, ends)
    has = lo < hi
    s, e = at[lo[has]], at[hi[has] - 1] + 1
    bounds = np.searchsorted(s, offs)
    word = K.span_hashes(data, s, e)
    stem = K.mix(K.span_hashes(data, s, np.minimum(e, s + 5)) + K.U(1))
    slot = np.stack([word % K.U(size), stem % K.U(size)], 1).astype(np.int32)
    half = passage // 2
    n = np.diff(bounds)
    count = np.where(n == 0, 0, np.maximum(1, -(-(n - half) // half)))
    row = np.repeat(np.arange(len(n)), count)
    first = bounds[:-1][row] + half * (np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count))
    last = np.minimum(first + passage, bounds[1:][row])
    lengths = last - first
    who = np.repeat(np.arange(len(row)), lengths)
    inner = np.arange(lengths.sum()) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    flat = slot[np.repeat(first, lengths) + inner]
    key = np.unique((who[:, None].astype(np.int64) * size + flat).ravel())
    return row, np.searchsorted(key, np.arange(len(row) + 1, dtype=np.int64) * size), (key % size).astype(np.int32)


def score_passages(m: Machine, bounds: np.ndarray, slots: np.ndarray) -> np.ndarray:
    """Raw scores of passages; each has at least one term."""
    if len(bounds) < 2:
        return np.zeros(0)
    n = np.diff(bounds)
    at = bounds[:-1]
    x = 1 / np.sqrt(n)
    v = m.v[slots]
    s = np.add.reduceat(v, at, axis=0)
    q = np.add.reduceat((v * v).sum(1), at)
    return m.bias + np.add.reduceat(m.w[slots], at) * x + 0.5 * ((s * s).sum(1) - q) * x * x


def first_weights(passages: list[tuple[np.ndarray, np.ndarray]], label: np.ndarray, size: int = SIZE) -> np.ndarray:
    """Log odds of the terms that toxic documents hold significantly more often; 0 for all others."""
    seen = np.zeros((2, size))
    for (_, slots), y in zip(passages, label):
        seen[int(y), np.unique(slots)] += 1
    clean, toxic = max(1.0, float((label == 0).sum())), max(1.0, float(label.sum()))
    odds = np.log((seen[1] + 0.1) / (toxic + 0.2)) - np.log((seen[0] + 0.5) / (clean + 1))
    z = (seen[1] / toxic - seen[0] / clean) / np.sqrt((seen.sum(0) + 1) / len(label) * (1 / toxic + 1 / clean))
    return np.where(z > 3, np.clip(odds, 0, 5), 0.0)


def train(passages: list[tuple[np.ndarray, np.ndarray]], label: np.ndarray, size: int = SIZE, rank: int = RANK, epochs: int = 4, seed: int = SEED) -> Machine:
    """passages: for each document (bounds, slots). The weights start from log odds; AdaGrad on the logistic loss of each
    document's worst passage then moves them and the factors of the interactions."""
    rng = np.random.default_rng(seed)
    m = Machine(-3.0, first_weights(passages, label, size), rng.normal(0, 0.01, (size, rank)), np.inf)
    gw, gv, gb = np.full(size, 1.0), np.full((size, rank), 1.0), 1.0
    share = max(label.mean(), 1e-3)
    for _ in range(epochs):
        for i in rng.permutation(len(label)).tolist():
            bounds, slots = passages[i]
            if len(bounds) < 2:
                continue
            p = int(score_passages(m, bounds, slots).argmax())
            f = slots[bounds[p] : bounds[p + 1]]
            x = 1 / np.sqrt(len(f))
            v = m.v[f]
            s = v.sum(0)
            raw = m.bias + m.w[f].sum() * x + 0.5 * ((s * s).sum() - (v * v).sum()) * x * x
            y = label[i]
            g = (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - y) * (0.5 / share if y else 0.5 / (1 - share))
            gb += g * g
            m.bias -= 0.05 * g / np.sqrt(gb)
            dw = g * x + 1e-4 * m.w[f]
            gw[f] += dw * dw
            m.w[f] -= 0.1 * dw / np.sqrt(gw[f])
            dv = g * x * x * (s - v) + 1e-4 * v
            gv[f] += dv * dv
            m.v[f] -= 0.1 * dv / np.sqrt(gv[f])
    return m


def choose_threshold(score: np.ndarray, label: np.ndarray) -> float:
    """The raw score with the best F0.5 on held-out documents: clean documents weigh more than missed ones."""
    order = np.argsort(-score, kind="stable")
    hit = np.cumsum(label[order])
    p, r = hit / np.arange(1, len(order) + 1), hit / max(1, label.sum())
    f = 1.25 * p * r / np.maximum(0.25 * p + r, 1e-12)
    k = int(f.argmax())
    below = score[order[k + 1]] if k + 1 < len(order) else score[order[k]] - 1
    return float((score[order[k]] + below) / 2)


def fit(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS) -> Machine:
    """A machine from the bounded sample of labelled rows (most_rows documents, hashed slots only on the driver)."""
    marks = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max((F.col("toxic") > 0).cast("int")).alias("y"))
    sample = marks.orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(most_rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, bounds, slots = [], [], []
            for i, j, offs, data in K.slices(b.column("text")):
                row, at, slot = terms(offs, data)
                for r in range(j - i):
                    a, e = np.searchsorted(row, r), np.searchsorted(row, r, "right")
                    ids.append(i + r)
                    bounds.append((at[a : e + 1] - at[a]).astype(np.int32) if e > a else np.zeros(1, np.int32))
                    slots.append(slot[at[a] : at[e]] if e > a else np.zeros(0, np.int32))
            if ids:
                take = pa.array(ids)
                ints = pa.list_(pa.int32())
                yield pa.RecordBatch.from_arrays([b.column("doc_id").take(take), b.column("y").take(take), pa.array(bounds, ints), pa.array([s.astype(np.uint16).tobytes() for s in slots], pa.binary())], ["doc_id", "y", "bounds", "slots"])

    text = docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("text"))
    # the sample has most_rows rows at most, so its size is known and the table of texts is not shuffled
    rows = text.join(F.broadcast(sample), "doc_id").mapInArrow(run, "doc_id long, y int, bounds array<int>, slots binary").toPandas()
    rows = rows.drop_duplicates("doc_id").sort_values("doc_id").reset_index(drop=True)
    label = rows["y"].to_numpy(np.float64)
    if not len(rows) or label.min() == label.max():
        return Machine(0.0, np.zeros(SIZE), np.zeros((SIZE, RANK)), np.inf)
    passages = [(np.asarray(b, np.int64), np.frombuffer(s, np.uint16).astype(np.int32)) for b, s in zip(rows["bounds"], rows["slots"])]
    held = np.random.default_rng(SEED).permutation(len(label)) < max(1, len(label) // 5)
    m = train([p for p, h in zip(passages, held) if not h], label[~held])
    worst = np.array([score_passages(m, b, s).max() if len(b) > 1 else -np.inf for (b, s), h in zip(passages, held) if h])
    if label[held].sum():
        m.threshold = choose_threshold(np.maximum(worst, -1e9), label[held])
    return m


def score(docs: DataFrame, machine: Machine) -> DataFrame:
    """(doc_id, score, toxic) of every document."""
    m = docs.sparkSession.sparkContext.broadcast(machine)  # fixed size: SIZE x (RANK + 1) numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = np.full(b.num_rows, -np.inf)
            for i, j, offs, data in K.slices(b.column("text"), 1 << 20):
                row, bounds, slots = terms(offs, data)
                raw = score_passages(m.value, bounds, slots)
                np.maximum.at(out, i + row, raw)
            sig = np.round(1 / (1 + np.exp(-np.clip(out, -30, 30))), 6)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(np.where(np.isneginf(out), 0.0, sig)), pa.array(out > m.value.threshold)], ["doc_id", "score", "toxic"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("text")).mapInArrow(run, f"doc_id {kind}, score double, toxic boolean")


def toxic_documents(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS) -> DataFrame:
    """(doc_id, score) of the documents that the machine flags."""
    return score(docs, fit(docs, labels, most_rows)).where("toxic").select("doc_id", "score")
