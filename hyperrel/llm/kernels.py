"""Vectorised text kernels on Arrow string arrays. They see whole texts; work goes in slices of bounded bytes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
BASE = U(0x9E3779B97F4A7C15 | 1)
INV = U(pow(int(BASE), -1, 1 << 64))
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
_POW: dict[str, np.ndarray] = {}


def powers(n: int, which: str = "base") -> np.ndarray:
    """1, b, b^2, ... in arithmetic modulo 2^64."""
    have = _POW.get(which)
    if have is None or len(have) < n:
        step = np.full(max(n, 1 << 16), BASE if which == "base" else INV, U)
        step[0] = 1
        _POW[which] = have = np.cumprod(step, dtype=U)
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


SLICE = 1 << 19  # kernels take some fifty bytes for each byte of text, and two workers share an executor with its JVM


def slices(column: pa.Array, most_bytes: int = SLICE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, past-last row, offsets from 0, bytes) of consecutive rows; one text longer than the bound stays whole.
    Null texts count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    n, kind = len(column), np.int64 if pa.types.is_large_string(column.type) else np.int32
    if not n:
        return
    _, offs, data = column.buffers()
    offs = np.frombuffer(offs, kind)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + most_bytes, "right")) - 1)
        yield i, j, offs[i : j + 1] - offs[i], data[offs[i] : offs[j]]
        i = j


def word_spans(offs: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words, and bounds[i]:bounds[i+1] = words of row i. No word crosses a row."""
    word = ~SPACE[data]
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1]
    last[:-1] &= ~word[1:]
    at = offs[:-1][offs[:-1] < offs[1:]]
    first[at] = word[at]
    at = at[at > 0] - 1
    last[at] = word[at]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offs)


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit polynomial hash of each span, the same wherever the span lies."""
    sums = np.empty(len(data) + 1, U)
    sums[0] = 0
    np.cumsum((data.astype(U) + U(1)) * powers(len(data)), dtype=U, out=sums[1:])
    return mix((sums[ends] - sums[starts]) * powers(len(data) + 1, "inverse")[starts] + (ends - starts).astype(U) * BASE)


def ngram_hashes(word: np.ndarray, bounds: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-grams of each row and their bounds. A row of 1 to n-1 words has one gram, of all its words."""
    m = np.diff(bounds)
    grams = np.where(m == 0, 0, np.maximum(m - n + 1, 1))
    gb = np.concatenate([[0], np.cumsum(grams)])
    row = np.repeat(np.arange(len(m)), grams)
    first = bounds[:-1][row] + (np.arange(gb[-1]) - gb[:-1][row])
    out = np.zeros(gb[-1], U)
    for k in range(n):
        at = first + k
        ok = at < bounds[1:][row]
        out = mix(out * BASE + np.where(ok, word[np.minimum(at, max(len(word) - 1, 0))], U(0)) + U(k + 1)) if len(word) else out
    return out, gb
