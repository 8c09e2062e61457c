"""Token counts under a public byte-level BPE vocabulary in tiktoken form.

Every chunk from one space to the next is encoded on its own, which gives the same tokens as the whole text: the
pre-tokeniser never joins a character before a single space with that space. Each distinct chunk is encoded once a
worker, so the cost follows the distinct words."""

from __future__ import annotations

import base64
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from hyperrel.llm import kernels as K

VOCABULARY = os.path.join("/opt/tokenizers", "byte_bpe_50k.tiktoken")
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: First bytes of characters that may be Unicode white space; before them no cut is made.
UNSURE = np.zeros(256, bool)
UNSURE[[0xC2, 0xE1, 0xE2, 0xE3]] = True
_LOADED: dict[str, object] = {}
_SEEN: dict[str, dict[int, int]] = {}
MOST_SEEN = 600_000


def encoder(vocabulary: str | None = None):
    """The tiktoken encoder of a vocabulary file, loaded once a process."""
    import tiktoken

    path = vocabulary or VOCABULARY
    if path not in _LOADED:
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _LOADED[path] = tiktoken.Encoding("vocabulary", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _LOADED[path]


def count_tokens(column: pa.Array, vocabulary: str | None = None) -> np.ndarray:
    """Tokens of each text; null and empty texts have none."""
    enc, out = encoder(vocabulary), np.zeros(len(column), np.int64)
    for i, j, offs, data in K.slices(column):
        if not len(data):
            continue
        space = data == 32
        cut = np.zeros(len(data), bool)
        cut[1:-1] = space[1:-1] & ~K.SPACE[data[:-2]] & ~K.SPACE[data[2:]] & ~UNSURE[data[2:]]
        rows = offs[:-1][offs[:-1] < offs[1:]]
        cut[rows] = True
        inner = rows[rows > 0]
        cut[inner - 1] &= np.isin(inner - 1, rows)  # a space that ends a row looks at the next row
        starts = np.flatnonzero(cut)
        ends = np.append(starts[1:], len(data))
        uniq, first, back = np.unique(K.span_hashes(data, starts, ends), return_index=True, return_inverse=True)
        seen = _SEEN.setdefault(vocabulary or VOCABULARY, {})
        if len(seen) > MOST_SEEN:
            seen.clear()
        counts = np.empty(len(uniq), np.int64)
        raw = data.tobytes()
        for k, (h, f) in enumerate(zip(uniq.tolist(), first.tolist())):
            n = seen.get(h)
            if n is None:
                n = seen[h] = len(enc.encode_ordinary(raw[starts[f] : ends[f]].decode("utf-8", "replace")))
            counts[k] = n
        sums = np.concatenate([[0], np.cumsum(counts[back])])
        at = np.searchsorted(starts, offs)
        out[i:j] = sums[at[1:]] - sums[at[:-1]]
    return out


def with_token_counts(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """The other columns of docs and n_tokens in place of text."""
    kept = [f for f in docs.schema.fields if f.name != "text"]
    names = [f.name for f in kept]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), pa.array(count_tokens(b.column("text"), vocabulary))], [*names, "n_tokens"])

    return docs.mapInArrow(run, ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), "n_tokens bigint"]))
