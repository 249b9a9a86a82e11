"""Counts of neighbouring words, chunk by chunk."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext

from sparkwalk.plans.parts import _join, _split, _steps

CHUNK_WORDS = 1 << 21
SLICE_WORDS = 1 << 20  # words that are numbered at once
CHUNKS = "chunk long, pairs long, words array<string>, block binary"


class _Chunk:
    """Pairs by the numbers that words get as they come."""

    def __init__(self):
        self.codes: dict[str, int] = {}
        self.lo, self.hi, self.n = [], [], 0

    def add(self, words: pa.Array, owner: np.ndarray) -> None:
        coded = words.dictionary_encode()
        known = self.codes
        names = np.array([known.setdefault(x, len(known)) for x in coded.dictionary.to_pylist()], dtype=np.int64)
        v = names[coded.indices.to_numpy(zero_copy_only=False)]
        pair = np.flatnonzero((owner[1:] == owner[:-1]) & (v[1:] != v[:-1]))
        a, b = v[pair], v[pair + 1]
        self.lo.append(np.minimum(a, b).astype(np.int32))
        self.hi.append(np.maximum(a, b).astype(np.int32))
        self.n += len(v)

    def row(self, chunk: int) -> pa.RecordBatch:
        lo, hi = (np.concatenate(x).astype(np.int64) for x in (self.lo, self.hi))
        size = np.int64(len(self.codes) + 1)
        key, n = np.unique(lo * size + hi, return_counts=True)
        block = _join([_steps(key // size), _steps(key % size), n.astype(np.int64)])
        return pa.RecordBatch.from_arrays([pa.array([chunk], pa.int64()), pa.array([len(key)], pa.int64()), pa.array([list(self.codes)], pa.list_(pa.string())), pa.array([block], pa.binary())], ["chunk", "pairs", "words", "block"])


def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts' words (ws) to chunks: their words, and how often two of them are next to each other in a text."""
    first, made, held = TaskContext.get().partitionId() << 32, 0, _Chunk()
    for batch in batches:
        ws = batch.column("ws")
        words, owner = pc.list_flatten(ws), pc.list_parent_indices(ws).to_numpy(zero_copy_only=False)
        at = 0
        while at < len(words):
            upto = at + min(SLICE_WORDS, max(1, CHUNK_WORDS - held.n))
            held.add(words.slice(at, upto + 1 - at), owner[at : upto + 1])  # the next slice begins with the last word
            at = upto
            if held.n >= CHUNK_WORDS:
                yield held.row(first + made)
                made, held = made + 1, _Chunk()
    if held.n:
        yield held.row(first + made)


def numbered(blocks: pa.Table, ids: pa.Table) -> pa.Table:
    """The pairs of a chunk under the numbers that its words have for all chunks."""
    code, number = (ids.column(c).to_numpy() for c in ("code", "id"))
    names = np.zeros(len(code), dtype=np.int64)
    names[code] = number
    out = []
    for data in blocks.column("block"):
        lo, hi, n = _split(data.as_py(), [np.int64] * 3)
        a, b = names[np.cumsum(lo)] if len(lo) else lo, names[np.cumsum(hi)] if len(hi) else hi
        out.append((np.minimum(a, b), np.maximum(a, b), n))
    src, dst, w = (np.concatenate(x) for x in zip(*out, strict=True))
    return pa.table({"src": src, "dst": dst, "w": w, "etype": np.zeros(len(src), dtype=np.int32)})
