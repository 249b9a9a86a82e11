"""Words of many texts at once as 64-bit hashes, on Arrow buffers with numpy."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 256 << 10  # of text whose work arrays (8 bytes a byte, several of them) are held together
_MASK = (1 << 64) - 1


def _mixed_table(n: int, seed: int) -> np.ndarray:
    """n pseudo-random odd 64-bit values from a counter."""
    return mix64(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) | np.uint64(1)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: every input bit reaches every output bit."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


BYTE_VALUE = _mixed_table(256, 11)
for _c in range(ord("A"), ord("Z") + 1):
    BYTE_VALUE[_c] = BYTE_VALUE[_c + 32]
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 9, 10, 11, 12, 13]] = True
BASE = np.uint64(0xD6E8FEB86659FD93)
SHINGLE_MULT = _mixed_table(64, 77)

_pow = np.ones(1, dtype=np.uint64)


def powers(n: int) -> np.ndarray:
    global _pow
    if len(_pow) < n:
        full = np.full(max(n, 64), BASE, dtype=np.uint64)
        full[0] = 1
        _pow = np.multiply.accumulate(full)
    return _pow[:n]


def text_chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) over runs of rows of about `limit` bytes.
    Null counts as empty text. A text is never parted here; what works byte by byte goes over a
    long one in `stretches`."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    _, off, data = column.buffers()
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(off, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, dtype=np.uint8)
    at = 0
    while at < n:
        end = int(np.searchsorted(offsets, offsets[at] + limit, "right")) - 1
        end = min(max(end, at + 1), n)
        yield at, end, raw[offsets[at] : offsets[end]], offsets[at : end + 1] - offsets[at]
        at = end


def stretches(data: np.ndarray, inside: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Begin and end of parts of about `limit` bytes that are cut where `inside` is false, so
    between words. A word of any length stays whole."""
    n, at = len(data), 0
    while at < n:
        end = min(n, at + limit)
        while end < n:
            gaps = np.flatnonzero(~inside[end : end + limit])
            if len(gaps):
                end += int(gaps[0])
                break
            end = min(n, end + limit)
        yield at, end
        at = end


def _begins(inside: np.ndarray, firsts: np.ndarray) -> np.ndarray:
    """Where a word begins: inside one and not so just before, or at the first byte of a text."""
    before = np.empty(len(inside), dtype=bool)
    before[:1] = False
    before[1:] = inside[:-1]
    before[firsts[firsts < len(inside)]] = False
    return inside & ~before


def hashed_runs(data: np.ndarray, inside: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash and first byte of every run of bytes from one of `begins` on while `inside` holds."""
    hashes, firsts = [np.zeros(0, dtype=np.uint64)], [np.zeros(0, dtype=np.int64)]
    for a, b in stretches(data, inside):
        starts = np.flatnonzero(begins[a:b])
        if not len(starts):
            continue
        own = inside[a:b]
        place = np.arange(b - a, dtype=np.int32) - np.repeat(np.append(0, starts), np.diff(np.concatenate([[0], starts, [b - a]]))).astype(np.int32)
        place[~own] = 0
        values = BYTE_VALUE[data[a:b]]
        values *= powers(int(place.max()) + 1)[place]
        values[~own] = 0
        hashes.append(mix64(np.add.reduceat(values, starts)))
        firsts.append(starts + a)
    return np.concatenate(hashes), np.concatenate(firsts)


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words (runs without white space, A-Z lower-cased) of all texts in
    order, and where each text's words begin: word_at[i]:word_at[i + 1]."""
    inside = ~SPACE[data]
    hashes, starts = hashed_runs(data, inside, _begins(inside, offsets[:-1]))
    return hashes, np.searchsorted(starts, offsets).astype(np.int64)


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k words of one text; the whole text as one when shorter."""
    if len(words) == 0:
        return words
    k = min(k, len(words))
    total = np.full(len(words) - k + 1, np.uint64(k), dtype=np.uint64)
    for j in range(k):
        total += words[j : len(words) - k + 1 + j] * SHINGLE_MULT[j]
    return mix64(total)


def text_shingle_sets(column: pa.Array, k: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle hashes) of each text of an Arrow column."""
    for at, end, data, offsets in text_chunks(column):
        words, word_at = word_hashes(data, offsets)
        for i in range(end - at):
            yield at + i, np.unique(shingles(words[word_at[i] : word_at[i + 1]], k))
