"""A compact n-gram trie: Elias-Fano levels in one block of bytes that can be memory-mapped."""

from __future__ import annotations

import struct
import tempfile

import numpy as np

SEGMENT = 4096
LOG_STEP = 8.0 / 255  # of a quantised base-10 logarithm, from 0 down to -8


def quantise(log10: np.ndarray) -> np.ndarray:
    return np.clip(np.rint(-log10 / LOG_STEP), 0, 255).astype(np.uint8)


def restore(codes: np.ndarray) -> np.ndarray:
    return codes.astype(np.float64) * -LOG_STEP


class MonotoneSequence:
    """A non-decreasing sequence of integers in about 2 + log2(range / length) bits each.

    The low bits lie packed; the high parts are unary in a bit vector whose i-th set bit is at
    high(i) + i. A directory has the place of every 4096th set bit, so any stretch decodes
    alone, and a successor is found by searching the directory and then one segment.
    """

    def __init__(self, n: int, low_bits: int, places: np.ndarray, firsts: np.ndarray, high: np.ndarray, low: np.ndarray):
        self.n, self.low_bits, self.places, self.firsts, self.high, self.low = n, low_bits, places, firsts, high, low

    @classmethod
    def encode(cls, values: np.ndarray) -> bytes:
        values = np.asarray(values, dtype=np.int64)
        n = len(values)
        top = int(values[-1]) if n else 0
        low_bits = max(0, int(top // max(1, n)).bit_length() - 1)
        at = (values >> low_bits) + np.arange(n)
        bits = np.zeros(((n and int(at[-1]) + 1) + 7) // 8 * 8, dtype=np.uint8)
        bits[at] = 1
        padded = np.zeros(-(-n // SEGMENT) * SEGMENT, dtype=np.int64)
        padded[:n] = values & ((1 << low_bits) - 1)
        low = b""
        if low_bits:
            low = b"".join(np.packbits(((padded[i : i + SEGMENT, None] >> np.arange(low_bits)) & 1).astype(np.uint8).T.reshape(-1)).tobytes() for i in range(0, len(padded), SEGMENT))
        high = np.packbits(bits).tobytes()
        places, firsts = at[::SEGMENT].astype(np.int64).tobytes(), values[::SEGMENT].tobytes()
        return struct.pack("<5q", n, low_bits, len(places), len(high), len(low)) + places + firsts + high + b"\0" * (-len(high) % 8) + low + b"\0" * (-len(low) % 8)

    @classmethod
    def view(cls, raw: np.ndarray) -> tuple[MonotoneSequence, int]:
        """The sequence at the start of `raw` (uint8) and its length in bytes; nothing is copied."""
        n, low_bits, p, h, m = struct.unpack("<5q", raw[:40].tobytes())
        at = 40
        places, firsts = raw[at : at + p].view(np.int64), raw[at + p : at + 2 * p].view(np.int64)
        at += 2 * p
        high = raw[at : at + h]
        at += h + -h % 8
        return cls(n, low_bits, places, firsts, high, raw[at : at + m]), at + m + -m % 8

    def decode(self, segment: int, until: int) -> np.ndarray:
        """Values of the segments from `segment` up to `until`."""
        first, last = segment * SEGMENT, min(until * SEGMENT, self.n)
        if first >= last:
            return np.zeros(0, dtype=np.int64)
        begin = int(self.places[segment])
        end = int(self.places[until]) if until < len(self.places) else len(self.high) * 8
        bits = np.unpackbits(self.high[begin >> 3 : (end + 7) >> 3])
        ones = np.flatnonzero(bits) + (begin >> 3 << 3)
        ones = ones[np.searchsorted(ones, begin) :][: last - first]
        out = (ones - np.arange(first, last)) << self.low_bits
        if self.low_bits:
            size = SEGMENT * self.low_bits // 8
            planes = np.unpackbits(self.low[segment * size : until * size]).reshape(-1, self.low_bits, SEGMENT)
            low = np.zeros((len(planes), SEGMENT), dtype=np.int64)
            for j in range(self.low_bits):
                low |= planes[:, j].astype(np.int64) << j
            out |= low.reshape(-1)[: last - first]
        return out

    def __getitem__(self, i: int) -> int:
        return int(self.decode(i // SEGMENT, i // SEGMENT + 1)[i % SEGMENT])

    def successor(self, x: int) -> tuple[int, int | None]:
        """Index and value of the first element that is x or more (n and None if there is none)."""
        s = max(0, int(np.searchsorted(self.firsts, x)) - 1)
        for segment in (s, s + 1):
            if segment * SEGMENT < self.n:
                own = self.decode(segment, segment + 1)
                if (i := int(np.searchsorted(own, x))) < len(own):
                    return segment * SEGMENT + i, int(own[i])
        return self.n, None

    def locate(self, wanted: np.ndarray, step: int = 64) -> np.ndarray:
        """Index of each of the sorted `wanted`, -1 where absent: one sweep over the segments
        that any of them can lie in."""
        out = np.full(len(wanted), -1, dtype=np.int64)
        if not self.n or not len(wanted):
            return out
        home = np.maximum(np.searchsorted(self.firsts, wanted, "right") - 1, 0)
        s, end = 0, len(self.firsts)
        while s < end:
            a = int(np.searchsorted(home, s))
            if a == len(home):
                break
            s = int(home[a])
            b = int(np.searchsorted(home, s + step))
            own = self.decode(s, min(s + step, end))
            at = np.minimum(np.searchsorted(own, wanted[a:b]), len(own) - 1)
            hit = own[at] == wanted[a:b]
            out[a:b][hit] = at[hit] + s * SEGMENT
            s += step
        return out


class NgramTrie:
    """Levels of n-grams over word ids below `width`. Level k holds, for each of its nodes, the
    word, a quantised log probability, a quantised backoff and the range of its successors.
    A node is named parent * width + word, which rises over a whole level, so a successor is
    searched relative to its context."""

    def __init__(self, raw: np.ndarray):
        self.raw = raw
        self.width, depth = struct.unpack("<2q", raw[:16].tobytes())
        at = 16
        self.nodes: list[MonotoneSequence] = []
        self.ranges: list[MonotoneSequence | None] = []
        self.probs: list[np.ndarray] = []
        self.backoffs: list[np.ndarray] = []
        for level in range(depth):
            nodes, used = MonotoneSequence.view(raw[at:])
            at += used
            ranges = None
            if level < depth - 1:
                ranges, used = MonotoneSequence.view(raw[at:])
                at += used
            codes = raw[at : at + 2 * nodes.n]
            at += 2 * nodes.n + -2 * nodes.n % 8
            self.nodes.append(nodes)
            self.ranges.append(ranges)
            self.probs.append(codes[: nodes.n])
            self.backoffs.append(codes[nodes.n :])

    @staticmethod
    def build(levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]], width: int) -> bytes:
        """levels[k]: sorted (parent index * width + word), log10 probabilities, log10 backoffs."""
        out = [struct.pack("<2q", width, len(levels))]
        for k, (names, prob, backoff) in enumerate(levels):
            out.append(MonotoneSequence.encode(names))
            if k + 1 < len(levels):
                out.append(MonotoneSequence.encode(np.searchsorted(levels[k + 1][0] // width, np.arange(len(names) + 1))))
            codes = quantise(prob).tobytes() + quantise(backoff).tobytes()
            out.append(codes + b"\0" * (-len(codes) % 8))
        return b"".join(out)

    @classmethod
    def mapped(cls, raw: bytes) -> NgramTrie:
        """The trie in a memory-mapped file that has no name any more, so nothing stays behind."""
        with tempfile.TemporaryFile() as f:
            f.write(raw)
            f.flush()
            return cls(np.memmap(f, dtype=np.uint8, mode="r", shape=(len(raw),)))

    def find(self, words: list[int]) -> int:
        """Node of an n-gram, -1 when absent."""
        node = 0
        for level, word in enumerate(words):
            at, value = self.nodes[level].successor(node * self.width + word)
            if value != node * self.width + word:
                return -1
            node = at
        return node

    def successors(self, level: int, node: int) -> range:
        return range(self.ranges[level][node], self.ranges[level][node + 1])

    def log10(self, words: list[int]) -> float | None:
        node = self.find(words)
        return None if node < 0 else float(restore(self.probs[len(words) - 1][node : node + 1])[0])

    def pair_logs(self, first: np.ndarray, second: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For word pairs sorted by (first, second): log10 probabilities, whether held, and the
        contexts' log10 backoffs (0 for contexts that are not held)."""
        contexts, which = np.unique(first, return_inverse=True)
        at = self.nodes[0].locate(contexts.astype(np.int64))
        backoff = np.where(at >= 0, restore(self.backoffs[0][np.maximum(at, 0)]) if self.nodes[0].n else 0.0, 0.0)
        parent = at[which]
        log, held = np.zeros(len(first)), np.zeros(len(first), dtype=bool)
        ok = np.flatnonzero(parent >= 0)
        node = self.nodes[1].locate(parent[ok] * self.width + second[ok])
        hit = node >= 0
        held[ok[hit]] = True
        log[ok[hit]] = restore(self.probs[1][node[hit]])
        return log, held, backoff[which]
