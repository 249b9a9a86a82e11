"""Graphs kept in parts: packed blocks of vertices with all their out-edges.

For graphs too large to broadcast. A part is one row of a table, a few bytes an edge, and rows
(walkers, queries) are brought to the part of a vertex by a cogroup: the graph is packed once
and never shuffled again. A vertex's edges lie in one part, so hubs over HUB_LIMIT have none.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from sparkwalk.functions.counter_rng import FIRST, MODULUS, draw_np
from sparkwalk.plans.lineage import bucketed, dropped, written

PART_EDGES = 1 << 20  # about so many stored edges share a part
CHUNK_ROWS = 400_000  # edges that are packed at once
HUB_LIMIT = 1 << 24  # out-edges up to which a vertex fits a part
EDGE = (("src", np.int64), ("dst", np.int64), ("w", np.int64), ("etype", np.int32))


def part_np(v: np.ndarray, n: int) -> np.ndarray:
    return (np.mod(v, np.int64(MODULUS)) * np.int64(FIRST) % np.int64(MODULUS)) % np.int64(n)


def part_of(v: Column, n: int) -> Column:
    return F.pmod(F.pmod(v, F.lit(MODULUS).cast("long")) * F.lit(FIRST).cast("long") % F.lit(MODULUS).cast("long"), F.lit(n).cast("long")).cast("int")


# --- Bytes ------------------------------------------------------------------------------------


def _squeeze(x: np.ndarray) -> tuple[int, bytes]:
    """Whole numbers in as few bytes as hold them all, plane by plane, compressed: high planes are nearly constant."""
    lo, hi = (int(x.min()), int(x.max())) if len(x) else (0, 0)
    size = next(k for k in (1, 2, 4, 8) if -(1 << (8 * k - 1)) <= lo and hi < 1 << (8 * k - 1))
    planes = np.ascontiguousarray(x.astype(f"i{size}").view(np.uint8).reshape(len(x), size).T)
    return size, pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def _expand(data: bytes, n: int, size: int, dtype) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(data, decompressed_size=n * size, codec="zstd", asbytes=True), dtype=np.uint8)
    return np.ascontiguousarray(planes.reshape(size, n).T).reshape(-1).view(f"i{size}").astype(dtype)


def _steps(x: np.ndarray) -> np.ndarray:
    return np.diff(x, prepend=x.dtype.type(0))


def _join(arrays: list[np.ndarray]) -> bytes:
    parts = [(len(x), *_squeeze(x)) for x in arrays]
    head = np.array([v for n, size, b in parts for v in (n, size, len(b))], dtype=np.int64).tobytes()
    return head + b"".join(b for _, _, b in parts)


def _split(data: bytes, types: list[type]) -> list[np.ndarray]:
    head = np.frombuffer(data, dtype=np.int64, count=3 * len(types)).tolist()
    at, out = 24 * len(types), []
    for i, t in enumerate(types):
        n, size, length = head[3 * i : 3 * i + 3]
        out.append(_expand(data[at : at + length], n, size, t))
        at += length
    return out


def _starts(*keys: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin."""
    if not len(keys[0]):
        return np.zeros(0, dtype=np.int64)
    new = np.ones(len(keys[0]), dtype=bool)
    new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    return np.flatnonzero(new)


def _order(*keys: np.ndarray) -> np.ndarray:
    """A sorting permutation by keys, the first one leading: of one packed number where they fit."""
    if not len(keys[0]):
        return np.zeros(0, dtype=np.int64)
    low = [int(k.min()) for k in keys]
    bits = [(int(k.max()) - lo).bit_length() for k, lo in zip(keys, low, strict=True)]
    if sum(bits) > 62:
        return np.lexsort(keys[::-1])
    packed = np.zeros(len(keys[0]), dtype=np.int64)
    for k, lo, b in zip(keys, low, bits, strict=True):
        packed = (packed << b) | (k.astype(np.int64) - lo)
    return np.argsort(packed, kind="stable")


@dataclass
class Block:
    """The out-edges of a part: ids[i] is a vertex, off[i]:off[i + 1] its edges by (dst, etype)."""

    ids: np.ndarray
    off: np.ndarray
    dst: np.ndarray
    w: np.ndarray
    etype: np.ndarray
    made: dict = field(default_factory=dict)

    @classmethod
    def read(cls, data: bytes) -> Block:
        ids, deg, dst, w, etype = _split(data, [np.int64] * 4 + [np.int32])
        off = np.concatenate([[0], np.cumsum(deg)])
        dst = np.cumsum(dst)  # steps within a vertex, and from one vertex's last to the next's first
        return cls(np.cumsum(ids), off, dst, w, etype)

    @classmethod
    def none(cls) -> Block:
        none = np.zeros(0, dtype=np.int64)
        return cls(none, np.zeros(1, dtype=np.int64), none, none, none.astype(np.int32))

    def bytes(self) -> bytes:
        return _join([_steps(self.ids), np.diff(self.off), _steps(self.dst), self.w, self.etype])

    def src(self) -> np.ndarray:
        return np.repeat(self.ids, np.diff(self.off))

    def before(self) -> np.ndarray:
        """Running weights, from 0."""
        if "before" not in self.made:
            self.made["before"] = np.concatenate([[0], np.cumsum(self.w)])
        return self.made["before"]

    def find(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions of vertices, and which are here."""
        if not len(self.ids):
            return np.zeros(len(v), dtype=np.int64), np.zeros(len(v), dtype=bool)
        at = np.minimum(np.searchsorted(self.ids, v), len(self.ids) - 1)
        return at, self.ids[at] == v

    def facts(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """First edge, degree and weight of vertices, 0 for those without edges here."""
        at, here = self.find(v)
        if not len(self.ids):
            return at, at.copy(), at.copy()
        lo, hi, run = self.off[at], self.off[at + 1], self.before()
        return lo, np.where(here, hi - lo, 0), np.where(here, run[hi] - run[lo], 0)

    def edge_at(self, v: np.ndarray, dst: np.ndarray) -> np.ndarray:
        """Position of the first edge (v, dst), -1 for none: a binary search in each vertex's stretch."""
        at, here = self.find(v)
        if not len(self.ids):
            return np.full(len(v), -1, dtype=np.int64)
        lo, end = self.off[at].copy(), self.off[at + 1]
        hi = np.where(here, end, lo)
        for _ in range(int(max(0, (hi - lo).max(initial=0))).bit_length()):
            mid = (lo + hi) // 2
            less = (lo < hi) & (self.dst[np.minimum(mid, len(self.dst) - 1)] < dst)
            lo, hi = np.where(less, mid + 1, lo), np.where(less | (lo >= hi), hi, mid)
        found = here & (lo < end)
        return np.where(found & (self.dst[np.minimum(lo, len(self.dst) - 1)] == dst), lo, -1)


def pack_lists(values: np.ndarray, lens: np.ndarray) -> pa.Array:
    """Ascending lists of whole numbers from 0, laid in a row, as one binary each: steps of 7 bits a byte."""
    first = np.concatenate([[0], np.cumsum(lens)])
    step = _steps(values)
    head = first[:-1][lens > 0]
    step[head] = values[head]
    size = np.ones(len(step), dtype=np.int64)
    for k in range(1, 9):
        more = step >= np.int64(1) << np.int64(7 * k)
        if not more.any():
            break
        size += more
    at = np.concatenate([[0], np.cumsum(size)])
    out = np.zeros(int(at[-1]), dtype=np.uint8)
    for k in range(int(size.max(initial=0))):
        own = np.flatnonzero(size > k)
        out[at[own] + k] = ((step[own] >> np.int64(7 * k)) & 127) | np.where(k < size[own] - 1, 128, 0)
    return pa.Array.from_buffers(pa.binary(), len(lens), [None, pa.py_buffer(at[first].astype(np.int32)), pa.py_buffer(out)])


def unpack_lists(packed: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The values in a row and the length of each list; null is an empty one."""
    kept = packed.fill_null(b"").cast(pa.large_binary())
    offsets = np.frombuffer(kept.buffers()[1], dtype=np.int64)[kept.offset : kept.offset + len(kept) + 1]
    data = np.frombuffer(kept.buffers()[2], dtype=np.uint8)[offsets[0] : offsets[-1]] if len(kept) and kept.buffers()[2] is not None else np.zeros(0, dtype=np.uint8)
    offsets = offsets - offsets[0]
    ends = np.flatnonzero(data < 128)
    begin = np.concatenate([[0], ends + 1])[:-1] if len(ends) else np.zeros(0, dtype=np.int64)
    place = np.arange(len(data)) - np.repeat(begin, ends - begin + 1) if len(ends) else np.zeros(0, dtype=np.int64)
    step = np.add.reduceat((data & 127).astype(np.int64) << (7 * place), begin) if len(ends) else np.zeros(0, dtype=np.int64)
    upto = np.searchsorted(ends, offsets)
    lens = np.diff(upto)
    run = np.concatenate([[0], np.cumsum(step)])
    return run[1:] - np.repeat(run[upto[:-1]], lens), lens


# --- Making -----------------------------------------------------------------------------------


def _packer(n_parts: int):
    """Edge rows to blocks (part, up, block): both directions of each, those that were given from
    the lower to the higher end apart from the others."""

    def pack(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held)
        s, d, w, k = (t.column(c).to_numpy() for c in ("src", "dst", "w", "etype"))
        up, turn = s <= d, s != d
        src, dst, w, k, up = np.concatenate([s, d[turn]]), np.concatenate([d, s[turn]]), np.concatenate([w, w[turn]]), np.concatenate([k, k[turn]]), np.concatenate([up, up[turn]])
        part = part_np(src, n_parts)
        order = _order(up, part, src, dst)
        src, dst, w, k, up, part = src[order], dst[order], w[order], k[order], up[order], part[order]
        cut = np.append(_starts(up, part), len(part))
        blocks = [_join([_steps(src[a:b]), _steps(dst[a:b]), w[a:b], k[a:b]]) for a, b in zip(cut[:-1], cut[1:], strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(part[cut[:-1]].astype(np.int32)), pa.array(up[cut[:-1]]), pa.array(blocks, pa.binary())], ["part", "up", "block"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for b in batches:
            held.append(b)
            n += b.num_rows
            if n >= CHUNK_ROWS:
                yield from pack(held)
                held, n = [], 0
        if n:
            yield from pack(held)

    return run


def _joiner(how: str):
    """All blocks of a part to one: parallel edges become their sum, largest or least weight, in each
    direction that they were given in, and the larger direction counts. 'both': only edges that were
    given in both directions stay."""
    fold = {"sum": np.add, "max": np.maximum, "first": np.minimum, "both": np.maximum}[how]

    def merged(s, d, k, w, f):
        order = _order(s, d, k)
        s, d, k, w = s[order], d[order], k[order], w[order]
        at = _starts(s, d, k)
        return s[at], d[at], k[at], f.reduceat(w, at) if len(at) else w

    def run(rows: pa.Table) -> pa.Table:
        ways = []
        for up in (True, False):
            own = rows.filter(pc.equal(rows.column("up"), up))
            if not own.num_rows:
                continue
            s, d, w, k = (np.concatenate(x) for x in zip(*(_unsteps(_split(b.as_py(), [t for _, t in EDGE])) for b in own.column("block")), strict=True))
            ways.append(merged(s, d, k, w, fold))
        s, d, k, w = ways[0]
        if len(ways) == 2:
            s, d, k, w = (np.concatenate(x) for x in zip(*ways, strict=True))
        if how == "both":
            order = _order(s, d, k)
            s, d, k, w = s[order], d[order], k[order], w[order]
            twice = np.flatnonzero((s[1:] == s[:-1]) & (d[1:] == d[:-1]) & (k[1:] == k[:-1]))
            s, d, k, w = s[twice], d[twice], k[twice], w[twice]
            if not len(s):
                return rows.slice(0, 0).select(["part"]).append_column("edges", pa.array([], pa.int64())).append_column("most", pa.array([], pa.int64())).append_column("block", pa.array([], pa.binary()))
        elif len(ways) == 2:
            s, d, k, w = merged(s, d, k, w, np.maximum)
        at = _starts(s)
        off = np.append(at, len(s))
        block = Block(s[at], off, d, w, k)
        return pa.table({"part": rows.column("part").slice(0, 1), "edges": pa.array([len(s)], pa.int64()), "most": pa.array([int(np.diff(off).max())], pa.int64()), "block": pa.array([block.bytes()], pa.binary())})

    return run


def _unsteps(x: list[np.ndarray]) -> list[np.ndarray]:
    return [np.cumsum(x[0]), np.cumsum(x[1]), *x[2:]]


def _vertex_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for data in b.column("block"):
            g = Block.read(data.as_py())
            at = g.off[:-1]
            yield pa.RecordBatch.from_arrays([pa.array(g.ids), pa.array(np.diff(g.off).astype(np.int32)), pa.array(np.add.reduceat(g.w, at)), pa.array(np.maximum.reduceat(g.w, at))], ["v", "deg", "wsum", "wmax"])


def _edge_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for data in b.column("block"):
            g = Block.read(data.as_py())
            src = g.src()
            for lo in range(0, len(src), 1 << 18):
                hi = lo + (1 << 18)
                yield pa.RecordBatch.from_arrays([pa.array(src[lo:hi]), pa.array(g.dst[lo:hi]), pa.array(g.w[lo:hi]), pa.array(g.etype[lo:hi])], ["src", "dst", "w", "etype"])


@dataclass
class Parts:
    """The table of blocks (part, edges, most, block) in buckets by part."""

    table: DataFrame
    n_parts: int
    n_edges: int
    most: int
    vertices: DataFrame

    @classmethod
    def made(cls, edges: DataFrame, combine: str, bound: int) -> Parts:
        """`edges` (src, dst, w, etype) of an undirected graph of at most `bound` stored edges."""
        n = max(1, -(-bound // PART_EDGES))
        packed = edges.mapInArrow(_packer(n), "part int, up boolean, block binary")
        joined = packed.groupBy("part").applyInArrow(_joiner(combine), "part int, edges long, most long, block binary")
        return cls._of(joined, n)

    @classmethod
    def _of(cls, blocks: DataFrame, n: int) -> Parts:
        """From blocks of `n` parts; a part's rows lie together."""
        table = bucketed(blocks, "parts", "part", dealt=True)
        total = table.agg(F.sum("edges"), F.max("most")).first()
        vertices, _ = written(table.select("block").mapInArrow(_vertex_rows, "v long, deg int, wsum long, wmax long"), "vertices")
        return cls(table, n, total[0] or 0, total[1] or 0, vertices)

    def weighed(self, weight: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> Parts:
        """The same graph without loops, each edge with the weight of its ends, which is the same in
        both directions: blocks are made one by one and no edge is moved."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for part, data in zip(b.column("part"), b.column("block"), strict=True):
                    g = Block.read(data.as_py())
                    src = g.src()
                    own = src != g.dst
                    src, dst, etype = src[own], g.dst[own], g.etype[own]
                    if not len(src):
                        continue
                    at = _starts(src)
                    block = Block(src[at], np.append(at, len(src)), dst, weight(src, dst), etype)
                    yield pa.RecordBatch.from_arrays([pa.array([part.as_py()], pa.int32()), pa.array([len(src)], pa.int64()), pa.array([int(np.diff(block.off).max())], pa.int64()), pa.array([block.bytes()], pa.binary())], ["part", "edges", "most", "block"])

        return self._of(self.table.select("part", "block").mapInArrow(run, "part int, edges long, most long, block binary"), self.n_parts)

    def voted(self, bound: int, seed: int = 42) -> DataFrame:
        """(src, dst, w, etype): of each vertex the first `bound` edges in the order drawn on the pair, from
        the vertex on. An edge that both ends name comes in both directions. The graph has no loops."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for data in b.column("block"):
                    g = Block.read(data.as_py())
                    src = g.src()
                    lo, hi = np.minimum(src, g.dst), np.maximum(src, g.dst)
                    order = np.lexsort((hi, lo, draw_np(seed, lo, hi, 2), src))
                    turn = np.arange(len(src)) - np.repeat(g.off[:-1], np.diff(g.off))
                    own = np.sort(order[turn < bound])
                    for at in range(0, len(own), 1 << 18):
                        x = own[at : at + (1 << 18)]
                        yield pa.RecordBatch.from_arrays([pa.array(src[x]), pa.array(g.dst[x]), pa.array(g.w[x]), pa.array(g.etype[x])], ["src", "dst", "w", "etype"])

        return self.table.select("block").mapInArrow(run, "src long, dst long, w long, etype int")

    def edges(self) -> DataFrame:
        return self.table.select("block").mapInArrow(_edge_rows, "src long, dst long, w long, etype int")

    def visit(self, rows: DataFrame, key: str, work: Callable[[Block, pa.Table], pa.Table], schema: str) -> DataFrame:
        """`work` over each part with the rows whose `key` is a vertex of it, or would be."""
        dealt = rows.withColumn("part", part_of(F.col(key), self.n_parts))
        fields = to_arrow_schema(StructType.fromDDL(schema))

        def run(blocks: pa.Table, asked: pa.Table) -> pa.Table:
            if not asked.num_rows:
                return fields.empty_table()
            g = Block.read(blocks.column("block")[0].as_py()) if blocks.num_rows else Block.none()
            return work(g, asked.combine_chunks()).select(fields.names)

        return self.table.select("part", "block").groupBy("part").cogroup(dealt.groupBy("part")).applyInArrow(run, schema)

    def drop(self) -> None:
        dropped(self.table)

