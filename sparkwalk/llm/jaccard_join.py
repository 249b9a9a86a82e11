"""Size-aware join of documents on the Jaccard similarity of their word shingles.

Light (small) sets enumerate their subsets of every overlap size that a partner could need;
two that share one are linked without further work. Heavy sets scan inverted lists: a set
enters the lists of its rarest shingles only (a pair at the threshold shares one of them),
the lists bound groups of sets that could be linked, and inside a group all overlaps are
counted from the full lists in blocks. The size that parts light from heavy minimises the
cost over the sets at hand.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sparkwalk.llm.common import columns_of, release, shuffle_partitions, stage, table
from sparkwalk.llm.components import connected_components
from sparkwalk.llm.textkernel import mix64, text_shingle_sets
from sparkwalk.plans.lineage import cleaned

LARGEST_LIGHT = 24
FREQUENT_SHARE = 4096  # a shingle in 1 / 4096 of the sets of a block (3 at least) is frequent
FREQUENT_BLOCK = 1 << 22  # shingles counted together
MOST_SEEN = 1 << 18  # sets that a task remembers, so as not to send them again
FLUSH_KEYS = 1 << 18
MOST_FREQUENT = 1 << 17  # frequent shingles that are put last in the order
LONG_LIST, PAIR_LIST = 2048, 128
PROFILE, PROFILE_MEAN = 64, 16  # counts of a set's shingles by hash: 64 at least, of 16 shingles at most on average
FILTER_BITS = 25
BLOCK_SETS, BLOCK_SHINGLES = 512, 1 << 20
REPRESENTATIVES = 4  # of a group of several blocks, with which all of it is compared first


def signature(shingles: np.ndarray) -> tuple[int, int]:
    """Two signed 64-bit names of a set of hashes, whatever their order."""
    mixed = mix64(shingles)
    with np.errstate(over="ignore"):
        total = np.add.reduce(mixed, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(len(shingles))
    both = mix64(np.array([total, np.bitwise_xor.reduce(mixed)], dtype=np.uint64)).view(np.int64)
    return int(both[0]), int(both[1])


def set_name(shingles: np.ndarray, shared: frozenset) -> int:
    """The first name of a set, or both in one where several sets have that first name."""
    first, second = signature(shingles)
    return first ^ second if first in shared else first


def profile_of(shingles: np.ndarray) -> bytes:
    """Counts by hash, a byte each; their number is a power of two that grows with the set."""
    n = PROFILE
    while n * PROFILE_MEAN < len(shingles):
        n *= 2
    return np.minimum(np.bincount(((shingles >> np.uint64(40)) & np.uint64(n - 1)).astype(np.int64), minlength=n), 255).astype(np.uint8).tobytes()


def could_link(a: np.ndarray, b: np.ndarray, size_a: np.ndarray, size_b: np.ndarray, num: int, den: int) -> np.ndarray:
    """False where two sets' profiles (a row each) differ by more than linked sets can: every
    shingle of one set alone changes the sum of differences by one at most. The longer
    profiles are folded to the length of the shorter."""
    n = min(a.shape[1], b.shape[1])
    x, y = (p.reshape(len(p), -1, n).sum(axis=1, dtype=np.int32) for p in (a, b))
    apart = np.abs(x - y).sum(axis=1, dtype=np.int64)
    return (size_a + size_b - apart) * (num + den) >= 2 * num * (size_a + size_b)


def overlap_needed(a: int, b: int, num: int, den: int) -> int:
    """Least common size that links sets of sizes a and b."""
    return -(-num * (a + b) // (num + den))


def subset_sizes(a: int, largest: int, num: int, den: int) -> list[int]:
    """Overlap sizes that a light set of size a may need with some light partner."""
    partners = range(max(1, -(-num * a // den)), min(largest, a * den // num) + 1)
    return sorted({k for b in partners if (k := overlap_needed(a, b, num, den)) <= min(a, b)})


def prefix_length(a: int, num: int, den: int) -> int:
    return a - -(-num * a // den) + 1


def light_boundary(histogram: dict[int, int], num: int, den: int, most: int = LARGEST_LIGHT) -> int:
    """The size up to which sets are light at the least total of rows: subsets for light sets,
    lists and a fifth of the set's shingles (what verification moves) for those that a heavy
    set could match."""
    best, chosen = None, 0
    for x in range(most + 1):
        light = sum(n * sum(comb(a, k) for k in subset_sizes(a, x, num, den)) for a, n in histogram.items() if a <= x)
        heavy = sum(n * (prefix_length(a, num, den) + a / 5) for a, n in histogram.items() if den * a >= num * (x + 1))
        if best is None or light + heavy < best:
            best, chosen = light + heavy, x
    return chosen


def _named_sets(docs: DataFrame, k: int) -> DataFrame:
    """One row a document (row_key, doc_id, text_hash, n_shingles, sig, sig2, profile), and rows
    (shingle, df) of those that are frequent in a block of sets."""
    names = ["row_key", "doc_id", "text_hash", "n_shingles", "sig", "sig2", "profile", "shingle", "df"]
    kinds = [pa.binary() if n == "profile" else pa.int64() for n in names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        block = np.empty(FREQUENT_BLOCK, dtype=np.uint64)
        held = sets = 0

        def row(n: int, **given) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([given.get(c, pa.nulls(n, t)) for c, t in zip(names, kinds, strict=True)], names)

        def frequent() -> pa.RecordBatch:
            own = block[:held]
            own.sort()
            at = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            n = np.diff(np.append(at, held))
            often = n >= max(3, sets // FREQUENT_SHARE)
            return row(int(often.sum()), shingle=pa.array(own[at[often]].view(np.int64)), df=pa.array(n[often].astype(np.int64)))

        for batch in batches:
            cells = np.zeros((3, batch.num_rows), dtype=np.int64)
            profiles = [b""] * batch.num_rows
            for at, own in text_shingle_sets(batch.column("text"), k):
                profiles[at] = profile_of(own)
                if not len(own):
                    continue
                cells[:, at] = len(own), *signature(own)
                if cells[1, at] in seen:
                    continue
                if len(seen) >= MOST_SEEN:
                    seen.clear()
                seen.add(int(cells[1, at]))
                for part in np.array_split(own, len(own) // FREQUENT_BLOCK + 1):
                    if held + len(part) > FREQUENT_BLOCK:
                        yield frequent()
                        held = sets = 0
                    block[held : held + len(part)] = part
                    held += len(part)
                sets += 1
            more = {c: batch.column(c) for c in ("row_key", "doc_id", "text_hash")}
            yield row(batch.num_rows, n_shingles=pa.array(cells[0]), sig=pa.array(cells[1]), sig2=pa.array(cells[2]), profile=pa.array(profiles, pa.binary()), **more)
        if held:
            yield frequent()

    return docs.mapInArrow(run, ", ".join(f"{c} {'binary' if c == 'profile' else 'long'}" for c in names))


def _shared_names(named: DataFrame) -> frozenset:
    """First names that several sets have: none but by a collision of 64-bit hashes."""
    clash = named.filter("sig is not null").groupBy("sig").agg(F.min("sig2").alias("lo"), F.max("sig2").alias("hi")).filter("lo <> hi")
    return frozenset(columns_of(clash.select("sig"))["sig"].tolist())


def _list_rows(docs: DataFrame, k: int, num: int, den: int, largest: int, frequent: np.ndarray, shared: frozenset) -> DataFrame:
    """(key, sig, size, need, pos): places of each set in the inverted lists (need 0; pos: the
    shingle's turn in the set's order), and the subsets of light sets (need: their size)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        keys: list[np.ndarray] = []
        heads: list[tuple[int, int, int]] = []
        held = 0

        def flushed() -> Iterator[pa.RecordBatch]:
            lens = [len(x) for x in keys]
            rows = np.repeat(np.array(heads, dtype=np.int64).reshape(-1, 3), lens, axis=0)
            every = np.concatenate([np.zeros(0, dtype=np.uint64), *keys]).view(np.int64)
            turns = np.concatenate([np.zeros(0, dtype=np.int32), *(np.arange(n, dtype=np.int32) for n in lens)])
            for at in range(0, len(every), FLUSH_KEYS):
                part = slice(at, at + FLUSH_KEYS)
                yield pa.RecordBatch.from_arrays([pa.array(every[part]), pa.array(np.ascontiguousarray(rows[part, 0])), pa.array(rows[part, 1].astype(np.int32)), pa.array(rows[part, 2].astype(np.int32)), pa.array(turns[part])], ["key", "sig", "size", "need", "pos"])

        for batch in batches:
            for _, own in text_shingle_sets(batch.column("text"), k):
                a = len(own)
                if not a or (sig := set_name(own, shared)) in seen:
                    continue
                if len(seen) >= MOST_SEEN:
                    seen.clear()
                seen.add(sig)
                if a <= largest:
                    for need in subset_sizes(a, largest, num, den):
                        subsets = own[np.array(list(combinations(range(a), need)))]
                        keys.append(mix64(np.add.reduce(mix64(subsets), axis=1, dtype=np.uint64) + np.uint64(need)))
                        heads.append((sig, a, need))
                        held += len(keys[-1])
                if den * a >= num * (largest + 1):
                    keys.append(_prefix(own, prefix_length(a, num, den), frequent))
                    heads.append((sig, a, 0))
                    held += len(keys[-1])
                if held > FLUSH_KEYS:
                    yield from flushed()
                    keys, heads, held = [], [], 0
        yield from flushed()

    return docs.select("text").mapInArrow(run, "key long, sig long, size int, need int, pos int")


SURE, GROUPED, PAIRED = 0, 1, 2


def _group_edges(sig: np.ndarray, size: np.ndarray, pos: np.ndarray, need: int, num: int, den: int, chained: bool = False) -> tuple[int, np.ndarray, np.ndarray]:
    """Kind, a, b of the edges within one list or one subset's sets, which are in order of size.

    Sets of a subset link to the smallest one: a larger set that links with any links with it.
    Of a list, pairs stay whose sizes are near and whose shingles from here on could reach the
    overlap (true for the first shingle that a linked pair shares). A list of up to PAIR_LIST
    sets gives these pairs, a longer one a spanning forest of them, and one over LONG_LIST (or
    what is left of one, `chained`) the pairs of neighbours in size, which join more.
    """
    if need:
        ok = (sig != sig[0]) & (num * (size[0] + size) <= need * (num + den))
        return SURE, np.full(int(ok.sum()), sig[0]), sig[ok]
    if chained or len(sig) > LONG_LIST:
        ok = (den * size[:-1] >= num * size[1:]) & (sig[:-1] != sig[1:])
        return GROUPED, sig[:-1][ok], sig[1:][ok]
    rest = size - pos
    common = np.minimum(rest[:, None], rest[None, :])
    near = (den * np.minimum(size[:, None], size[None, :]) >= num * np.maximum(size[:, None], size[None, :])) & (common * (num + den) >= num * (size[:, None] + size[None, :])) & (sig[:, None] != sig[None, :])
    if len(sig) <= PAIR_LIST:
        i, j = np.nonzero(np.triu(near, 1))
        return PAIRED, np.minimum(sig[i], sig[j]), np.maximum(sig[i], sig[j])
    edges = np.array(_forest(near, True), dtype=np.int64).reshape(-1, 2)
    return GROUPED, sig[edges[:, 0]], sig[edges[:, 1]]


def listed_edges(pieces: Iterator[list[np.ndarray]], num: int, den: int) -> Iterator[list[np.ndarray]]:
    """kind, a, b columns from the rows (key, need, sig, size, pos) of lists in order, which come
    in pieces of any length. A list is held until its end is seen, but one over 2 LONG_LIST
    rows goes on from its last set (a subset's sets: from their first) and stays a chain."""
    held: list[np.ndarray] | None = None
    chain: tuple[int, int] | None = None

    def edges(cols: list[np.ndarray], whole: bool) -> tuple[list[np.ndarray], list[np.ndarray]]:
        nonlocal chain
        key, need, sig, size, pos = cols
        cuts = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (need[1:] != need[:-1])]))
        ends = np.append(cuts[1:], len(key))
        last = len(cuts) if whole else len(cuts) - 1
        out: list[tuple] = []

        def add(s: int, e: int) -> None:
            kind, a, b = _group_edges(sig[s:e], size[s:e], pos[s:e], int(need[s]), num, den, chain == (key[s], need[s]))
            if len(a):
                out.append((np.full(len(a), kind, dtype=np.int32), a, b))

        several = np.flatnonzero(ends[:last] - cuts[:last] > 1)
        for i in several.tolist():
            add(int(cuts[i]), int(ends[i]))
        at = int(cuts[-1]) if not whole else len(key)
        rest = [c[at:] for c in cols]
        if len(rest[0]) > 2 * LONG_LIST:
            chain = (int(rest[0][0]), int(rest[1][0]))
            add(at, len(key))
            rest = [c[:1] if rest[1][0] else c[-1:] for c in rest]
        return [np.concatenate([o[i] for o in out]) if out else np.zeros(0, dtype=t) for i, t in enumerate((np.int32, np.int64, np.int64))], rest

    for cols in pieces:
        cols = [np.concatenate(x) for x in zip(held, cols, strict=True)] if held else cols
        if len(cols[0]):  # several tasks may have sent a set
            new = np.concatenate([[True], np.logical_or.reduce([c[1:] != c[:-1] for c in cols[:3]])])
            cols = [c[new] for c in cols]
            found, held = edges(cols, False)
            yield found
    if held and len(held[0]):
        yield edges(held, True)[0]


def _list_edges(listed: DataFrame, n_parts: int, num: int, den: int) -> DataFrame:
    """(kind, a, b) from all lists and subsets; a list's rows come together, in order of size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = ([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("key", "need", "sig", "size", "pos")] for batch in batches)
        for found in listed_edges(pieces, num, den):
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in found], ["kind", "a", "b"])

    dealt = listed.repartition(n_parts, "key").sortWithinPartitions("key", "need", "size", "sig")
    return dealt.mapInArrow(run, "kind int, a long, b long").distinct()


def _possible(pairs: DataFrame, profiles: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) that the two sets' profiles allow to be linked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            xs, ys = batch.column("pa").to_pylist(), batch.column("pb").to_pylist()
            sa, sb = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("sa", "sb"))
            shape = np.array([(len(x), len(y)) for x, y in zip(xs, ys, strict=True)]).reshape(-1, 2)
            ok = np.zeros(batch.num_rows, dtype=bool)
            for m, n in np.unique(shape, axis=0):
                for own in np.array_split(at := np.flatnonzero((shape == (m, n)).all(axis=1)), len(at) * max(m, n) // (1 << 22) + 1):
                    x, y = (np.frombuffer(b"".join(side[i] for i in own), dtype=np.uint8).reshape(-1, k) for side, k in ((xs, m), (ys, n)))
                    ok[own] = could_link(x, y, sa[own], sb[own], num, den)
            yield batch.select(["a", "b"]).filter(pa.array(ok))

    of = lambda c: profiles.select(F.col("sig").alias(c), F.col("size").alias(f"s{c}"), F.col("profile").alias(f"p{c}"))
    return pairs.select("a", "b").join(of("a"), "a").join(of("b"), "b").select("a", "b", "sa", "sb", "pa", "pb").mapInArrow(run, "a long, b long")


def _prefix(own: np.ndarray, length: int, frequent: np.ndarray) -> np.ndarray:
    """The first `length` shingles in the order: frequent ones last, else by hash."""
    if not len(frequent):
        return own[:length]
    for upto in (2 * length, len(own)):
        part = own[:upto]
        often = frequent[np.minimum(np.searchsorted(frequent, part), len(frequent) - 1)] == part
        if upto < len(own) and (~often).sum() < length:
            continue
        return np.concatenate([part[~often], part[often]])[:length]
    return own[:length]


def _filter_of(nodes: DataFrame, bits: int = FILTER_BITS) -> np.ndarray:
    """A bit for every node's hash: 4 MB at most, whatever the number of nodes."""
    at = F.pmod(F.col("node"), F.lit(1 << bits))
    got = columns_of(nodes.select(at.alias("at")).groupBy(F.expr("at div 64").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at % 64 as int))")).alias("mask")))
    out = np.zeros(1 << (bits - 6), dtype=np.uint64)
    out[got["word"]] = got["mask"].view(np.uint64)
    return out


def _full_sets(docs: DataFrame, k: int, wanted: np.ndarray, shared: frozenset, bits: int = FILTER_BITS) -> DataFrame:
    """(sig, shingles) of the sets that the filter lets through, once a task or a little more often."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        sigs: list[int] = []
        sets: list[bytes] = []
        held = 0
        for batch in batches:
            for _, own in text_shingle_sets(batch.column("text"), k):
                if not len(own) or (sig := set_name(own, shared)) in seen:
                    continue
                at = sig % (1 << bits)
                if (int(wanted[at >> 6]) >> (at & 63)) & 1:
                    if len(seen) >= MOST_SEEN:
                        seen.clear()
                    seen.add(sig)
                    sigs.append(sig)
                    sets.append(own.tobytes())
                    held += len(own)
                    if held > 1 << 20:
                        yield pa.RecordBatch.from_arrays([pa.array(sigs, pa.int64()), pa.array(sets, pa.binary())], ["sig", "shingles"])
                        sigs, sets, held = [], [], 0
        yield pa.RecordBatch.from_arrays([pa.array(sigs, pa.int64()), pa.array(sets, pa.binary())], ["sig", "shingles"])

    return docs.select("text").mapInArrow(run, "sig long, shingles binary")


def overlaps(left: list[np.ndarray], right: list[np.ndarray], step: int = 4096) -> np.ndarray:
    """Common sizes of all pairs: the inverted lists of the shingles that occur on both sides,
    taken as 0/1 columns and multiplied, `step` lists at a time."""
    ls, rs = np.concatenate(left), np.concatenate(right)
    shared = np.intersect1d(ls, rs)
    out = np.zeros((len(left), len(right)), dtype=np.float32)
    lo = np.repeat(np.arange(len(left)), [len(x) for x in left])
    ro = np.repeat(np.arange(len(right)), [len(x) for x in right])

    def placed(values: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(shared, values), max(0, len(shared) - 1))
        ok = shared[at] == values if len(shared) else np.zeros(len(values), dtype=bool)
        order = np.argsort(at[ok], kind="stable")
        return at[ok][order], owner[ok][order]

    (la, lw), (ra, rw) = placed(ls, lo), placed(rs, ro)
    for base in range(0, len(shared), step):
        x = np.zeros((len(left), min(step, len(shared) - base)), dtype=np.float32)
        y = np.zeros((len(right), x.shape[1]), dtype=np.float32)
        a = slice(*np.searchsorted(la, [base, base + step]))
        b = slice(*np.searchsorted(ra, [base, base + step]))
        x[lw[a], la[a] - base] = 1
        y[rw[b], ra[b] - base] = 1
        out += x @ y.T
    return out.astype(np.int64)


def _forest(linked: np.ndarray, one: bool) -> list[tuple[int, int]]:
    """Edges of a spanning forest of a bipartite link matrix (left index, right index)."""
    n, m = linked.shape
    left_done, right_done = np.zeros(n, dtype=bool), np.zeros(m, dtype=bool)
    out: list[tuple[int, int]] = []
    for start in np.flatnonzero(linked.any(axis=1)):
        if left_done[start]:
            continue
        left_done[start] = True
        todo = [int(start)]
        while todo:
            i = todo.pop()
            for j in np.flatnonzero(linked[i] & ~right_done):
                right_done[j] = True
                out.append((i, int(j)))
                if one:
                    if not left_done[j]:
                        left_done[j] = True
                        todo.append(int(j))
                else:
                    for x in np.flatnonzero(linked[:, j] & ~left_done):
                        left_done[x] = True
                        out.append((int(x), int(j)))
                        todo.append(int(x))
    return out


def block_links(left: list[np.ndarray], right: list[np.ndarray], num: int, den: int, same: bool) -> list[tuple[int, int]]:
    """Spanning edges of all links between two blocks, or within one."""
    common = overlaps(left, right)
    la, lb = np.array([len(x) for x in left]), np.array([len(x) for x in right])
    linked = den * common >= num * (la[:, None] + lb[None, :] - common)
    if same:
        np.fill_diagonal(linked, False)
    return [(i, j) for i, j in _forest(linked, same)]


def _verified(tasks: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b): links found in block tasks whose rows come together, in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, sides = None, ([], [])

        def done() -> tuple[list[int], list[int]]:
            same = key[1] == key[2]
            left, right = sides if not same else (sides[0], sides[0])
            if not left or not right or (same and len(left) < 2):
                return [], []
            pairs = block_links([x[1] for x in left], [x[1] for x in right], num, den, same)
            return [left[i][0] for i, _ in pairs], [right[j][0] for _, j in pairs]

        for batch in batches:
            out_a: list[int] = []
            out_b: list[int] = []
            cols = [batch.column(c).to_pylist() for c in ("blob", "i", "j", "block", "sig")]
            sets = batch.column("shingles")
            for r, (blob, i, j, block, sig) in enumerate(zip(*cols, strict=True)):
                if (blob, i, j) != key:
                    if key:
                        a, b = done()
                        out_a += a
                        out_b += b
                    key, sides = (blob, i, j), ([], [])
                side = sides[0 if block == i else 1]
                if not side or side[-1][0] != sig:  # several tasks may have sent a set
                    side.append((sig, np.frombuffer(sets[r].as_py(), dtype=np.uint64)))
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], ["a", "b"])
        if key:
            a, b = done()
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return tasks.select("blob", "i", "j", "block", "sig", "shingles").mapInArrow(run, "a long, b long")


def cut_blocks(members: DataFrame, *group: str) -> DataFrame:
    """Adds `block`: a group's sets in order of size, cut into blocks of bounded number and bytes.
    Sets of one size are dealt by a hash, so only (group, size, count) rows are ever summed in
    order and no group is gathered."""
    cost = F.lit(1.0 / BLOCK_SETS) + F.col("size") / float(BLOCK_SHINGLES)
    sizes = members.groupBy(*group, "size").agg((F.count(F.lit(1)) * cost).alias("room"))
    before = Window.partitionBy(*group).orderBy("size").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.withColumn("before", F.coalesce(F.sum("room").over(before), F.lit(0.0)))
    share = F.pmod(F.xxhash64(F.lit(7), "sig"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    return members.join(sizes, [*group, "size"]).withColumn("block", F.floor(F.col("before") + share * F.col("room")).cast("int")).drop("room", "before")


def _meeting(spans: DataFrame, other: DataFrame, num: int, den: int, on: list[str]) -> DataFrame:
    """Pairs of blocks (spans: i, lo, hi; other: j, lo_j, hi_j) whose sizes are near enough."""
    near = (F.col("hi") * den >= F.col("lo_j") * num) & (F.col("hi_j") * den >= F.col("lo") * num)
    return spans.join(other, on).filter(near)


def _tasks(sets: DataFrame, members: DataFrame, met: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b): links between the blocks i and j of a group that `met` (blob, i, j) names; members
    have sig, blob, block. Each set takes part in the meetings of its block."""
    roles = met.select("blob", "i", "j", F.explode(F.array_distinct(F.array("i", "j"))).alias("block"))
    dealt = sets.join(members.select("sig", "blob", "block").join(roles, ["blob", "block"]), "sig")
    spark = sets.sparkSession
    return _verified(dealt.repartition(shuffle_partitions(spark), "blob", "i", "j").sortWithinPartitions("blob", "i", "j", "block", "sig"), num, den)


def _group_links(sets: DataFrame, members: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b): links that span every class within the groups of `members` (sig, blob, size).

    A group of one block is compared whole. Of a larger one a few representatives meet every
    block first; what links with one of them is one class already, so then only blocks of
    sets that linked with none, or with different representatives, meet.
    """
    cut = stage(cut_blocks(members, "blob"), "blocks")
    widest = cut.groupBy("blob").agg(F.max("block").alias("widest"))
    single = widest.filter("widest = 0").select("blob", F.lit(0).alias("i"), F.lit(0).alias("j"))
    links = stage(_tasks(sets, cut, single, num, den), "links")
    large = widest.filter("widest > 0").select("blob")
    if large.isEmpty():
        release(cut)
        return links
    own = stage(cut.join(large, "blob", "left_semi"), "large")
    turn = F.xxhash64(F.lit(11), "sig")
    chosen = own.groupBy("blob", F.pmod(turn, F.lit(REPRESENTATIVES)).alias("seat")).agg(F.min_by("sig", F.struct(turn, "sig")).alias("sig"))
    roles = own.select("sig", "blob", "block").union(chosen.select("sig", "blob", F.lit(-1).alias("block")))
    met = own.select("blob", F.lit(-1).alias("i"), F.col("block").alias("j")).distinct()
    first = stage(_tasks(sets, roles, met, num, den).filter("a <> b"), "links")
    label = connected_components(first).select(F.col("node").alias("sig"), F.col("component").alias("label"))
    named = own.drop("block").join(label, "sig", "left").withColumn("alone", F.col("label").isNull()).withColumn("label", F.coalesce("label", F.lit(0).cast("long")))
    again = stage(cut_blocks(named, "blob", "alone", "label"), "labelled")
    part = F.xxhash64("alone", "label", "block").alias("block")
    spans = again.groupBy("blob", "alone", "label", part).agg(F.min("size").alias("lo"), F.max("size").alias("hi"))
    i = spans.select("blob", "alone", F.col("label").alias("la"), F.col("block").alias("i"), "lo", "hi")
    j = spans.select("blob", F.col("alone").alias("alone_j"), F.col("label").alias("lb"), F.col("block").alias("j"), F.col("lo").alias("lo_j"), F.col("hi").alias("hi_j"))
    with_alone = _meeting(i.filter("alone").drop("la"), j, num, den, ["blob"]).filter("not alone_j or i <= j").select("blob", "i", "j")
    classes = spans.filter("not alone").select("blob", "label").distinct()
    apart = classes.select("blob", F.col("label").alias("la")).join(classes.select("blob", F.col("label").alias("lb")), "blob").filter("la < lb")
    across = _meeting(i.filter("not alone").join(apart, ["blob", "la"]), j.filter("not alone_j"), num, den, ["blob", "lb"]).select("blob", "i", "j")
    second = stage(_tasks(sets, again.select("sig", "blob", part), with_alone.union(across), num, den), "links")
    for used in (cut, own, label, again):
        release(used)
    return links.union(first).union(second)


def _row_key():
    return F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text"))


def _text_hash():
    return F.xxhash64(F.lit(3), F.col("text").cast("string"))


def _classes(docs: DataFrame, k: int, num: int, den: int) -> DataFrame:
    with cleaned(docs.sparkSession):  # each step reads what the one before wrote, never its shuffle
        return _found_classes(docs, k, num, den)


def _found_classes(docs: DataFrame, k: int, num: int, den: int) -> DataFrame:
    spark = docs.sparkSession
    n_runs = max(16, shuffle_partitions(spark))
    keyed = docs.select(_row_key().alias("row_key"), F.col("doc_id").cast("long").alias("doc_id"), _text_hash().alias("text_hash"), F.col("text").cast("string").alias("text"))
    named = stage(_named_sets(keyed, k), "sets")
    shared = _shared_names(named)
    if shared:
        named = named.withColumn("sig", F.when(F.col("sig").isin(list(shared)), F.col("sig").bitwiseXOR(F.col("sig2"))).otherwise(F.col("sig")))
    rows = named.filter("sig is not null").select("row_key", "doc_id", "text_hash", "n_shingles", "sig")
    often = named.filter("df is not null").groupBy("shingle").agg(F.sum("df").alias("df")).orderBy(F.desc("df"), "shingle").limit(MOST_FREQUENT)
    frequent = np.sort(columns_of(often.select("shingle"))["shingle"].view(np.uint64))
    sized = rows.filter(f"n_shingles between 1 and {4 * LARGEST_LIGHT}").groupBy("n_shingles").agg(F.count(F.lit(1)).alias("n")).collect()
    largest = light_boundary({r["n_shingles"]: r["n"] for r in sized}, num, den)

    pairs = stage(_list_edges(_list_rows(keyed, k, num, den, largest, frequent, shared), shuffle_partitions(spark), num, den), "pairs")
    links = pairs.filter(F.col("kind") == SURE).select("a", "b")

    # Groups within which every heavy link lies, and all overlaps in them.
    profiles = named.filter("n_shingles > 0").groupBy("sig").agg(F.first("n_shingles").alias("size"), F.first("profile").alias("profile"))
    possible = _possible(pairs.filter(F.col("kind") == PAIRED), profiles, num, den)
    near = stage(possible.union(pairs.filter(F.col("kind") == GROUPED).select("a", "b")), "near")
    if not near.isEmpty():
        blobs = connected_components(near)
        members = stage(blobs.select(F.col("node").alias("sig"), F.col("component").alias("blob")).join(profiles.select("sig", "size"), "sig"), "members")
        sets = stage(_full_sets(keyed, k, _filter_of(blobs.select("node")), shared), "full")
        links = links.union(_group_links(sets, members, num, den))
        for used in (sets, members, blobs):
            release(used)
    release(near)

    # Back to documents: a set's rows are spread over runs, so that no class is one key.
    run = F.pmod(F.xxhash64("row_key"), F.lit(n_runs)).cast("int").alias("run")
    name = F.struct(F.col("doc_id").isNull().alias("unnamed"), F.col("row_key").alias("key"), F.col("text_hash").alias("text_hash"))
    per_run = rows.filter("n_shingles > 0").select("sig", name.alias("name"), run).groupBy("sig", "run").agg(F.min("name").alias("least"))
    per_set = per_run.groupBy("sig").agg(F.min("least").alias("least"), F.collect_list("run").alias("in_runs"))
    if links.isEmpty():
        classed = per_set.withColumn("keeper", F.col("least"))
    else:
        comps = connected_components(links)
        release(links)
        grouped = per_set.join(comps.withColumnRenamed("node", "sig"), "sig", "left").withColumn("component", F.coalesce("component", "sig"))
        keepers = grouped.groupBy("component").agg(F.min("least").alias("keeper"))
        classed = grouped.join(keepers, "component")
    located = classed.select("sig", "keeper", F.explode("in_runs").alias("run"))
    out = rows.withColumn("run", F.when(F.col("n_shingles") > 0, F.pmod(F.xxhash64("row_key"), F.lit(n_runs))).cast("int")).join(located, ["sig", "run"], "left")
    keeper = F.when(F.col("n_shingles") > 0, F.col("keeper")).otherwise(name)
    return out.select("row_key", "doc_id", "text_hash", "n_shingles", F.when(~keeper["unnamed"], keeper["key"]).alias("component_id"), (keeper == name).alias("keeps"))


def jaccard_classes(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """doc_id, n_shingles, component_id of every row: classes of texts linked through chains of
    pairs whose shingle sets have Jaccard similarity num / den or more.

    A set is the distinct runs of k words (A-Z lower-cased, white space between words); fewer
    words make one run; none make the empty set, linked with nothing. Rows of equal sets are
    one set, so copies are never paired. component_id is the smallest id of the class; null
    ids are never the smallest unless a class has no other (then it is null). Rows that
    repeat an id count as often as they come. An empty table gives an empty result; other
    columns are ignored, whatever their names. Shingles are 64-bit hashes; a set goes by a hash
    of 64 bits, or of 128 where sets share one. A text of any length is one set.

    What is broadcast is bounded: the frequent shingles (2**17) set the order of the lists
    and nothing else; the filter of sets to verify has 2**25 bits and only saves shuffling.
    Links are emitted as spanning forests of block pairs, never pair by pair.
    """
    return _classes(docs, k, num, den).select("doc_id", "n_shingles", "component_id")


def one_of_each_class(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """The documents that stay when one of each class stays, with all their columns: the row
    of the smallest id, and of different texts with that id in the class one. Of rows that
    repeat an id and a text one stays; different texts of one id in different classes all
    stay. Rows without an id go by a hash of their text and stay where their class has no id.
    Null and empty texts are classes of their own; an empty table gives an empty one."""
    stays = _classes(docs, k, num, den).filter("keeps").select(F.col("row_key").alias("stays"), F.col("text_hash").alias("as_text")).distinct()
    held = docs.select(F.struct(*docs.columns).alias("held"), _row_key().alias("stays"), _text_hash().alias("as_text"))
    first = F.row_number().over(Window.partitionBy("stays", "as_text").orderBy(F.xxhash64("held")))
    return held.join(stays, ["stays", "as_text"], "left_semi").withColumn("turn", first).filter("turn = 1").select("held.*")


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_classes(table(spark, sf_dir, "documents"), k=4, num=85, den=100)

