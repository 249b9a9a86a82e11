"""Scoring texts with an n-gram model whose trie is cut in shards that no machine holds whole.

Every word of the training texts is itself, as context and as continuation: the most frequent
go by a code of 16 bits, the others by their hash. Codes save bytes and decide nothing. Word
pairs, counted over all training texts, make the tries: absolute discounting over the unigrams.
Texts send their pairs to the shards of the contexts; what there is for a rare next word goes on
to the shard that has its count, and sums by block of texts come back.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkwalk.llm.common import columns_of, id_remainder, release, shuffle_partitions, stage, table
from sparkwalk.llm.ngram_trie import NgramTrie, quantise, restore
from sparkwalk.llm.textkernel import mix64, text_chunks, word_hashes

FREQUENT = 65_532
RARE, START, END = FREQUENT, FREQUENT + 1, FREQUENT + 2  # RARE: the code of a word that goes by its hash
WIDTH = 1 << 16  # names below are codes, all others hashes
DISCOUNT = 0.75
TOKENS_PER_SHARD = 32_000_000
BLOCK_TOKENS = 2_000_000
SWEEP = 2_000_000
MOST_TEXTS = 1 << 16  # of a block, so that a text goes by two bytes
END_WORD = 0  # stands for the end among word hashes


@dataclass
class Vocabulary:
    """Frequent words by hash and the training totals; bounded by FREQUENT entries."""

    hashes: np.ndarray
    counts: np.ndarray
    ends: int
    tokens: int
    types: int
    n_shards: int
    kinds: dict[int, int] = field(default_factory=dict)  # distinct next words of each spread context

    def names(self, words: np.ndarray) -> np.ndarray:
        """The code of a frequent word, the hash of any other."""
        if not len(self.hashes):
            return words
        at = np.minimum(np.searchsorted(self.hashes, words), len(self.hashes) - 1)
        return np.where(self.hashes[at] == words, at.astype(np.uint64), words)

    def unigram(self, counts: np.ndarray) -> np.ndarray:
        """P(word) by training count; half a count more for each type and for the one unknown word."""
        return (counts + 0.5) / (self.tokens + 0.5 * (self.types + 1))

    def code_counts(self) -> np.ndarray:
        counts = np.zeros(WIDTH, dtype=np.int64)
        counts[: len(self.counts)] = self.counts
        counts[END] = self.ends
        return counts

    def context_counts(self) -> np.ndarray:
        """How often each code precedes a token: as often as it occurs, the start once a text."""
        counts = np.zeros(WIDTH, dtype=np.int64)
        counts[: len(self.counts)] = self.counts
        counts[START] = self.ends
        return counts

    def hot(self) -> np.ndarray:
        """Contexts with over a quarter of a shard's share: they are spread by the next word."""
        return self.context_counts() > self.tokens / (4 * self.n_shards)

    def spread_spares(self) -> tuple[np.ndarray, np.ndarray]:
        """By code: whether the context is spread, and what it leaves to the unigrams, rounded as in a trie."""
        spare = np.ones(WIDTH)
        code = np.array(sorted(self.kinds), dtype=np.int64)
        kinds = np.array([self.kinds[c] for c in code.tolist()], dtype=np.float64)
        spare[code] = 10.0 ** restore(quantise(np.log10(DISCOUNT * kinds / self.context_counts()[code])))
        return self.hot(), spare

    def shards(self, first: np.ndarray, second: np.ndarray) -> np.ndarray:
        code = np.minimum(first, np.uint64(WIDTH - 1)).astype(np.int64)
        spread = self.hot()[code] & (first < WIDTH)
        key = first.copy()
        key[spread] = mix64(first[spread] + np.uint64(1)) ^ second[spread]
        return self.word_shards(key + np.uint64(1))

    def word_shards(self, words: np.ndarray) -> np.ndarray:
        return (mix64(words) % np.uint64(self.n_shards)).astype(np.uint16 if self.n_shards <= 1 << 16 else np.int64)


def count_words(train: DataFrame) -> DataFrame:
    """(word, n) over all training texts, ends under END_WORD; summed by block before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        size = texts = 0

        def summed() -> pa.RecordBatch:
            words, n = np.unique(np.concatenate([*held, np.zeros(0, dtype=np.uint64)]), return_counts=True)
            words, n = np.append(words, np.uint64(END_WORD)), np.append(n, texts)
            return pa.RecordBatch.from_arrays([pa.array(words.view(np.int64)), pa.array(n.astype(np.int64))], ["word", "n"])

        for batch in batches:
            for at, end, data, offsets in text_chunks(batch.column("text")):
                words, _ = word_hashes(data, offsets)
                held.append(words)
                size += len(words)
                texts += end - at
                if size > 2 * BLOCK_TOKENS:
                    yield summed()
                    held, size, texts = [], 0, 0
        if texts:
            yield summed()

    return train.select("text").mapInArrow(run, "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))


def learn_vocabulary(words: DataFrame, n_shards: int | None = None, frequent: int = FREQUENT) -> Vocabulary:
    """The frequent words reach the driver (`frequent` at most); of the others only totals."""
    real = words.filter(F.col("word") != END_WORD)
    tally = {r["c"]: (r["k"], r["s"]) for r in real.groupBy(F.least("n", F.lit(1 << 20)).alias("c")).agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("s")).collect()}
    ends = words.filter(F.col("word") == END_WORD).agg(F.sum("n")).first()[0] or 0
    held, least = 0, (1 << 20) + 1
    for c in sorted(tally, reverse=True):
        if held + tally[c][0] > frequent:
            break
        held, least = held + tally[c][0], c
    top = columns_of(real.filter(F.col("n") >= least))
    h = top["word"].view(np.uint64)
    order = np.argsort(h)
    tokens = sum(s for _, s in tally.values()) + ends
    shards = n_shards or max(2 * shuffle_partitions(words.sparkSession), -(-tokens // TOKENS_PER_SHARD))
    return Vocabulary(h[order], top["n"][order], int(ends), int(tokens), int(sum(k for k, _ in tally.values()) + (ends > 0)), int(shards))


def _pairs(names: np.ndarray, word_at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The name before and the name of every token of the texts, each with its end, and its text."""
    n = np.diff(word_at)
    out_at = word_at + np.arange(len(word_at))  # one more token a text
    tokens = np.full(len(names) + len(n), END, dtype=np.uint64)
    text = np.repeat(np.arange(len(n)), n + 1)
    tokens[np.arange(len(names)) + np.repeat(np.arange(len(n)), n)] = names
    before = np.empty_like(tokens)
    before[1:] = tokens[:-1]
    before[out_at[:-1]] = START
    return before, tokens, text


def _alike(shard: np.ndarray, first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """An order by shard in which equal contexts, and of a context equal words, lie together, so
    that what is sent packs well."""
    high, low = (mix64(x) >> np.uint64(40) for x in (first, second))
    if int(shard.max(initial=0)) >= 1 << 16:
        return np.lexsort((low, high, shard))
    return np.argsort((shard.astype(np.uint64) << np.uint64(48)) | (high << np.uint64(24)) | low, kind="stable")


def _numbered(names: np.ndarray, rare: np.ndarray) -> np.ndarray:
    """Codes as they are, hashes by their place in `rare`; those it lacks by the number after all."""
    out, big = names.astype(np.int64), names >= WIDTH
    if big.any():
        own = names[big]
        at = np.searchsorted(rare, own)
        held = rare[np.minimum(at, len(rare) - 1)] == own if len(rare) else np.zeros(len(own), dtype=bool)
        out[big] = WIDTH + np.where(held, at, len(rare))
    return out


def _named(numbers: np.ndarray, rare: np.ndarray) -> np.ndarray:
    out, big = numbers.astype(np.uint64), numbers >= WIDTH
    out[big] = rare[numbers[big] - WIDTH]
    return out


def _summed(pieces: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first, second, count) pieces as the rare words among them, sorted packed pairs of numbers, counts."""
    first, second, counts = (np.concatenate([x[i] for x in pieces]) for i in range(3))
    rare = np.unique(np.concatenate([x[x >= WIDTH] for x in (first, second)]))
    packed = (_numbered(first, rare) << 32) | _numbered(second, rare)
    order = np.argsort(packed, kind="stable")
    packed, counts = packed[order], counts[order].astype(np.int64)
    at = np.flatnonzero(np.concatenate([[True], packed[1:] != packed[:-1]]))
    return rare, packed[at], np.add.reduceat(counts, at)


def _unpacked(rare: np.ndarray, packed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return _named(packed >> 32, rare), _named(packed & 0xFFFFFFFF, rare)


def _cells(first: np.ndarray, second: np.ndarray, cuts: np.ndarray) -> Iterator[tuple[int, slice, bytes, bytes]]:
    """For each stretch between `cuts` that has pairs: codes of both words, then the hashes of rare ones."""
    rare1, rare2 = first >= WIDTH, second >= WIDTH
    code1, code2 = (np.where(r, RARE, x).astype(np.uint16) for r, x in ((rare1, first), (rare2, second)))
    at1, at2 = (np.concatenate([[0], np.cumsum(r)])[cuts] for r in (rare1, rare2))
    hash1, hash2 = first[rare1], second[rare2]
    for s in np.flatnonzero(np.diff(cuts)).tolist():
        own = slice(int(cuts[s]), int(cuts[s + 1]))
        yield s, own, code1[own].tobytes() + code2[own].tobytes(), hash1[at1[s] : at1[s + 1]].tobytes() + hash2[at2[s] : at2[s + 1]].tobytes()


def _pairs_of(codes: bytes, hashes: bytes) -> tuple[np.ndarray, np.ndarray]:
    both = np.frombuffer(codes, dtype=np.uint16)
    names = both.astype(np.uint64)
    names[both == RARE] = np.frombuffer(hashes, dtype=np.uint64)
    return names[: len(names) // 2], names[len(names) // 2 :]


def count_pairs(train: DataFrame, vocab: Vocabulary) -> DataFrame:
    """(shard, codes, hashes, counts): distinct pairs of a block of texts with their counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0

        def dealt() -> pa.RecordBatch:
            rare, packed, n = _summed(held)
            first, second = _unpacked(rare, packed)
            shard = vocab.shards(first, second)
            order = np.argsort(shard, kind="stable")
            cuts = np.searchsorted(shard[order], np.arange(vocab.n_shards + 1))
            n = np.minimum(n[order], (1 << 32) - 1).astype(np.uint32)
            rows = [(s, codes, hashes, n[own].tobytes()) for s, own, codes, hashes in _cells(first[order], second[order], cuts)]
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int32(), *[pa.binary()] * 3))], ["shard", "codes", "hashes", "counts"])

        for batch in batches:
            for _, _, data, offsets in text_chunks(batch.column("text")):
                words, word_at = word_hashes(data, offsets)
                first, second, _ = _pairs(vocab.names(words), word_at)
                held.append((first, second, np.ones(len(first), dtype=np.uint8)))
                size += len(first)
                if size > BLOCK_TOKENS:
                    yield dealt()
                    held, size = [], 0
        if held:
            yield dealt()

    return train.select("text").mapInArrow(run, "shard int, codes binary, hashes binary, counts binary")


def shard_trie(rare: np.ndarray, pairs: np.ndarray, counts: np.ndarray, vocab: Vocabulary) -> tuple[bytes, np.ndarray, np.ndarray]:
    """The trie of one shard over the codes and its own rare words: contexts with the share they
    leave to the unigrams, pairs with their discounted share. Also the contexts that are spread
    over shards with their distinct next words here; their sums over all shards say what those
    contexts leave, not the trie."""
    first, second = pairs >> 32, pairs & 0xFFFFFFFF
    contexts, at, kinds = np.unique(first, return_index=True, return_counts=True)
    which = np.repeat(np.arange(len(contexts)), kinds)
    code = np.minimum(contexts, WIDTH - 1)
    hot = vocab.hot()[code]
    total = np.where(hot, vocab.context_counts()[code], np.add.reduceat(counts, at)).astype(np.float64)
    none, width = np.zeros(len(contexts)), WIDTH + len(rare)
    trie = NgramTrie.build([(contexts, none, np.log10(DISCOUNT * kinds / total)), (which * width + second, np.log10((counts - DISCOUNT) / total[which]), np.zeros(len(pairs)))], width)
    return trie, contexts[hot], kinds[hot]


def build_tries(counted: DataFrame, vocab: Vocabulary) -> DataFrame:
    """(shard, trie, words, spread, kinds): rows of a shard come together and are summed in turn."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, pieces, held = None, [], 0

        def built() -> pa.RecordBatch:
            rare, pairs, counts = _summed(pieces)
            trie, spread, kinds = shard_trie(rare, pairs, counts, vocab)
            cells = trie, *(x.tobytes() for x in (rare, spread.astype(np.int64), kinds.astype(np.int64)))
            return pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), *(pa.array([x], pa.binary()) for x in cells)], ["shard", "trie", "words", "spread", "kinds"])

        for batch in batches:
            for s, codes, hashes, n in zip(*(batch.column(k).to_pylist() for k in ("shard", "codes", "hashes", "counts")), strict=True):
                if s != shard:
                    if shard is not None:
                        yield built()
                    shard, pieces, held = s, [], 0
                pieces.append((*_pairs_of(codes, hashes), np.frombuffer(n, dtype=np.uint32)))
                held += len(pieces[-1][0])
                if held > SWEEP and len(pieces) > 1:
                    rare, pairs, counts = _summed(pieces)
                    pieces, held = [(*_unpacked(rare, pairs), counts)], 0
        if shard is not None:
            yield built()

    return counted.repartition(vocab.n_shards, "shard").sortWithinPartitions("shard").mapInArrow(run, "shard int, trie binary, words binary, spread binary, kinds binary")


def spread_kinds(tables: DataFrame) -> dict[int, int]:
    """Distinct next words of each spread context over all shards; at most four contexts a shard."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cells = [np.concatenate([np.frombuffer(x, dtype=np.int64) for x in batch.column(c).to_pylist()]) for c in ("c", "d")] if batch.num_rows else [np.zeros(0, dtype=np.int64)] * 2
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in cells], ["code", "kinds"])

    parts = tables.filter(F.col("kind") == TRIE).select("c", "d").mapInArrow(run, "code long, kinds long")
    got = columns_of(parts.groupBy("code").agg(F.sum("kinds").alias("kinds")))
    return dict(zip(got["code"].tolist(), got["kinds"].tolist(), strict=True))


def rare_tables(words: DataFrame, vocab: Vocabulary) -> DataFrame:
    """(shard, words, counts) of the rare words, sorted by hash, in pieces of bounded size."""
    least = int(vocab.counts.min()) if len(vocab.counts) else 1 << 62

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = batch.column("word").to_numpy(zero_copy_only=False).view(np.uint64)
            n = batch.column("n").to_numpy(zero_copy_only=False)
            shard = vocab.word_shards(h)
            order = np.lexsort((h, shard))
            cuts = np.searchsorted(shard[order], np.arange(vocab.n_shards + 1))
            used = np.flatnonzero(np.diff(cuts))
            h, n = h[order], n[order].astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), *(pa.array([x[cuts[s] : cuts[s + 1]].tobytes() for s in used], pa.binary()) for x in (h, n))], ["shard", "words", "counts"])

    return words.filter((F.col("n") < least) & (F.col("word") != END_WORD)).mapInArrow(cut, "shard int, words binary, counts binary")


REQUEST = "shard int, kind int, block long, a binary, b binary, c binary, d binary"
TRIE, RARE_WORDS, ASKED, SCORED, LOCAL = 0, 1, 2, 3, 4


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int32(), pa.int64(), *[pa.binary()] * 4]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], ["shard", "kind", "block", "a", "b", "c", "d"])


def requests(docs: DataFrame, vocab: Vocabulary) -> DataFrame:
    """For each block of texts: pairs by shard with the text of each, and the block's own sums
    (kind LOCAL)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, block = TaskContext.get().partitionId(), 0
        log_c = np.log10(vocab.counts + 1.0)
        held: list[tuple] = []
        texts = tokens = 0

        def sent() -> Iterator[pa.RecordBatch]:
            name = (task << 32) | block
            first, second, text, local = (np.concatenate([h[i] for h in held]) for i in range(4))
            shard = vocab.shards(first, second)
            order = _alike(shard, first, second)
            cuts = np.searchsorted(shard[order], np.arange(vocab.n_shards + 1))
            text = text[order].astype(np.uint16)
            rows = [(s, ASKED, name, codes, text[own].tobytes(), hashes, b"") for s, own, codes, hashes in _cells(first[order], second[order], cuts)]
            rows.append((int(name % vocab.n_shards), LOCAL, name, local.tobytes(), b"", b"", b""))
            yield _rows(rows)

        for batch in batches:
            ids = batch.column("doc_id")
            null = np.asarray(ids.is_null().to_numpy(zero_copy_only=False))
            doc = ids.fill_null(0).to_numpy(zero_copy_only=False)
            out = batch.column("held_out").to_numpy(zero_copy_only=False)
            for at, end, data, offsets in text_chunks(batch.column("text")):
                if texts + end - at > MOST_TEXTS:
                    yield from sent()
                    block, held, texts, tokens = block + 1, [], 0, 0
                words, word_at = word_hashes(data, offsets)
                n = np.diff(word_at)
                names = vocab.names(words)
                first, second, text = _pairs(names, word_at)
                own = np.repeat(np.arange(end - at), n)
                known = names < WIDTH
                local = np.zeros(end - at, dtype=LOCAL_TYPE)
                local["doc"], local["null"], local["out"] = doc[at:end], null[at:end], out[at:end]
                local["tokens"] = n + 1
                local["known"] = np.bincount(own[known], minlength=end - at) + (vocab.ends > 0)
                if len(vocab.hashes):
                    local["base"] = np.bincount(own[known], weights=log_c[names[known].astype(np.int64)], minlength=end - at)
                local["base"] += np.log10(vocab.ends + 1.0)
                held.append((first, second, text + texts, local))
                texts += end - at
                tokens += len(first)
                if tokens > BLOCK_TOKENS:
                    yield from sent()
                    block, held, texts, tokens = block + 1, [], 0, 0
        if held:
            yield from sent()

    return docs.mapInArrow(run, REQUEST)


LOCAL_TYPE = np.dtype([("doc", "<i8"), ("null", "?"), ("out", "?"), ("tokens", "<i8"), ("known", "<i8"), ("base", "<f8")])
SCORE_TYPE = np.dtype([("text", "<u2"), ("score", "<f4")])
REPLY_TYPE = np.dtype([("text", "<u2"), ("known", "<u4"), ("base", "<f8"), ("score", "<f4")])


def _shares(trie: NgramTrie | None, first: np.ndarray, second: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """For sorted pairs of numbers: the pair's own share, and what its context leaves to the unigrams."""
    if trie is None:
        return np.zeros(len(first)), np.ones(len(first))
    log, held, backoff = trie.pair_logs(first, second)
    return np.where(held & (second < width), 10.0**log, 0.0), 10.0**backoff


def _answered(vocab: Vocabulary):
    """Answers the requests of a shard, which follow its trie. Tokens that are frequent words
    are scored; those that are not go on, with both shares as the trie has them, to the shard of
    the word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        uni = vocab.unigram(vocab.code_counts())
        spread, spares = vocab.spread_spares()
        shard, trie, rare = None, None, np.zeros(0, dtype=np.uint64)
        waiting: list[tuple] = []
        held = 0

        def replies() -> Iterator[pa.RecordBatch]:
            first, second, text = (np.concatenate([w[i] for w in waiting]) for i in (1, 2, 3))
            block = np.repeat(np.array([w[0] for w in waiting], dtype=np.int64), [len(w[1]) for w in waiting])
            distinct, which = np.unique((_numbered(first, rare) << 32) | _numbered(second, rare), return_inverse=True)
            own, spare = _shares(trie, distinct >> 32, distinct & 0xFFFFFFFF, WIDTH + len(rare))
            context, code = (np.minimum(x, WIDTH - 1) for x in (distinct >> 32, distinct & 0xFFFFFFFF))
            spare = np.where(spread[context], spares[context], spare)
            scores = np.log10(own + spare * uni[code])[which]
            far = second >= WIDTH
            scores[far] = 0.0
            rows, at = [], 0
            for name, _, mine, own_text in waiting:
                part = slice(at, at + len(mine))
                at = part.stop
                near = ~far[part]
                texts = own_text[near]
                sums = np.bincount(texts, weights=scores[part][near])
                sums = np.rec.fromarrays([np.arange(len(sums)), sums], dtype=SCORE_TYPE)[np.bincount(texts) > 0]
                rows.append((int(name % vocab.n_shards), SCORED, name, sums.tobytes(), b"", b"", b""))
            words, block, text = second[far], block[far], text[far]
            own = np.where(own > 0, quantise(np.log10(np.maximum(own, 1e-9))), -1).astype(np.int16)[which[far]]
            spare = quantise(np.log10(spare))[which[far]]
            to = vocab.word_shards(words)
            order = np.argsort(to, kind="stable")
            cuts = np.searchsorted(to[order], np.arange(vocab.n_shards + 1))
            words, block, text, own, spare = (x[order] for x in (words, block, text, own, spare))
            for s in np.flatnonzero(np.diff(cuts)).tolist():
                x = slice(int(cuts[s]), int(cuts[s + 1]))
                rows.append((s, ASKED, -1, words[x].tobytes(), block[x].tobytes(), text[x].tobytes(), own[x].tobytes() + spare[x].tobytes()))
            yield _rows(rows)

        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("shard", "kind", "block", "a", "b", "c")]
            passed = []
            for s, kind, name, a, b, c in zip(*cols, strict=True):
                if s != shard:
                    if waiting:
                        yield from replies()
                    shard, trie, rare, waiting, held = s, None, np.zeros(0, dtype=np.uint64), [], 0
                if kind == TRIE:
                    trie, rare = NgramTrie.mapped(a), np.frombuffer(b, dtype=np.uint64)
                elif kind == LOCAL:
                    passed.append((s, LOCAL, name, a, b"", b"", b""))
                else:
                    first, second = _pairs_of(a, c)
                    waiting.append((name, first, second, np.frombuffer(b, dtype=np.uint16)))
                    held += len(first)
                    if held > SWEEP:
                        yield from replies()
                        waiting, held = [], 0
            if passed:
                yield _rows(passed)
        if waiting:
            yield from replies()

    return run


def _weighed(vocab: Vocabulary):
    """Scores the rare words of a shard by their counts, which come first; all else passes through."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, table_ = None, None
        words, counts, waiting = [], [], []
        held = 0

        def replies() -> Iterator[pa.RecordBatch]:
            nonlocal table_
            if table_ is None and words:
                own = np.concatenate(words)
                order = np.argsort(own)
                table_ = own[order], np.concatenate(counts)[order]
            asked, block, text, own, spare = (np.concatenate([w[i] for w in waiting]) for i in range(5))
            n = np.zeros(len(asked), dtype=np.int64)
            if table_ is not None:
                at = np.minimum(np.searchsorted(table_[0], asked), len(table_[0]) - 1)
                n = np.where(table_[0][at] == asked, table_[1][at], 0)
            names, which = np.unique(block, return_inverse=True)
            keys, of = np.unique((which.astype(np.int64) << 32) | text.astype(np.int64), return_inverse=True)
            sums = np.zeros(len(keys), dtype=REPLY_TYPE)
            sums["text"] = keys & 0xFFFFFFFF
            sums["known"] = np.bincount(of, weights=n > 0)
            sums["base"] = np.bincount(of, weights=np.log10(n + 1.0))
            sums["score"] = np.bincount(of, weights=np.log10(own + spare * vocab.unigram(n)))
            cuts = np.searchsorted(keys >> 32, np.arange(len(names) + 1))
            yield _packed([(int(b), 1, sums[cuts[i] : cuts[i + 1]].tobytes()) for i, b in enumerate(names)])

        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("shard", "kind", "block", "a", "b", "c", "d")]
            passed = []
            for s, kind, name, a, b, c, d in zip(*cols, strict=True):
                if s != shard:
                    if waiting:
                        yield from replies()
                    shard, table_, words, counts, waiting, held = s, None, [], [], [], 0
                if kind == RARE_WORDS:
                    words.append(np.frombuffer(a, dtype=np.uint64))
                    counts.append(np.frombuffer(b, dtype=np.int64))
                elif kind == ASKED:
                    n = len(a) // 8
                    own, spare = np.frombuffer(d, dtype=np.int16, count=n), np.frombuffer(d, dtype=np.uint8, offset=2 * n)
                    shares = np.where(own < 0, 0.0, 10.0 ** restore(own)), 10.0 ** restore(spare)
                    waiting.append((np.frombuffer(a, dtype=np.uint64), np.frombuffer(b, dtype=np.int64), np.frombuffer(c, dtype=np.uint16), *shares))
                    held += len(waiting[-1][0])
                    if held > SWEEP:
                        yield from replies()
                        waiting, held = [], 0
                else:
                    passed.append((name, 2 if kind == LOCAL else 0, a))
            if passed:
                yield _packed(passed)
        if waiting:
            yield from replies()

    return run


def _packed(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int32(), pa.binary()))], ["block", "own", "sums"])


def _finished(vocab: Vocabulary):
    """Adds the replies to a block's own sums, whose row comes first, and unpacks the texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = local = score = None

        def unpacked() -> pa.RecordBatch:
            base = local["base"] - local["tokens"] * np.log10(float(vocab.tokens + vocab.types + 1))
            n = pa.array(np.full(len(local), vocab.tokens, dtype=np.int64))
            cols = [pa.array(local["doc"], mask=local["null"]), pa.array(local["out"]), pa.array(local["tokens"]), pa.array(local["known"]), n, pa.array(base), pa.array(score)]
            return pa.RecordBatch.from_arrays(cols, ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

        for batch in batches:
            for block, own, sums in zip(*(batch.column(c).to_pylist() for c in ("block", "own", "sums")), strict=True):
                if own == 2:
                    if name is not None:
                        yield unpacked()
                    name, local = block, np.frombuffer(sums, dtype=LOCAL_TYPE).copy()
                    score = np.zeros(len(local))
                else:
                    got = np.frombuffer(sums, dtype=REPLY_TYPE if own else SCORE_TYPE)
                    if own:
                        local["known"][got["text"]] += got["known"]
                        local["base"][got["text"]] += got["base"]
                    score[got["text"]] += got["score"]
        if name is not None:
            yield unpacked()

    return run


@dataclass
class NgramModel:
    """A trained model: vocabulary on the driver, tables (shard, kind, ...) in the shared folder."""

    vocab: Vocabulary
    tables: DataFrame


def train_lm(train: DataFrame, n_shards: int | None = None, frequent: int = FREQUENT) -> NgramModel:
    """Counts all words and word pairs of all texts of `train` and writes the shards' tables."""
    words = stage(count_words(train), "words")
    vocab = learn_vocabulary(words, n_shards, frequent)
    none = F.lit(None).cast("binary")
    tries = build_tries(count_pairs(train, vocab), vocab).select("shard", F.lit(TRIE).alias("kind"), F.lit(-1).cast("long").alias("block"), F.col("trie").alias("a"), F.col("words").alias("b"), F.col("spread").alias("c"), F.col("kinds").alias("d"))
    rare = rare_tables(words, vocab).select("shard", F.lit(RARE_WORDS).alias("kind"), F.lit(-1).cast("long").alias("block"), F.col("words").alias("a"), F.col("counts").alias("b"), none.alias("c"), none.alias("d"))
    tables = stage(tries.union(rare), "lm")
    release(words)
    vocab.kinds = spread_kinds(tables)
    return NgramModel(vocab, tables)


def score_lm(docs: DataFrame, model: NgramModel) -> DataFrame:
    """doc_id, held_out (a column of `docs`), n_tokens, n_known, train_tokens, base_score, score.

    Null text is empty: it has one token, its end. A word never seen in training counts as the
    one unknown word; a model of no texts scores every token as that. Rows that repeat are
    scored one by one, texts of any length whole, null ids come back null; an empty table gives
    no row; other columns are ignored. A context of many pairs is spread by the next word, so
    no shard takes more than its share.
    """
    vocab = model.vocab
    asked = requests(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "held_out", F.col("text").cast("string").alias("text")), vocab)
    dealt = model.tables.filter(F.col("kind") == TRIE).union(asked).repartition(vocab.n_shards, "shard").sortWithinPartitions("shard", "kind", "block")
    answers = dealt.mapInArrow(_answered(vocab), REQUEST)
    weighed = model.tables.filter(F.col("kind") == RARE_WORDS).union(answers).repartition(vocab.n_shards, "shard").sortWithinPartitions("shard", "kind", "block")
    replies = weighed.mapInArrow(_weighed(vocab), "block long, own int, sums binary")
    back = replies.repartition(shuffle_partitions(docs.sparkSession), "block").sortWithinPartitions("block", F.desc("own"))
    return back.mapInArrow(_finished(vocab), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", (id_remainder(F.col("doc_id"), 7) == 2).alias("held_out"))
    return score_lm(docs, train_lm(docs.filter(~F.col("held_out"))))
