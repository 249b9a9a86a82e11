"""Kernels against brute force."""

import math
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from sparkwalk.llm.decontamination import build_matchers, scan, split_words
from sparkwalk.llm.jaccard_join import block_links, could_link, light_boundary, overlap_needed, overlaps, profile_of, subset_sizes
from sparkwalk.llm.ngram_trie import MonotoneSequence, NgramTrie
from sparkwalk.llm.resharding import equal_capacities, intervals, min_cost_transfers
from sparkwalk.llm.textkernel import text_chunks, text_shingle_sets, word_hashes
from sparkwalk.llm.token_counts import PieceCounter, encoder
from sparkwalk.llm.toxicity import distinct_words, spelled

ANY_TEXT = st.text(alphabet="aAbBéß日1 \t\n\r\x0b\x1c.,'", max_size=60)


@given(st.lists(st.one_of(st.none(), ANY_TEXT), max_size=8))
@settings(max_examples=200, deadline=None)
def test_word_hashes_name_words(texts):
    want = [re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({i: i + 32 for i in range(65, 91)})) for t in texts]
    seen: dict = {}
    for kind in (pa.string(), pa.large_string()):
        for at, end, data, offsets in text_chunks(pa.array(texts, kind), 16):
            words, word_at = word_hashes(data, offsets)
            for i in range(end - at):
                own = words[word_at[i] : word_at[i + 1]].tolist()
                assert len(own) == len(want[at + i])
                for h, w in zip(own, want[at + i], strict=True):
                    assert seen.setdefault(h, w) == w


@given(st.lists(ANY_TEXT, min_size=1, max_size=5), st.integers(1, 5))
@settings(max_examples=100, deadline=None)
def test_shingle_sets(texts, k):
    for i, own in text_shingle_sets(pa.array(texts), k):
        w = re.findall(r"[^\x20\x09-\x0D]+", texts[i].translate({c: c + 32 for c in range(65, 91)}))
        want = {tuple(w[j : j + min(k, len(w))]) for j in range(max(1, len(w) - k + 1))} if w else set()
        assert len(own) == len(want)


@given(st.lists(st.integers(0, 1 << 40), max_size=9000), st.integers(0, 1 << 40))
@settings(max_examples=30, deadline=None)
def test_monotone_sequence(values, x):
    values = np.array(sorted(values), dtype=np.int64)
    raw = np.frombuffer(MonotoneSequence.encode(values), dtype=np.uint8)
    seq, used = MonotoneSequence.view(raw)
    assert used == len(raw) and seq.decode(0, len(seq.firsts)).tolist() == values.tolist()
    i = int(np.searchsorted(values, x))
    assert seq.successor(x) == (i, int(values[i]) if i < len(values) else None)
    asked = np.unique(np.append(values[::3], [x, 5]))
    assert [(-1 if a not in set(values.tolist()) else a) for a in asked.tolist()] == [(-1 if j < 0 else int(values[j])) for j in seq.locate(asked, 1)]


def test_monotone_sequence_is_compact():
    values = np.cumsum(np.random.default_rng(1).integers(0, 200, 100_000))
    assert len(MonotoneSequence.encode(values)) * 8 / len(values) < 2.6 + math.log2(100)


def test_trie_of_order_three():
    rng = random.Random(3)
    grams = sorted({(rng.randrange(9), rng.randrange(9), rng.randrange(9)) for _ in range(300)})
    levels, parents = [], {(): 0}
    for n in (1, 2, 3):
        nodes = sorted({g[:n] for g in grams})
        names = np.array([parents[g[:-1]] * 9 + g[-1] for g in nodes])
        levels.append((names, np.array([-0.1 * sum(g) for g in nodes]), np.zeros(len(nodes))))
        parents = {g: i for i, g in enumerate(nodes)}
    trie = NgramTrie.mapped(NgramTrie.build(levels, 9))
    for g in grams:
        for n in (1, 2, 3):
            assert abs(trie.log10(list(g[:n])) + 0.1 * sum(g[:n])) < 0.02
        assert trie.find([*g[:2]]) in trie.successors(0, trie.find([g[0]]))
    missing = [g for g in ((a, b, c) for a in range(9) for b in range(9) for c in range(9)) if g not in set(grams)]
    assert all(trie.log10(list(g)) is None for g in missing)


@given(st.lists(st.lists(st.sampled_from("abc"), max_size=14), max_size=4), st.lists(st.sampled_from("abcd"), max_size=60))
@settings(max_examples=300, deadline=None)
def test_word_search_finds_all(items, doc):
    items = [(i, " ".join(w)) for i, w in enumerate(items)]
    words, window = split_words(" ".join(doc)), 4
    n, found, mask = scan(words, build_matchers(items, window))
    hit, which = set(), set()
    for i, text in items:
        w = split_words(text)
        m = min(window, len(w))
        for s in range(len(w) - m + 1 if w else 0):
            for at in range(len(words) - m + 1):
                if words[at : at + m] == w[s : s + m]:
                    hit |= set(range(at, at + m))
                    which.add(i)
    assert n == len(hit) and found == which and (set(np.flatnonzero(mask).tolist()) if mask is not None else set()) == hit


def test_word_classes():
    assert split_words("A-b_c 9É\x7fz\x00日") == [b"a", b"b", b"c", b"9\xc3\x89", b"z", "日".encode()]


@given(st.lists(st.lists(st.sampled_from(["a", " ", "  ", "é", "1", "\n", "\t", "'s", "<|endoftext|>", "!", "\x1c", "\xa0", "日", "ab cd "]), max_size=14).map("".join), max_size=20))
@settings(max_examples=100, deadline=None)
def test_pieces_add_up(texts):
    encode = encoder("byte_bpe_50k.json")
    assert PieceCounter(encode).count(texts) == encode(texts)


@pytest.mark.parametrize("seed", range(6))
def test_transfers_cost_least(seed):
    rng = random.Random(seed)
    supply = [rng.randrange(0, 50) for _ in range(4)]
    capacity = equal_capacities(sum(supply), rng.choice([3, 4, 6]))
    flow = min_cost_transfers(supply, capacity)
    for i, s in enumerate(supply):
        assert sum(f for a, _, f in flow if a == i) == s
    for j, c in enumerate(capacity):
        assert sum(f for _, b, f in flow if b == j) == c
    stay = sum(min(s, capacity[i]) for i, s in enumerate(supply) if i < len(capacity))
    assert sum(f for a, b, f in flow if a != b) == sum(supply) - stay
    cuts = intervals(flow)
    assert all(e > s for _, s, e, _ in cuts) and len(cuts) <= len(supply) + len(capacity) - 1


def test_transfers_with_own_costs():
    assert sorted(min_cost_transfers([5, 5], [5, 5], cost=lambda i, j: 0 if i != j else 9)) == [(0, 1, 5), (1, 0, 5)]
    with pytest.raises(ValueError):
        min_cost_transfers([5], [4])


@pytest.mark.parametrize("num", [60, 80, 85])
def test_blocks_link_as_brute_force(num):
    rng = np.random.default_rng(num)
    base = rng.choice(10_000, 40, replace=False)
    sets = [np.unique(np.where(rng.random(40) < 0.1, rng.integers(10_000, 20_000, 40), base)).astype(np.uint64) for _ in range(40)]
    assert overlaps(sets, sets, 7).tolist() == [[len(np.intersect1d(a, b)) for b in sets] for a in sets]
    linked = lambda a, b: 100 * len(np.intersect1d(a, b)) >= num * len(np.union1d(a, b))

    def classes(edges):
        label = list(range(40))
        for a, b in edges:
            label = [label[a] if x == label[b] else x for x in label]
        return [tuple(i for i in range(40) if label[i] == label[j]) for j in range(40)]

    every = [(i, j) for i in range(40) for j in range(i) if linked(sets[i], sets[j])]
    assert classes(block_links(sets, sets, num, 100, True)) == classes(every)
    cross = [(i, 20 + j) for i, j in block_links(sets[:20], sets[20:], num, 100, False)]
    assert classes(cross) == classes([(i, j) for i, j in every if (i < 20) != (j < 20)])


def test_subset_sizes_cover_all_links():
    for num in (80, 85):
        for a in range(1, 15):
            for b in range(a, 15):
                if 100 * a >= num * b:
                    need = overlap_needed(a, b, num, 100)
                    assert need > a or need in subset_sizes(a, 15, num, 100) and need in subset_sizes(b, 15, num, 100)
    assert light_boundary({500: 1000}, 85, 100) == 0 and light_boundary(dict.fromkeys(range(1, 12), 100), 85, 100) >= 5


def test_profiles_never_part_a_linked_pair():
    rng = np.random.default_rng(5)
    for i in range(300):
        a = rng.integers(0, 1 << 62, rng.integers(1, 80) * (1 + i % 40)).astype(np.uint64)
        b = np.unique(np.concatenate([a[rng.random(len(a)) < 0.9], rng.integers(0, 1 << 62, rng.integers(0, 6)).astype(np.uint64)]))
        a = np.unique(a)
        if len(b) and 100 * len(np.intersect1d(a, b)) >= 80 * len(np.union1d(a, b)):
            x, y = (np.frombuffer(profile_of(s), dtype=np.uint8)[None] for s in (a, b))
            assert could_link(x, y, np.array([len(a)]), np.array([len(b)]), 80, 100)[0]


def test_spelling():
    column = pa.array(["Ab ab ÀB", None, "x9y"])
    ((at, end, data, offsets),) = list(text_chunks(column))
    words = distinct_words(data, offsets)
    assert words.word_at.tolist() == [0, 3, 3, 5] and words.which[0] == words.which[1] != words.which[2]
    codes, firsts = spelled(words.folded, words.begins, words.ends)
    assert len(codes) == int((words.ends - words.begins + 1).sum()) and len(firsts) == len(words.begins)
    w = int(words.which[0])
    own = codes[firsts[w] : firsts[w] + 3]
    assert [int(c).to_bytes(8, "big") for c in own] == [b"\x01" * 7 + b"a", b"\x01" * 6 + b"ab", b"\x01" * 5 + b"ab\x02"]




@pytest.mark.parametrize("rows", [100, 3000, 5000])
def test_a_long_list_stays_a_chain_over_pieces(rows):
    """20,000 sets under one key, cut into pieces anywhere: one group, whatever their turns."""
    from sparkwalk.llm.jaccard_join import listed_edges

    n = 20_000
    rng = np.random.default_rng(2)
    cols = [np.concatenate([x, np.array(y)]) for x, y in ((np.full(n, 5), [9, 9]), (np.zeros(n, dtype=np.int64), [0, 0]), (rng.permutation(n) + 1, [n + 1, n + 2]), (np.full(n, 50), [50, 50]), (rng.integers(0, 50, n), [0, 0]))]
    found = list(listed_edges(([c[at : at + rows] for c in cols] for at in range(0, n + 2, rows)), 85, 100))
    a, b = (np.concatenate([f[i] for f in found]) for i in (1, 2))
    root = np.arange(n + 3)

    def top(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        root[top(x)] = top(y)
    assert len({top(x) for x in range(1, n + 1)}) == 1 and top(n + 1) == top(n + 2) != top(1)


def test_long_texts_in_stretches():
    from sparkwalk.llm.textkernel import SPACE, stretches

    text = "word " * 200_000 + "x" * 700_000 + " tail"
    ((_, _, data, offsets),) = list(text_chunks(pa.array([text])))
    cuts = list(stretches(data, ~SPACE[data]))
    assert cuts[0][0] == 0 and cuts[-1][1] == len(data) and all(a[1] == b[0] for a, b in zip(cuts, cuts[1:], strict=False))
    hashes, word_at = word_hashes(data, offsets)
    assert len(hashes) == 200_002 and len(set(hashes.tolist())) == 3 and word_at.tolist() == [0, 200_002]


def test_lists_count_a_set_once():
    """A set that many tasks send does not make a short list a long one, whose pairs go unfiltered."""
    from sparkwalk.llm.jaccard_join import GROUPED, PAIR_LIST, PAIRED, listed_edges

    n = PAIR_LIST
    cols = [np.repeat(np.array(c, dtype=np.int64), n) for c in ([5, 5], [0, 0], [21, 22], [30, 30], [0, 0])]
    for rows in (7, 2 * n):
        found = [np.concatenate(x) for x in zip(*listed_edges(([c[at : at + rows] for c in cols] for at in range(0, 2 * n, rows)), 85, 100), strict=True)]
        assert PAIRED != GROUPED and [x.tolist() for x in found] == [[PAIRED], [21], [22]]
