"""Queries without SQL against plain Python on the smallest tables."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from sparkwalk.llm.decontamination import split_words
from sparkwalk.llm.registry import QUERIES
from sparkwalk.llm.token_counts import encoder

SF = "/root/testdata/sf0.001"
LOW = {c: c + 32 for c in range(65, 91)}


def documents():
    return duckdb.sql(f"SELECT doc_id, text, lang, source FROM '{SF}/documents.parquet' ORDER BY doc_id").fetchall()


def remainder(doc_id, mod):
    return zlib.crc32(str(doc_id).encode()) % mod


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOW))


def shingle_classes(texts: dict, k: int, num: int) -> dict:
    """Smallest id reachable by links, by comparing every pair."""
    sets = {i: frozenset(tuple(w[j : j + min(k, len(w))]) for j in range(max(1, len(w) - k + 1))) if (w := words(t)) else frozenset() for i, t in texts.items()}
    label = {i: i for i in sets}

    def root(x):
        while label[x] != x:
            x = label[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            if sets[a] and sets[b]:
                common = len(sets[a] & sets[b])
                if 100 * common >= num * (len(sets[a]) + len(sets[b]) - common):
                    x, y = sorted((root(a), root(b)))
                    label[y] = x
    return {i: (root(i), len(sets[i])) for i in ids}


def test_op4_base_is_exact_and_model_is_better(spark):
    docs = documents()
    got = {r["doc_id"]: r for r in QUERIES["op4_lm_scoring"](spark, SF).collect()}
    c: Counter = Counter()
    ends = 0
    for i, t, *_ in docs:
        if remainder(i, 7) != 2:
            c.update(words(t))
            ends += 1
    n, v = sum(c.values()) + ends, len(c) + 1
    for i, t, *_ in docs:
        w = words(t)
        base = sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w) + math.log10((ends + 1) / (n + v + 1))
        r = got[i]
        assert abs(r["base_score"] - base) < 1e-6 * abs(base) and r["train_tokens"] == n
        assert r["n_tokens"] == len(w) + 1 and r["n_known"] == sum(c[x] > 0 for x in w) + 1
        assert r["held_out"] == (remainder(i, 7) == 2)
    out = [r for r in got.values() if r["held_out"]]
    assert sum(r["score"] for r in out) > sum(r["base_score"] for r in out)


def lm_texts():
    import random

    rng = random.Random(4)
    texts = [" ".join(f"w{min(int(rng.paretovariate(0.6)), 400)}" for _ in range(rng.randrange(30))) for _ in range(150)]
    return [(i, t, i % 7 == 2) for i, t in enumerate(texts)]


def pair_scores(rows) -> dict:
    """Absolute discounting of all pairs over the unigrams, shares rounded as the tries hold them."""
    from sparkwalk.llm.lm_scoring import DISCOUNT
    from sparkwalk.llm.ngram_trie import quantise, restore

    held = lambda x: float(10.0 ** restore(quantise(np.array([math.log10(x)])))[0])
    line = lambda t: ["<s>", *words(t), "</s>"]
    train = [line(t) for _, t, out in rows if not out]
    one = Counter(w for x in train for w in x[1:])
    two = Counter(p for x in train for p in zip(x, x[1:], strict=False))
    total, kinds = Counter(), Counter()
    for (a, _), n in two.items():
        total[a] += n
        kinds[a] += 1
    uni = lambda w: (one[w] + 0.5) / (sum(one.values()) + 0.5 * (len(one) + 1))

    def share(a, b):
        own = held((two[a, b] - DISCOUNT) / total[a]) if two[a, b] else 0.0
        return own + (held(DISCOUNT * kinds[a] / total[a]) if total[a] else 1.0) * uni(b)

    return {i: sum(math.log10(share(*p)) for p in zip(line(t), line(t)[1:], strict=False)) for i, t, _ in rows}


@pytest.mark.parametrize("frequent", [0])
def test_op4_counts_pairs_of_all_words(spark, frequent):
    """However few words have codes, every pair is counted as itself. One shard: no context is spread."""
    from sparkwalk.llm import lm_scoring

    rows = lm_texts()
    docs = spark.createDataFrame(rows, "doc_id long, text string, held_out boolean").repartition(3)
    model = lm_scoring.train_lm(docs.filter("not held_out"), n_shards=1, frequent=frequent)
    got = {r["doc_id"]: r["score"] for r in lm_scoring.score_lm(docs, model).collect()}
    want = pair_scores(rows)
    assert got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-4 * (1 + abs(want[i])) for i in want)


@pytest.mark.parametrize("n_shards,frequent", [(1, 5), (6, 0), (6, 65_532), (40, 65_532)])
def test_op4_smooths_spread_contexts_alike(spark, n_shards, frequent):
    """The number of shards decides which contexts are spread, and no score."""
    from sparkwalk.llm import lm_scoring

    rows = lm_texts()
    docs = spark.createDataFrame(rows, "doc_id long, text string, held_out boolean").repartition(3)
    model = lm_scoring.train_lm(docs.filter("not held_out"), n_shards=n_shards, frequent=frequent)
    assert model.vocab.hot().any()
    got = {r["doc_id"]: r["score"] for r in lm_scoring.score_lm(docs, model).collect()}
    want = pair_scores(rows)
    assert all(abs(got[i] - want[i]) < 1e-4 * (1 + abs(want[i])) for i in want)


def test_op5_held_out_accuracy(spark):
    lang = {i: x for i, _, x, _ in documents()}
    out = [r for r in QUERIES["op5_language_id"](spark, SF).collect() if r["held_out"]]
    assert all(r["held_out"] == (remainder(r["doc_id"], 4) == 2) for r in out)
    assert sum(r["lang_pred"] == lang[r["doc_id"]] for r in out) >= 0.95 * len(out)


def test_op2_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    toxic = dict(duckdb.sql(f"SELECT doc_id, toxic FROM '{sf}/labels.parquet'").fetchall())
    out = [r for r in QUERIES["op2_toxicity"](spark, sf).collect() if r["held_out"] and r["doc_id"] in toxic]
    hit = sum(r["predicted"] and toxic[r["doc_id"]] for r in out)
    assert hit >= 0.9 * sum(r["predicted"] for r in out) and hit >= 0.65 * sum(toxic[r["doc_id"]] for r in out)
    assert all(0 <= r["score"] <= 1 for r in out)


def test_op6_places_all(spark):
    text = {i: t or "" for i, t, *_ in documents()}
    out = QUERIES["op6_resharding"](spark, SF).collect()
    assert sorted(r["doc_id"] for r in out) == sorted(text)
    load = Counter()
    for r in out:
        raw = text[r["doc_id"]].encode()
        assert r["size"] == len(raw) + 1 and r["text_crc32"] == zlib.crc32(raw) and r["grown_shard"] is None
        load[r["shard"]] += r["size"]
    assert set(load) == set(range(16))
    most = max(r["size"] for r in out)
    assert max(load.values()) - min(load.values()) <= 3 * most
    for s in range(16):
        assert sorted(r["slot"] for r in out if r["shard"] == s) == list(range(sum(r["shard"] == s for r in out)))
    old = Counter()
    for r in out:
        old[r["old_shard"]] += r["size"]
    total = sum(old.values())
    least = total - sum(min(b, total / 16) for b in old.values())
    assert abs(sum(r["size"] for r in out if r["moved"]) - least) <= 12 * most


def test_op8_counts_as_the_library(spark):
    docs = documents()
    want = encoder("byte_bpe_50k.json")([t or "" for _, t, *_ in docs])
    got = {r["doc_id"]: r for r in QUERIES["op8_token_counts"](spark, SF).collect()}
    for (i, t, *_), n in zip(docs, want, strict=True):
        assert (got[i]["n_tokens"], got[i]["n_bytes"], got[i]["over_limit"]) == (n, len((t or "").encode()), n > 512)


def test_op9_finds_all_classes(spark):
    want = shingle_classes({i: t for i, t, *_ in documents()}, 4, 85)
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in QUERIES["op9_jaccard_join"](spark, SF).collect()}
    assert got == want


@pytest.mark.parametrize("num", [60, 80])
def test_classes_of_small_and_mutated_texts(spark, num):
    """Many short sets about the boundary between light and heavy, and chains of edits."""
    import random

    from sparkwalk.llm.jaccard_join import jaccard_classes

    rng = random.Random(num)
    texts = {}
    for i in range(400):
        if i % 4 and rng.random() < 0.8:
            w = words(texts[rng.randrange(i)]).copy()
            for _ in range(rng.randrange(1, 3)):
                if w:
                    w[rng.randrange(len(w))] = rng.choice("abcdefgh") * rng.randrange(1, 3)
            texts[i] = " ".join(w)
        else:
            texts[i] = " ".join(rng.choice("abcdefgh") * rng.randrange(1, 3) for _ in range(rng.randrange(0, 45)))
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(5)
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in jaccard_classes(docs, 2, num, 100).collect()}
    assert got == shingle_classes(texts, 2, num)


def test_pipeline_stage_by_stage(spark):
    """Each stage's decisions recomputed from what it was given."""
    given = {i: (t, s) for i, t, _, s in documents()}
    frames, docs = {}, spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    for name, step in corpus_pipeline.STAGES:
        docs = step(spark, docs, SF).persist()
        frames[name] = docs.collect()
        assert name == "sharding" or docs.columns == columns
    ids = {name: [r["doc_id"] for r in rows] for name, rows in frames.items()}
    assert set(ids["language_id"]) == {i for i, (t, _) in given.items() if t and re.search(r"[^\W\d_]", t)}
    classes = shingle_classes({i: given[i][0] for i in ids["language_id"]}, 5, 80)
    assert sorted(ids["jaccard_join"]) == sorted(i for i, (c, _) in classes.items() if c == i)
    windows = set()
    short = set()
    for (text,) in duckdb.sql(f"SELECT text FROM '{SF}/benchmark.parquet'").fetchall():
        w = split_words(text)
        (windows if len(w) >= 10 else short).update(tuple(w[i : i + 10]) for i in range(max(1, len(w) - 9)))
    assert not short
    clean = {i for i in ids["jaccard_join"] if not any(tuple(w[j : j + 10]) in windows for w in [split_words(given[i][0])] for j in range(len(w) - 9))}
    assert set(ids["decontamination"]) == clean
    size = {i: len(words(given[i][0])) for i in clean}
    by_source = defaultdict(int)
    for i, n in size.items():
        by_source[given[i][1]] += n
    target = filled({s: n for s, n in by_source.items()}, 1.5 * sum(size.values()))
    times = Counter(ids["mixing"])
    assert set(times.values()) <= {1, 2}
    for s, goal in target.items():
        own = [i for i in clean if given[i][1] == s]
        whole = int(goal // by_source[s])
        rest, at = goal - whole * by_source[s], 0
        for i in sorted(own, key=lambda i: (hashlib.md5(f"17:{i}".encode()).hexdigest(), i)):
            assert times[i] == whole + (at + size[i] / 2 < rest)
            at += size[i]
    assert sorted(ids["sharding"]) == sorted(ids["mixing"])
    load = Counter()
    for r in frames["sharding"]:
        load[r["shard"]] += r["size"]
    assert sorted((r["shard"], r["slot"]) for r in frames["sharding"]) == [(s, j) for s in range(16) for j in range(sum(r["shard"] == s for r in frames["sharding"]))]
    assert max(load.values()) - min(load.values()) <= 4 * max(r["size"] for r in frames["sharding"])


def filled(sizes: dict, total: float) -> dict:
    weight = {s: (5, 2, 1)[j % 3] for j, s in enumerate(sorted(sizes))}
    capped: set = set()
    while True:
        free = [s for s in sizes if s not in capped]
        level = (total - sum(2 * sizes[s] for s in capped)) / sum(weight[s] for s in free) if free else 0
        over = {s for s in free if level * weight[s] >= 2 * sizes[s]}
        if not over:
            return {s: 2 * sizes[s] if s in capped else level * weight[s] for s in sizes}
        capped |= over


def test_run_is_its_stages(spark):
    out = corpus_pipeline.run(spark, SF)
    assert out.filter(F.col("slot") < 0).isEmpty() and out.count() > 0
    assert out.select("shard").distinct().count() == 16


def test_op9_large_groups_of_near_copies(spark, monkeypatch):
    """Groups of several blocks, with and without a link to a representative, and names that clash."""
    import random

    from sparkwalk.llm import jaccard_join

    monkeypatch.setattr(jaccard_join, "BLOCK_SETS", 12)
    monkeypatch.setattr(jaccard_join, "PAIR_LIST", 6)
    rng = random.Random(9)
    texts = {}
    for g in range(3):
        base = [f"w{rng.randrange(400)}" for _ in range(40)]
        for i in range(90):
            w = base.copy()
            for _ in range(rng.randrange(0, 4)):
                w[rng.randrange(40)] = f"e{rng.randrange(60)}"
            texts[len(texts)] = " ".join(w)
    want = shingle_classes(texts, 2, 80)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(5)
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in jaccard_join.jaccard_classes(docs, 2, 80, 100).collect()}
    assert got == want
    real = jaccard_join.signature
    monkeypatch.setattr(jaccard_join, "signature", lambda s: (real(s)[0] % 3 + 10, real(s)[1]))
    named = jaccard_join._named_sets(docs.select(F.col("doc_id").alias("row_key"), "doc_id", F.lit(0).cast("long").alias("text_hash"), "text"), 2).persist()
    assert jaccard_join._shared_names(named) == {10, 11, 12}
    assert jaccard_join.set_name(np.array([1, 2], dtype=np.uint64), frozenset({10, 11, 12})) not in (10, 11, 12)


def test_one_of_each_class_keeps_different_texts_of_one_id(spark):
    from sparkwalk.llm.jaccard_join import one_of_each_class

    a, b = " ".join(f"a{i}" for i in range(30)), " ".join(f"b{i}" for i in range(30))
    rows = [(1, a, "x"), (1, b, "x"), (1, b, "x"), (2, a + " tail", "y"), (3, b, "z"), (None, a, "n"), (None, "c d e f g h", "n"), (4, None, "q"), (4, "", "q")]
    kept = one_of_each_class(spark.createDataFrame(rows, "doc_id long, text string, source string"), 5, 80, 100).collect()
    assert sorted((r["doc_id"] or 0, r["text"] or "") for r in kept) == sorted([(1, a), (1, b), (0, "c d e f g h"), (4, ""), (4, "")])


def spelled_out(texts):
    """n-grams of all words by plain Python: the eight last symbols at each letter and at the end."""
    for text in texts:
        for word in re.findall(rb"[a-z\x80-\xff]+", text.encode().lower()):
            line = b"\x01" * 7 + word + b"\x02"
            yield word, [line[i : i + 8] for i in range(len(line) - 7)]


def test_op2_scores_by_hand(spark):
    """Every score from the counts: Kneser-Ney down to single letters, and the mixture by words."""
    import random

    from sparkwalk.llm.toxicity import DISCOUNT, MOST_RATIO, fit_ratio_model, score_texts

    rng = random.Random(8)
    texts = [(int(i % 3 == 0), " ".join(rng.choice(["alpha", "beta", "betas", "Gamma", "vile", "viler", "viles"][: 4 + 3 * (i % 3 == 0)]) for _ in range(rng.randrange(1, 9)))) for i in range(40)]
    model = fit_ratio_model(spark.createDataFrame(texts, "toxic int, text string").repartition(3))
    model.share, model.slope, model.offset = 0.02, 3.0, -1.0
    n = {k: Counter(g for t, x in texts if t == k for _, gs in spelled_out([x]) for g in gs) for k in (0, 1)}
    assert len(model.grams) == len(set(n[0]) | set(n[1]))
    current, joins = set(n[0]) | set(n[1]), {}
    for m in range(7, 0, -1):
        joins[m] = Counter(g[-m:] for g in current)
        current = set(joins[m])

    def shared(tail):
        if not tail:
            return 1 / 256
        own = {t: c for t, c in joins[len(tail)].items() if t[:-1] == tail[:-1]}
        if not own:
            return shared(tail[1:])
        return (max(own.get(tail, 0) - DISCOUNT, 0) + DISCOUNT * len(own) * shared(tail[1:])) / sum(own.values())

    def prob(k, gram):
        own = {g: c for g, c in n[k].items() if g[:7] == gram[:7]}
        if not own:
            return shared(gram[1:])
        return (max(own.get(gram, 0) - DISCOUNT, 0) + DISCOUNT * len(own) * shared(gram[1:])) / sum(own.values())

    asked = [x for _, x in texts] + ["betamax vileness", "zzz", "", None, "42 !", "vile " * 300_000]
    docs = spark.createDataFrame(list(enumerate(asked)), "doc_id long, text string")
    ratio = {w: min(sum(math.log(prob(1, g) / prob(0, g)) for g in gs), MOST_RATIO) for w, gs in spelled_out({t for t in asked if t and len(t) < 1000})}
    for r in score_texts(docs, model).collect():
        words_ = [w for w, _ in spelled_out([asked[r["doc_id"]] or ""])]
        want = sum(math.log1p(0.02 * math.expm1(ratio[w])) for w in words_) / len(words_) if words_ else 0.0
        assert abs(r["ratio"] - want) < 1e-4 and abs(r["score"] - 1 / (1 + math.exp(1 - 3 * want))) < 1e-4


def test_jaccard_leaves_no_shuffle_files(spark):
    """A step's shuffle files go when it has been written, so that the steps do not add up on disk."""
    from sparkwalk.llm.jaccard_join import jaccard_classes

    def held():
        manager = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
        return {f for f in manager.getAllFiles().mkString("\n").split("\n") if "/shuffle_" in f}

    docs = spark.createDataFrame([(i, " ".join(f"w{(i // 3) * 40 + j}" for j in range(30)) + f" x{i % 3}") for i in range(60)], "doc_id long, text string")
    before = held()
    found = jaccard_classes(docs, 4, 85, 100)
    assert not held() - before
    assert {(r["doc_id"], r["component_id"]) for r in found.collect()} == {(i, i // 3 * 3) for i in range(60)}
