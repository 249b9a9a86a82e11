"""Graphs in parts: the same graph, and the same walks as in the other modes."""

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from sparkwalk.operators import baselines, parted_states, theory, uses
from sparkwalk.operators import walks as W
from sparkwalk.plans import graph as G
from sparkwalk.plans import parts as P
from sparkwalk.plans import spec as S
from sparkwalk.sources import catalog
from sparkwalk.workloads import ORACLES, QUERIES, two_outliers_spec

SF = "/root/testdata/sf0.001"


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def pair(spark, monkeypatch, rows, combine="sum"):
    """The same graph persisted and in several parts."""
    monkeypatch.setattr(P, "PART_EDGES", 40)
    edges = spark.createDataFrame(rows, "src long, dst long, w long, etype int").repartition(3)
    plain, cut = (G.WalkGraph.from_edges(edges, combine=combine) for _ in range(2))
    cut = cut.parted()
    assert cut.parts.n_parts > 2
    return plain.cached(), cut


def random_rows(n=40, m=160, seed=3, types=1):
    r = np.random.default_rng(seed)
    return [(int(a), int(b), int(w), int(k)) for a, b, w, k in zip(r.integers(0, n, m), r.integers(0, n, m), r.integers(1, 9, m), r.integers(0, types, m), strict=True)]


@pytest.mark.parametrize("combine", ["sum", "max", "first"])
def test_parts_hold_the_graph(spark, monkeypatch, combine):
    g, cut = pair(spark, monkeypatch, random_rows(types=2) + [(5_000_000_000, 7, 1 << 40, 0)], combine)
    assert same(g.edges, cut.edges) and same(g.vertices, cut.vertices)
    assert cut.parts.n_edges == g.edges.count() and cut.parts.most == g.vertices.agg(F.max("deg")).first()[0]


def test_lists_come_back():
    lens = np.array([3, 0, 1, 4])
    values = np.array([0, 5, 5_000_000_000, 7, 0, 127, 128, 1 << 55])
    got, n = P.unpack_lists(P.pack_lists(values, lens).slice(0, 4))
    assert got.tolist() == values.tolist() and n.tolist() == lens.tolist()
    got, n = P.unpack_lists(P.pack_lists(values, lens).slice(2, 2))
    assert got.tolist() == values[3:].tolist() and n.tolist() == [1, 4]


LAWS = {
    "uniform": (S.fixed_length(6), {}),
    "alias": (S.fixed_length(6, weighted=True), {}),
    "prefix": (S.geometric((1, 4), weighted=True, sampler="prefix", cap=9), {}),
    "coin before": (S.geometric((1, 4), cap=9, coin="before"), {}),
    "second": (S.return_inout(2.0, 0.5, 4), {}),
    "second folded": (S.return_inout(0.5, 2.0, 4, weighted=True), {}),
    "second prefix": (S.return_inout(2.0, 0.5, 4, weighted=True, sampler="prefix"), {}),
    "scan": (S.return_inout(2.0, 0.5, 4), {"full_scan": True}),
    "scan weighted": (S.return_inout(0.5, 2.0, 3, weighted=True), {"full_scan": True}),
}


@pytest.mark.parametrize("law", LAWS)
def test_parts_equal_broadcast(spark, monkeypatch, law):
    g, cut = pair(spark, monkeypatch, random_rows())
    spec, options = LAWS[law]
    starts = g.vertices.select(F.col("v").alias("walker"), F.col("v").alias("start")).union(spark.createDataFrame([(999, 12345)], "walker long, start long"))
    want = W.walk(g, spec, starts=starts, mode="broadcast", **options).log
    got = W.walk(cut, spec, starts=starts, mode="parts", **options).log
    assert same(want, got)


def test_own_laws_equal_joins(spark, monkeypatch):
    g, cut = pair(spark, monkeypatch, random_rows(30, 90))
    assert same(*[W.custom_walk(x, two_outliers_spec(3)).moves for x in (g, cut)])


def test_scans_in_two_phases_and_meetings(spark, monkeypatch):
    g, cut = pair(spark, monkeypatch, random_rows(30, 90))
    assert same(*[baselines.two_phase_dynamic(x, S.return_inout(2.0, 0.5, 2)).select("walker", "step", "v", F.col("evals").cast("long")) for x in (g, cut)])
    pairs = spark.createDataFrame([(0, 1), (2, 99), (3, 3)], "a long, b long")
    assert same(*[uses.simrank_mc(x, pairs, rounds=5, length=3) for x in (g, cut)])


@pytest.mark.parametrize("name", ["geometric_walk_weighted", "ledger_cube"])
def test_queries_go_over_parts(spark, monkeypatch, name):
    """With no graph small enough to broadcast, every query that used to need it, or joins, is right."""
    import duckdb

    monkeypatch.setattr(P, "PART_EDGES", 4000)
    monkeypatch.setattr(W, "BROADCAST_EDGES", 100)
    con = duckdb.connect()
    for t in ("lineitem", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    tidy = lambda rows: sorted(map(str, rows))
    assert tidy([tuple(r) for r in QUERIES[name](spark, SF).collect()]) == tidy(con.execute(ORACLES[name]).fetchall())


def test_weights_are_drawn_where_parts_lie(spark, monkeypatch):
    g, cut = pair(spark, monkeypatch, [*random_rows(types=2), (7, 7, 3, 0)])
    monkeypatch.setattr(P.Parts, "made", None)  # edges are not packed anew
    want, got = catalog.weighted(g), catalog.weighted(cut)
    assert same(want.edges, got.edges) and same(want.vertices, got.vertices)
    assert got.parts.n_edges == want.edges.count()


KERNEL_LAWS = {k: spec for k, (spec, options) in LAWS.items() if not options} | {"weights folded in": S.return_inout(2.0, 0.5, 3, weighted=True, folded=True)}


@pytest.mark.parametrize("law", KERNEL_LAWS)
def test_kernel_over_parts_equals_the_broadcast_one(spark, monkeypatch, law):
    g, cut = pair(spark, monkeypatch, random_rows())
    starts = g.vertices.select(F.col("v").alias("walker"), F.col("v").alias("start")).union(spark.createDataFrame([(999, 12345)], "walker long, start long"))
    want = W.walk(g, KERNEL_LAWS[law], starts=starts, mode="broadcast").log.cache()
    monkeypatch.setattr(W, "BROADCAST_EDGES", 100)
    assert same(want, W.walk(cut, KERNEL_LAWS[law], starts=starts, mode="broadcast").log)
    assert same(want.filter("what = 'cost'"), W.walk(cut, KERNEL_LAWS[law], starts=starts, keep=("cost",)).log)


def test_modes_are_compared_beyond_the_broadcast_limit(spark, monkeypatch):
    monkeypatch.setattr(P, "PART_EDGES", 4000)
    monkeypatch.setattr(W, "BROADCAST_EDGES", 100)
    assert sorted(map(tuple, QUERIES["modes_equal"](spark, SF).collect())) == [("alias", 0, 0), ("second_order", 0, 0)]


def test_states_of_parts_are_those_of_the_whole_graph(spark, monkeypatch):
    """Laws, bars and sums of all states with loops, edge types and several groups of parts, where no edge is exchanged."""
    g, cut = pair(spark, monkeypatch, [*random_rows(types=2, m=300), (5, 5, 2, 0), (8, 8, 3, 1), (5_000_000_000, 7, 4, 0)])
    monkeypatch.setattr(parted_states, "GROUP_EDGES", 100)
    monkeypatch.setattr(parted_states, "FAN_EDGES", 64)
    monkeypatch.setattr(parted_states, "LANES", 3)
    assert len(parted_states.groups(cut.parts)) > 3
    tidy = lambda df: sorted(tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in df.collect())
    for made in (lambda x: theory.second_order_law(x, 2.0, 0.5, True), lambda x: theory.second_order_law(x, 0.25, 4.0), lambda x: theory.second_order_states(x, 2.0, 0.5), lambda x: theory.state_sums(x, 0.5, 2.0), lambda x: theory.state_sums(x, 2.0, 0.25, True), lambda x: theory.expected_trials(x, 0.5, 2.0, True, True)):
        assert tidy(made(g)) == tidy(made(cut))
        assert not {"Exchange", "Join", "Cartesian"} & set(re.findall("Exchange|Join|Cartesian", made(cut)._jdf.queryExecution().executedPlan().toString()))


@pytest.mark.parametrize("name", ["expected_trials_supply", "expected_trials_retail"])
def test_trials_are_averaged_over_parts(spark, monkeypatch, name):
    import duckdb

    monkeypatch.setattr(P, "PART_EDGES", 4000)
    monkeypatch.setattr(parted_states, "GROUP_EDGES", 8000)
    monkeypatch.setattr(theory, "packed_pairs", None)  # the graph is not sent to the driver
    monkeypatch.setattr(theory, "second_order_states", None)  # nor joined
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{SF}/lineitem.parquet'")
    assert sorted(map(tuple, QUERIES[name](spark, SF).collect())) == sorted((e[2], e[3], e[4], e[5], e[0], e[1]) for e in con.execute(ORACLES[name]).fetchall())


def test_words_in_parts_are_those_of_the_joins(spark, monkeypatch):
    """The truncated graph of words, and levels over its parts."""
    monkeypatch.setattr(P, "PART_EDGES", 4000)
    g, cut = catalog.wordnet(spark, SF, 20).cached(), catalog.parted_wordnet(spark, SF, 20)
    assert cut.parts.n_parts > 2
    assert same(g.edges, cut.edges) and same(g.vertices, cut.vertices)
    source = g.vertices.agg(F.min("v")).first()[0]
    assert same(baselines.bfs(g, source), baselines.bfs(cut, source))


def test_mean_distance_moves_no_words(spark, monkeypatch):
    monkeypatch.setattr(catalog, "words_of_documents", None)
    got = QUERIES["mean_distance_by_q"](spark, SF).collect()
    assert len(got) == 18 and {r["walkers"] for r in got} == {500} and {r["mean_level"] for r in got if r["step"] == 0} == {0.0}


def test_words_are_counted_within_texts(monkeypatch):
    """Chunks of any size give the pairs of the texts, none across two texts or across chunks twice."""
    import pyarrow as pa

    from sparkwalk.sources import wordpairs

    class Context:
        @staticmethod
        def get():
            return type("T", (), {"partitionId": lambda self: 0})()

    monkeypatch.setattr(wordpairs, "TaskContext", Context)
    texts = [["a", "b", "a", "c"], None, [], ["c"], ["b", "a", "a", "b"], ["c", "b"]]
    for chunk, piece in ((3, 2), (5, 100), (100, 1), (100, 100)):
        monkeypatch.setattr(wordpairs, "CHUNK_WORDS", chunk)
        monkeypatch.setattr(wordpairs, "SLICE_WORDS", piece)
        got: dict = {}
        for out in wordpairs.counted(iter([pa.RecordBatch.from_arrays([pa.array(texts, pa.list_(pa.string()))], ["ws"])])):
            words = out.column("words")[0].as_py()
            lo, hi, n = P._split(out.column("block")[0].as_py(), [np.int64] * 3)
            for a, b, k in zip(np.cumsum(lo), np.cumsum(hi), n, strict=True):
                pair = tuple(sorted((words[a], words[b])))
                got[pair] = got.get(pair, 0) + int(k)
        assert got == {("a", "b"): 4, ("a", "c"): 1, ("b", "c"): 1}
