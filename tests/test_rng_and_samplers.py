import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import MODULUS, draw_expr, draw_np, draw_sql, with_draws
from sparkwalk.operators.kernel import PackedGraph, alias_row
from sparkwalk.plans import graph as G


def star(spark, weights):
    rows = [(0, i + 1, w, 0) for i, w in enumerate(weights)]
    return G.WalkGraph.from_edges(spark.createDataFrame(rows, "src long, dst long, w long, etype int"))


def test_draws_agree_everywhere(spark):
    want = draw_np(42, np.arange(500), 3, 1, 4).tolist()
    df = spark.range(500).withColumns({"s": F.lit(3), "t": F.lit(1)})
    assert [r["h"] for r in with_draws(df, 42, [F.col("id"), F.col("s"), F.col("t")], {"h": 4}).orderBy("id").collect()] == want
    assert [r["h"] for r in df.withColumn("h", draw_expr(42, F.col("id"), F.lit(3), F.lit(1), F.lit(4))).orderBy("id").collect()] == want
    assert [r[0] for r in duckdb.sql(f"SELECT {draw_sql(42, 'i', '3', '1', '4')} FROM range(500) t(i) ORDER BY i").fetchall()] == want


def test_draws_are_even():
    h = draw_np(42, np.repeat(np.arange(400), 50), np.tile(np.arange(50), 400), 0, 0)
    counts = np.bincount(h * 16 // MODULUS, minlength=16)
    assert ((counts - 1250) ** 2 / 1250).sum() < 37.7  # chi-square, 15 degrees, one in a thousand


def test_alias_by_hand():
    cut, alt = alias_row(np.array([1, 2, 5]))
    assert cut.tolist() == [3, 6, 8] and alt.tolist() == [2, 2, 2]


@given(st.lists(st.integers(1, 50), min_size=1, max_size=30))
@settings(max_examples=200, deadline=None)
def test_alias_mass(w):
    w = np.array(w, dtype=np.int64)
    cut, alt = alias_row(w)
    mass = cut.copy()
    np.add.at(mass, alt, w.sum() - cut)
    assert mass.tolist() == (w * len(w)).tolist()


@pytest.mark.parametrize("weights", [[1, 2, 5], [3, 3, 3], [1], [10, 1, 1, 1, 40, 2, 2, 7, 7, 1]])
def test_window_alias_is_the_kernels(spark, weights):
    rows = G.alias_slots(star(spark, weights)).filter("v = 0").orderBy("slot").collect()
    cut, alt = alias_row(np.array(weights))
    assert [r["cut"] for r in rows] == cut.tolist() and [r["alt_slot"] for r in rows] == alt.tolist()


def test_zero_weights_are_never_drawn(spark):
    rows = G.alias_slots(star(spark, [0, 3, 5])).filter("v = 0").collect()
    assert {r["dst"] for r in rows} == {2, 3}
    assert all(r["lo"] < r["hi"] for r in G.prefix_slots(star(spark, [0, 3, 5])).filter("v = 0 and w > 0").collect())


def test_parallel_edges_and_loops(spark):
    e = spark.createDataFrame([(1, 2, 3, 0), (1, 2, 4, 0), (1, 1, 5, 0)], "src long, dst long, w long, etype int")
    summed = G.WalkGraph.from_edges(e)
    assert sorted((r["src"], r["dst"], r["w"]) for r in summed.edges.collect()) == [(1, 1, 5), (1, 2, 7), (2, 1, 7)]
    kept = G.WalkGraph.from_edges(e, combine="keep")
    assert kept.edges.count() == 5


def test_packed_graph_adjacency():
    g = PackedGraph.pack(np.array([5, 7, 9]), np.array([5, 7, 7]), np.array([7, 5, 9]), np.array([1, 1, 1]), np.zeros(3))
    assert g.adjacent(np.array([0, 1, 2]), np.array([1, 2, 0])).tolist() == [True, True, False]


def test_save_and_load(spark):
    g = star(spark, [1, 2, 3])
    g.save("saved_star", 4)
    again = G.WalkGraph.load(spark, "saved_star")
    assert sorted(map(tuple, again.edges.select("src", "dst", "w").collect())) == sorted(map(tuple, g.edges.select("src", "dst", "w").collect()))
    for t in ("saved_star_slots", "saved_star_vertices"):
        spark.sql(f"DROP TABLE {t}")


def test_partitions_balance(spark):
    g = star(spark, [1] * 50)
    parts = {r["part"]: r["load"] for r in G.partition_load(g, 4).collect()}
    assert sum(parts.values()) == 51 + 100 and max(parts.values()) <= 51 + 2
