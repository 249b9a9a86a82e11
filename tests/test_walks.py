import pytest
from pyspark.sql import functions as F

from sparkwalk.operators import baselines, cost, theory, uses
from sparkwalk.operators import walks as W
from sparkwalk.plans import graph as G
from sparkwalk.plans import spec as S
from sparkwalk.workloads import QUERIES, common_neighbour_spec, third_order_spec, toy_graph


def build(spark, pairs, directed=False, types=None, vertices=None):
    rows = [(a, b, 1, types[i] if types else 0) for i, (a, b) in enumerate(pairs)]
    more = spark.createDataFrame([(v,) for v in vertices], "v long") if vertices else None
    return G.WalkGraph.from_edges(spark.createDataFrame(rows, "src long, dst long, w long, etype int"), directed, vertices=more).cached()


def paths(result):
    return {r["walker"]: r["path"] for r in uses.walk_paths(result.moves).collect()}


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_star_bounces(spark):
    g = build(spark, [(0, i) for i in range(1, 51)])
    for path in paths(W.fixed_length_walk(g, 6)).values():
        assert all((a == 0) != (b == 0) for a, b in zip(path, path[1:], strict=False))
    scan = cost.ledger_totals(baselines.fullscan_walk(g, S.return_inout(2.0, 0.5, 1)).ledger).first()
    assert scan["evals"] == 50 + 50


def test_triangle_ignores_q(spark):
    g = build(spark, [(0, 1), (1, 2), (0, 2)])
    law = theory.second_order_states(g, 2.0, 0.25).select("height").distinct().collect()
    assert {r["height"] for r in law} == {0.5, 1.0}


def test_sinks_and_components(spark):
    g = build(spark, [(1, 2), (2, 3)], directed=True, vertices=[9])
    for mode in ("broadcast", "shuffle"):
        out = W.fixed_length_walk(g, 5, mode=mode)
        assert {(r["walker"], r["steps"], r["reason"]) for r in out.stops.collect()} == {(0, 2, "dead_end"), (1, 1, "dead_end"), (2, 0, "dead_end"), (3, 0, "dead_end")}
    two = build(spark, [(0, 1), (2, 3)])
    assert all(set(p) <= {0, 1} or set(p) <= {2, 3} for p in paths(W.fixed_length_walk(two, 5)).values())


def test_typed_cycle_and_wrong_scheme(spark):
    g = build(spark, [(0, 1), (1, 2), (2, 3), (3, 4), (4, 0)], types=[0, 1, 2, 3, 4])
    starts = spark.createDataFrame([(0, 0, 0), (1, 0, 2)], "walker long, start long, scheme int")
    for strategy in ("reject", "stratified", "scan", "reject_then_scan"):
        out = W.typed_walk(g, S.cyclic_schemes(5, 5), 10, strategy=strategy, starts=starts)
        assert paths(out)[0] == [0, 1, 2, 3, 4, 0, 1, 2, 3, 4, 0]
        assert {(r["walker"], r["reason"]) for r in out.stops.collect()} == {(0, "length"), (1, "dead_end")}
    types = [r["etype"] for r in W.typed_walk(g, S.cyclic_schemes(5, 5), 10, starts=starts).moves.filter("walker = 0 and step > 0").orderBy("step").collect()]
    assert types == [0, 1, 2, 3, 4] * 2


@pytest.mark.parametrize("p,q,weighted", [(2.0, 0.5, False), (0.5, 2.0, True), (1.0, 1.0, False)])
def test_modes_and_options_keep_the_law(spark, p, q, weighted):
    g = toy_graph(spark).cached()
    starts = spark.range(30_000).select(F.col("id").alias("walker"), F.lit(5).cast("long").alias("start"))
    law = theory.second_order_law(g, p, q, weighted)
    for options in ({}, {"use_floor": False, "fold_outliers": False}, {"full_scan": True}, {"static_mode": "folded"}, {"max_trials": 1}):
        m = W.return_inout_walk(g, p, q, 2, weighted=weighted, starts=starts, **options).moves
        wide = m.groupBy("walker").pivot("step", [0, 1, 2]).agg(F.first("v")).select(F.col("0").alias("prev"), F.col("1").alias("cur"), F.col("2").alias("dst"))
        far = cost.law_distance(wide, law).collect()
        if options != {"max_trials": 1}:  # a scan after the first dart is exact too, but the mix is tested below
            assert all(r["chi2"] < 27 for r in far), (options, far)
        assert all(r["tv"] < 0.03 for r in far), (options, far)


def test_shuffle_equals_broadcast(spark):
    g = build(spark, [(i, (i * 7 + j) % 40 + 40 * (j % 2)) for i in range(40) for j in range(5)])
    for run in (lambda m: W.return_inout_walk(g, 0.5, 2.0, 3, mode=m), lambda m: W.geometric_walk(g, (1, 4), cap=5, mode=m, coin="before"), lambda m: W.return_inout_walk(g, 2.0, 0.5, 2, weighted=True, static_mode="folded", mode=m)):
        assert same(run("shuffle").log, run("broadcast").log)


def test_static_walk_needs_no_evaluations(spark):
    g = build(spark, [(0, 1), (1, 2), (0, 2)])
    t = cost.ledger_totals(W.return_inout_walk(g, 1.0, 1.0, 10).ledger).first()
    assert t["evals"] == 0 and t["trials"] == t["moves"] == 30


def test_own_walks(spark):
    g = build(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (0, 2)])
    for spec in (common_neighbour_spec(g, 4), third_order_spec(4)):
        out = W.custom_walk(g, spec)
        assert out.moves.count() == 4 * 5
        edges = {tuple(r) for r in g.edges.select("src", "dst").collect()}
        assert all(e in edges for p in paths(out).values() for e in zip(p, p[1:], strict=False))
    stop = W.custom_walk(g, S.WalkSpec("custom", length=9, condition=lambda: F.col("cur") == 3))
    assert all(3 not in p[:-1] for p in paths(stop).values())


def test_bfs_and_power(spark):
    g = build(spark, [(0, 1), (1, 2), (2, 3)])
    assert {tuple(r) for r in baselines.bfs(g, 0).collect()} == {(0, 0), (1, 1), (2, 2), (3, 3)}
    rank = {r["v"]: r["score"] for r in baselines.power_pagerank(g, 0.15, iters=10).collect()}
    assert abs(sum(rank.values()) - 1) < 1e-9 and rank[1] > rank[0]
    sink = build(spark, [(0, 1)], directed=True)
    assert abs(sum(r["score"] for r in baselines.power_pagerank(sink, 0.15, iters=6).collect()) - 1) < 1e-9


def test_walks_find_the_ranking(spark):
    g = build(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (0, 2), (3, 4)])
    starts = spark.range(20_000).select(F.col("id").alias("walker"), F.lit(0).cast("long").alias("start"))
    r = W.geometric_walk(g, (149, 1000), cap=300, starts=starts)
    far = uses.ppr_accuracy(uses.ppr_estimate(r.moves, r.stops), baselines.power_pagerank(g, 0.149, source=0, iters=30), 3).first()
    assert far["l1"] < 0.05 and far["precision_at_k"] == 1.0


def test_schemes_from_names():
    names = {"placed": 0, "contains": 1}
    assert S.parse_scheme("placed > contains > contains^-1", names) == [0, 1, 1]
    assert len(S.cyclic_schemes(5, 5)) == 10


def test_too_large_to_broadcast(spark, monkeypatch):
    g = build(spark, [(0, 1)])
    monkeypatch.setattr(W, "BROADCAST_EDGES", 1)
    assert W.choose_mode(g, W.kernel_plan(S.uniform(3), 1)) == "shuffle"
    with pytest.raises(ValueError):
        W.pack(g)


def test_second_order_law_of_all_states(spark):
    """By brute force over the edges of the smallest table; an empty law fails."""
    import duckdb

    pairs = duckdb.sql("SELECT DISTINCT 2 * l_partkey, 2 * l_suppkey + 1 FROM '/root/testdata/sf0.001/lineitem.parquet'").fetchall()
    near: dict = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = {}
    for prev, around in near.items():
        for cur in around:
            bars = {dst: 0.5 if dst == prev else 1.0 if dst in around else 2.0 for dst in near[cur]}
            mass = sum(bars.values())
            want |= {(prev, cur, dst): round(bar / mass, 9) for dst, bar in bars.items()}
    assert QUERIES["second_order_law"](spark, "/root/testdata/sf0.001").count() == sum(map(len, near.values()))
    law = QUERIES["second_order_law_all_states"](spark, "/root/testdata/sf0.001").toArrow().to_pydict()
    got = dict(zip(zip(law["prev"], law["cur"], law["dst"], strict=True), law["prob"], strict=True))
    assert len(law["prob"]) == len(want) > 0 and got.keys() == want.keys()
    assert all(abs(got[k] - p) < 2e-9 for k, p in want.items())


def chi_square(moves, law, states, cells_most=40):
    """Worst state: chi-square of the last step against the exact law, with its cells."""
    seen = moves.groupBy(*states, "dst").agg(F.count(F.lit(1)).alias("n"))
    total = seen.groupBy(*states).agg(F.sum("n").alias("all"))
    both = law.groupBy(*states, "dst").agg(F.sum("prob").alias("prob")).join(total, states).join(seen, [*states, "dst"], "left").fillna(0, ["n"])
    want = F.col("prob") * F.col("all")
    rows = both.groupBy(*states).agg(F.sum(F.when(want > 0, (F.col("n") - want) ** 2 / want).otherwise(F.when(F.col("n") > 0, 1e9).otherwise(0.0))).alias("chi2"), F.count(F.lit(1)).alias("cells"), F.first("all").alias("draws")).collect()
    assert rows
    for r in rows:  # mean cells - 1, deviation sqrt(2 (cells - 1)): five deviations are far in the tail
        assert r["chi2"] < r["cells"] + 5 * (2 * r["cells"]) ** 0.5 + 10, r
    return rows


def last_steps(moves, n):
    wide = moves.groupBy("walker").pivot("step", list(range(n + 1))).agg(F.first("v"))
    return wide.select(F.col(str(n - 2)).alias("prev"), F.col(str(n - 1)).alias("cur"), F.col(str(n)).alias("dst"))


def test_bounds_by_vertex_keep_the_law(spark):
    """Heights that grow with the vertex: an envelope and a floor of each vertex's own."""
    from sparkwalk.workloads import vertex_envelope_spec

    e = [(9, i, 1 + i * i, 0) for i in range(6)] + [(0, 1, 40, 0), (1, 2, 3, 0)]
    g = G.WalkGraph.from_edges(spark.createDataFrame(e, "src long, dst long, w long, etype int")).cached()
    starts = spark.range(20_000).select(F.col("id").alias("walker"), F.lit(0).cast("long").alias("start"))
    spec = vertex_envelope_spec(2)
    assert spec.by_vertex() and W.kernel_plan(spec, 1) is None
    moves = W.walk(g, spec, starts=starts, trials_per_round=8).moves
    law = theory.transition_law(g, spec, g.vertices.select(F.col("v").alias("cur")))
    chi_square(last_steps(moves, 2).select("cur", "dst"), law, ["cur"])
    assert theory.static_law(g, weighted=True).join(law.withColumnRenamed("prob", "p"), ["cur", "dst"]).filter("abs(p - prob) > 1e-9").isEmpty()


@pytest.mark.parametrize("locate", ["lookup", "scan"])
def test_several_outliers_and_estimates_keep_the_law(spark, locate):
    """Two cases in one walk, one of them too wide in the estimate and found by looking."""
    from sparkwalk.workloads import two_outliers_spec

    g = toy_graph(spark).cached()
    spec = two_outliers_spec(3)
    wide = lambda: F.lit(2)
    spec = spec.with_(outliers=(spec.outliers[0], S.OutlierCase(spec.outliers[1].target, 4.5, wide, locate, true_height=lambda: F.lit(3.0))))
    starts = spark.range(30_000).select(F.col("id").alias("walker"), F.lit(5).cast("long").alias("start"))
    out = W.walk(g, spec, starts=starts, trials_per_round=6)
    steps = last_steps(out.moves, 3).withColumn("home", F.lit(5).cast("long"))
    states = steps.select("prev", "cur", "home").distinct()
    chi_square(steps, theory.transition_law(g, spec, states), ["prev", "cur", "home"])
    assert cost.ledger_totals(out.ledger).first()["appendix"] > 1000


def test_history_of_any_order(spark):
    """Order 4: the three vertices before the current one are kept without the user's help."""
    g = build(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (0, 2), (1, 3)])
    seen = lambda: (F.col("dst") == F.col("prev")) | (F.col("dst") == F.col("prev2")) | (F.col("dst") == F.col("prev3"))
    spec = S.WalkSpec("custom", order=4, dynamic=lambda: F.when(seen(), 0.0).otherwise(1.0), upper=1.0, length=3)
    assert spec.history() == ["prev2", "prev3"]
    assert all(len(set(p)) == 4 for p in paths(W.custom_walk(g, spec, max_trials=6)).values() if len(p) == 4)
    state = spark.createDataFrame([(0, 1, 2, -1)], "cur long, prev long, prev2 long, prev3 long")
    assert {r["dst"]: r["prob"] for r in theory.transition_law(g, spec, state).collect()} == {1: 0.0, 2: 0.0, 3: 1.0}


def test_options_hold_beyond_the_broadcast_limit(spark, monkeypatch):
    """With no graph small enough to broadcast, every option gives the same rows."""
    g = build(spark, [(i, (i * 7 + j) % 30 + 30 * (j % 2)) for i in range(30) for j in range(4)])
    kinds = build(spark, [(i, (i * 5 + j) % 30 + 30) for i in range(30) for j in range(6)], types=[j % 3 for _ in range(30) for j in range(6)])
    schemes = S.cyclic_schemes(3, 3)
    runs = [
        lambda: baselines.fullscan_walk(g, S.return_inout(2.0, 0.5, 2)),
        lambda: baselines.fullscan_walk(g, S.return_inout(2.0, 0.3, 2, weighted=True)),
        lambda: baselines.fullscan_walk(g, S.fixed_length(2, weighted=True)),
        lambda: W.typed_walk(kinds, schemes, 3, strategy="stratified"),
        lambda: W.typed_walk(kinds, schemes, 2, strategy="scan"),
        lambda: W.walk(kinds, S.typed(schemes, 2), max_trials=1),
        lambda: W.return_inout_walk(g, 0.5, 2.0, 2, max_trials=1),
        lambda: W.fixed_length_walk(g, 11, weighted=True, sampler="prefix"),
        lambda: W.geometric_walk(g, (1, 4), cap=12, weighted=True),
    ]
    small = [sorted(map(tuple, r().log.collect()), key=repr) for r in runs]
    monkeypatch.setattr(W, "BROADCAST_EDGES", 1)
    for a, r in zip(small, runs, strict=True):
        assert W.choose_mode(g, None) == "shuffle" and sorted(map(tuple, r().log.collect()), key=repr) == a
    with pytest.raises(TypeError):
        W.fixed_length_walk(g, 2, full_scna=True)
    with pytest.raises(ValueError):
        W.typed_walk(kinds, schemes, 2, strategy="stratified", weighted=True)


def test_a_hundred_edge_types(spark):
    """Type 70 at one vertex is not type 6 at the next, and the walk ends."""
    g = build(spark, [(0, 1), (0, 2)], types=[70, 6], vertices=[0, 1, 2])
    starts = spark.createDataFrame([(0, 1, 0), (1, 2, 0)], "walker long, start long, scheme int")
    for mode in ("broadcast", "shuffle"):
        for strategy in ("stratified",) if mode == "shuffle" else ("reject", "stratified"):
            out = W.typed_walk(g, [[6]], 1, strategy=strategy, starts=starts, mode=mode)
            assert {(r["walker"], r["steps"], r["reason"]) for r in out.stops.collect()} == {(0, 0, "dead_end"), (1, 1, "length")}
    many = build(spark, [(0, i) for i in range(1, 101)], types=list(range(100)))
    got = W.typed_walk(many, [[k] for k in range(100)], 1, strategy="stratified", starts=spark.range(100).select(F.col("id").alias("walker"), F.lit(0).cast("long").alias("start"), F.col("id").cast("int").alias("scheme")))
    assert sorted((r["walker"], r["v"]) for r in got.moves.filter("step = 1").collect()) == [(k, k + 1) for k in range(100)]


def test_unknown_starts_are_dead_ends(spark):
    g = build(spark, [(10, 20), (20, 30)])
    starts = spark.createDataFrame([(0, 15), (1, 99), (2, 10)], "walker long, start long")
    logs = [sorted(map(tuple, W.fixed_length_walk(g, 3, starts=starts, mode=m).log.collect()), key=repr) for m in ("broadcast", "shuffle")]
    assert logs[0] == logs[1]
    ends = {r["walker"]: (r["steps"], r["reason"]) for r in W.fixed_length_walk(g, 3, starts=starts).stops.collect()}
    assert ends == {0: (0, "dead_end"), 1: (0, "dead_end"), 2: (3, "length")}


def test_hub_tables_are_built_in_blocks(spark, monkeypatch):
    """A hub's prefix and alias tables from many tasks are those of one window."""
    import random

    rng = random.Random(1)
    rows = [(0, d, rng.choice([1, 1, 2, 3, 50]), 0) for d in rng.sample(range(1, 5000), 700)] + [(7, 8, 2, 0), (7, 9, 5, 0)]
    e = spark.createDataFrame(rows, "src long, dst long, w long, etype int")
    g = G.WalkGraph.from_edges(e, directed=True).cached()
    order = lambda df: sorted(map(tuple, df.collect()))
    whole = [order(f(g)) for f in (G.uniform_slots, G.prefix_slots, G.alias_slots)]
    monkeypatch.setattr(G, "HUB_EDGES", 50)
    assert G.hub_blocks(g).count() == 1 and G.numbered_slots(g)[0].filter("v = 0").select("block").distinct().count() > 8
    assert [order(f(g)) for f in (G.uniform_slots, G.prefix_slots, G.alias_slots)] == whole
    monkeypatch.undo()
    assert order(G.alias_of_rows(g)) == order(G.alias_slots(g).select("v", "slot", "cut", "alt_slot"))


def test_two_phases_keep_the_law(spark):
    g = toy_graph(spark).cached()
    starts = spark.range(20_000).select(F.col("id").alias("walker"), F.lit(9).cast("long").alias("start"))
    for inner in ("prefix", "alias"):
        m = baselines.two_phase_walk(g, 2, 3, starts, inner=inner)
        wide = m.groupBy("walker").pivot("step", [0, 1, 2]).agg(F.first("v")).select(F.col("1").alias("cur"), F.col("2").alias("dst"))
        chi_square(wide, theory.static_law(g, weighted=True), ["cur"])
    m = baselines.two_phase_dynamic(g, S.return_inout(0.5, 2.0, 2), 3, starts)
    chi_square(last_steps(m, 2), theory.second_order_law(g, 0.5, 2.0), ["prev", "cur"])
    assert cost.speedup_table(spark.createDataFrame([("a", "g", "baseline", 6.0), ("a", "g", "engine", 2.0)], "walk string, graph string, method string, seconds double")).first()["speedup"] == 3.0


def test_capped_walks_and_statistics(spark):
    g = build(spark, [(0, i) for i in range(1, 40)] + [(1, 2), (2, 3)])
    out = baselines.capped_walk(g, S.return_inout(2.0, 0.5, 2), cap=5)
    assert out.ledger.agg(F.max("evals")).first()[0] == 5
    starts = spark.range(50).select(F.col("id").alias("walker"), F.lit(0).cast("long").alias("start"))
    assert {r["v"] for r in baselines.capped_walk(g, S.fixed_length(1), cap=5, starts=starts).moves.filter("step = 1").collect()} <= {1, 2, 3, 4, 5}
    ends = W.fixed_length_walk(g, 3, collect="endpoints").statistic
    assert ends.agg(F.sum("n")).first()[0] == g.vertices.count()
    assert W.fixed_length_walk(g, 3, collect="visits").statistic.agg(F.sum("visits")).first()[0] == 4 * g.vertices.count()
    assert W.fixed_length_walk(g, 3, collect="none").statistic is None
    vectors = uses.embed_walks(W.fixed_length_walk(g, 5).moves, size=4)
    assert vectors.count() <= g.vertices.count() and len(vectors.first()["vector"]) == 4


def test_only_askers_enter_the_query_join(spark):
    from sparkwalk.operators import supersteps

    g = build(spark, [(i, j) for i in range(12) for j in range(i)])
    spec = S.return_inout(2.0, 0.5, 3)
    rows = [(w, 3, 4, 0, 0, -1 if w % 2 else 1, 5, False, w % 3 == 0) for w in range(30)]
    darts = spark.createDataFrame(rows, "walker long, cur long, dst long, step int, trial int, prev long, prev_w long, appendix boolean, early boolean")
    out = supersteps.stage_answers(darts, supersteps.prepare_answers(g, spec), spec)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" in plan and plan.count("Join LeftOuter") == 1
    by = {r["walker"]: r for r in out.collect()}
    assert len(by) == 30 and {w for w, r in by.items() if r["asked"]} == {w for w in range(30) if not w % 2 and w % 3}
    same_rows = supersteps.stage_answers(darts, supersteps.prepare_answers(g, spec), spec, dedup=True)
    assert sorted(map(repr, same_rows.select(*out.columns).collect())) == sorted(map(repr, out.collect()))


def test_tables_of_a_walk_can_be_dropped(spark):
    from sparkwalk.operators import supersteps

    g = build(spark, [(0, 1), (1, 2), (0, 2)])
    spec = S.fixed_length(4)
    ready = supersteps.prepare(g, spec)
    a, b = (W.walk(g, spec, mode="shuffle", prepared=ready).moves.count() for _ in range(2))
    assert a == b == 15
    before = {t.name for t in spark.catalog.listTables()}
    ready.drop()
    assert len(before - {t.name for t in spark.catalog.listTables()}) == 1



def test_states_are_not_moved(spark, monkeypatch):
    """The laws of all states need no exchange of bars, and are those of the join."""
    g = build(spark, [(i, (i * 7 + j * j) % 30) for i in range(30) for j in range(6)], types=[i % 2 for i in range(180)])
    weighted = build(spark, [(0, 1), (1, 2), (0, 2), (2, 3), (3, 4), (4, 4)], directed=True)
    packed = [(theory.second_order_law(g, 2.0, 0.5, True), theory.expected_trials(h, 0.5, 2.0, True, True), theory.second_order_states(h, 2.0, 0.5)) for h in (g, weighted)]
    plan = packed[0][0]._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and "Window" not in plan and "ShuffledHashJoin" not in plan
    monkeypatch.setattr(theory, "BROADCAST_EDGES", 0)
    joined = [(theory.second_order_law(g, 2.0, 0.5, True), theory.expected_trials(h, 0.5, 2.0, True, True), theory.second_order_states(h, 2.0, 0.5)) for h in (g, weighted)]
    tidy = lambda df: sorted(tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in df.collect())
    for own, other in zip(packed, joined, strict=True):
        assert all(tidy(a) == tidy(b) for a, b in zip(own, other, strict=True))


def test_edges_meet_in_one_exchange(spark):
    """Undirected graphs are combined in one pass; what a pair's directions weigh is as by two."""
    rows = [(1, 2, 5, 0), (1, 2, 1, 0), (2, 1, 4, 0), (3, 3, 2, 0), (3, 1, 7, 1), (3, 1, 9, 0)]
    raw = spark.createDataFrame(rows, "src long, dst long, w long, etype int")
    want = {"sum": 6, "max": 5, "first": 4}
    for how, w in want.items():
        e = G.WalkGraph.from_edges(raw, combine=how).edges
        assert e._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1
        assert sorted(map(tuple, e.collect())) == sorted([(1, 2, w, 0), (2, 1, w, 0), (3, 3, 2, 0), (3, 1, 7, 1), (1, 3, 7, 1), (3, 1, 9, 0), (1, 3, 9, 0)])


def test_tables_leave_no_shuffle_files(spark):
    from sparkwalk.plans.lineage import bucketed

    tracker = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().mapOutputTracker()
    before = tracker.shuffleStatuses().size()
    t = bucketed(spark.range(1000).select((F.col("id") % 10).alias("a"), (F.col("id") % 7).alias("b")), "t", "a", "b", distinct=True)
    assert t.count() == 70
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"
    del t
    assert tracker.shuffleStatuses().size() <= before + 1  # that of the count


def test_weighted_geometric_walk_ends_by_its_coin(spark):
    """No walker of the query is cut off: its moves go on for as long as the coin lets them."""
    import duckdb

    from sparkwalk.workloads import ORACLES

    con = duckdb.connect()
    con.execute("CREATE VIEW lineitem AS SELECT * FROM '/root/testdata/sf0.001/lineitem.parquet'")
    got = [tuple(r) for r in QUERIES["geometric_walk_weighted"](spark, "/root/testdata/sf0.001").collect()]
    assert max(step for _, step, _ in got) > 80 and sorted(got) == sorted(con.execute(ORACLES["geometric_walk_weighted"]).fetchall())
    g = build(spark, [(0, 1), (1, 2), (0, 2)])
    stops = W.geometric_walk(g, (1, 400), cap=None).stops.collect()
    assert {r["reason"] for r in stops} == {"coin"} and len(stops) == 3
