"""What the walks are measured against: full scans, two-phase scans, BFS, power iteration."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import COIN, GROUP, MODULUS, SCAN, with_draws
from sparkwalk.operators import parted
from sparkwalk.operators.supersteps import fits_parts
from sparkwalk.operators.walks import WalkResult, kernel_plan, place, walk
from sparkwalk.plans import spec as specs
from sparkwalk.plans.graph import WalkGraph, alias_slots, group_slots
from sparkwalk.plans.lineage import written


def fullscan_walk(g: WalkGraph, spec: specs.WalkSpec, **options) -> WalkResult:
    """Exact steps by evaluating every out-edge and inverse transform over the masses."""
    return walk(g, spec, full_scan=True, **options)


def fullscan_steps(g: WalkGraph, length: int, weighted: bool = False, starts: DataFrame | None = None, seed: int = 42) -> DataFrame:
    """The scan as joins, for static walks: every walker meets all its out-edges (the fan-out
    is the cost), running sums pick the one past the draw. Moves (walker, step, v)."""
    e = g.edges.select(F.col("src").alias("cur"), "dst", (F.col("w") if weighted else F.lit(1).cast("long")).alias("mass"))
    state = _begun(g, starts)
    moves = state.select("walker", "step", F.col("cur").alias("v"))
    for _ in range(length):
        fan = _drawn(state, seed, {"h": SCAN}).join(e, "cur")
        own = Window.partitionBy("walker")
        laid = fan.withColumn("hi", F.sum("mass").over(own.orderBy("dst"))).withColumn("all", F.sum("mass").over(own)).withColumn("t", F.expr(f"(h * all) div {MODULUS}"))
        picked = laid.filter((F.col("t") < F.col("hi")) & (F.col("t") >= F.col("hi") - F.col("mass")))
        state, _ = written(picked.select("walker", F.col("dst").alias("cur"), (F.col("step") + 1).alias("step")), "scan")
        moves = moves.unionByName(state.select("walker", "step", F.col("cur").alias("v")))
    return moves


def _drawn(state: DataFrame, seed: int, lanes: dict[str, int]) -> DataFrame:
    return with_draws(state.withColumn("_zero", F.lit(0)), seed, [F.col("walker"), F.col("step"), F.col("_zero")], lanes).drop("_zero")


def _begun(g: WalkGraph, starts: DataFrame | None) -> DataFrame:
    return (place(g) if starts is None else starts).select("walker", F.col("start").alias("cur"), F.lit(0).alias("step"))


def two_phase_walk(g: WalkGraph, length: int, n_groups: int = 8, starts: DataFrame | None = None, seed: int = 42, inner: str = "prefix") -> DataFrame:
    """A group of edges by its mass, by inverse transform, then an edge of the group, by inverse
    transform or alias (`inner`), from tables made once. Moves (walker, step, v)."""
    groups = written(group_slots(g, n_groups).select(F.col("v").alias("cur"), "grp", "lo", "hi", "wsum"), "groups")[0]
    parted = g.edges.withColumn("grp", F.pmod("dst", F.lit(n_groups)).cast("int"))
    if inner == "alias":  # a group is a vertex of its own
        own = WalkGraph.from_edges(parted.select((F.col("src") * n_groups + F.col("grp")).alias("src"), "dst", "w", "etype"), directed=True)
        table = written(alias_slots(own).select(F.col("v").alias("at"), "slot", "dst", "deg", "wsum", "cut", "alt_dst"), "inner")[0]
        sizes = written(table.groupBy("at").agg(F.first("deg").alias("deg")), "sizes")[0]
    elif inner == "prefix":
        by_group = Window.partitionBy("src", "grp")
        laid = parted.withColumn("ehi", F.sum("w").over(by_group.orderBy("dst"))).withColumn("mass", F.sum("w").over(by_group))
        table = written(laid.select(F.col("src").alias("cur"), "grp", "dst", "ehi", (F.col("ehi") - F.col("w")).alias("elo"), "mass"), "inner")[0]
    else:
        raise ValueError(f"unknown second phase: {inner}")
    state = _begun(g, starts)
    moves = state.select("walker", "step", F.col("cur").alias("v"))
    for _ in range(length):
        drawn = _drawn(state, seed, {"h_grp": GROUP, "h_in": SCAN, "h_coin": COIN})
        first = drawn.join(groups, "cur").filter(f"(h_grp * wsum) div {MODULUS} >= lo and (h_grp * wsum) div {MODULUS} < hi").drop("wsum")
        if inner == "alias":
            asked = first.withColumn("at", F.col("cur") * n_groups + F.col("grp")).join(sizes, "at").withColumn("slot", F.expr(f"(h_in * deg) div {MODULUS}").cast("int")).drop("deg")
            second = asked.join(table, ["at", "slot"]).withColumn("dst", F.when(F.expr(f"(h_coin * wsum) div {MODULUS}") < F.col("cut"), F.col("dst")).otherwise(F.col("alt_dst")))
        else:
            second = first.join(table, ["cur", "grp"]).withColumn("u", F.expr(f"(h_in * mass) div {MODULUS}")).filter("u >= elo and u < ehi")
        state, _ = written(second.select("walker", F.col("dst").alias("cur"), (F.col("step") + 1).alias("step")), "phase")
        moves = moves.unionByName(state.select("walker", "step", F.col("cur").alias("v")))
    return moves


def two_phase_dynamic(g: WalkGraph, spec: specs.WalkSpec, n_groups: int = 8, starts: DataFrame | None = None, seed: int = 42) -> DataFrame:
    """The two phases where the law is of the walker's state: all out-edges are evaluated at every
    step, then a group is drawn by its mass and an edge of it, both by inverse transform.
    Rows (walker, step, v, evals): moves, with the evaluations of each. Heights must be whole
    multiples of a common part, so that masses are integers."""
    scale = spec.scale()
    if scale is None:
        raise ValueError("heights without a small common part; use fullscan_walk")
    plan = kernel_plan(spec, seed)
    if fits_parts(g, spec, plan, full_scan=True):
        return parted.two_phase_walk(g.parts, place(g) if starts is None else starts, plan, n_groups)
    e = g.edges.select(F.col("src").alias("cur"), "dst", "w", "etype").withColumn("grp", F.pmod("dst", F.lit(n_groups)).cast("int"))
    answers = g.edges.select(F.col("src").alias("qa"), F.col("dst").alias("qb")).distinct().withColumn("answer", F.lit(1.0)) if spec.query else None
    scheme = ["scheme"] if starts is not None and "scheme" in starts.columns else []
    begun = place(g) if starts is None else starts
    state = begun.select("walker", *scheme, F.col("start").alias("cur"), F.lit(0).alias("step"), F.lit(-1).cast("long").alias("prev"))
    moves = state.select("walker", "step", F.col("cur").alias("v"), F.lit(0).cast("long").alias("evals"))
    width = F.col("w") if spec.params.get("weighted", False) else F.lit(1).cast("long")
    for _ in range(spec.length):
        fan = _drawn(state, seed, {"h_grp": GROUP, "h_in": SCAN}).join(e, "cur").withColumn("answer", F.lit(0.0))
        if answers is not None:
            fan = fan.drop("answer").withColumn("qa", spec.query.left()).withColumn("qb", spec.query.right()).join(answers, ["qa", "qb"], "left").withColumn("answer", F.coalesce("answer", F.lit(0.0))).drop("qa", "qb")
        height = (spec.law or spec.dynamic or (lambda: F.lit(1.0)))()
        whole, group = Window.partitionBy("walker"), Window.partitionBy("walker", "grp")
        laid = fan.withColumn("mass", width * F.round(height * scale).cast("long"))
        laid = laid.withColumns({"all": F.sum("mass").over(whole), "in_grp": F.sum("mass").over(group), "grp_hi": F.sum("mass").over(whole.orderBy("grp")), "e_hi": F.sum("mass").over(group.orderBy("dst", "etype")), "evals": F.count(F.lit(1)).over(whole)})
        t, u = F.expr(f"(h_grp * all) div {MODULUS}"), F.expr(f"(h_in * in_grp) div {MODULUS}")
        picked = laid.filter((t < F.col("grp_hi")) & (t >= F.col("grp_hi") - F.col("in_grp")) & (u < F.col("e_hi")) & (u >= F.col("e_hi") - F.col("mass")))
        state, _ = written(picked.select("walker", *scheme, F.col("dst").alias("cur"), (F.col("step") + 1).alias("step"), F.col("cur").alias("prev"), "evals"), "phase")
        moves = moves.unionByName(state.select("walker", "step", F.col("cur").alias("v"), "evals"))
        state = state.drop("evals")
    return moves


def capped(g: WalkGraph, cap: int) -> WalkGraph:
    """At most `cap` neighbours of a vertex: the approximation whose bias is to be measured."""
    turn = F.row_number().over(Window.partitionBy("src").orderBy("dst", "etype"))
    return WalkGraph.from_edges(g.edges.withColumn("turn", turn).filter(F.col("turn") <= cap).drop("turn"), directed=True, vertices=g.vertices)


def capped_walk(g: WalkGraph, spec: specs.WalkSpec, cap: int = 30, **options) -> WalkResult:
    """Scans of at most `cap` neighbours: bounded work a step, and a law that is not the walk's own.
    What walkers ask of other vertices is answered from the whole graph."""
    if spec.query is not None and spec.query.answers is None:
        near = g.edges.select(F.col("src").alias("qa"), F.col("dst").alias("qb")).distinct().withColumn("answer", F.lit(1.0))
        spec = spec.with_(query=specs.StateQuery(spec.query.left, spec.query.right, near, spec.query.default))
    return fullscan_walk(capped(g, cap), spec, **options)


def bfs(g: WalkGraph, source: int, max_rounds: int = 1000) -> DataFrame:
    """(v, level), level by level: frontier join edges, or at the parts that have them, minus what was reached."""
    spark = g.edges.sparkSession
    reached, _ = written(spark.createDataFrame([(source, 0)], "v long, level int"), "bfs")
    frontier = reached
    e = g.edges.select(F.col("src").alias("v"), "dst").distinct() if g.parts is None else None
    paths = reached
    for level in range(1, max_rounds):
        ahead = parted.ahead(g.parts, frontier) if e is None else frontier.join(e, "v").select(F.col("dst").alias("v"))
        new = ahead.distinct().join(paths.select("v"), "v", "left_anti").withColumn("level", F.lit(level))
        frontier, _ = written(new, "bfs")
        if frontier.isEmpty():
            break
        paths = paths.unionByName(frontier)
    return paths


def power_pagerank(g: WalkGraph, stop_prob: float = 1 / 80, source: int | None = None, iters: int = 50) -> DataFrame:
    """(v, score) by power iteration; personalised when a source is given. Mass at vertices
    without out-edges returns to the restart distribution."""
    n = g.vertices.count()
    restart = F.lit(1.0 / n) if source is None else F.when(F.col("v") == source, 1.0).otherwise(0.0)
    score = g.vertices.select("v", "deg", restart.alias("score"))
    e = g.edges.select(F.col("src").alias("v"), "dst")
    sinks = not g.vertices.filter("deg = 0").isEmpty()
    for i in range(iters):
        sent = score.join(e, "v").groupBy(F.col("dst").alias("v")).agg(F.sum(F.col("score") / F.col("deg")).alias("got"))
        lost = score.filter("deg = 0").agg(F.coalesce(F.sum("score"), F.lit(0.0))).first()[0] if sinks else 0.0
        score = g.vertices.select("v", "deg").join(sent, "v", "left").select("v", "deg", (restart * (stop_prob + (1 - stop_prob) * lost) + (1 - stop_prob) * F.coalesce("got", F.lit(0.0))).alias("score"))
        if sinks or i % 5 == 4:  # with sinks every iteration is read twice
            score, _ = written(score, "rank")
    return score.select("v", "score")
