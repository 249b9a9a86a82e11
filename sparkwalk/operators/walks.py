"""The walk algorithms, their starts and schemes, in either physical mode."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import MODULUS, SCHEME, START, draw_expr
from sparkwalk.operators import parted_kernel, supersteps
from sparkwalk.operators.kernel import LOG_SCHEMA, PackedGraph, Plan, walk_batches
from sparkwalk.plans import spec as specs
from sparkwalk.plans.graph import WalkGraph, _two_level_rank, ranked_vertices
from sparkwalk.plans.spec import WalkSpec

BROADCAST_EDGES = 8_000_000  # stored edges up to which a graph is packed and broadcast
ROUND_SALT = 1_000_003


@dataclass
class WalkResult:
    log: DataFrame
    collect: str = "paths"

    @property
    def statistic(self) -> DataFrame | None:
        """What `collect` asked for: visits (v, visits), edges (src, dst, n), endpoints (v, n), the
        moves for 'paths', None for 'none'. Sums are made where the moves are, before any shuffle."""
        from sparkwalk.operators import uses

        if self.collect == "endpoints":
            last = self.moves.groupBy("walker").agg(F.max_by("v", "step").alias("v"))
            return last.groupBy("v").agg(F.count(F.lit(1)).alias("n"))
        return {"paths": lambda: self.moves, "visits": lambda: uses.visit_counts(self.moves), "edges": lambda: uses.edge_traffic(self.moves), "none": lambda: None}[self.collect]()

    @property
    def moves(self) -> DataFrame:
        return self.log.filter("what = 'move'").select("walker", "step", "v", "etype")

    @property
    def stops(self) -> DataFrame:
        return self.log.filter("what = 'stop'").select("walker", F.col("step").alias("steps"), "reason")

    @property
    def ledger(self) -> DataFrame:
        return self.log.filter("what = 'cost'").select("walker", "step", "trials", "evals", "preaccepts", "appendix", "queries")


def place(g: WalkGraph, walkers: int | None = None) -> DataFrame:
    """(walker, start): one walker a vertex, or walker i at the vertex of rank i mod V."""
    ranks = ranked_vertices(g)
    if walkers is None:
        return ranks.select(F.col("rank").alias("walker"), F.col("v").alias("start"))
    n = g.vertices.count()
    ids = g.vertices.sparkSession.range(walkers).select(F.col("id").alias("walker"), (F.col("id") % n).alias("rank"))
    return ids.join(ranks, "rank").select("walker", F.col("v").alias("start"))


def starts_by_distribution(g: WalkGraph, weights: DataFrame, walkers: int, seed: int = 42) -> DataFrame:
    """Walkers placed in proportion to weights (v, weight: long) by inverse transform. Running
    sums come from two levels; drawn places meet them by equal stretches, of which each holds
    about as many vertices."""
    own = weights.filter("weight > 0")
    total, n = own.agg(F.sum("weight"), F.count(F.lit(1))).first()
    if not total:
        return weights.sparkSession.createDataFrame([], "walker long, start long")
    width = max(1, total * 64 // n)
    laid = _two_level_rank(own, "v", F.col("weight")).withColumn("lo", F.col("before").cast("long")).withColumn("hi", F.col("lo") + F.col("weight"))
    laid = laid.select("v", "lo", "hi", F.explode(F.sequence(F.expr(f"lo div {width}"), F.expr(f"(hi - 1) div {width}"))).alias("stretch"))
    ids = weights.sparkSession.range(walkers).select(F.col("id").alias("walker"))
    drawn = ids.withColumn("h", draw_expr(seed, F.col("walker"), F.lit(0), F.lit(0), F.lit(START))).withColumn("t", F.expr(f"(h * {total}) div {MODULUS}"))
    drawn = drawn.withColumn("stretch", F.expr(f"t div {width}"))
    return drawn.join(laid, "stretch").filter("t >= lo and t < hi").select("walker", F.col("v").alias("start"))


def assign_schemes(walkers: DataFrame, n_schemes: int, seed: int = 42, among: list[int] | None = None) -> DataFrame:
    """A scheme for each walker at random, among all or the listed ones."""
    choice = among or list(range(n_schemes))
    at = F.expr(f"(h * {len(choice)}) div {MODULUS}")
    drawn = walkers.withColumn("h", draw_expr(seed, F.col("walker"), F.lit(0), F.lit(0), F.lit(SCHEME)))
    return drawn.withColumn("scheme", F.element_at(F.array(*map(F.lit, choice)), (at + 1).cast("int"))).drop("h")


def stored_edges(g: WalkGraph) -> int:
    return g.parts.n_edges if g.parts is not None else g.edges.count()


def pack(g: WalkGraph) -> PackedGraph:
    """The graph on the driver, behind a check of its size."""
    n = stored_edges(g)
    if n > BROADCAST_EDGES:
        raise ValueError(f"{n} edges are too many to broadcast; use mode='shuffle'")
    e = g.edges.toArrow()
    ids = g.vertices.select("v").toArrow().column("v").to_numpy()
    return PackedGraph.pack(ids, *(e.column(c).to_numpy() for c in ("src", "dst", "w", "etype")))


def packed_if_small(g: WalkGraph) -> PackedGraph | None:
    """The packed graph for several walks, or None where it is too large to broadcast."""
    return pack(g) if stored_edges(g) <= BROADCAST_EDGES else None


def kernel_plan(spec: WalkSpec, seed: int, **more) -> Plan | None:
    """The spec in plain values, if it is one of the built-in laws."""
    plain = not (spec.init or spec.update or spec.condition or (spec.query and spec.query.answers is not None))
    if not plain or spec.name not in ("static", "fixed_length", "geometric", "typed", "return_inout"):
        return None
    kind = {"typed": "typed", "return_inout": "second"}.get(spec.name, "static")
    if spec.by_vertex() or (kind == "second" and spec.order != 2) or any(c.locate != "state" for c in spec.outliers):
        return None
    return Plan(kind, "uniform" if spec.folded else spec.sampler, spec.length, seed, spec.stop, spec.coin, spec.params.get("schemes"), spec.params.get("p", 1.0), spec.params.get("q", 1.0), spec.upper, spec.lower, spec.use_floor, spec.fold_outliers, spec.params.get("weighted", False), spec.folded, **more)


def choose_mode(g: WalkGraph, plan: Plan | None) -> str:
    return "broadcast" if plan is not None and stored_edges(g) <= BROADCAST_EDGES else "shuffle"


SHUFFLE_OPTIONS = {"full_scan", "max_trials", "stratified"}


def walk(g: WalkGraph, spec: WalkSpec, starts: DataFrame | None = None, seed: int = 42, mode: str = "auto", keep: tuple[str, ...] = ("move", "stop", "cost"), packed: PackedGraph | None = None, tail_threshold: int = 0, trials_per_round: int = 1, dedup_queries: bool = False, prepared: supersteps.Prepared | None = None, collect: str = "paths", **options) -> WalkResult:
    """Runs a walk. `starts`: (walker, start[, scheme]). `mode`: 'shuffle' for any size, 'parts' for
    graphs in parts (which 'shuffle' goes over where the walk can), 'broadcast' for the kernel, to which
    graphs under BROADCAST_EDGES are sent whole and larger ones part by part (they must be in parts),
    'auto' by the check of that size. Options are
    full_scan, max_trials and stratified; every mode honours them, and others are refused.
    With `collect` 'visits', 'edges', 'endpoints' or 'none' the walk keeps that statistic alone."""
    if wrong := set(options) - SHUFFLE_OPTIONS:
        raise TypeError(f"unknown options of a walk: {sorted(wrong)}")
    if mode not in ("auto", "shuffle", "broadcast", "parts"):
        raise ValueError(f"unknown mode: {mode}")
    spark = g.edges.sparkSession
    starts = place(g) if starts is None else starts
    if spec.name == "typed" and "scheme" not in starts.columns:
        starts = assign_schemes(starts, len(spec.params["schemes"]), seed)
    if options.get("stratified") and spec.params.get("weighted"):
        raise ValueError("stratified draws are even within a type; use strategy='reject' on weighted graphs")
    plan = kernel_plan(spec, seed, **options)
    if mode == "broadcast" and plan is None:
        raise ValueError(f"a walk of law {spec.name!r} with its own factors needs mode='shuffle'")
    by_parts = supersteps.fits_parts(g, spec, plan, **options)
    if mode == "parts" and not by_parts:
        raise ValueError("this walk or its graph has no parts to go over")
    if packed is None and mode in ("auto", "broadcast") and by_parts and parted_kernel.fits(plan) and stored_edges(g) > BROADCAST_EDGES:
        return WalkResult(parted_kernel.kernel_walk(g.parts, starts, plan, keep, trials_per_round), collect)
    mode = choose_mode(g, plan) if mode == "auto" and packed is None else "broadcast" if mode == "auto" else mode
    if mode == "parts" or (mode == "shuffle" and by_parts and not (dedup_queries or prepared)):
        return WalkResult(supersteps.run_parted(g, spec, starts, plan, seed, trials_per_round=trials_per_round, full_scan=options.get("full_scan", False)), collect)
    if mode == "shuffle":
        return WalkResult(supersteps.run(g, spec, starts, seed, tail_threshold=tail_threshold, trials_per_round=trials_per_round, dedup_queries=dedup_queries, prepared=prepared, **options), collect)
    packed = packed or pack(g)
    if spec.folded:
        plan.wmax = int(packed.w.max(initial=1))
    shipped = packed.broadcast(spark.sparkContext, plan.sampler, plan.kind == "typed")
    cols = ["walker", "start", *(["scheme"] if "scheme" in starts.columns else [])]
    dealt = starts.select(*cols).repartition(spark.sparkContext.defaultParallelism)
    return WalkResult(dealt.mapInArrow(walk_batches(shipped, plan, keep), LOG_SCHEMA), collect)


def fixed_length_walk(g: WalkGraph, length: int = 80, weighted: bool = False, sampler: str = "auto", **options) -> WalkResult:
    return walk(g, specs.fixed_length(length, weighted, sampler), **options)


def geometric_walk(g: WalkGraph, stop: tuple[int, int] = (1, 80), weighted: bool = False, sampler: str = "auto", cap: int | None = 2000, coin: str = "after", **options) -> WalkResult:
    return walk(g, specs.geometric(stop, weighted, sampler, cap, coin), **options)


def typed_walk(g: WalkGraph, schemes: list[list[int]], length: int = 80, strategy: str = "reject", weighted: bool = False, **options) -> WalkResult:
    """`strategy`: 'reject', 'stratified' (draw among the edges of the wanted type: one trial),
    'scan' (all out-edges), or 'reject_then_scan' after 64 trials."""
    if strategy not in ("reject", "stratified", "scan", "reject_then_scan"):
        raise ValueError(f"unknown strategy: {strategy}")
    more = {"stratified": {"stratified": True}, "scan": {"full_scan": True}, "reject_then_scan": {"max_trials": 64}}.get(strategy, {})
    return walk(g, specs.typed(schemes, length, weighted), **more, **options)


def return_inout_walk(g: WalkGraph, p: float = 2.0, q: float = 0.5, length: int = 80, weighted: bool = False, use_floor: bool = True, fold_outliers: bool | str = "auto", sampler: str = "auto", static_mode: str = "split", **options) -> WalkResult:
    return walk(g, specs.return_inout(p, q, length, weighted, use_floor, fold_outliers, sampler, static_mode == "folded"), **options)


def custom_walk(g: WalkGraph, spec: WalkSpec, **options) -> WalkResult:
    return walk(g, spec, mode="shuffle", **options)


def several_rounds(run, rounds: int, seed: int = 42) -> DataFrame:
    """Moves of `rounds` independent rounds of run(seed), with their round."""
    out = None
    for r in range(rounds):
        own = run(seed + ROUND_SALT * r).moves.withColumn("round", F.lit(r))
        out = own if out is None else out.unionByName(own)
    return out


