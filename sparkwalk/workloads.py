"""The experiment workloads on the given tables: queries and, where SQL can say it, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sparkwalk import oracles as O
from sparkwalk.functions.counter_rng import draw_sql
from sparkwalk.operators import baselines, cost, parted_states, theory, uses
from sparkwalk.operators import walks as W
from sparkwalk.plans import graph as G
from sparkwalk.plans import spec as S
from sparkwalk.sources import catalog
from sparkwalk.sources.tables import load_table



class _Kept:
    """The catalog's graphs, persisted, large ones in parts: a query reads its graph several times. The last few stay."""

    def __init__(self, most: int = 8):
        self.held: list[G.WalkGraph] = []
        self.most = most

    def __getattr__(self, name: str):
        def build(*args, **options):
            made = getattr(catalog, name)(*args, **options)
            if isinstance(made, G.WalkGraph):
                self.held.append(made.kept(W.BROADCAST_EDGES))
                while len(self.held) > self.most:
                    self.held.pop(0).uncached()
            return made

        return build


C = _Kept()
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
T = 8
SCHEMES = S.cyclic_schemes(5, 5)
BASE = (O.VERTICES, O.STARTS)
RETAIL = O.GRAPHS["retail"]


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for more in frames[1:]:
        out = out.unionByName(more)
    return out


def moves_of(result: W.WalkResult) -> DataFrame:
    return result.moves.select("walker", F.col("step").cast("long").alias("step"), "v")


# --- Graphs, slots, samplers ---------------------------------------------------------------

BUILDERS = {"supply": C.supply, "copurchase": C.copurchase, "retail": C.retail, "commerce": C.commerce, "wordnet": C.wordnet, "sessions": C.sessions, "hyperlinks": C.hyperlinks, "turns": C.turns}
for _name, _build in BUILDERS.items():
    query(f"graph_stats_{_name}", O.degree_stats_sql(_name))(lambda s, d, b=_build: G.degree_stats(b(s, d)))
query("graph_stats_similar", O.degree_stats_sql("similar"))(lambda s, d: G.degree_stats(C.similar(s, d)))

WEIGHTED_RETAIL = O.hash_weighted("retail")


@query("weighted_edges", f"{O.with_(WEIGHTED_RETAIL)} SELECT src, dst, w FROM edges")
def weighted_edges(spark, sf):
    return C.weighted(C.retail(spark, sf)).edges.select("src", "dst", "w")


@query("hashed_types", f"{O.with_(O.hash_typed('retail'))} SELECT src, dst, etype FROM edges")
def hashed_types(spark, sf):
    return C.retyped(C.retail(spark, sf)).edges.select("src", "dst", "etype")


@query("uniform_slots", f"{O.with_(O.GRAPHS['supply'], O.VERTICES)} SELECT v, slot, dst, deg FROM slots JOIN vx USING (v)")
def uniform_slots(spark, sf):
    return G.uniform_slots(C.supply(spark, sf)).select("v", F.col("slot").cast("long"), "dst", F.col("deg").cast("long"))


@query("prefix_table_supply", f"{O.with_(O.GRAPHS['supply'], O.VERTICES)} SELECT v, slot, hi - w AS lo, hi FROM slots")
def prefix_table(spark, sf):
    return G.prefix_slots(C.supply(spark, sf)).select("v", F.col("slot").cast("long"), "lo", "hi")


@query("alias_table_supply", f"{O.with_(O.GRAPHS['supply'], O.VERTICES, O.ALIAS)} SELECT v, slot, cut, alt_slot FROM alias")
def alias_table(spark, sf):
    return G.alias_slots(C.supply(spark, sf)).select("v", F.col("slot").cast("long"), "cut", F.col("alt_slot").cast("long"))


@query("alias_mass_check", f"{O.with_(O.GRAPHS['supply'], O.VERTICES)} SELECT v, slot, (deg * w)::BIGINT AS mass FROM slots JOIN vx USING (v)")
def alias_mass(spark, sf):
    """Own cut plus what other slots leave to it, which must be deg * w."""
    a = G.alias_slots(C.supply(spark, sf))
    parts = a.select("v", "slot", F.col("cut").alias("m")).union(a.select("v", F.col("alt_slot").alias("slot"), (F.col("wsum") - F.col("cut")).alias("m")))
    return parts.groupBy("v", F.col("slot").cast("long").alias("slot")).agg(F.sum("m").alias("mass"))


@query("typed_slots_commerce", f"{O.with_(O.GRAPHS['commerce'])} SELECT src AS v, etype, row_number() OVER (PARTITION BY src, etype ORDER BY dst) - 1 AS slot, dst FROM edges")
def typed_slots(spark, sf):
    return G.typed_slots(C.commerce(spark, sf)).select("v", "etype", F.col("slot").cast("long"), "dst")


@query("two_phase_groups", f"{O.with_(O.GRAPHS['supply'])} SELECT src AS v, (dst % 8)::INT AS grp, sum(w)::BIGINT AS mass FROM edges GROUP BY 1, 2")
def two_phase_groups(spark, sf):
    return G.group_slots(C.supply(spark, sf), 8).select("v", "grp", (F.col("hi") - F.col("lo")).alias("mass"))


@query("sampler_footprint", f"{O.with_(RETAIL)} SELECT src AS v, count(*) AS rows, count(*) * 90 AS bytes FROM edges GROUP BY 1")
def footprint(spark, sf):
    return cost.sampler_footprint(G.uniform_slots(C.retail(spark, sf)))


# --- Starts and schemes ---------------------------------------------------------------------


@query("default_starts", f"{O.with_(RETAIL, *BASE)} SELECT i AS walker, v AS start FROM range(3000) r(i) JOIN starts ON walker = i % (SELECT count(*) FROM vx)")
def default_starts(spark, sf):
    return W.place(C.retail(spark, sf), walkers=3000)


@query("starts_by_distribution", f"""{O.with_("wt AS (SELECT c_custkey AS v, floor(greatest(c_acctbal, 0))::BIGINT AS weight FROM customer)",
    "cm AS (SELECT v, weight, sum(weight) OVER (ORDER BY v) AS hi, sum(weight) OVER () AS al FROM wt WHERE weight > 0)")}
  SELECT i AS walker, v AS start FROM range(500) r(i) JOIN cm ON ({draw_sql(42, 'i', '0', '0', '6')} * al) // {O.M} < hi AND ({draw_sql(42, 'i', '0', '0', '6')} * al) // {O.M} >= hi - weight""")
def starts_distribution(spark, sf):
    weights = load_table(spark, sf, "customer").select(F.col("c_custkey").alias("v"), F.floor(F.greatest("c_acctbal", F.lit(0.0))).cast("long").alias("weight"))
    return W.starts_by_distribution(G.WalkGraph(weights, weights), weights, 500)


@query("scheme_assignment", f"SELECT o_orderkey AS walker, (({draw_sql(42, 'o_orderkey', '0', '0', '5')} * 10) // {O.M})::INT AS scheme FROM orders")
def scheme_assignment(spark, sf):
    """A walker an order."""
    return W.assign_schemes(load_table(spark, sf, "orders").select(F.col("o_orderkey").alias("walker")), 10)


# --- Walks ----------------------------------------------------------------------------------

STATIC = "SELECT walker, step, cur AS v FROM walk"


@query("fixed_walk_unweighted", f"{O.with_(O.GRAPHS['supply'], *BASE, O.static_walk(10))} {STATIC}")
def fixed_walk(spark, sf):
    return moves_of(W.fixed_length_walk(C.supply(spark, sf), 10))


@query("fixed_walk_weighted_alias", f"{O.with_(O.GRAPHS['supply'], *BASE, O.ALIAS, O.static_walk(10, 'alias'))} {STATIC}")
def fixed_walk_alias(spark, sf):
    return moves_of(W.fixed_length_walk(C.supply(spark, sf), 10, weighted=True))


@query("fixed_walk_weighted_prefix", f"{O.with_(O.GRAPHS['supply'], *BASE, O.static_walk(10, 'prefix'))} {STATIC}")
def fixed_walk_prefix(spark, sf):
    return moves_of(W.fixed_length_walk(C.supply(spark, sf), 10, weighted=True, sampler="prefix"))


@query("geometric_walk_short", f"{O.with_(RETAIL, *BASE, O.static_walk(40, stop=(149, 1000)))} {STATIC}")
def geometric_short(spark, sf):
    return moves_of(W.geometric_walk(C.retail(spark, sf), (149, 1000), cap=40))


@query("geometric_walk_long", f"{O.with_(RETAIL, *BASE, O.static_walk(60, stop=(1, 80)))} {STATIC}")
def geometric_long(spark, sf):
    return moves_of(W.geometric_walk(C.retail(spark, sf), (1, 80), cap=60))


@query("geometric_walk_weighted", f"{O.with_(WEIGHTED_RETAIL, *BASE, O.static_walk(None, 'prefix', (1, 80)))} {STATIC}")
def geometric_weighted(spark, sf):
    return moves_of(W.geometric_walk(C.weighted(C.retail(spark, sf)), (1, 80), cap=None, weighted=True, sampler="prefix"))


@query("walk_lengths", f"{O.with_(RETAIL, *BASE, O.static_walk(60, stop=(1, 80)))} SELECT walker, max(step) AS steps, CASE WHEN max(ended) = 1 THEN 'coin' ELSE 'length' END AS reason FROM walk GROUP BY 1")
def walk_lengths(spark, sf):
    return W.geometric_walk(C.retail(spark, sf), (1, 80), cap=60).stops.select("walker", F.col("steps").cast("long").alias("steps"), "reason")


@query("active_walkers_by_round", f"{O.with_(RETAIL, *BASE, O.static_walk(60, stop=(1, 80)))} SELECT step - 1 AS round, count(*) AS active FROM walk WHERE step > 0 GROUP BY 1")
def active_walkers(spark, sf):
    return cost.active_curve(W.geometric_walk(C.retail(spark, sf), (1, 80), cap=60).moves.withColumn("step", F.col("step").cast("long")))


@query("explicit_starts", f"{O.with_(O.GRAPHS['copurchase'], O.VERTICES, 'starts AS (SELECT i AS walker, v FROM range(3) r(i), (SELECT min(v) AS v FROM vx))', O.static_walk(10))} {STATIC}")
def explicit_starts(spark, sf):
    g = C.copurchase(spark, sf)
    starts = spark.range(3).select(F.col("id").alias("walker"), F.lit(g.vertices.agg(F.min("v")).first()[0]).alias("start"))
    return moves_of(W.fixed_length_walk(g, 10, starts=starts))


@query("directed_dead_ends", f"{O.with_(O.GRAPHS['hyperlinks'], O.VERTICES, 'starts AS (SELECT page_id AS walker, page_id AS v FROM pages)', O.static_walk(3))} SELECT walker, max(step) AS steps, 'dead_end' AS reason FROM walk GROUP BY 1")
def dead_ends(spark, sf):
    g = C.hyperlinks(spark, sf)
    starts = load_table(spark, sf, "pages").select(F.col("page_id").alias("walker"), F.col("page_id").alias("start"))
    return W.fixed_length_walk(g, 3, starts=starts).stops.select("walker", F.col("steps").cast("long").alias("steps"), "reason")


@query("session_walk_directed", f"{O.with_(O.GRAPHS['sessions'], *BASE, O.static_walk(T, 'prefix'))} {STATIC}")
def session_walk(spark, sf):
    return moves_of(W.fixed_length_walk(C.sessions(spark, sf), T, weighted=True, sampler="prefix"))


@query("walk_rounds", " UNION ALL ".join(f"SELECT * FROM ({O.with_(O.GRAPHS['supply'], *BASE, O.static_walk(5, seed=42 + r * W.ROUND_SALT))} SELECT {r} AS round, walker, step, cur AS v FROM walk)" for r in range(2)))
def walk_rounds(spark, sf):
    g = C.supply(spark, sf)
    return W.several_rounds(lambda seed: W.fixed_length_walk(g, 5, seed=seed), 2).select("round", "walker", F.col("step").cast("long").alias("step"), "v")


TYPED_HASHED = (O.hash_typed("retail"), *BASE, O.typed_walk(6, SCHEMES))


@query("typed_walk_hashed_types", f"{O.with_(*TYPED_HASHED)} SELECT walker, step, cur AS v, coalesce(etype, -1) AS etype FROM walk WHERE moved")
def typed_hashed(spark, sf):
    return W.typed_walk(C.retyped(C.retail(spark, sf)), SCHEMES, 6).moves.select("walker", F.col("step").cast("long").alias("step"), "v", F.coalesce("etype", F.lit(-1)).alias("etype"))


@query("typed_walk_commerce", f"{O.with_(O.GRAPHS['commerce'], *BASE, O.typed_walk(6, SCHEMES, stratified=True))} SELECT walker, step, cur AS v, coalesce(etype, -1) AS etype FROM walk")
def typed_commerce(spark, sf):
    return W.typed_walk(C.commerce(spark, sf), SCHEMES, 6, strategy="stratified").moves.select("walker", F.col("step").cast("long").alias("step"), "v", F.coalesce("etype", F.lit(-1)).alias("etype"))


TYPED = f"{STATIC} WHERE moved"


@query("typed_scan", f"{O.with_(O.hash_typed('retail'), *BASE, O.typed_scan_walk(3, SCHEMES))} {STATIC}")
def typed_scan(spark, sf):
    return moves_of(W.typed_walk(C.retyped(C.retail(spark, sf)), SCHEMES, 3, strategy="scan"))


@query("typed_walk_rejection_commerce", f"{O.with_(O.GRAPHS['commerce'], *BASE, O.bounded_walk(3, SCHEMES, 64))} {TYPED}")
def typed_rejection_commerce(spark, sf):
    return moves_of(W.typed_walk(C.commerce(spark, sf), SCHEMES, 3, strategy="reject_then_scan"))


@query("typed_walk_unweighted", f"{O.with_(O.hash_typed('copurchase'), *BASE, O.typed_walk(6, SCHEMES))} {TYPED}")
def typed_unweighted(spark, sf):
    return moves_of(W.typed_walk(C.retyped(C.copurchase(spark, sf)), SCHEMES, 6))


@query("typed_walk_stratified", f"{O.with_(O.hash_typed('copurchase'), *BASE, O.typed_walk(6, SCHEMES, stratified=True))} {STATIC}")
def typed_stratified(spark, sf):
    return moves_of(W.typed_walk(C.retyped(C.copurchase(spark, sf)), SCHEMES, 6, strategy="stratified"))


@query("typed_walk_weighted_prefix", f"{O.with_(O.hash_typed('retail'), *BASE, O.typed_walk(4, SCHEMES, sampler='prefix'))} {TYPED}")
def typed_weighted(spark, sf):
    return moves_of(W.walk(C.retyped(C.retail(spark, sf)), S.typed(SCHEMES, 4, weighted=True, sampler="changing")))


@query("geometric_walk_unweighted", f"{O.with_(O.GRAPHS['copurchase'], *BASE, O.static_walk(40, stop=(1, 80)))} {STATIC}")
def geometric_unweighted(spark, sf):
    return moves_of(W.geometric_walk(C.copurchase(spark, sf), (1, 80), cap=40))


SECOND = "SELECT walker, step, cur AS v FROM walk WHERE moved OR (step = 0 AND trial = 0)"


@query("second_order_unweighted", f"{O.with_(RETAIL, *BASE, O.second_order_walk(T, 2, 0.5))} {SECOND}")
def second_order(spark, sf):
    return moves_of(W.return_inout_walk(C.retail(spark, sf), 2.0, 0.5, T))


@query("second_order_weighted_alias", f"{O.with_(O.GRAPHS['supply'], *BASE, O.ALIAS, O.second_order_walk(T, 0.5, 2, 'alias', fold=True, weighted=True))} {SECOND}")
def second_order_alias(spark, sf):
    return moves_of(W.return_inout_walk(C.supply(spark, sf), 0.5, 2.0, T, weighted=True))


@query("second_order_weighted_prefix", f"{O.with_(RETAIL, *BASE, O.second_order_walk(T, 2, 0.5, 'prefix', weighted=True))} {SECOND}")
def second_order_prefix(spark, sf):
    return moves_of(W.return_inout_walk(C.retail(spark, sf), 2.0, 0.5, T, weighted=True, sampler="prefix"))


LEDGER = ("moves", "trials", "evals", "preaccepts", "appendix", "queries")


def ablation(rows: list[tuple[str, float, float, dict]], **common) -> Callable:
    def run(spark, sf):
        g = C.retail(spark, sf)
        packed, starts = W.packed_if_small(g), W.place(g)
        return union([cost.ledger_totals(W.return_inout_walk(g, p, q, T, starts=starts, packed=packed, keep=("cost",), **{**common, **o}).ledger).select(F.lit(n).alias("variant"), F.lit(float(p)).alias("p"), F.lit(float(q)).alias("q"), *LEDGER) for n, p, q, o in rows])

    return run


def ablation_sql(rows: list[tuple[str, float, float, dict]]) -> str:
    one = lambda n, p, q, o: f"SELECT '{n}' AS variant, {float(p)}::DOUBLE AS p, {float(q)}::DOUBLE AS q, * FROM ({O.with_(RETAIL, *BASE, O.second_order_walk(T, p, q, **o))} {O.ledger_columns()})"
    return " UNION ALL ".join(one(*r) for r in rows)


FLOOR = [(n, p, q, f) for p, q in ((2, 0.5), (0.5, 2), (1, 1)) for n, f in (("naive", False), ("floor", True))]
query("floor_ablation", ablation_sql([(n, p, q, {"floor": f}) for n, p, q, f in FLOOR]))(ablation([(n, p, q, {"use_floor": f, "fold_outliers": False}) for n, p, q, f in FLOOR]))
OUTLIER = [("naive", False, False), ("L", True, False), ("O", False, True), ("L+O", True, True)]
query("outlier_ablation", ablation_sql([(n, 0.5, 2, {"floor": f, "fold": o}) for n, f, o in OUTLIER]))(ablation([(n, 0.5, 2, {"use_floor": f, "fold_outliers": o}) for n, f, o in OUTLIER]))

SPLIT = [(law, m, mode) for law, m in (("uniform", 2), ("uniform", 8), ("uniform", 32), ("power", 8), ("power", 32)) for mode in ("split", "folded")]


def law_weights(law: str, m: int) -> str:
    """Weights 1 .. m by a draw on the pair, even or by a power law (the cube of the draw)."""
    h = draw_sql(42, "least(src, dst)", "greatest(src, dst)", "3")
    even = f"(1 + ({h} * {m}) // {O.M})::BIGINT"
    return even if law == "uniform" else f"(1 + floor({m - 1} * pow({h} / {O.M}.0::DOUBLE, 3.0)))::BIGINT"


def law_weighted(g: G.WalkGraph, law: str, m: int) -> G.WalkGraph:
    from sparkwalk.functions.counter_rng import MODULUS, draw_expr

    h = draw_expr(42, F.least("src", "dst"), F.greatest("src", "dst"), F.lit(3))
    e = g.edges.filter("src < dst").withColumn("h", h)
    w = F.expr(f"1 + (h * {m}) div {MODULUS}") if law == "uniform" else 1 + F.floor(F.lit(m - 1) * F.pow(F.col("h") / F.lit(float(MODULUS)), F.lit(3.0)))
    return G.WalkGraph.from_edges(e.withColumn("w", w.cast("long")).drop("h"))


def _split_sql() -> str:
    one = lambda law, m, mode: f"""SELECT '{law}' AS law, {m} AS max_w, '{mode}' AS variant, moves, trials FROM ({O.with_(RETAIL.replace('edges AS (', 'plain AS (', 1), f'edges AS (SELECT src, dst, {law_weights(law, m)} AS w, etype FROM plain)', *BASE, O.second_order_walk(4, 2, 0.5, 'prefix', floor=False, weighted=True, folded=mode == 'folded'))} {O.ledger_columns()})"""
    return " UNION ALL ".join(one(*r) for r in SPLIT)


@query("static_split_ablation", _split_sql())
def static_split(spark, sf):
    base = C.retail(spark, sf).cached()
    out = []
    for law, m, mode in SPLIT:
        g = law_weighted(base, law, m).cached()
        run = W.return_inout_walk(g, 2.0, 0.5, 4, weighted=True, use_floor=False, sampler="prefix", static_mode=mode, packed=W.packed_if_small(g), starts=W.place(g), keep=("cost",))
        out.append(cost.ledger_totals(run.ledger).select(F.lit(law).alias("law"), F.lit(m).alias("max_w"), F.lit(mode).alias("variant"), "moves", "trials"))
    return union(out)


def _pd_mass(p: float = 2, q: float = 0.5) -> str:
    return f"(CASE WHEN t.prev < 0 THEN 2 WHEN e.dst = t.prev THEN {round(2 / p)} WHEN a.src IS NOT NULL THEN 2 ELSE {round(2 / q)} END)"


@query("fullscan_second_order", f"{O.with_(RETAIL, *BASE, O.scan_walk(4, _pd_mass(), prev=True))} {STATIC}")
def fullscan_second(spark, sf):
    return moves_of(baselines.fullscan_walk(C.retail(spark, sf), S.return_inout(2.0, 0.5, 4)))


@query("fullscan_static", f"{O.with_(O.GRAPHS['supply'], *BASE, O.scan_walk(3))} {STATIC}")
def fullscan_static(spark, sf):
    return baselines.fullscan_steps(C.supply(spark, sf), 3, weighted=True).select("walker", F.col("step").cast("long").alias("step"), "v")


def _two_phase_sql(length: int) -> str:
    g, h = draw_sql(42, "t.walker", "t.step", "0", "8"), draw_sql(42, "t.walker", "t.step", "0", "7")
    return f"""{O.with_(O.GRAPHS['supply'], *BASE, '''gr AS (SELECT v, grp, sum(m) OVER (PARTITION BY v ORDER BY grp) AS hi, m, sum(m) OVER (PARTITION BY v) AS al FROM (
      SELECT src AS v, dst % 8 AS grp, sum(w) AS m FROM edges GROUP BY 1, 2))''', "en AS (SELECT src AS v, dst % 8 AS grp, dst, w, sum(w) OVER (PARTITION BY src, dst % 8 ORDER BY dst) AS hi FROM edges)",
      f'''walk AS (SELECT walker, 0::BIGINT AS step, v AS cur FROM starts UNION ALL SELECT t.walker, t.step + 1, n.dst FROM walk t
      JOIN gr ON gr.v = t.cur AND ({g} * gr.al) // {O.M} < gr.hi AND ({g} * gr.al) // {O.M} >= gr.hi - gr.m
      JOIN en n ON n.v = t.cur AND n.grp = gr.grp AND ({h} * gr.m) // {O.M} < n.hi AND ({h} * gr.m) // {O.M} >= n.hi - n.w WHERE t.step < {length})''')} {STATIC}"""


@query("two_phase_static", _two_phase_sql(3))
def two_phase_static(spark, sf):
    return baselines.two_phase_walk(C.supply(spark, sf), 3).select("walker", F.col("step").cast("long").alias("step"), "v")


def overhead(graphs: list[tuple[object, G.WalkGraph]], label: str, length: int = 4) -> DataFrame:
    """Evaluations a move of the scan and of rejection, for each graph."""
    out = []
    for x, g in graphs:
        packed, starts = W.packed_if_small(g), W.place(g)
        for method, options in (("rejection", {}), ("full_scan", {"full_scan": True})):
            run = W.return_inout_walk(g, 2.0, 0.5, length, starts=starts, packed=packed, keep=("cost",), **options)
            out.append(cost.ledger_totals(run.ledger).select(F.lit(x).alias(label), F.lit(method).alias("method"), "moves", "evals"))
    return union(out)


def overhead_sql(graphs: list[tuple[object, str]], label: str, length: int = 4) -> str:
    out = []
    for x, g in graphs:
        out.append(f"SELECT {x!r} AS {label}, 'rejection' AS method, moves, evals FROM ({O.with_(g, *BASE, O.second_order_walk(length, 2, 0.5))} {O.ledger_columns()})")
        out.append(f"SELECT {x!r} AS {label}, 'full_scan' AS method, count(*) AS moves, sum(deg)::BIGINT AS evals FROM ({O.with_(g, *BASE, O.scan_walk(length, _pd_mass(), prev=True))} SELECT * FROM walk WHERE step > 0)")
    return " UNION ALL ".join(out)


@query("sampling_overhead_even", overhead_sql([("copurchase", O.GRAPHS["copurchase"])], "graph", 3))
def overhead_even(spark, sf):
    return overhead([("copurchase", C.copurchase(spark, sf))], "graph", 3)


@query("sampling_overhead_skewed", overhead_sql([("retail", RETAIL), ("supply", O.GRAPHS["supply"])], "graph", 3))
def overhead_skewed(spark, sf):
    return overhead([("retail", C.retail(spark, sf)), ("supply", C.supply(spark, sf))], "graph", 3)


def ring_sql(n: int, degree: int, hubs: int = 0) -> str:
    e0 = f"SELECT i AS src, (i + o) % {n} AS dst, 1::BIGINT AS w, 0 AS etype FROM range({n}) r(i), range(1, {degree // 2 + 1}) q(o)"
    if hubs:
        e0 += f" UNION ALL SELECT i, {n} + o, 1::BIGINT, 0 FROM range({n}) r(i), range({hubs}) q(o)"
    return O.undirected(e0)


@query("overhead_by_degree", overhead_sql([(x, ring_sql(1000, x)) for x in (10, 20, 40, 80, 160)], "degree", 3))
def overhead_by_degree(spark, sf):
    return overhead([(x, G.WalkGraph.from_edges(C.ring_lattice(spark, 1000, x)).cached()) for x in (10, 20, 40, 80, 160)], "degree", 3)


@query("overhead_by_hotspots", overhead_sql([(x, ring_sql(1000, 20, x)) for x in range(5)], "hubs", 3))
def overhead_by_hotspots(spark, sf):
    return overhead([(x, G.WalkGraph.from_edges(C.with_hotspots(C.ring_lattice(spark, 1000, 20), 1000, x)).cached()) for x in range(5)], "hubs", 3)


BOUNDS = (25, 100, 400, 1600, 6400)


@query("overhead_by_truncation")
def overhead_by_truncation(spark, sf):
    """The whole sweep over the words of all documents; on whole tables the scan is too much for SQL."""
    return overhead([(b, C.wordnet(spark, sf, b)) for b in BOUNDS], "bound", 2)


# --- Laws -----------------------------------------------------------------------------------


@query("static_law", f"{O.with_(O.GRAPHS['supply'])} SELECT src AS cur, dst, round(w / sum(w) OVER (PARTITION BY src), 9) AS prob FROM edges")
def static_law(spark, sf):
    return theory.static_law(C.supply(spark, sf), weighted=True).withColumn("prob", F.round("prob", 9))


@query("second_order_law", f"""{O.with_(O.GRAPHS['supply'])} SELECT prev, cur, count(*) AS edges, round(max(CASE WHEN dst = prev THEN m END) / sum(m), 6) AS back, round(max(m) / sum(m), 6) AS top, round(sum(m * m) / (sum(m) * sum(m)), 6) AS squares FROM (
  SELECT s.src AS prev, s.dst AS cur, e.dst, CASE WHEN e.dst = s.src THEN 0.5 WHEN a.src IS NOT NULL THEN 1.0 ELSE 2.0 END::DOUBLE AS m
  FROM edges s JOIN edges e ON e.src = s.dst LEFT JOIN edges a ON a.src = s.src AND a.dst = e.dst) GROUP BY 1, 2""")
def second_law(spark, sf):
    """The law of every state: its edges, the share of the way back, the highest, and the sum of squares."""
    law = theory.second_order_law(C.supply(spark, sf), 2.0, 0.5)
    r = lambda c, n: F.round(c, 6).alias(n)
    return law.groupBy("prev", "cur").agg(F.count(F.lit(1)).alias("edges"), r(F.max(F.when(F.col("dst") == F.col("prev"), F.col("prob"))), "back"), r(F.max("prob"), "top"), r(F.sum(F.col("prob") * F.col("prob")), "squares"))


@query("second_order_law_all_states")
def second_law_all_states(spark, sf):
    """The law of every state, edge by edge."""
    return theory.second_order_law(catalog.supply(spark, sf).parted(), 2.0, 0.5).withColumn("prob", F.round("prob", 9))


@query("typed_law", f"{O.with_(O.GRAPHS['commerce'])} SELECT src AS cur, dst, round(1.0::DOUBLE / count(*) OVER (PARTITION BY src), 9) AS prob FROM edges WHERE etype = 2")
def typed_law(spark, sf):
    return theory.typed_law(C.commerce(spark, sf), 2).withColumn("prob", F.round("prob", 9))


SETTINGS = ((2.0, 0.5), (0.5, 2.0), (1.0, 1.0))


def _trials_sql(graph: str = "supply") -> str:
    out = []
    for p, q in SETTINGS:
        back, o = 1 / p, 1 / q
        rest, low = max(1.0, o), min(back, 1.0, o)
        top = max(back, rest)
        up = rest if back > rest else top
        extra = max(0.0, back - up)
        out.append(f"""SELECT {p}::DOUBLE AS p, {q}::DOUBLE AS q, round(avg({top} * deg / bars), 6) AS e_naive, round(avg({top} * deg * {1 - low / top} / bars), 6) AS evals_floor,
          round(avg(({up} * deg + {extra}) / bars), 6) AS e_folded, round(avg(({up} * deg * {1 - low / up} + {extra}) / bars), 6) AS evals_both FROM (
          SELECT count(*) AS deg, sum(CASE WHEN e.dst = s.src THEN {back} WHEN a.src IS NOT NULL THEN 1.0 ELSE {o} END::DOUBLE) AS bars
          FROM edges s JOIN edges e ON e.src = s.dst LEFT JOIN edges a ON a.src = s.src AND a.dst = e.dst GROUP BY s.src, s.dst)""")
    return f"{O.with_(O.GRAPHS[graph])} " + " UNION ALL ".join(out)


def trial_averages(g: G.WalkGraph) -> DataFrame:
    if g.parts is not None:
        return _averages_over_parts(g)
    out, packed = [], theory.packed_pairs(g)
    for p, q in SETTINGS:
        plain, fold = theory.trial_columns(p, q), theory.trial_columns(p, q, fold=True)
        r = lambda c, n: F.round(F.avg(c), 6).alias(n)
        out.append(theory.state_sums(g, p, q, packed=packed).agg(r(plain["trials"], "e_naive"), r(plain["evals_floor"], "evals_floor"), r(fold["trials"], "e_folded"), r(fold["evals_floor"], "evals_both")).withColumns({"p": F.lit(p), "q": F.lit(q)}))
    return union(out)


def _averages_over_parts(g: G.WalkGraph) -> DataFrame:
    """Common neighbours are counted once for all settings, and each group of parts adds up to one row."""
    sums = {}
    for i, (p, q) in enumerate(SETTINGS):
        plain, fold = (theory.trial_columns(p, q, fold=f, bars=theory.area(p, q)) for f in (False, True))
        sums |= {f"e_naive_{i}": plain["trials"], f"evals_floor_{i}": plain["evals_floor"], f"e_folded_{i}": fold["trials"], f"evals_both_{i}": fold["evals_floor"]}
    rows = []
    for shares, shipped in parted_states.share_rounds(g.parts, False):
        rows.append(tuple(shares.agg(*(F.sum(c).alias(n) for n, c in sums.items()), F.count(F.lit(1)).alias("n")).first()))
        shipped.destroy()
    added = g.edges.sparkSession.createDataFrame(rows, ", ".join(f"{n} double" for n in sums) + ", n long")
    mean = lambda n, i: F.round(F.sum(f"{n}_{i}") / F.sum("n"), 6).alias(n)
    return union([added.agg(*(mean(n, i) for n in ("e_naive", "evals_floor", "e_folded", "evals_both"))).withColumns({"p": F.lit(p), "q": F.lit(q)}) for i, (p, q) in enumerate(SETTINGS)])


query("expected_trials_supply", _trials_sql())(lambda s, d: trial_averages(catalog.supply(s, d).parted()))
query("expected_trials_retail", _trials_sql("retail"))(lambda s, d: trial_averages(catalog.retail(s, d).parted()))

TOY = [(9, 0), (9, 1), (9, 2), (9, 5), (5, 0)]


def toy_graph(spark: SparkSession) -> G.WalkGraph:
    """v = 9 with x0, x1, x2 and t = 5, of which only x0 is a neighbour of t."""
    return G.WalkGraph.from_edges(spark.createDataFrame([(a, b, 1, 0) for a, b in TOY], "src long, dst long, w long, etype int"))


def _roles_sql(p: float, q: float, columns: str) -> str:
    """`columns` over n and the area of the bars of every state of the graph of roles."""
    return f"""SELECT prev, cur, {columns} FROM (SELECT s.src AS prev, s.dst AS cur, count(*) AS n, sum(CASE WHEN e.dst = s.src THEN {1 / p} WHEN a.src IS NOT NULL THEN 1.0 ELSE {1 / q} END::DOUBLE) AS bars
      FROM edges s JOIN edges e ON e.src = s.dst LEFT JOIN edges a ON a.src = s.src AND a.dst = e.dst GROUP BY 1, 2)"""


def _roles_trials_sql() -> str:
    tall = _roles_sql(2.0, 0.5, "2.0::DOUBLE AS p, 0.5::DOUBLE AS q, round(2 * n / bars, 9) AS trials, round(2 * n / bars, 9) AS trials_folded, round(1.5 * n / bars, 9) AS evals_floor")
    folds = _roles_sql(0.5, 2.0, "0.5::DOUBLE AS p, 2.0::DOUBLE AS q, round(2 * n / bars, 9) AS trials, round((n + 1) / bars, 9) AS trials_folded, round(1.5 * n / bars, 9) AS evals_floor")
    return f"{O.with_(O.GRAPHS['turns'])} {tall} UNION ALL {folds}"


@query("expected_trials_toy", _roles_trials_sql())
def toy_trials(spark, sf):
    """Every state of a graph of a few vertices: the roles of conversations."""
    g, out = C.turns(spark, sf), []
    for p, q in ((2.0, 0.5), (0.5, 2.0)):
        plain, fold = theory.trial_columns(p, q), theory.trial_columns(p, q, fold=True)
        named = {"trials": plain["trials"], "trials_folded": fold["trials"], "evals_floor": plain["evals_floor"]}
        out.append(theory.state_sums(g, p, q).select("prev", "cur", F.lit(p).alias("p"), F.lit(q).alias("q"), *(F.round(c, 9).alias(n) for n, c in named.items())))
    return union(out)


@query("expected_overhead_fullscan", f"{O.with_(RETAIL, O.VERTICES)} SELECT round(sum(deg::DOUBLE * deg) / sum(deg), 6) AS evals_per_step, round(avg(deg) + var_pop(deg) / avg(deg), 6) AS mean_plus_variance FROM vx")
def overhead_fullscan(spark, sf):
    return theory.full_scan_overhead(C.retail(spark, sf))


# --- Baselines and uses ----------------------------------------------------------------------


@query("bfs_levels", f"""{O.with_(O.GRAPHS['commerce'], 'b AS (SELECT 0::BIGINT AS v, 0 AS level UNION SELECT e.dst, b.level + 1 FROM b JOIN edges e ON e.src = b.v WHERE b.level < 8)')}
  SELECT v, min(level) AS level FROM b GROUP BY v""")
def bfs_levels(spark, sf):
    return baselines.bfs(C.commerce(spark, sf), 0).filter("level <= 8")


@query("bfs_frontier", f"""SELECT level, count(*) AS vertices FROM ({O.with_(O.GRAPHS['commerce'], 'b AS (SELECT 0::BIGINT AS v, 0 AS level UNION SELECT e.dst, b.level + 1 FROM b JOIN edges e ON e.src = b.v WHERE b.level < 8)')}
  SELECT v, min(level) AS level FROM b GROUP BY v) GROUP BY level""")
def bfs_frontier(spark, sf):
    return baselines.bfs(C.commerce(spark, sf), 0).filter("level <= 8").groupBy("level").agg(F.count(F.lit(1)).alias("vertices"))


def _power_sql(graph: str, iters: int, source: int | None) -> str:
    n = "(SELECT count(*) FROM vx)"
    restart = f"1.0::DOUBLE / {n}" if source is None else f"CASE WHEN v = {source} THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END"
    steps = [f"p0 AS (SELECT v, {restart} AS score FROM vx)"]
    for i in range(iters):
        steps.append(f"""p{i + 1} AS (SELECT vx.v, ({restart.replace(' v ', ' vx.v ')}) * (0.0125::DOUBLE) + (1 - 0.0125::DOUBLE) * coalesce(g.got, 0) AS score FROM vx LEFT JOIN (
          SELECT e.dst AS v, sum(p.score / x.deg) AS got FROM p{i} p JOIN vx x ON x.v = p.v JOIN edges e ON e.src = p.v GROUP BY e.dst) g ON g.v = vx.v)""")
    return f"{O.with_(O.GRAPHS[graph], O.VERTICES, *steps)} SELECT v, round(score, 8) AS score FROM p{iters}"


@query("power_pagerank", _power_sql("supply", 10, None))
def power_pagerank(spark, sf):
    return baselines.power_pagerank(C.supply(spark, sf), 0.0125, iters=10).withColumn("score", F.round("score", 8))


@query("personalised_power", _power_sql("supply", 10, 0))
def personalised_power(spark, sf):
    return baselines.power_pagerank(C.supply(spark, sf), 0.0125, source=0, iters=10).withColumn("score", F.round("score", 8))


GEO = (O.GRAPHS["supply"], *BASE, O.static_walk(20, stop=(149, 1000)))


def supply_geometric(spark, sf):
    return W.geometric_walk(C.supply(spark, sf), (149, 1000), cap=20)


@query("ppr_visits", f"{O.with_(*GEO)} SELECT s.v AS source, w.cur AS v, count(*) AS n FROM walk w JOIN starts s USING (walker) GROUP BY 1, 2")
def ppr_visits(spark, sf):
    r = supply_geometric(spark, sf)
    return uses.ppr_estimate(r.moves, r.stops).select("source", "v", "n")


@query("ppr_endpoints", f"{O.with_(*GEO)} SELECT s.v AS source, arg_max(w.cur, w.step) AS v, 1::BIGINT AS n FROM walk w JOIN starts s USING (walker) GROUP BY 1")
def ppr_endpoints(spark, sf):
    r = supply_geometric(spark, sf)
    return uses.ppr_estimate(r.moves, r.stops, "endpoints").select("source", "v", "n")


@query("ppr_topk", f"""{O.with_(*GEO)} SELECT source, rank, v, round(score, 9) AS score FROM (SELECT source, v, n / sum(n) OVER (PARTITION BY source) AS score, row_number() OVER (PARTITION BY source ORDER BY n DESC, v) AS rank FROM (
  SELECT s.v AS source, w.cur AS v, count(*) AS n FROM walk w JOIN starts s USING (walker) GROUP BY 1, 2)) WHERE rank <= 3""")
def ppr_topk(spark, sf):
    r = supply_geometric(spark, sf)
    return uses.ppr_topk(uses.ppr_estimate(r.moves, r.stops), 3).select("source", F.col("rank").cast("long").alias("rank"), "v", F.round("score", 9).alias("score"))


@query("ppr_accuracy")
def ppr_accuracy(spark, sf):
    """Many walks from one source against power iteration."""
    g = C.supply(spark, sf).cached()
    starts = spark.range(20_000).select(F.col("id").alias("walker"), F.lit(0).cast("long").alias("start"))
    r = W.geometric_walk(g, (149, 1000), cap=400, starts=starts)
    return uses.ppr_accuracy(uses.ppr_estimate(r.moves, r.stops), baselines.power_pagerank(g, 0.149, source=0, iters=40))


FIVE = (O.GRAPHS["supply"], *BASE, O.static_walk(5))


def supply_walk(spark, sf):
    return W.fixed_length_walk(C.supply(spark, sf), 5).moves


query("walk_paths", f"{O.with_(*FIVE)} SELECT walker, string_agg(cur::VARCHAR, ',' ORDER BY step) AS path FROM walk GROUP BY 1")(lambda s, d: uses.walk_paths(supply_walk(s, d)).select("walker", F.array_join(F.transform("path", lambda v: v.cast("string")), ",").alias("path")))
query("walk_sentences", f"{O.with_(*FIVE)} SELECT walker, string_agg(cur::VARCHAR, ' ' ORDER BY step) AS text FROM walk GROUP BY 1")(lambda s, d: uses.walk_sentences(supply_walk(s, d)))
query("skipgram_pairs", f"{O.with_(*FIVE)} SELECT a.cur AS center, b.cur AS context, count(*) AS n FROM walk a JOIN walk b ON a.walker = b.walker AND abs(a.step - b.step) BETWEEN 1 AND 2 GROUP BY 1, 2")(lambda s, d: uses.skipgram_pairs(supply_walk(s, d), 2))
query("visit_counts", f"{O.with_(*FIVE)} SELECT cur AS v, count(*) AS visits FROM walk GROUP BY 1")(lambda s, d: uses.visit_counts(supply_walk(s, d)))
query("edge_traffic", f"{O.with_(*FIVE)} SELECT a.cur AS src, b.cur AS dst, count(*) AS n FROM walk a JOIN walk b ON a.walker = b.walker AND b.step = a.step + 1 GROUP BY 1, 2")(lambda s, d: uses.edge_traffic(supply_walk(s, d)))


def _return_sql(p: float) -> str:
    return f"SELECT {p}::DOUBLE AS p, count(*) AS moves, count(*) FILTER (WHERE c.cur = a.cur) AS returns FROM ({O.with_(RETAIL, *BASE, O.second_order_walk(T, p, 1.0, fold=True))} {SECOND.replace('cur AS v', 'cur')}) a JOIN ({O.with_(RETAIL, *BASE, O.second_order_walk(T, p, 1.0, fold=True))} {SECOND.replace('cur AS v', 'cur')}) c ON a.walker = c.walker AND c.step = a.step + 2"


@query("return_rate_by_p", " UNION ALL ".join(_return_sql(p) for p in (0.25, 1.0, 4.0)))
def return_rate_by_p(spark, sf):
    g = C.retail(spark, sf)
    return union([uses.return_rate(W.return_inout_walk(g, p, 1.0, T).moves).withColumn("p", F.lit(p)) for p in (0.25, 1.0, 4.0)])


@query("mean_distance_by_q")
def mean_distance_by_q(spark, sf):
    """Mean level, by BFS from the walk's common start: a large q stays near, a small q roams."""
    g = catalog.parted_wordnet(spark, sf, 100)
    source = g.vertices.agg(F.max_by("v", F.struct("deg", -F.col("v")))).first()[0]
    levels = baselines.bfs(g, source)
    starts = spark.range(500).select(F.col("id").alias("walker"), F.lit(source).cast("long").alias("start"))
    packed = W.packed_if_small(g)
    return union([uses.mean_distance(W.return_inout_walk(g, 1.0, q, T, starts=starts, packed=packed).moves, levels).withColumn("q", F.lit(q)) for q in (0.25, 4.0)])


@query("label_purity", f"""{O.with_(O.GRAPHS['similar'], *BASE, O.static_walk(T))} SELECT h.label AS home, count(*) AS visits, sum((x.label = h.label)::INT)::BIGINT AS same
  FROM walk w JOIN embeddings x ON x.vec_id = w.cur JOIN starts s USING (walker) JOIN embeddings h ON h.vec_id = s.v WHERE w.step > 0 GROUP BY 1""")
def label_purity(spark, sf):
    labels = load_table(spark, sf, "embeddings").select(F.col("vec_id").alias("v"), "label")
    return uses.label_purity(W.fixed_length_walk(C.similar(spark, sf), T).moves, labels)


SIMRANK = f"""vx0 AS (SELECT src AS v, count(*) AS deg FROM edges GROUP BY 1), sl AS (SELECT src AS v, row_number() OVER (PARTITION BY src ORDER BY dst, etype) - 1 AS slot, dst FROM edges),
  cw AS (SELECT 2 * i AS a, 2 * i + 2 AS b, k AS round, 0 AS step, 2 * i AS x, 2 * i + 2 AS y, NULL::INT AS met FROM range(20) r(i), range(10) q(k) UNION ALL
    SELECT t.a, t.b, t.round, t.step + 1, p.dst, s.dst, CASE WHEN t.met IS NULL AND p.dst = s.dst THEN t.step + 1 ELSE t.met END FROM cw t
    LEFT JOIN vx0 m ON m.v = t.x LEFT JOIN sl p ON p.v = t.x AND p.slot = ({draw_sql(42, 't.x', 't.round', 't.step + 1', '0')} * m.deg) // {O.M}
    LEFT JOIN vx0 n ON n.v = t.y LEFT JOIN sl s ON s.v = t.y AND s.slot = ({draw_sql(42, 't.y', 't.round', 't.step + 1', '0')} * n.deg) // {O.M} WHERE t.step < 4)"""


@query("simrank_mc", f"{O.with_(O.GRAPHS['copurchase'], SIMRANK)} SELECT a, b, round(avg(CASE WHEN met IS NULL THEN 0.0::DOUBLE ELSE pow(0.6::DOUBLE, met) END), 9) AS score FROM cw WHERE step = 4 GROUP BY 1, 2")
def simrank(spark, sf):
    pairs = spark.range(20).select((F.col("id") * 2).alias("a"), (F.col("id") * 2 + 2).alias("b"))
    return uses.simrank_mc(C.copurchase(spark, sf), pairs, rounds=10, length=4).withColumn("score", F.round("score", 9))


# --- System -----------------------------------------------------------------------------------

PARTS = f"""pt AS (SELECT v, deg, least((before * 8) // tot, 7)::INT AS part FROM (SELECT v, deg, coalesce(sum(1 + deg) OVER (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before, (sum(1 + deg) OVER ())::BIGINT AS tot FROM vx))"""
query("balanced_partitions", f"{O.with_(RETAIL, O.VERTICES, PARTS)} SELECT v, part FROM pt")(lambda s, d: G.balanced_partitions(C.retail(s, d), 8))
query("partition_load", f"{O.with_(RETAIL, O.VERTICES, PARTS)} SELECT part, count(*) AS vertices, sum(deg)::BIGINT AS edges, sum(1 + deg)::BIGINT AS load FROM pt GROUP BY part")(lambda s, d: G.partition_load(C.retail(s, d), 8))


@query("query_messages", f"SELECT 'coordinated' AS mode, (queries * 2 + moves)::BIGINT AS messages FROM ({O.with_(RETAIL, *BASE, O.second_order_walk(T, 2, 0.5))} {O.ledger_columns()}) UNION ALL SELECT 'uncoordinated', (queries * 2 + moves + trials * 2)::BIGINT FROM ({O.with_(RETAIL, *BASE, O.second_order_walk(T, 2, 0.5))} {O.ledger_columns()})")
def query_messages(spark, sf):
    ledger = W.return_inout_walk(C.retail(spark, sf), 2.0, 0.5, T).ledger
    return union([cost.message_model(ledger, m).select(F.lit(m).alias("mode"), "messages") for m in ("coordinated", "uncoordinated")])


def _cube_sql() -> str:
    runs = [f"SELECT 'second_order' AS algorithm, '{g}' AS graph, moves, trials, evals FROM ({O.with_(O.GRAPHS[g], *BASE, O.second_order_walk(3, 2, 0.5))} {O.ledger_columns()})" for g in ("retail", "supply")]
    runs.append(f"SELECT 'fixed_length', 'retail', count(*), count(*), 0 FROM ({O.with_(RETAIL, *BASE, O.static_walk(3))} SELECT * FROM walk WHERE step > 0)")
    return f"SELECT algorithm, graph, sum(moves)::BIGINT AS moves, sum(trials)::BIGINT AS trials, sum(evals)::BIGINT AS evals FROM ({' UNION ALL '.join(runs)}) GROUP BY CUBE (algorithm, graph)"


@query("ledger_cube", _cube_sql())
def ledger_cube(spark, sf):
    g, s = C.retail(spark, sf), C.supply(spark, sf)
    runs = [("second_order", "retail", W.return_inout_walk(g, 2.0, 0.5, 3)), ("second_order", "supply", W.return_inout_walk(s, 2.0, 0.5, 3)), ("fixed_length", "retail", W.fixed_length_walk(g, 3))]
    return cost.ledger_cube(union([r.ledger.withColumns({"algorithm": F.lit(a), "graph": F.lit(b)}) for a, b, r in runs]))


FRACTIONS = (10, 20, 30, 40, 50, 60)


def _extrapolation_sql() -> str:
    walks = f"{O.with_(RETAIL, *BASE, O.scan_walk(3, _pd_mass(), prev=True))} SELECT walker, deg FROM walk WHERE step > 0"
    return f"""WITH r AS ({walks}), n AS (SELECT count(DISTINCT walker) AS n FROM r),
      f AS (SELECT k, count(DISTINCT walker) AS walkers, sum(deg) AS cost FROM r, (SELECT unnest([{', '.join(map(str, FRACTIONS))}]) AS k) WHERE walker % 100 < k GROUP BY k),
      t AS (SELECT sum(deg) AS actual FROM r)
      SELECT round(regr_slope(cost, walkers), 6) AS slope, round(regr_r2(cost, walkers), 6) AS r2, round(regr_intercept(cost, walkers) + regr_slope(cost, walkers) * (SELECT n FROM n), 3) AS estimate, (SELECT actual FROM t)::BIGINT AS actual FROM f"""


@query("runtime_extrapolation", _extrapolation_sql())
def runtime_extrapolation(spark, sf):
    """Scan cost over growing shares of the walkers, extended to all of them by least squares."""
    g = C.retail(spark, sf)
    ledger = baselines.fullscan_walk(g, S.return_inout(2.0, 0.5, 3)).ledger
    total = ledger.agg(F.sum("evals").alias("actual"), F.countDistinct("walker").alias("all")).first()
    share = F.explode(F.array(*map(F.lit, FRACTIONS)))
    samples = ledger.withColumn("k", share).filter(F.col("walker") % 100 < F.col("k")).groupBy("k").agg(F.countDistinct("walker").cast("double").alias("walkers"), F.sum("evals").cast("double").alias("cost"))
    fit = cost.extrapolate_runtime(samples, at=float(total["all"]))
    return fit.select(F.round("slope", 6).alias("slope"), F.round("r2", 6).alias("r2"), F.round("estimate", 3).alias("estimate"), F.lit(total["actual"]).cast("long").alias("actual"))


def difference(name: str, a: DataFrame, b: DataFrame) -> DataFrame:
    left = a.exceptAll(b).agg(F.count(F.lit(1)).alias("only_left"))
    right = b.exceptAll(a).agg(F.count(F.lit(1)).alias("only_right"))
    return left.join(F.broadcast(right)).select(F.lit(name).alias("what"), "only_left", "only_right")


@query("modes_equal", "SELECT * FROM (VALUES ('second_order', 0::BIGINT, 0::BIGINT), ('alias', 0::BIGINT, 0::BIGINT)) t(what, only_left, only_right)")
def modes_equal(spark, sf):
    """Shuffled supersteps and the broadcast kernel give the same log, row for row."""
    g = C.supply(spark, sf).cached()
    second = [W.return_inout_walk(g, 0.5, 2.0, 2, weighted=True, mode=m, trials_per_round=4).log for m in ("broadcast", "shuffle")]
    alias = [W.fixed_length_walk(g, 3, weighted=True, mode=m).log for m in ("broadcast", "shuffle")]
    return union([difference("second_order", *second), difference("alias", *alias)])


@query("tail_mode_equal", "SELECT 'tail' AS what, 0::BIGINT AS only_left, 0::BIGINT AS only_right")
def tail_mode_equal(spark, sf):
    g = C.supply(spark, sf).cached()
    spec = S.geometric((149, 1000), cap=6)
    return difference("tail", *[W.walk(g, spec, mode="shuffle", tail_threshold=t).log for t in (0, 4000)])


@query("speculative_trials_equal", "SELECT 'trials' AS what, 0::BIGINT AS only_left, 0::BIGINT AS only_right")
def speculative_trials_equal(spark, sf):
    """Eight darts a round instead of two: the same log in fewer rounds."""
    g = C.supply(spark, sf)
    spec = S.return_inout(0.5, 2.0, 2, weighted=True)
    return difference("trials", *[W.walk(g, spec, mode="shuffle", trials_per_round=k).log for k in (2, 8)])


@query("stop_reasons", f"{O.with_(RETAIL, *BASE, O.static_walk(40, stop=(149, 1000)))} SELECT reason, count(*) AS walkers, max(steps) AS longest FROM (SELECT walker, max(step) AS steps, CASE WHEN max(ended) = 1 THEN 'coin' ELSE 'length' END AS reason FROM walk GROUP BY 1) GROUP BY 1")
def stop_reasons(spark, sf):
    stops = W.geometric_walk(C.retail(spark, sf), (149, 1000), cap=40).stops
    return stops.groupBy("reason").agg(F.count(F.lit(1)).alias("walkers"), F.max("steps").cast("long").alias("longest"))


@query("bounded_trials_fallback", f"{O.with_(O.hash_typed('retail'), *BASE, O.bounded_walk(4, SCHEMES, 2))} {TYPED}")
def bounded_trials(spark, sf):
    """Two darts, then a scan: the walk ends, and its law is the same."""
    return moves_of(W.walk(C.retyped(C.retail(spark, sf)), S.typed(SCHEMES, 4), max_trials=2))


@query("bfs_recursive_sql", f"{O.with_(O.GRAPHS['turns'], 'b AS (SELECT 0::BIGINT AS v, 0 AS level UNION SELECT e.dst, b.level + 1 FROM b JOIN edges e ON e.src = b.v WHERE b.level < 4)')} SELECT v, min(level) AS level FROM b GROUP BY v")
def bfs_recursive(spark, sf):
    """Spark's own recursive query, for graphs of a few edges."""
    C.turns(spark, sf).edges.createOrReplaceTempView("turn_edges")
    return spark.sql("WITH RECURSIVE b(v, level) AS (SELECT 0L, 0 UNION ALL SELECT e.dst, b.level + 1 FROM b JOIN turn_edges e ON e.src = b.v WHERE b.level < 4) SELECT v, min(level) AS level FROM b GROUP BY v")


ORDER_DAYS = O.undirected("SELECT o_custkey * 2 AS src, o_orderkey * 2 + 1 AS dst, (date_diff('day', DATE '1990-01-01', o_orderdate::DATE) + 1)::BIGINT AS w, 0 AS etype FROM orders")
IN_TIME = f"""walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, v AS cur, 0::BIGINT AS day, true AS moved FROM starts UNION ALL
  SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN dst ELSE cur END, CASE WHEN ok THEN w ELSE day END, ok FROM (
    SELECT t.walker, t.step, t.trial, t.cur, t.day, s.dst, s.w, {O.d(1)}::DOUBLE < (CASE WHEN s.w >= t.day THEN 1.0 ELSE 0.25 END)::DOUBLE * {O.M} AS ok
    FROM walk t {O.candidate("uniform")} WHERE t.step < 3))"""


@query("time_respecting_walk", f"{O.with_(ORDER_DAYS, *BASE, IN_TIME)} SELECT walker, step, cur AS v FROM walk WHERE moved")
def time_respecting(spark, sf):
    """Prefers orders no older than the last one: a dynamic factor over an edge attribute and state."""
    o = load_table(spark, sf, "orders").select((F.col("o_custkey") * 2).alias("src"), (F.col("o_orderkey") * 2 + 1).alias("dst"), (F.datediff("o_orderdate", F.lit("1990-01-01").cast("date")) + 1).cast("long").alias("w"), F.lit(0).alias("etype"))
    spec = S.WalkSpec("custom", dynamic=lambda: F.when(F.col("w") >= F.col("day"), 1.0).otherwise(0.25), upper=1.0, length=3, init={"day": lambda: F.lit(0).cast("long")}, update={"day": lambda: F.col("w")})
    return moves_of(W.custom_walk(G.WalkGraph.from_edges(o).cached(), spec, trials_per_round=6))


# --- Walks of the user's own ------------------------------------------------------------------


def common_neighbour_spec(g: G.WalkGraph, length: int) -> S.WalkSpec:
    """Prefers candidates that share a neighbour with the previous vertex."""
    e = g.edges.select("src", "dst")
    pairs = e.join(e.select(F.col("src").alias("dst"), F.col("dst").alias("far")), "dst").select(F.col("src").alias("qa"), F.col("far").alias("qb")).distinct().withColumn("answer", F.lit(1.0))
    return S.WalkSpec("custom", dynamic=lambda: F.when(F.col("prev") < 0, 2.0).when(F.col("answer") > 0, 2.0).otherwise(1.0), upper=2.0, lower=1.0, use_floor=True, order=2, query=S.StateQuery(lambda: F.col("prev"), lambda: F.col("dst"), pairs), length=length)


CUSTOM = f"""walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, -1::BIGINT AS prev, v AS cur, true AS moved FROM starts UNION ALL
  SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN cur ELSE prev END, CASE WHEN ok THEN dst ELSE cur END, ok FROM (
    SELECT *, h1::DOUBLE * 2 < (CASE WHEN prev < 0 OR (near AND dst <> prev) THEN 2.0 ELSE 1.0 END)::DOUBLE * {O.M} AS ok FROM (
      SELECT t.*, s.dst, n.qa IS NOT NULL AS near, {O.d(1)} AS h1 FROM walk t {O.candidate('uniform')} LEFT JOIN nb n ON n.qa = t.prev AND n.qb = s.dst WHERE t.step < 3)))"""


@query("custom_walk_common_neighbours", f"{O.with_(O.GRAPHS['supply'], *BASE, 'nb AS (SELECT DISTINCT a.src AS qa, b.dst AS qb FROM edges a JOIN edges b ON b.src = a.dst)', CUSTOM)} SELECT walker, step, cur AS v FROM walk WHERE moved")
def custom_walk(spark, sf):
    g = C.supply(spark, sf).cached()
    return moves_of(W.custom_walk(g, common_neighbour_spec(g, 3), trials_per_round=4))


def third_order_spec(length: int) -> S.WalkSpec:
    """Halves the chance of a candidate that was visited one or two steps before."""
    seen = lambda: (F.col("dst") == F.col("prev")) | (F.col("dst") == F.col("older"))
    return S.WalkSpec("custom", order=3, dynamic=lambda: F.when(seen(), 0.5).otherwise(1.0), upper=1.0, lower=0.5, use_floor=True, length=length, init={"older": lambda: F.lit(-1).cast("long")}, update={"older": lambda: F.col("prev")})


THIRD = f"""walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, -1::BIGINT AS older, -1::BIGINT AS prev, v AS cur, true AS moved FROM starts UNION ALL
  SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN prev ELSE older END, CASE WHEN ok THEN cur ELSE prev END, CASE WHEN ok THEN dst ELSE cur END, ok FROM (
    SELECT *, h1::DOUBLE < (CASE WHEN dst = prev OR dst = older THEN 0.5 ELSE 1.0 END)::DOUBLE * {O.M} AS ok FROM (
      SELECT t.*, s.dst, {O.d(1)} AS h1 FROM walk t {O.candidate('uniform')} WHERE t.step < 4)))"""


@query("third_order_walk", f"{O.with_(O.GRAPHS['supply'], *BASE, THIRD)} SELECT walker, step, cur AS v FROM walk WHERE moved")
def third_order(spark, sf):
    return moves_of(W.custom_walk(C.supply(spark, sf), third_order_spec(4)))


@query("walk_with_condition", f"{O.with_(O.GRAPHS['supply'], *BASE, O.static_walk(4).replace('AND t.ended = 0', 'AND NOT (t.step > 0 AND t.cur % 10 = 0)'))} {STATIC}")
def with_condition(spark, sf):
    spec = S.WalkSpec("custom", length=4, condition=lambda: (F.col("step") > 0) & (F.col("cur") % 10 == 0))
    return moves_of(W.custom_walk(C.supply(spark, sf), spec))


@query("capped_walk_bias", f"""{O.with_(RETAIL)} SELECT round(avg(tv), 6) AS mean_tv, round(max(tv), 6) AS max_tv FROM (
  SELECT src, sum(abs(1.0::DOUBLE / deg - CASE WHEN turn <= 30 THEN 1.0::DOUBLE / least(deg, 30) ELSE 0 END)) / 2 AS tv FROM (
    SELECT src, count(*) OVER (PARTITION BY src) AS deg, row_number() OVER (PARTITION BY src ORDER BY dst, etype) AS turn FROM edges) GROUP BY src)""")
def capped_bias(spark, sf):
    """Total variation between the true static law and that of a graph capped at 30 neighbours."""
    g = C.retail(spark, sf)
    law, cut = theory.static_law(g), theory.static_law(baselines.capped(g, 30)).withColumnRenamed("prob", "capped")
    both = law.join(cut, ["cur", "dst"], "left").fillna(0.0, ["capped"])
    return both.groupBy("cur").agg((F.sum(F.abs(F.col("prob") - F.col("capped"))) / 2).alias("tv")).agg(F.round(F.avg("tv"), 6).alias("mean_tv"), F.round(F.max("tv"), 6).alias("max_tv"))


@query("law_exactness")
def law_exactness(spark, sf):
    """Distance of 40,000 sampled second-order steps from one state to the exact law."""
    g = toy_graph(spark).cached()
    starts = spark.range(40_000).select(F.col("id").alias("walker"), F.lit(5).cast("long").alias("start"))
    by = Window.partitionBy("walker").orderBy("step")
    rows = W.return_inout_walk(g, 0.5, 2.0, 2, starts=starts).moves.withColumns({"cur": F.lag("v", 1).over(by), "prev": F.lag("v", 2).over(by)}).filter("prev is not null").select("prev", "cur", F.col("v").alias("dst"))
    return cost.law_distance(rows, theory.second_order_law(g, 0.5, 2.0))




# --- Surface: operators around the methods -----------------------------------------------------


@query("udtf_walk", f"{O.with_(O.GRAPHS['turns'], O.VERTICES, 'starts AS (SELECT row_number() OVER (ORDER BY v) - 1 AS walker, v FROM vx)', O.static_walk(6))} {STATIC}")
def udtf_walk(spark, sf):
    from sparkwalk.functions.sql_surface import register_functions

    register_functions(spark)
    C.turns(spark, sf).edges.createOrReplaceTempView("turn_edges")
    return spark.sql("SELECT walker, CAST(step AS BIGINT) AS step, v FROM random_walk(TABLE(turn_edges), 'fixed', 6, 42)")


@query("sql_draw", f"SELECT event_id AS walker, {draw_sql(42, 'event_id', '3', '1', '0')} AS h FROM events")
def sql_draw(spark, sf):
    from sparkwalk.functions.sql_surface import register_functions

    register_functions(spark)
    load_table(spark, sf, "events").createOrReplaceTempView("drawing_events")
    return spark.sql("SELECT event_id AS walker, walk_draw(42, event_id, 3, 1, 0) AS h FROM drawing_events")


@query("walk_starts_source", f"{O.with_(O.GRAPHS['supply'], *BASE)} SELECT i AS walker, v AS start FROM range(3000) r(i) JOIN starts ON walker = i % (SELECT count(*) FROM vx)")
def starts_source(spark, sf):
    """Requests of the source, by rank, at the vertices of a given graph."""
    from sparkwalk.sources import walk_source

    walk_source.register(spark)
    g = C.supply(spark, sf)
    asked = spark.read.format("walk_starts").options(vertices=str(g.vertices.count()), walkers="3000").load()
    return asked.join(G.ranked_vertices(g), asked["start"] == F.col("rank")).select("walker", F.col("v").alias("start"))


@query("json_props", "SELECT (props ->> '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
def json_props(spark, sf):
    return load_table(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("asof_state", """SELECT e.event_id, p.last_purchase FROM events e LEFT JOIN LATERAL (
  SELECT max(x.ts) AS last_purchase FROM events x WHERE x.user_id = e.user_id AND x.event_type = 'purchase' AND x.ts <= e.ts) p ON true WHERE e.event_type = 'view'""")
def asof_state(spark, sf):
    """The last purchase at or before each view: one sorted pass over a user's events."""
    ev = load_table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).over(w)
    return ev.withColumn("last_purchase", last).filter("event_type = 'view'").select("event_id", "last_purchase")


@query("walk_set_ops", f"""{O.with_(*FIVE)} SELECT 'both' AS part, count(*) AS n FROM (SELECT DISTINCT cur FROM walk WHERE step = 1 INTERSECT SELECT DISTINCT cur FROM walk WHERE step = 3)
  UNION ALL SELECT 'first_only', count(*) FROM (SELECT DISTINCT cur FROM walk WHERE step = 1 EXCEPT SELECT DISTINCT cur FROM walk WHERE step = 3)""")
def walk_set_ops(spark, sf):
    m = supply_walk(spark, sf)
    a, b = m.filter("step = 1").select("v"), m.filter("step = 3").select("v")
    return union([f.agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("part"), "n") for n, f in (("both", a.intersect(b)), ("first_only", a.subtract(b)))])


@query("rollup_costs", f"""SELECT coalesce(step, -1) AS step, count(*) AS moves, sum(t)::BIGINT AS trials FROM (SELECT CASE WHEN moved THEN step - 1 ELSE step END AS step, walker, count(*) AS t FROM (
  {O.with_(RETAIL, *BASE, O.second_order_walk(3, 2, 0.5))} SELECT * FROM walk WHERE step > 0 OR trial > 0) GROUP BY 1, 2) GROUP BY ROLLUP (step)""")
def rollup_costs(spark, sf):
    ledger = W.return_inout_walk(C.retail(spark, sf), 2.0, 0.5, 3).ledger
    return ledger.rollup("step").agg(F.count(F.lit(1)).alias("moves"), F.sum("trials").cast("long").alias("trials")).withColumn("step", F.coalesce(F.col("step").cast("long"), F.lit(-1).cast("long")))


@query("pivot_costs", f"SELECT variant, max(evals) FILTER (WHERE p = 2) AS low_p, max(evals) FILTER (WHERE p = 0.5) AS high_p FROM ({ablation_sql([(n, p, q, {'floor': f}) for n, p, q, f in FLOOR])}) GROUP BY variant")
def pivot_costs(spark, sf):
    rows = QUERIES["floor_ablation"](spark, sf).withColumn("setting", F.when(F.col("p") == 2, "low_p").when(F.col("p") == 0.5, "high_p"))
    return rows.groupBy("variant").pivot("setting", ["low_p", "high_p"]).agg(F.max("evals"))


@query("tumbling_degrees", "SELECT date_trunc('hour', ts) AS start, user_id, count(*) AS deg FROM events GROUP BY 1, 2")
def tumbling_degrees(spark, sf):
    from sparkwalk.streaming.stream import windowed_degrees

    events = load_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return windowed_degrees(events).select(F.col("start").cast("timestamp_ntz").alias("start"), "user_id", "deg")


@query("stream_equals_batch", "SELECT 'windows' AS what, 0::BIGINT AS only_left, 0::BIGINT AS only_right")
def stream_equals_batch(spark, sf):
    """Windowed counts of a stream read to its end, against the same counts in one batch."""
    import uuid

    from sparkwalk.plans.lineage import shared_dir
    from sparkwalk.streaming.stream import event_stream, windowed_degrees, written_batches

    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex[:10]}"
    load_table(spark, sf, "events").repartitionByRange(3, "ts").write.parquet(f"{base}/in")
    counts = windowed_degrees(event_stream(spark, f"{base}/in", 3), late="1000 days")
    run = written_batches(counts, f"{base}/out").outputMode("update").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    final = spark.read.schema(counts.schema).parquet(f"{base}/out/*").groupBy("start", "end", "user_id").agg(F.max("deg").alias("deg"))
    whole = windowed_degrees(load_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    return difference("windows", final, whole)


# --- More of the methods ------------------------------------------------------------------------


@query("two_phase_dynamic", f"""{O.with_(O.GRAPHS['supply'], *BASE, O.two_phase_dynamic_walk(3, _pd_mass()))} SELECT walker, step, cur AS v, evals FROM walk""")
def two_phase_dynamic(spark, sf):
    run = baselines.two_phase_dynamic(C.supply(spark, sf), S.return_inout(2.0, 0.5, 3))
    return run.select("walker", F.col("step").cast("long").alias("step"), "v", "evals")


def _roles_envelope_sql() -> str:
    one = lambda name, top: _roles_sql(0.5, 2.0, f"'{name}' AS variant, round(({top}) / bars, 9) AS trials, round(1 - bars / ({top}), 9) AS white")
    return f"{O.with_(O.GRAPHS['turns'])} {one('tall', '2 * n')} UNION ALL {one('folded', 'n + 1')}"


@query("folded_envelope_toy", _roles_envelope_sql())
def folded_envelope_toy(spark, sf):
    """The return bar of 2 makes the envelope 2; folded, it is 1 with an appendix of 1. States of the graph of roles."""
    g = C.turns(spark, sf)
    return union([theory.expected_trials(g, 0.5, 2.0, fold=f).select("prev", "cur", F.lit(n).alias("variant"), F.round("trials", 9).alias("trials"), F.round("white", 9).alias("white")) for n, f in (("tall", False), ("folded", True))])


VERTEX_ENVELOPE = f"""top AS (SELECT src AS v, max(w) AS mw FROM edges GROUP BY 1), walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, v AS cur, true AS moved, 0 AS pre FROM starts UNION ALL
  SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN dst ELSE cur END, ok, pre::INT FROM (
    SELECT t.walker, t.step, t.trial, t.cur, s.dst, {O.d(1)}::DOUBLE * m.mw < s.w * {O.M}::DOUBLE AS ok, {O.d(1)}::DOUBLE * m.mw < {O.M}::DOUBLE AS pre
    FROM walk t {O.candidate('uniform')} JOIN top m ON m.v = t.cur WHERE t.step < 4))"""


def vertex_envelope_spec(length: int) -> S.WalkSpec:
    """Edges by weight, as heights of even bars: each vertex has its own envelope, its largest weight."""
    return S.WalkSpec("custom", dynamic=lambda: F.col("w").cast("double"), upper=lambda: F.col("wmax").cast("double"), lower=lambda: F.lit(1.0), use_floor=True, length=length)


@query("vertex_envelope_walk", f"{O.with_(O.GRAPHS['supply'], *BASE, VERTEX_ENVELOPE)} SELECT walker, step, cur AS v FROM walk WHERE moved")
def vertex_envelope(spark, sf):
    return moves_of(W.custom_walk(C.supply(spark, sf), vertex_envelope_spec(4), trials_per_round=16))


def two_outliers_spec(length: int) -> S.WalkSpec:
    """Four times the chance for the way back, three times for the walk's start, where an edge leads
    there: that one's width is an estimate, and its edge is looked up."""
    home = lambda: F.when((F.col("home") != F.col("prev")) & (F.col("home") != F.col("cur")), F.col("home"))
    cases = (S.OutlierCase(lambda: F.col("prev"), 4.0, lambda: F.lit(1)), S.OutlierCase(home, 3.0, lambda: F.lit(1), "lookup"))
    law = lambda: F.when(F.col("dst") == F.col("prev"), 4.0).when(F.col("dst") == F.col("home"), 3.0).otherwise(1.0)
    return S.WalkSpec("custom", dynamic=lambda: F.lit(1.0), law=law, upper=1.0, outliers=cases, fold_outliers=True, length=length, init={"home": lambda: F.col("cur")}, update={"home": lambda: F.col("home")})


TWO_OUTLIERS = f"""walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, -1::BIGINT AS prev, v AS cur, v AS home, true AS moved FROM starts UNION ALL
  SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN cur ELSE prev END, CASE WHEN ok THEN dst ELSE cur END, home, ok FROM (
    SELECT walker, step, trial, prev, cur, home, CASE WHEN spot < deg * {O.M}::DOUBLE THEN dst WHEN spot < (deg + a1) * {O.M}::DOUBLE THEN prev ELSE home END AS dst,
      spot < (deg + a1) * {O.M}::DOUBLE OR (linked AND h1::DOUBLE * 2 < 2 * {O.M}::DOUBLE) AS ok FROM (
      SELECT *, {O.d(4).replace('t.', '')}::DOUBLE * (deg + a1 + a2) AS spot FROM (
        SELECT t.walker, t.step, t.trial, t.prev, t.cur, t.home, s.dst, x.deg::DOUBLE AS deg, {O.d(1)} AS h1, e.src IS NOT NULL AS linked,
          CASE WHEN t.prev >= 0 THEN 3.0 ELSE 0.0 END::DOUBLE AS a1, CASE WHEN t.home <> t.prev AND t.home <> t.cur THEN 2.0 ELSE 0.0 END::DOUBLE AS a2
        FROM walk t {O.candidate('uniform')} LEFT JOIN edges e ON e.src = t.cur AND e.dst = t.home WHERE t.step < 4))))"""


@query("two_outliers_walk", f"{O.with_(RETAIL, *BASE, TWO_OUTLIERS)} SELECT walker, step, cur AS v FROM walk WHERE moved")
def two_outliers(spark, sf):
    return moves_of(W.custom_walk(C.retail(spark, sf), two_outliers_spec(4)))


@query("query_messages_per_round", f"""SELECT step, count(*) FILTER (WHERE ok) AS moves, sum(ask)::BIGINT AS queries, (sum(ask) * 2 + count(*) FILTER (WHERE ok))::BIGINT AS messages FROM (
  SELECT CASE WHEN moved THEN step - 1 ELSE step END AS step, moved AS ok, ask FROM ({O.with_(RETAIL, *BASE, O.second_order_walk(T, 2, 0.5))} SELECT * FROM walk WHERE step > 0 OR trial > 0)) GROUP BY 1""")
def query_messages_per_round(spark, sf):
    ledger = W.return_inout_walk(C.retail(spark, sf), 2.0, 0.5, T).ledger
    return cost.queries_by_step(ledger).withColumn("step", F.col("step").cast("long"))


@query("alias_table_rows", ORACLES["alias_table_supply"])
def alias_rows(spark, sf):
    return G.alias_of_rows(C.supply(spark, sf)).select("v", F.col("slot").cast("long"), "cut", F.col("alt_slot").cast("long"))


PICK = (draw_sql(42, "v", "0", "0", "0"), draw_sql(42, "v", "0", "0", "2"))


@query("alias_pick_slots", f"""{O.with_(O.GRAPHS['supply'], O.VERTICES, O.ALIAS)} SELECT v, CASE WHEN ({PICK[1]} * wsum) // {O.M} < cut THEN slot ELSE alt_slot END AS slot
  FROM alias WHERE slot = ({PICK[0]} * deg) // {O.M}""")
def alias_pick_slots(spark, sf):
    """A first draw of every vertex by the vectorised function over packed tables."""
    from sparkwalk.functions.counter_rng import draw_expr
    from sparkwalk.functions.sql_surface import alias_pick

    built = G.alias_of_rows(C.supply(spark, sf)).groupBy("v").agg(F.array_sort(F.collect_list(F.struct("slot", "cut", "alt_slot"))).alias("t"))
    draws = [draw_expr(42, F.col("v"), F.lit(0), F.lit(0), F.lit(lane)) for lane in (0, 2)]
    total = C.supply(spark, sf).vertices.select("v", "wsum")
    rows = built.join(total, "v").select("v", F.transform("t", lambda x: x["cut"]).alias("cuts"), F.transform("t", lambda x: x["alt_slot"].cast("long")).alias("alts"), "wsum", draws[0].alias("h1"), draws[1].alias("h2"))
    return rows.select("v", alias_pick("cuts", "alts", "wsum", "h1", "h2").alias("slot"))


@query("cooccurrence", f"{O.with_(*FIVE)} SELECT a.cur AS a, b.cur AS b, count(*) AS n FROM walk a JOIN walk b ON a.walker = b.walker AND abs(a.step - b.step) BETWEEN 1 AND 2 AND a.cur < b.cur GROUP BY 1, 2")
def cooccurrence(spark, sf):
    return uses.cooccurrence(supply_walk(spark, sf), 2)


@query("predicted_links", f"""{O.with_(*FIVE, "co AS (SELECT a.cur AS a, b.cur AS b, count(*) AS n FROM walk a JOIN walk b ON a.walker = b.walker AND abs(a.step - b.step) BETWEEN 1 AND 2 AND a.cur < b.cur GROUP BY 1, 2)", "vs AS (SELECT cur AS v, count(*) AS visits FROM walk GROUP BY 1)")}
  SELECT a, b, round(n / sqrt((x.visits * y.visits)::DOUBLE), 9) AS score FROM co JOIN vs x ON x.v = a JOIN vs y ON y.v = b WHERE NOT EXISTS (SELECT 1 FROM edges e WHERE e.src = a AND e.dst = b) ORDER BY score DESC, a, b LIMIT 50""")
def predicted_links(spark, sf):
    g = C.supply(spark, sf)
    return uses.predicted_links(W.fixed_length_walk(g, 5).moves, g.edges, 50, 2)


@query("collected_endpoints", f"{O.with_(*GEO)} SELECT v, count(*) AS n FROM (SELECT walker, arg_max(cur, step) AS v FROM walk GROUP BY 1) GROUP BY 1")
def collected_endpoints(spark, sf):
    return W.geometric_walk(C.supply(spark, sf), (149, 1000), cap=20, collect="endpoints").statistic


@query("partition_balance", f"{O.with_(RETAIL, O.VERTICES, PARTS)} SELECT round(max(load) / avg(load), 6) AS imbalance FROM (SELECT part, sum(1 + deg) AS load FROM pt GROUP BY part)")
def partition_balance(spark, sf):
    return cost.partition_balance(G.partition_load(C.retail(spark, sf), 8)).select(F.round("imbalance", 6).alias("imbalance"))


@query("white_area_supply", f"""{O.with_(O.GRAPHS['supply'])} SELECT round(avg(1 - bars / (2.0::DOUBLE * deg)), 6) AS waste FROM (
  SELECT count(*) AS deg, sum(CASE WHEN e.dst = s.src THEN 0.5 WHEN a.src IS NOT NULL THEN 1.0 ELSE 2.0 END::DOUBLE) AS bars
  FROM edges s JOIN edges e ON e.src = s.dst LEFT JOIN edges a ON a.src = s.src AND a.dst = e.dst GROUP BY s.src, s.dst)""")
def white_area_supply(spark, sf):
    bars = theory.second_order_states(C.supply(spark, sf), 2.0, 0.5)
    states = bars.groupBy("prev", "cur").agg((F.count(F.lit(1)) * 2.0).alias("envelope"), F.sum(F.col("width") * F.col("height")).alias("bars"))
    return cost.white_area(states).agg(F.round(F.avg("waste"), 6).alias("waste"))


@query("topk_targets", f"""{O.with_(O.GRAPHS['sessions'])} SELECT src, rank, dst, w FROM (SELECT src, dst, w, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS rank FROM edges) WHERE rank <= 3""")
def topk_targets(spark, sf):
    best = Window.partitionBy("src").orderBy(F.desc("w"), "dst")
    return C.sessions(spark, sf).edges.withColumn("rank", F.row_number().over(best)).filter("rank <= 3").select("src", F.col("rank").cast("long").alias("rank"), "dst", "w")


@query("ablation_unpivot", f"SELECT variant, measure, n FROM ({ablation_sql([(n, 0.5, 2, {'floor': f, 'fold': o}) for n, f, o in OUTLIER])}) UNPIVOT (n FOR measure IN (moves, trials, evals))")
def ablation_unpivot(spark, sf):
    return QUERIES["outlier_ablation"](spark, sf).unpivot("variant", ["moves", "trials", "evals"], "measure", "n")


@query("walker_sample", f"""{O.with_(RETAIL, *BASE)} SELECT walker, s.v AS start FROM starts s JOIN vx ON vx.v = s.v
  WHERE {draw_sql(42, 'walker', '0', '0', '6')} * 100 < {O.M}::BIGINT * CASE WHEN vx.deg >= 300 THEN 100 WHEN vx.deg >= 100 THEN 50 ELSE 10 END""")
def walker_sample(spark, sf):
    """Walkers by degree class of their start: all of the hubs, fewer of the others; drawn, so reruns agree."""
    from sparkwalk.functions.counter_rng import MODULUS, draw_expr

    g = C.retail(spark, sf)
    share = F.when(F.col("deg") >= 300, 100).when(F.col("deg") >= 100, 50).otherwise(10)
    rows = W.place(g).join(g.vertices.select(F.col("v").alias("start"), "deg").hint("shuffle_hash"), "start")
    return rows.withColumn("h", draw_expr(42, F.col("walker"), F.lit(0), F.lit(0), F.lit(6))).filter(F.col("h") * 100 < F.lit(MODULUS).cast("long") * share).select("walker", "start")


@query("ledger_grouping_sets", f"""SELECT coalesce(step, -1) AS step, coalesce(trials, -1) AS trials, count(*) AS moves FROM (SELECT CASE WHEN moved THEN step - 1 ELSE step END AS step, walker, count(*) AS trials FROM (
  {O.with_(RETAIL, *BASE, O.second_order_walk(3, 2, 0.5))} SELECT * FROM walk WHERE step > 0 OR trial > 0) GROUP BY 1, 2) GROUP BY GROUPING SETS ((step), (trials), ())""")
def ledger_grouping_sets(spark, sf):
    W.return_inout_walk(C.retail(spark, sf), 2.0, 0.5, 3).ledger.createOrReplaceTempView("ledger_rows")
    return spark.sql("SELECT CAST(coalesce(step, -1) AS BIGINT) AS step, CAST(coalesce(trials, -1) AS BIGINT) AS trials, count(*) AS moves FROM ledger_rows GROUP BY GROUPING SETS ((step), (trials), ())")


@query("session_edges", "SELECT event_type, user_id AS src, nxt AS dst, count(*) AS n FROM (SELECT event_type, user_id, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt <> user_id GROUP BY 1, 2, 3")
def session_edges(spark, sf):
    """Edges between successive users of an event type, from a stream that is read to its end."""
    import uuid

    from sparkwalk.plans.lineage import shared_dir
    from sparkwalk.streaming.stream import event_stream
    from sparkwalk.streaming.stream import session_edges as edges_of

    base, name = f"{shared_dir(spark)}/sessions-{uuid.uuid4().hex[:10]}", f"e{uuid.uuid4().hex[:10]}"
    load_table(spark, sf, "events").orderBy("ts", "event_id").coalesce(1).write.parquet(f"{base}/in")
    run = edges_of(event_stream(spark, f"{base}/in")).writeStream.outputMode("append").format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.parquet(f"{base}/out").groupBy("event_type", "src", "dst").agg(F.count(F.lit(1)).alias("n"))


@query("options_equal", "SELECT what, 0::BIGINT AS only_left, 0::BIGINT AS only_right FROM (VALUES ('scan'), ('stratified'), ('bounded'), ('dedup')) t(what)")
def options_equal(spark, sf):
    """Full scan, typed slots and bounded trials in both modes, and queries asked once or each."""
    g = C.supply(spark, sf)
    kinds = C.retyped(g)
    modes = ("broadcast", "shuffle")
    rows = [difference("scan", *[W.walk(g, S.return_inout(2.0, 0.5, 2), full_scan=True, mode=m).log for m in modes])]
    rows.append(difference("stratified", *[W.typed_walk(kinds, SCHEMES, 3, strategy="stratified", mode=m).log for m in modes]))
    rows.append(difference("bounded", *[W.walk(kinds, S.typed(SCHEMES, 2), max_trials=2, mode=m).log for m in modes]))
    rows.append(difference("dedup", *[W.return_inout_walk(g, 2.0, 0.5, 2, mode="shuffle", dedup_queries=d).log for d in (False, True)]))
    return union(rows)
