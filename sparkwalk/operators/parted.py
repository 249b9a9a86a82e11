"""What walkers do at a part of a graph: draw edges, answer queries, scan, all as numpy vectors.

Draws are those of the other modes, so all give the same rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import COIN, GROUP, MODULUS, SCAN, SLOT, draw_np
from sparkwalk.operators.kernel import Plan, alias_row
from sparkwalk.plans.lineage import erased, written
from sparkwalk.plans.parts import Block, Parts, pack_lists, unpack_lists
from sparkwalk.plans.spec import WalkSpec, scan_scale

M = np.int64(MODULUS)
FAN_EDGES = 1 << 20  # out-edges that a scan lays out at once
TRIALS = 4  # darts that a walker throws in one visit to its part


def _numbers(t: pa.Table, *names: str) -> list[np.ndarray]:
    return [t.column(c).to_numpy() for c in names]


def _one(x: pa.ChunkedArray) -> pa.Array:
    return x.chunk(0) if x.num_chunks == 1 else pa.concat_arrays(x.chunks)


def schema_of(df: DataFrame) -> str:
    return ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields)


def throws(parts: Parts, walkers: DataFrame, sampler: str, seed: int, trials: int = 1) -> DataFrame:
    """Adds deg, wsum and wmax of each walker's vertex and the edges (dst, w, etype) of its next
    `trials` darts, a row each: `nth` is the dart's number, `trial` the first one's. A vertex
    without edges to draw gives one row with none."""

    def work(g: Block, t: pa.Table) -> pa.Table:
        t = t.take(np.repeat(np.arange(t.num_rows), trials)) if trials > 1 else t
        walker, step, cur, trial = _numbers(t, "walker", "step", "cur", "trial")
        nth = trial + np.tile(np.arange(trials), len(cur) // trials)
        lo, deg, wsum = g.facts(cur)
        wmax = np.zeros(len(cur), dtype=np.int64)
        edge = np.zeros(len(cur), dtype=np.int64)
        here = (deg > 0) & ((wsum > 0) | (sampler == "uniform"))
        own = np.flatnonzero(here)
        if len(own):
            most = np.maximum.reduceat(g.w, g.off[:-1])
            wmax[deg > 0] = most[g.find(cur[deg > 0])[0]]
            edge[own] = drawn_edges(g, sampler, seed, *(x[own] for x in (walker, step, nth, cur, lo, deg, wsum)))
        kept = here | (nth == trial)
        dst, w, etype = (pa.array(x[edge] if len(x) else np.zeros(len(edge), dtype=x.dtype), mask=~here) for x in (g.dst, g.w, g.etype))
        for name, x in (("deg", pa.array(deg.astype(np.int32))), ("wsum", pa.array(wsum)), ("wmax", pa.array(wmax)), ("nth", pa.array(nth.astype(np.int32))), ("dst", dst), ("w", w), ("etype", etype)):
            t = t.append_column(name, x)
        return t.filter(pa.array(kept))

    return parts.visit(walkers, "cur", work, schema_of(walkers) + ", deg int, wsum bigint, wmax bigint, nth int, dst bigint, w bigint, etype int")


def drawn_edges(g: Block, sampler: str, seed: int, walker, step, trial, cur, lo, deg, wsum) -> np.ndarray:
    """Edges of the block that darts hit, by the static factor."""
    h = draw_np(seed, walker, step, trial, SLOT)
    if sampler == "prefix":
        return np.searchsorted(g.before()[1:], (h * wsum) // M + g.before()[lo], "right")
    edge = lo + (h * deg) // M
    if sampler == "alias":
        edge = _aliased(g, cur, edge, lo, (draw_np(seed, walker, step, trial, COIN) * wsum) // M)
    return edge


def _aliased(g: Block, v: np.ndarray, edge: np.ndarray, lo: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Of each drawn slot its own edge or its partner's; tables of the vertices that are asked for."""
    cut, alt = np.zeros(len(g.dst), dtype=np.int64), np.arange(len(g.dst))
    for at in np.unique(g.find(v)[0]):
        a, b = g.off[at], g.off[at + 1]
        cut[a:b], own = alias_row(g.w[a:b])
        alt[a:b] = own + a
    return np.where(t < cut[edge], edge, alt[edge])


def found(parts: Parts, rows: DataFrame, at: str, to: str, w: str, etype: str) -> DataFrame:
    """Adds the weight and type of the edge (at, to), null where there is none."""

    def work(g: Block, t: pa.Table) -> pa.Table:
        where, there = (t.column(c).fill_null(-1).to_numpy() for c in (at, to))
        edge = g.edge_at(where, there)
        for name, x in ((w, g.w), (etype, g.etype)):
            t = t.append_column(name, pa.array(x[edge] if len(x) else np.zeros(len(edge), dtype=x.dtype), mask=edge < 0))
        return t

    asked = rows.withColumn("_at", F.coalesce(at, F.lit(-1).cast("long")))
    return parts.visit(asked, "_at", work, f"{schema_of(asked)}, {w} bigint, {etype} int").drop("_at")


# --- Scans ------------------------------------------------------------------------------------


def can_scan(spec: WalkSpec, plan: Plan | None) -> bool:
    """Built-in laws whose heights are whole multiples of a common part."""
    return plan is not None and plan.kind in ("static", "second") and (plan.kind == "static" or scan_scale(plan.p, plan.q) is not None)


def _fans(g: Block, plan: Plan, t: pa.Table) -> Iterator[tuple]:
    """Walkers in chunks, with all their out-edges: (rows, owner, edge, mass, first edge of each, deg)."""
    cur, prev = _numbers(t, "cur", "prev")
    begin, deg, _ = g.facts(cur)
    upto = np.cumsum(deg)
    a = 0
    while a < len(cur):
        b = max(a + 1, int(np.searchsorted(upto, (upto[a - 1] if a else 0) + FAN_EDGES, "right")))
        own = deg[a:b]
        owner = np.repeat(np.arange(b - a), own)
        first = np.concatenate([[0], np.cumsum(own)])
        edge = np.arange(first[-1]) - first[owner] + begin[a:b][owner]
        mass = g.w[edge].astype(np.int64) if plan.weighted else np.ones(len(edge), dtype=np.int64)
        if plan.kind == "second":
            scale = scan_scale(plan.p, plan.q)
            before = prev[a:b][owner]
            near = _member(*unpack_lists(_one(t.column("near")).slice(a, b - a)), g.dst[edge], owner)
            mass = mass * np.where(before < 0, scale, np.where(g.dst[edge] == before, round(scale / plan.p), np.where(near, scale, round(scale / plan.q))))
        yield slice(a, b), owner, edge, mass, first, own
        a = b


def _member(values: np.ndarray, lens: np.ndarray, asked: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """Whether asked[i] is in the list of owner[i]."""
    if not len(values):
        return np.zeros(len(asked), dtype=bool)
    top = int(max(values.max(), asked.max(initial=0))) + 1
    if top * len(lens) >= 1 << 62:
        known = np.unique(values)
        at = np.minimum(np.searchsorted(known, asked), len(known) - 1)
        asked, values, top = np.where(known[at] == asked, at, len(known)), np.searchsorted(known, values), len(known) + 1
    keys = np.repeat(np.arange(len(lens)), lens) * np.int64(top) + values
    want = owner * np.int64(top) + asked
    return keys[np.minimum(np.searchsorted(keys, want), len(keys) - 1)] == want


def _scanned(plan: Plan, pick: Callable, g: Block, t: pa.Table) -> pa.Table:
    """Adds the picked edge (dst, w, etype; null: none), `seen` (out-edges) and, where a later step
    will ask for it, `next_near`, the destinations of the vertex."""
    chosen, degs, lists = [], [], []
    for rows, owner, edge, mass, first, deg in _fans(g, plan, t):
        walker, step = (x[rows] for x in _numbers(t, "walker", "step"))
        chosen.append(pick(g, walker, step, owner, edge, mass, first))
        degs.append(deg)
        later = (step + 1 < plan.length) & (plan.kind == "second")
        lists.append(pack_lists(g.dst[edge[later[owner]]], np.where(later, deg, 0)))
    at, deg = np.concatenate(chosen), np.concatenate(degs)
    none = at < 0
    for name, x in (("dst", g.dst), ("w", g.w), ("etype", g.etype)):
        t = t.append_column(name, pa.array(x[at] if len(x) else np.zeros(len(at), dtype=x.dtype), mask=none))
    return t.append_column("seen", pa.array(deg.astype(np.int32))).append_column("next_near", pa.chunked_array(lists))


def scans(parts: Parts, walkers: DataFrame, plan: Plan) -> DataFrame:
    """One exact step by evaluating every out-edge."""
    seed = plan.seed

    def pick(g, walker, step, owner, edge, mass, first):
        total = np.concatenate([[0], np.cumsum(mass)])
        own = total[first[1:]] - total[first[:-1]]
        t = (draw_np(seed, walker, step, 0, SCAN) * own) // M + total[first[:-1]]
        at = np.searchsorted(total[1:], t, "right")
        return np.where(own > 0, edge[np.minimum(at, len(edge) - 1)], -1) if len(edge) else np.full(len(walker), -1)

    return parts.visit(walkers, "cur", lambda g, t: _scanned(plan, pick, g, t), schema_of(walkers) + ", dst bigint, w bigint, etype int, seen int, next_near binary")


def two_phase_scans(parts: Parts, walkers: DataFrame, plan: Plan, n_groups: int) -> DataFrame:
    """One exact step: all out-edges are evaluated, a group of them is drawn by its mass, then an edge of it."""
    seed = plan.seed

    def pick(g, walker, step, owner, edge, mass, first):
        n = len(walker)
        if not len(edge):
            return np.full(n, -1)
        grp = np.mod(g.dst[edge], n_groups)
        masses = np.rint(np.bincount(owner * n_groups + grp, weights=mass, minlength=n * n_groups)).astype(np.int64).reshape(n, n_groups)
        hi = np.cumsum(masses, axis=1)
        some = hi[:, -1] > 0
        t = (draw_np(seed, walker, step, 0, GROUP) * hi[:, -1]) // M
        own = np.minimum((hi <= t[:, None]).sum(axis=1), n_groups - 1)
        inside = masses[np.arange(n), own]
        u = (draw_np(seed, walker, step, 0, SCAN) * inside) // M
        total = np.concatenate([[0], np.cumsum(np.where(grp == own[owner], mass, 0))])
        at = np.searchsorted(total[1:], u + total[first[:-1]], "right")
        return np.where(some, edge[np.minimum(at, len(edge) - 1)], -1)

    return parts.visit(walkers, "cur", lambda g, t: _scanned(plan, pick, g, t), schema_of(walkers) + ", dst bigint, w bigint, etype int, seen int, next_near binary")


def two_phase_walk(parts: Parts, starts: DataFrame, plan: Plan, n_groups: int) -> DataFrame:
    """Rows (walker, step, v, evals) of the two phases at every step."""
    spark = starts.sparkSession
    logs = []
    state, passing = written(starts.select("walker", F.col("start").alias("cur"), F.lit(0).alias("step"), F.lit(-1).cast("long").alias("prev"), F.lit(0).cast("long").alias("evals"), F.lit(None).cast("binary").alias("near")), "phase")
    for at in range(plan.length + 1):
        logs.append(written(state.select("walker", "step", F.col("cur").alias("v"), "evals"), "moves")[1])
        if at == plan.length:
            break
        got = two_phase_scans(parts, state.drop("evals"), plan, n_groups).filter("dst is not null")
        before = passing
        state, passing = written(got.select("walker", F.col("dst").alias("cur"), (F.col("step") + 1).alias("step"), F.col("cur").alias("prev"), F.col("seen").cast("long").alias("evals"), F.col("next_near").alias("near")), "phase")
        erased(spark, before)
    erased(spark, passing)
    return spark.read.schema("walker long, step int, v long, evals long").parquet(*logs)


def follows(parts: Parts, rows: DataFrame, at: str, keys: list[str], seed: int) -> DataFrame:
    """Moves `at` along an even edge drawn by `keys`; null where there is none."""

    def work(g: Block, t: pa.Table) -> pa.Table:
        v = t.column("_at").to_numpy()
        lo, deg, _ = g.facts(v)
        edge = lo + (draw_np(seed, *_numbers(t, *keys), SLOT) * deg) // M
        to = pa.array(g.dst[np.minimum(edge, len(g.dst) - 1)] if len(g.dst) else edge, mask=deg == 0)
        return t.append_column("_to", to)

    asked = rows.withColumn("_at", F.coalesce(at, F.lit(-1).cast("long")))
    return parts.visit(asked, "_at", work, schema_of(asked) + ", _to bigint").drop("_at").withColumn(at, F.col("_to")).drop("_to")


def ahead(parts: Parts, frontier: DataFrame) -> DataFrame:
    """(v): where edges of the frontier (v) lead, once a part."""

    def work(g: Block, t: pa.Table) -> pa.Table:
        lo, deg, _ = g.facts(t.column("v").to_numpy())
        edge = np.arange(int(deg.sum())) + np.repeat(lo - (np.cumsum(deg) - deg), deg)
        return pa.table({"v": np.unique(g.dst[edge])})

    return parts.visit(frontier.select("v"), "v", work, "v bigint")
