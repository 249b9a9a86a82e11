"""The kernel over a graph in parts: its law as numpy vectors, at the part where each walker is.

For graphs too large to broadcast. A round is a visit to the part of a walker's vertex, where its
darts are drawn and screened, and, for walkers with darts that ask, one to the part of their
previous vertex, where these are decided. A walker is one row; darts that wait are lists in it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import HEIGHT, SLOT, STOP, draw_np
from sparkwalk.operators.kernel import M, Plan, heights, screened
from sparkwalk.operators.parted import drawn_edges
from sparkwalk.plans.lineage import erased, written
from sparkwalk.plans.parts import Block, Parts

TRIALS = 4  # darts of a walker in its first round at a vertex; as many as before in later ones
MOST_TRIALS = 64
COUNTS = ("trials", "evals", "preaccepts", "appendix", "queries")
STATE = {"walker": pa.int64(), "cur": pa.int64(), "prev": pa.int64(), "prev_w": pa.int64(), "step": pa.int32(), "trial": pa.int32(), "moved": pa.bool_(), "etype": pa.int32(), "reason": pa.string(), **{c: pa.int32() for c in COUNTS}}
WAITING = {"to": pa.list_(pa.int64()), "width": pa.list_(pa.int64()), "kind": pa.list_(pa.int8()), "types": pa.list_(pa.int32())}
STATE_DDL = "walker bigint, cur bigint, prev bigint, prev_w bigint, step int, trial int, moved boolean, etype int, reason string, " + ", ".join(f"{c} int" for c in COUNTS)
WAITING_DDL = "to array<bigint>, width array<bigint>, kind array<tinyint>, types array<int>"
REFUSED, EARLY, APPENDIX_EDGE, TAKEN, ASKS, FREE = range(6)  # what a dart is before any query; FREE: taken, with nothing evaluated


def fits(plan: Plan | None) -> bool:
    return plan is not None and plan.kind in ("static", "second") and not (plan.full_scan or plan.max_trials or plan.stratified)


def _read(t: pa.Table) -> dict[str, np.ndarray]:
    rows = {c: t.column(c).to_numpy().astype(np.int64) for c in ("walker", "cur", "prev", "prev_w", "step", "trial", *COUNTS)}
    return rows | {"moved": np.zeros(t.num_rows, dtype=bool), "etype": np.full(t.num_rows, -1, dtype=np.int64), "reason": np.full(t.num_rows, None, dtype=object)}


def _rows(rows: dict[str, np.ndarray]) -> dict[str, pa.Array]:
    return {c: pa.array(rows[c], k, mask=~rows["moved"] if c == "etype" else None) for c, k in STATE.items()}


def _settle(plan: Plan, rows: dict, who: np.ndarray, lens: np.ndarray, to: np.ndarray, width: np.ndarray, kind: np.ndarray, types: np.ndarray, near: np.ndarray) -> None:
    """Moves walkers `who` by the first dart that is taken, of `lens` darts each, laid in a row; without one they wait."""
    if not len(who):
        return
    first = np.concatenate([[0], np.cumsum(lens)])
    owner, at = np.repeat(np.arange(len(who)), lens), np.arange(first[-1])
    asks = np.flatnonzero(kind == ASKS)
    taken = (kind != REFUSED) & (kind != ASKS)
    if len(asks):
        own = who[owner[asks]]
        h = draw_np(plan.seed, rows["walker"][own], rows["step"][own], rows["trial"][own] + (at - first[owner])[asks], HEIGHT).astype(np.float64)
        upper, pd = heights(plan, np.zeros(len(asks), dtype=bool), np.zeros(len(asks), dtype=bool), near[asks], width[asks])
        taken[asks] = h * upper < pd * float(M)
    hit = np.minimum.reduceat(np.where(taken, at, first[-1]), first[:-1])
    moved = hit < first[-1]
    used = at <= hit[owner]
    for c, which in (("trials", used), ("evals", used & (kind != EARLY) & (kind != FREE)), ("preaccepts", used & (kind == EARLY)), ("appendix", used & (kind == APPENDIX_EDGE)), ("queries", used & (kind == ASKS))):
        rows[c][who] += np.add.reduceat(which.astype(np.int64), first[:-1])
    rows["trial"][who] += lens
    go, hit = who[moved], hit[moved]
    rows["prev"][go], rows["prev_w"][go], rows["cur"][go], rows["etype"][go] = rows["cur"][go], width[hit], to[hit], types[hit]
    rows["moved"][go], rows["trial"][go] = True, 0
    rows["step"][go] += 1
    rows["reason"][go[rows["step"][go] >= plan.length]] = "length"
    if plan.stop and plan.coin == "after":
        gone = draw_np(plan.seed, rows["walker"][go], rows["step"][go] - 1, 0, STOP) * plan.stop[1] < plan.stop[0] * M
        rows["reason"][go[gone]] = "coin"


def _lists(lens: np.ndarray, values: np.ndarray, kind: pa.DataType) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(lens)]), pa.int32()), pa.array(values, kind.value_type))


def _thrown(plan: Plan, trials: int, g: Block, t: pa.Table) -> pa.Table:
    """At the part of the vertex: why a walker ends, or its darts. Those that ask nothing are settled."""
    rows = _read(t)
    after = t.column("moved").to_numpy()
    for c in COUNTS:
        rows[c][after] = 0
    walker, step, cur, prev = (rows[c] for c in ("walker", "step", "cur", "prev"))
    lo, deg, wsum = g.facts(cur)
    going = deg > 0
    rows["reason"][~going] = "dead_end"
    if plan.stop and plan.coin == "before":
        gone = going & (rows["trial"] == 0) & (draw_np(plan.seed, walker, step, 0, STOP) * plan.stop[1] < plan.stop[0] * M)
        rows["reason"][gone] = "coin"
        going &= ~gone
    if plan.sampler != "uniform" and not plan.folded:
        rows["reason"][going & (wsum == 0)] = "dead_end"
        going &= wsum > 0
    own = np.flatnonzero(going)
    n = np.minimum(np.maximum(rows["trial"][own], trials), MOST_TRIALS) if plan.kind == "second" else np.ones(len(own), dtype=np.int64)
    first = np.concatenate([[0], np.cumsum(n)])
    owner = np.repeat(np.arange(len(own)), n)
    who = own[owner]
    trial = rows["trial"][who] + np.arange(first[-1]) - first[owner]
    edge = drawn_edges(g, "uniform" if plan.folded else plan.sampler, plan.seed, walker[who], step[who], trial, cur[who], lo[who], deg[who], wsum[who])
    to, width, types = (x[edge].astype(np.int64) if len(x) else np.zeros(0, dtype=np.int64) for x in (g.dst, g.w, g.etype))
    kind = np.full(len(edge), FREE)
    if plan.kind == "second":
        fresh, back = prev[who] < 0, to == prev[who]
        mass = plan.upper * (wsum[who] if plan.weighted else deg[who])
        h, appendix, early = screened(plan, walker[who], step[who], trial, mass, fresh, rows["prev_w"][who])
        upper, pd = heights(plan, fresh, back, np.zeros(len(who), dtype=bool), width)
        kind = np.where(appendix, APPENDIX_EDGE, np.where(early, EARLY, np.where(~fresh & ~back, ASKS, np.where(h * upper < pd * float(M), TAKEN, REFUSED))))
        to, width = np.where(appendix, prev[who], to), np.where(appendix, rows["prev_w"][who], width)
    # Of a walker's darts those up to the first that is taken whatever the answers are.
    sure = (kind != REFUSED) & (kind != ASKS)
    upto = np.minimum.reduceat(np.where(sure, np.arange(len(kind)), len(kind)), first[:-1]) if len(own) else first[:-1]
    kept = np.arange(len(kind)) <= upto[owner]
    waits = np.zeros(len(own), dtype=bool)
    waits[owner[kept & (kind == ASKS)]] = True
    lens = np.bincount(owner[kept], minlength=len(own))
    now, later = kept & ~waits[owner], kept & waits[owner]
    _settle(plan, rows, own[~waits], lens[~waits], to[now], width[now], kind[now], types[now], np.zeros(int(now.sum()), dtype=bool))
    held = np.zeros(t.num_rows, dtype=np.int64)
    held[own[waits]] = lens[waits]
    return pa.table(_rows(rows) | {c: _lists(held, x[later], WAITING[c]) for c, x in (("to", to), ("width", width), ("kind", kind), ("types", types))})


def _answered(plan: Plan, g: Block, t: pa.Table) -> pa.Table:
    """At the part of the previous vertex: waiting darts are decided."""
    rows = _read(t)
    lens = np.diff(t.column("to").combine_chunks().offsets.to_numpy()).astype(np.int64)
    to, width, kind, types = (_flat(t.column(c)) for c in WAITING)
    owner = np.repeat(np.arange(t.num_rows), lens)
    near = np.zeros(len(to), dtype=bool)
    asks = np.flatnonzero(kind == ASKS)
    near[asks] = g.edge_at(rows["prev"][owner[asks]], to[asks]) >= 0
    _settle(plan, rows, np.arange(t.num_rows), lens, to, width, kind, types, near)
    return pa.table(_rows(rows))


def _flat(x: pa.ChunkedArray) -> np.ndarray:
    x = x.combine_chunks()
    x = pa.concat_arrays(x.chunks) if isinstance(x, pa.ChunkedArray) else x
    return x.flatten().to_numpy().astype(np.int64)


def kernel_walk(parts: Parts, starts: DataFrame, plan: Plan, keep: tuple[str, ...], trials: int = 1, max_rounds: int = 100_000) -> DataFrame:
    """The long log of the walk, of the rows that `keep` names. `starts`: (walker, start)."""
    spark = starts.sparkSession
    if plan.folded:
        plan.wmax = parts.vertices.agg(F.max("wmax")).first()[0] or 1
    zero = {"prev": F.lit(-1).cast("long"), "prev_w": F.lit(0).cast("long"), "step": F.lit(0), "trial": F.lit(0), "moved": F.lit(False), "etype": F.lit(None).cast("int"), "reason": F.lit(None if plan.length > 0 else "length").cast("string"), **{c: F.lit(0) for c in COUNTS}}
    state, at = written(starts.select("walker", F.col("start").alias("cur")).withColumns(zero).select(*STATE), "round")
    paths = [at]
    darts = max(trials, TRIALS)
    for _ in range(max_rounds):
        alive = state.filter(F.col("reason").isNull())
        if alive.isEmpty():
            break
        thrown = parts.visit(alive, "cur", lambda g, t: _thrown(plan, darts, g, t), f"{STATE_DDL}, {WAITING_DDL}")
        if plan.kind == "static":
            state, at = written(thrown.select(*STATE), "round")
        else:
            thrown, passing = written(thrown, "darts")
            asked = parts.visit(thrown.filter(F.size("to") > 0), "prev", lambda g, t: _answered(plan, g, t), STATE_DDL)
            state, at = written(thrown.filter(F.size("to") == 0).select(*STATE).unionByName(asked), "round")
            erased(spark, passing)
        paths.append(at)
    else:
        raise RuntimeError("the walk did not end")
    return _log(spark.read.schema(STATE_DDL).parquet(*paths), spark.read.schema(STATE_DDL).parquet(paths[0]), keep)


def _log(rounds: DataFrame, begun: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    """The kernel's log: a walker's row of a round has its move, with the costs of it, and its end."""
    null = lambda t: F.lit(None).cast(t)
    empty = [null("int").alias(c) for c in COUNTS]
    move = [F.lit("move").alias("what"), "walker", "step", F.col("cur").alias("v"), "etype", null("string").alias("reason"), *empty]
    logs = {
        "move": begun.select(*move).unionByName(rounds.filter("moved").select(*move)),
        "stop": rounds.filter("reason is not null").select(F.lit("stop").alias("what"), "walker", "step", null("long").alias("v"), null("int").alias("etype"), "reason", *empty),
        "cost": rounds.filter("moved").select(F.lit("cost").alias("what"), "walker", (F.col("step") - 1).alias("step"), null("long").alias("v"), null("int").alias("etype"), null("string").alias("reason"), *COUNTS),
    }
    out = [logs[k] for k in ("move", "stop", "cost") if k in keep]
    made = out[0] if out else logs["move"].limit(0)
    for more in out[1:]:
        made = made.unionByName(more)
    return made
