"""Walks over a broadcast graph: all walkers of a batch advance as numpy vectors.

For graphs under a checked size. Draws are those of the shuffled supersteps, so both modes
give the same rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa

from sparkwalk.functions.counter_rng import APPENDIX, COIN, HEIGHT, MODULUS, SCAN, SLOT, STOP, draw_np
from sparkwalk.plans.spec import scan_scale

M = np.int64(MODULUS)


@dataclass
class PackedGraph:
    """Out-edges by source in slot order: ids[v] is vertex v's own id, off[v]:off[v + 1] its edges."""

    ids: np.ndarray
    off: np.ndarray
    dst: np.ndarray
    w: np.ndarray
    etype: np.ndarray
    wsum: np.ndarray
    pair: np.ndarray
    cut: np.ndarray | None = None
    alt: np.ndarray | None = None
    hi: np.ndarray | None = None
    typed: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None
    shipped: dict = field(default_factory=dict)

    def broadcast(self, context, sampler: str, typed: bool = False):
        """The arrays of this graph with one sampler's tables, broadcast once a context. Plain
        arrays, so that workers need no installed package to read them."""
        key = (context.applicationId, sampler, typed)
        if key not in self.shipped:
            self.with_sampler(sampler)
            if typed:
                self.by_type()
            self.shipped[key] = context.broadcast({k: v for k, v in self.__dict__.items() if k != "shipped"})
        return self.shipped[key]

    @classmethod
    def pack(cls, ids: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray, etype: np.ndarray) -> PackedGraph:
        ids = np.sort(ids)
        s, d = np.searchsorted(ids, src), np.searchsorted(ids, dst)
        order = np.lexsort((etype, d, s))
        s, d, w, etype = s[order], d[order], w[order].astype(np.int64), etype[order]
        off = np.searchsorted(s, np.arange(len(ids) + 1))
        wsum = np.concatenate([[0], np.cumsum(w)])
        small = w.astype(np.int32) if w.max(initial=0) < 1 << 31 else w
        return cls(ids, off, d.astype(np.int32), small, etype.astype(np.int32), wsum[off[1:]] - wsum[off[:-1]], s * np.int64(len(ids)) + d)

    def with_sampler(self, sampler: str) -> PackedGraph:
        if sampler == "alias" and self.cut is None:
            self.cut, self.alt = alias_tables(self.off, self.w)
        if sampler == "prefix" and self.hi is None:
            self.hi = np.cumsum(self.w, dtype=np.int64)
        return self

    def by_type(self) -> tuple[np.ndarray, np.ndarray]:
        """Edge positions in (source, type, destination) order, and their (source, type) keys."""
        if self.typed is None:
            kinds = np.unique(self.etype)
            key = np.repeat(np.arange(len(self.ids)), np.diff(self.off)) * np.int64(len(kinds)) + np.searchsorted(kinds, self.etype)
            order = np.lexsort((self.dst, key))
            self.typed = order, key[order], kinds
        return self.typed

    def of_type(self, v: np.ndarray, want: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where the edges of v of the wanted type begin and end in the order of `by_type`."""
        _, keys, kinds = self.by_type()
        at = np.minimum(np.searchsorted(kinds, want), max(0, len(kinds) - 1))
        own = np.where(kinds[at] == want, v * np.int64(len(kinds)) + at, -1) if len(kinds) else np.full(len(v), -1)
        return np.searchsorted(keys, own), np.searchsorted(keys, own, "right")

    def adjacent(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a * np.int64(len(self.ids)) + b
        at = np.minimum(np.searchsorted(self.pair, key), max(0, len(self.pair) - 1))
        return self.pair[at] == key if len(self.pair) else np.zeros(len(key), dtype=bool)


def alias_row(w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cuts and partners (slot) of one vertex by prefix sums; the distributed builder's rule."""
    n, total = len(w), int(w.sum())
    scaled = w.astype(np.int64) * n
    cut, alt = np.full(n, total, dtype=np.int64), np.arange(n)
    heavy, light = np.flatnonzero(scaled > total), np.flatnonzero(scaled <= total)
    if len(heavy):
        excess, deficit = np.cumsum(scaled[heavy] - total), np.cumsum(total - scaled[light])
        cut[light] = scaled[light]
        partner = heavy[np.minimum(np.searchsorted(excess, deficit - (total - scaled[light]), "right"), len(heavy) - 1)]
        alt[light] = np.where(scaled[light] == total, light, partner)
        cut[heavy[:-1]] = total + excess[:-1] - deficit[np.minimum(np.searchsorted(deficit, excess[:-1]), len(deficit) - 1)]
        alt[heavy[:-1]] = np.where(cut[heavy[:-1]] == total, heavy[:-1], heavy[1:])
    return cut, alt


def alias_tables(off: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    cut, alt = np.zeros(len(w), dtype=np.int64), np.zeros(len(w), dtype=np.int64)
    for v in np.flatnonzero(np.diff(off)):
        a, b = off[v], off[v + 1]
        cut[a:b], own = alias_row(w[a:b])
        alt[a:b] = own + a
    return cut, alt


@dataclass
class Plan:
    """A walk in plain values, as the kernel needs it."""

    kind: str  # static, typed, second
    sampler: str
    length: int
    seed: int
    stop: tuple[int, int] | None = None
    coin: str = "after"
    schemes: list | None = None
    p: float = 1.0
    q: float = 1.0
    upper: float = 1.0
    lower: float = 0.0
    use_floor: bool = False
    fold: bool = False
    weighted: bool = False
    folded: bool = False
    wmax: int = 1
    max_trials: int = 0
    full_scan: bool = False
    stratified: bool = False


def _candidates(g: PackedGraph, plan: Plan, cur: np.ndarray, h0: np.ndarray, walker: np.ndarray, step: np.ndarray, trial: np.ndarray, want: np.ndarray | None = None) -> np.ndarray:
    """Edge positions drawn by the static factor."""
    if plan.stratified:
        lo, hi = g.of_type(cur, want)
        return g.by_type()[0][lo + (h0 * (hi - lo)) // M]
    base, deg = g.off[cur], g.off[cur + 1] - g.off[cur]
    if plan.sampler == "uniform" or plan.folded:
        return base + (h0 * deg) // M
    if plan.sampler == "alias":
        k = base + (h0 * deg) // M
        h2 = draw_np(plan.seed, walker, step, trial, COIN)
        return np.where((h2 * g.wsum[cur]) // M < g.cut[k], k, g.alt[k])
    t = (h0 * g.wsum[cur]) // M + np.where(base > 0, g.hi[base - 1], 0)
    return np.searchsorted(g.hi, t, "right")


def screened(plan: Plan, walker: np.ndarray, step: np.ndarray, trial: np.ndarray, mass: np.ndarray, first: np.ndarray, prev_w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of second-order darts the height draw, whether they fall in the appendix and whether under the floor.
    `mass`: area below the envelope, `first`: without a previous vertex."""
    h = draw_np(plan.seed, walker, step, trial, HEIGHT).astype(np.float64)
    upper = plan.upper * (plan.wmax if plan.folded else 1)
    appendix = np.zeros(len(h), dtype=bool)
    if plan.fold:
        extra = np.where(first, 0.0, (prev_w if plan.weighted else 1) * (1 / plan.p - plan.upper))
        at = draw_np(plan.seed, walker, step, trial, APPENDIX).astype(np.float64)
        appendix = at * (mass + extra) >= mass * float(MODULUS)
    return h, appendix, ~appendix & plan.use_floor & (h * upper < plan.lower * float(MODULUS))


def heights(plan: Plan, first: np.ndarray, back: np.ndarray, near: np.ndarray, width: np.ndarray) -> tuple[float, np.ndarray]:
    """The envelope, and the bars of second-order darts: on the way back, near the previous vertex or away."""
    pd = np.where(first, plan.upper, np.where(back, min(1 / plan.p, plan.upper), np.where(near, 1.0, 1 / plan.q)))
    return plan.upper * (plan.wmax if plan.folded else 1), pd * width if plan.folded else pd


def run_walk(g: PackedGraph, plan: Plan, walker: np.ndarray, start: np.ndarray, scheme: np.ndarray | None = None):
    """Moves (walker, step, v, etype), stops (walker, steps, reason) and the ledger
    (walker, step, trials, evals, preaccepts, appendix, queries) of one batch of walkers."""
    g.with_sampler(plan.sampler)
    n = len(walker)
    cur, prev = start.copy(), np.full(n, -1, dtype=np.int64)
    prev_w = np.zeros(n, dtype=np.int64)
    step, trial = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    moves = [(walker, step.copy(), g.ids[cur], np.full(n, -1, dtype=np.int32))]
    stops: list[tuple] = []
    ledger: list[tuple] = []
    count = np.zeros((5, n), dtype=np.int64)
    live = np.arange(n)

    def finish(who: np.ndarray, reason: str) -> None:
        stops.append((walker[who], step[who].copy(), np.full(len(who), reason, dtype=object)))

    while len(live):
        done = step[live] >= plan.length
        finish(live[done], "length")
        live = live[~done]
        if plan.stop and plan.coin == "before" and len(live):
            fresh = trial[live] == 0
            gone = fresh & (draw_np(plan.seed, walker[live], step[live], 0, STOP) * plan.stop[1] < plan.stop[0] * M)
            finish(live[gone], "coin")
            live = live[~gone]
        stuck = g.off[cur[live] + 1] == g.off[cur[live]]
        if plan.sampler != "uniform" and not plan.folded:
            stuck |= g.wsum[cur[live]] == 0
        if plan.kind == "typed" and len(live):
            fresh = live[(trial[live] == 0) & ~stuck]
            want = _wanted(plan, scheme[fresh], step[fresh])
            none = ~_has_type(g, cur[fresh], want)
            stuck[np.isin(live, fresh[none])] = True
        finish(live[stuck], "dead_end")
        live = live[~stuck]
        if not len(live):
            break
        a, s, t = walker[live], step[live], trial[live]
        if plan.full_scan:
            edge, seen = _scan(g, plan, live, cur, prev, a, s, scheme, step)
            count[0, live] += 1
            count[1, live] += seen
            ok = edge >= 0
            finish(live[~ok], "dead_end")
            live, edge = live[ok], edge[ok]
            accepted = np.ones(len(live), dtype=bool)
            to, width = g.dst[edge], g.w[edge]
        else:
            want = _wanted(plan, scheme[live], s) if plan.kind == "typed" else None
            edge = _candidates(g, plan, cur[live], draw_np(plan.seed, a, s, t, SLOT), a, s, t, want)
            to, width = g.dst[edge], g.w[edge]
            count[0, live] += 1
            if plan.kind == "static":
                accepted = np.ones(len(live), dtype=bool)
            elif plan.kind == "typed":
                count[1, live] += 1
                accepted = g.etype[edge] == want
            else:
                first = prev[live] < 0
                mass = plan.upper * (g.wsum[cur[live]] if plan.weighted else g.off[cur[live] + 1] - g.off[cur[live]])
                h1, appendix, early = screened(plan, a, s, t, mass, first, prev_w[live])
                ask = ~appendix & ~early
                count[1, live] += ~early
                count[2, live] += early
                count[3, live] += appendix
                query = ask & ~first & (to != prev[live])
                count[4, live] += query
                near = np.zeros(len(live), dtype=bool)
                near[query] = g.adjacent(prev[live][query], to[query])
                upper, pd = heights(plan, first, to == prev[live], near, width)
                accepted = appendix | early | (h1 * upper < pd * float(MODULUS))
                to = np.where(appendix, prev[live], to)
                width = np.where(appendix, prev_w[live], width)
        moved, missed = live[accepted], live[~accepted]
        trial[missed] += 1
        if plan.max_trials and len(missed):
            worn = missed[trial[missed] >= plan.max_trials]
            if len(worn):
                extra, seen = _scan(g, plan, worn, cur, prev, walker[worn], step[worn], scheme, step)
                count[1, worn] += seen
                ok = extra >= 0
                finish(worn[~ok], "dead_end")
                live = np.setdiff1d(live, worn[~ok])
                moved = np.concatenate([moved, worn[ok]])
                to = np.concatenate([to[accepted], g.dst[extra[ok]]])
                width = np.concatenate([width[accepted], g.w[extra[ok]]])
                edge = np.concatenate([edge[accepted], extra[ok]])
                accepted = np.ones(len(moved), dtype=bool)
        if len(moved):
            ledger.append((walker[moved], step[moved].copy(), *(count[i, moved].copy() for i in range(5))))
            count[:, moved] = 0
            prev[moved], prev_w[moved], cur[moved] = cur[moved], width[accepted], to[accepted]
            step[moved] += 1
            trial[moved] = 0
            moves.append((walker[moved], step[moved].copy(), g.ids[cur[moved]], g.etype[edge[accepted]].astype(np.int32)))
            if plan.stop and plan.coin == "after":
                gone = draw_np(plan.seed, walker[moved], step[moved] - 1, 0, STOP) * plan.stop[1] < plan.stop[0] * M
                finish(moved[gone], "coin")
                live = live[~np.isin(live, moved[gone])]
    return moves, stops, ledger


def _wanted(plan: Plan, scheme: np.ndarray, step: np.ndarray) -> np.ndarray:
    table = np.array(plan.schemes)
    return table[scheme, step % table.shape[1]]


def _has_type(g: PackedGraph, v: np.ndarray, want: np.ndarray) -> np.ndarray:
    lo, hi = g.of_type(v, want)
    return lo < hi


def _scan(g: PackedGraph, plan: Plan, who: np.ndarray, cur, prev, a, s, scheme, step) -> tuple[np.ndarray, np.ndarray]:
    """One exact step by evaluating all out-edges: edge position (-1: none) and evaluations.
    Masses are in integers where a small factor makes them so, and every engine draws the same edge."""
    deg = g.off[cur[who] + 1] - g.off[cur[who]]
    owner = np.repeat(np.arange(len(who)), deg)
    first = np.concatenate([[0], np.cumsum(deg)])
    edge = np.arange(first[-1]) - first[owner] + g.off[cur[who]][owner]
    mass = g.w[edge].astype(np.int64) if plan.weighted else np.ones(len(edge), dtype=np.int64)
    if plan.kind == "typed":
        mass = mass * (g.etype[edge] == _wanted(plan, scheme[who], step[who])[owner])
    elif plan.kind == "second":
        scale = scan_scale(plan.p, plan.q) or 1
        exact = scale * (1 / plan.p), scale * (1 / plan.q)
        back, out = (round(x) if abs(x - round(x)) < 1e-9 else x for x in exact)
        before = prev[who][owner]
        pd = np.where(before < 0, scale, np.where(g.dst[edge] == before, back, np.where(g.adjacent(np.maximum(before, 0), g.dst[edge]), scale, out)))
        mass = mass * pd
    total = np.concatenate([[0], np.cumsum(mass)])
    own = total[first[1:]] - total[first[:-1]]
    h = draw_np(plan.seed, a, s, 0, SCAN)
    t = ((h * own) // M if own.dtype.kind == "i" else h * own / float(MODULUS)) + total[first[:-1]]
    at = np.searchsorted(total[1:], t, "right")
    return np.where(own > 0, edge[np.minimum(at, max(0, len(edge) - 1))], -1) if len(edge) else np.full(len(who), -1), deg


LOG_SCHEMA = "what string, walker long, step int, v long, etype int, reason string, trials int, evals int, preaccepts int, appendix int, queries int"
_KINDS = [pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.string(), *[pa.int32()] * 5]
_NAMES = [x.split()[0] for x in LOG_SCHEMA.split(", ")]


def walk_batches(packed, plan: Plan, keep: tuple[str, ...]):
    """A mapInArrow function from (walker, start[, scheme]) to one long log: rows 'move',
    'stop' and 'cost'. Walkers go in chunks, so memory is bounded by chunk x length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = PackedGraph(**packed.value)
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                walker = part.column("walker").to_numpy(zero_copy_only=False)
                asked = part.column("start").to_numpy(zero_copy_only=False)
                start = np.searchsorted(g.ids, asked)
                known = g.ids[np.minimum(start, len(g.ids) - 1)] == asked if len(g.ids) else np.zeros(len(asked), dtype=bool)
                scheme = part.column("scheme").to_numpy(zero_copy_only=False) if "scheme" in part.schema.names else None
                moves, stops, ledger = run_walk(g, plan, walker[known], start[known], scheme[known] if scheme is not None else None)
                if not known.all():  # a start that is no vertex: a walk that ends where it begins
                    n, lost = int((~known).sum()), walker[~known]
                    none = np.zeros(n, dtype=np.int64)
                    moves.append((lost, none, asked[~known], np.full(n, -1, dtype=np.int32)))
                    stops.append((lost, none, np.full(n, "dead_end" if plan.length else "length", dtype=object)))
                for what, rows, names in (("move", moves, ("walker", "step", "v", "etype")), ("stop", stops, ("walker", "step", "reason")), ("cost", ledger, ("walker", "step", "trials", "evals", "preaccepts", "appendix", "queries"))):
                    if what in keep and rows:
                        cols = {n: np.concatenate([r[i] for r in rows]) for i, n in enumerate(names)}
                        n = len(cols["walker"])
                        for lo in range(0, n, 1 << 18):
                            hi = min(n, lo + (1 << 18))
                            arrays = [pa.array([what] * (hi - lo)) if c == "what" else pa.array(cols[c][lo:hi], k, mask=(cols[c][lo:hi] == -1) if c == "etype" else None) if c in cols else pa.nulls(hi - lo, k) for c, k in zip(_NAMES, _KINDS, strict=True)]
                            yield pa.RecordBatch.from_arrays(arrays, _NAMES)

    return run
