"""Walks as bulk-synchronous rounds of joins: the mode for graphs of any size.

A round is: draw a candidate slot (one equi-join with the slot table), decide what needs no
query, join the askers alone with the adjacency (or user) table, accept or keep waiting. Rows
written per round are walkers only; the graph is never moved by a walker. A hub's edges need
not be together, because lookups are keyed by (vertex, slot). Static walks accept every dart,
so several of their steps make one round.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import APPENDIX, COIN, HEIGHT, MODULUS, SCAN, SLOT, STOP, with_draws
from sparkwalk.operators import parted
from sparkwalk.operators.kernel import Plan
from sparkwalk.plans.graph import WalkGraph, alias_slots, bucket_width, numbered_slots, prefix_buckets, typed_slots
from sparkwalk.plans.lineage import bucketed, dropped, erased, written
from sparkwalk.plans.parts import Parts
from sparkwalk.plans.spec import WalkSpec, wanted_type

COUNTS = ("darts", "evals", "preaccepts", "in_appendix", "queries")
FAR_ROWS = 1 << 21  # vertices up to which their facts are broadcast when slots are made
STATIC_STEPS = 8  # steps of a static walk in one round


def _few(walkers: DataFrame) -> DataFrame:
    """Walkers as the side that is hashed, partition by partition, so that the rows of the graph
    that they meet are read through once and never sorted."""
    return walkers.hint("shuffle_hash")


def _folded_or(spec: WalkSpec) -> str:
    return "uniform" if spec.folded else spec.sampler


def _facts(spec: WalkSpec) -> list[str]:
    """What a walker carries of its vertex: the bounds by vertex may need the largest weight too."""
    return ["deg", "wsum", *(["wmax"] if spec.by_vertex() else [])]


def prepare_slots(g: WalkGraph, spec: WalkSpec, sampler: str | None = None) -> DataFrame:
    """The slot table with the degree and weight of each destination, so that a move needs no
    lookup of its vertex. It is written in buckets of the key that walkers look up by."""
    sampler = sampler or _folded_or(spec)
    facts = _facts(spec)
    if sampler == "alias":
        slots = alias_slots(g, positive=False).drop("deg", "wsum")
    elif sampler == "prefix":
        slots = prefix_buckets(g).drop("deg", "wsum", "slot")
    elif sampler == "typed":
        slots = typed_slots(g).drop("deg")
    else:
        slots = numbered_slots(g)[0].drop("block")
    far = g.vertices.select(F.col("v").alias("dst"), *(F.col(c).alias(f"dst_{c}") for c in facts))
    if g.vertices.count() <= FAR_ROWS:
        far = F.broadcast(far)
    slots = slots.join(far, "dst", "left")
    if sampler == "alias":
        slots = slots.join(far.select(F.col("dst").alias("alt_dst"), *(F.col(f"dst_{c}").alias(f"alt_{c}") for c in facts)), "alt_dst", "left")
    keys = {"prefix": ("v", "stretch"), "typed": ("v", "etype", "slot")}.get(sampler, ("v", "slot"))
    return bucketed(slots, "slots", *keys)


def prepare_answers(g: WalkGraph, spec: WalkSpec) -> DataFrame | None:
    """(qa, qb, answer) in buckets of the pair, so that rounds move queries alone. Hot vertices
    are no hot keys: pairs are."""
    if spec.query is None:
        return None
    answers = spec.query.answers
    if answers is None:
        return bucketed(g.edges.select(F.col("src").alias("qa"), F.col("dst").alias("qb"), F.lit(1.0).alias("answer")), "answers", "qa", "qb", distinct=True)
    return bucketed(answers.select("qa", "qb", "answer"), "answers", "qa", "qb")


@dataclass
class Prepared:
    """The tables that a walk looks up, made once and used by any number of walks of the same law."""

    slots: DataFrame
    answers: DataFrame | None
    offered: DataFrame | None  # (cur, wanted, tdeg): edges of each type
    edges: DataFrame | None  # (cur, slot, dst, w, etype, ...) for scans
    pairs: DataFrame | None  # (cur, dst, w, etype) for outliers that are looked up
    wmax: int

    def drop(self) -> None:
        """Deletes the tables; walks that were made from them cannot be read again."""
        for t in {id(x): x for x in (self.slots, self.answers, self.offered, self.edges, self.pairs) if x is not None}.values():
            dropped(t)


def prepare(g: WalkGraph, spec: WalkSpec, full_scan: bool = False, max_trials: int = 0, stratified: bool = False) -> Prepared:
    """Sampler tables, query answers and envelope of a walk, before it starts."""
    scans = full_scan or max_trials > 0 or any(c.locate == "scan" for c in spec.outliers)
    sampler = "typed" if stratified else _folded_or(spec)
    slots = prepare_slots(g, spec, "uniform" if full_scan else sampler)
    edges = None
    if scans:
        edges = slots if full_scan or sampler == "uniform" else prepare_slots(g, spec, "uniform")
    answers = prepare_answers(g, spec)
    offered = pairs = None
    if spec.params.get("schemes"):
        offered = bucketed(g.edges.groupBy(F.col("src").alias("cur"), F.col("etype").alias("wanted")).agg(F.count(F.lit(1)).cast("int").alias("tdeg")), "offered", "cur", "wanted")
    if any(c.locate == "lookup" for c in spec.outliers):
        pairs = bucketed(g.edges.groupBy(F.col("src").alias("cur"), F.col("dst").alias("to")).agg(F.sum("w").alias("found_w"), F.min("etype").alias("found_etype")), "pairs", "cur", "to")
    wmax = (g.vertices.agg(F.max("wmax")).first()[0] or 1) if spec.folded else 1
    return Prepared(slots, answers, offered, edges, pairs, wmax)


def stage_candidates(walkers: DataFrame, slots: DataFrame, spec: WalkSpec, seed: int, stratified: bool = False) -> DataFrame:
    """One dart a walker: candidate edge, height and appendix draws."""
    lanes = {"h_slot": SLOT, "h_coin": COIN, "h_high": HEIGHT, "h_app": APPENDIX}
    sampler = "typed" if stratified else _folded_or(spec)
    need = ["h_slot"] + ["h_coin"] * (sampler == "alias") + ["h_high"] * (spec.dynamic is not None) + ["h_app"] * spec.fold_outliers
    drawn = with_draws(walkers, seed, [F.col("walker"), F.col("step"), F.col("trial")], {k: lanes[k] for k in need})
    far = slots.withColumnRenamed("v", "cur")
    if sampler == "prefix":
        drawn = drawn.withColumn("t", F.expr(f"(h_slot * wsum) div {MODULUS}"))
        drawn = drawn.withColumn("stretch", F.coalesce(F.floor(F.col("t") / bucket_width()).cast("long"), F.lit(-1).cast("long")))
        return drawn.join(far, ["cur", "stretch"]).filter("t >= lo and t < hi").drop("t", "lo", "hi", "stretch", "h_slot")
    # Never null, so the optimizer has no null check to push below the chain of draws.
    room = "tdeg" if sampler == "typed" else "deg"
    drawn = drawn.withColumn("slot", F.coalesce(F.expr(f"(h_slot * {room}) div {MODULUS}").cast("int"), F.lit(-1))).drop("h_slot")
    if sampler == "typed":
        return drawn.join(far.withColumn("wanted", F.col("etype")), ["cur", "wanted", "slot"]).drop("slot")
    out = drawn.join(far, ["cur", "slot"]).drop("slot")
    if sampler == "alias":
        out = out.withColumn("_own", F.expr(f"(h_coin * wsum) div {MODULUS}") < F.col("cut"))
        for a, b in (("dst", "alt_dst"), ("w", "alt_w"), ("etype", "alt_etype"), *((f"dst_{c}", f"alt_{c}") for c in _facts(spec))):
            out = out.withColumn(a, F.when(F.col("_own"), F.col(a)).otherwise(F.col(b)))
        out = out.drop("_own", "h_coin", "cut", "alt_slot", "alt_dst", "alt_w", "alt_etype", *(f"alt_{c}" for c in _facts(spec)))
    return out


def _appendix_area(spec: WalkSpec, i: int) -> Column:
    case = spec.outliers[i]
    there = F.coalesce(case.target() >= 0, F.lit(False))
    return F.when(there, F.greatest(case.width() * (F.lit(float(case.height)) - spec.top()), F.lit(0.0))).otherwise(F.lit(0.0))


def stage_screen(darts: DataFrame, g: WalkGraph, spec: WalkSpec, wmax: int) -> DataFrame:
    """Appendix darts (`case`: which) and pre-accepted ones: they evaluate no dynamic factor and
    send no query."""
    mass = spec.top() * (F.col("wsum") if spec.params.get("weighted", False) else F.col("deg"))
    case: Column = F.lit(-1)
    if spec.fold_outliers and spec.outliers:
        areas = [_appendix_area(spec, i) for i in range(len(spec.outliers))]
        whole = mass
        for a in areas:
            whole = whole + a
        at, upto = F.col("h_app").cast("double") * whole, mass
        case = F.when(at < mass * float(MODULUS), -1)
        for i, a in enumerate(areas[:-1]):
            upto = upto + a
            case = case.when(at < upto * float(MODULUS), i)
        case = case.otherwise(len(areas) - 1)
    early = F.lit(False)
    if spec.use_floor:
        early = F.col("h_high").cast("double") * spec.top() * float(wmax if spec.folded else 1) < spec.bottom() * float(MODULUS)
    return darts.withColumn("case", case).withColumn("appendix", F.col("case") >= 0).withColumn("early", ~F.col("appendix") & early)


def stage_answers(darts: DataFrame, answers: DataFrame | Parts | None, spec: WalkSpec, dedup: bool = False) -> DataFrame:
    """Adds `answer` and `asked`. Only undecided darts with a previous vertex query, and only they
    enter the join; the state travels with the query, so there is no second message back. With
    `dedup`, each different pair is asked once and the answers go back to all who ask it."""
    if spec.query is None:
        return darts.withColumn("answer", F.lit(0.0)).withColumn("asked", F.lit(False))
    asked = ~F.col("appendix") & ~F.col("early") & (F.col("prev") >= 0) & (F.col("dst") != F.col("prev"))
    marked = darts.withColumn("asked", asked)
    rest = marked.filter(~F.col("asked")).withColumn("answer", F.lit(spec.query.default).cast("double"))
    keyed = marked.filter("asked").withColumn("qa", spec.query.left()).withColumn("qb", spec.query.right())
    if isinstance(answers, Parts):  # asked at the part of the vertex
        got = parted.found(answers, keyed, "qa", "qb", "_w", "_etype").withColumn("answer", F.when(F.col("_w").isNotNull(), 1.0).otherwise(float(spec.query.default)))
        return rest.unionByName(got.drop("qa", "qb", "_w", "_etype"))
    if dedup:
        answers = keyed.select("qa", "qb").distinct().join(answers, ["qa", "qb"])
    got = _few(keyed).join(answers, ["qa", "qb"], "left").withColumn("answer", F.coalesce(F.col("answer").cast("double"), F.lit(spec.query.default).cast("double"))).drop("qa", "qb")
    return rest.unionByName(got)


def _unlocated(darts: DataFrame) -> DataFrame:
    """Darts below the envelope: no outlier edge goes with them."""
    return darts.withColumns({"to": F.lit(None).cast("long"), "to_w": F.lit(None).cast("long"), "to_etype": F.lit(None).cast("int"), "counts": F.lit(False)})


def stage_locate(darts: DataFrame, spec: WalkSpec, ready: Prepared) -> DataFrame:
    """Of appendix darts, which ask nothing: the outlier's edge (to, to_w, to_etype) and whether the
    dart counts: always, where the case is known from the walker's state, else with the part of the
    estimated area that the true one takes. Each case is one branch over the given darts."""
    asks_nothing = {"answer": F.lit(spec.query.default if spec.query else 0.0).cast("double"), "asked": F.lit(False)}
    base = _unlocated(darts.withColumns(asks_nothing))
    located = []
    for i, case in enumerate(spec.outliers):
        own = base.filter(F.col("case") == i).withColumn("to", case.target().cast("long"))
        if case.locate == "state":
            located.append(own.withColumn("to_w", F.col("prev_w")).withColumn("counts", F.lit(True)))
            continue
        if case.locate == "lookup":
            found = parted.found(ready.pairs, own, "cur", "to", "found_w", "found_etype") if isinstance(ready.pairs, Parts) else own.join(ready.pairs, ["cur", "to"], "left")
        else:
            ends = ready.edges.select(F.col("v").alias("cur"), F.col("dst").alias("e_dst"), F.col("w").alias("found_w"), F.col("etype").alias("found_etype"), F.col("slot").alias("e_slot"))
            which = (case.where or (lambda: F.col("e_dst") == F.col("to")))()
            near = own.select("walker", "trial", "cur", "to", "prev", "step").join(ends, "cur").filter(which)
            first = near.groupBy("walker", "trial").agg(F.min_by(F.struct("e_dst", "found_w", "found_etype"), "e_slot").alias("hit"))
            found = own.join(first, ["walker", "trial"], "left").withColumns({"to": F.col("hit.e_dst"), "found_w": F.col("hit.found_w"), "found_etype": F.col("hit.found_etype")}).drop("hit")
        found = found.withColumn("to_w", F.coalesce("found_w", F.lit(0).cast("long"))).withColumn("to_etype", F.col("found_etype")).drop("found_w", "found_etype")
        width = F.col("to_w") if spec.params.get("weighted", False) else (F.col("to_w") > 0).cast("long")
        kept = found.withColumns({"_dst": F.col("dst"), "_w": F.col("w"), "dst": F.coalesce("to", F.lit(-1).cast("long")), "w": F.col("to_w")})
        height = (case.true_height or (lambda c=case: F.lit(float(c.height))))()
        true = F.when(F.col("to").isNotNull(), width * F.greatest(height - spec.top(), F.lit(0.0))).otherwise(F.lit(0.0))
        located.append(kept.withColumn("counts", F.col("h_high").cast("double") * _appendix_area(spec, i) < true * float(MODULUS)).withColumns({"dst": F.col("_dst"), "w": F.col("_w")}).drop("_dst", "_w"))
    return reduce(DataFrame.unionByName, located)


def _with_far_facts(decided: DataFrame, info: DataFrame, facts: list[str]) -> DataFrame:
    """An appendix dart took no slot row along: its vertex is looked up. Darts that found no edge
    look for vertices that no graph has, spread over the partitions."""
    there = info.withColumnRenamed("dst", "_there")
    asked = decided.drop(*(f"dst_{c}" for c in facts)).withColumn("_there", F.coalesce("dst", F.lit(-1).cast("long") - F.abs("walker")))
    return asked.join(there, "_there", "left").drop("_there")


def stage_decide(darts: DataFrame, spec: WalkSpec, wmax: int) -> DataFrame:
    if spec.dynamic is None:
        return darts.withColumn("accepted", F.lit(True)).withColumn("evals", F.lit(0))
    upper = spec.top() * float(wmax if spec.folded else 1)
    pd = spec.dynamic() * (F.col("w") if spec.folded else F.lit(1))
    under = ~F.col("appendix") & (F.col("h_high").cast("double") * upper < pd * float(MODULUS))
    out = darts.withColumn("accepted", (F.col("appendix") & F.col("counts")) | F.col("early") | under).withColumn("evals", (~F.col("early")).cast("int"))
    return out.withColumns({"dst": F.when(F.col("appendix"), F.col("to")).otherwise(F.col("dst")), "w": F.when(F.col("appendix"), F.col("to_w")).otherwise(F.col("w")), "etype": F.when(F.col("appendix"), F.coalesce("to_etype", "etype")).otherwise(F.col("etype"))}).drop("to", "to_w", "to_etype", "counts", "case")


def stage_scan(walkers: DataFrame, ready: Prepared, spec: WalkSpec, seed: int) -> DataFrame:
    """One exact step by evaluating every out-edge: a row a walker with its edge, `seen` (out-edges
    evaluated) and `accepted`, false where no edge has mass. The fan-out is what a scan costs."""
    facts = [f"dst_{c}" for c in _facts(spec)]
    drawn = with_draws(walkers.withColumn("_zero", F.lit(0)), seed, [F.col("walker"), F.col("step"), F.col("_zero")], {"h_scan": SCAN}).drop("_zero")
    fan = drawn.join(ready.edges.withColumnRenamed("v", "cur").select("cur", "slot", "dst", "w", "etype", *facts), "cur")
    fan = stage_answers(fan.withColumns({"appendix": F.lit(False), "early": F.lit(False)}), ready.answers, spec).drop("appendix", "early", "asked")
    height = (spec.law or spec.dynamic or (lambda: F.lit(1.0)))()
    width = F.col("w") if spec.params.get("weighted", False) or spec.folded else F.lit(1).cast("long")
    scale = spec.scale()
    mass = width * F.round(height * scale).cast("long") if scale else width * height
    own = Window.partitionBy("cur", "walker")  # where its vertex lies, so that a fan without queries is not moved
    turn = own.orderBy("slot")
    laid = fan.withColumn("mass", mass).withColumns({"hi": F.sum("mass").over(turn), "all": F.sum("mass").over(own), "seen": F.count(F.lit(1)).over(own).cast("int"), "nth": F.row_number().over(turn)})
    laid = laid.withColumn("lo", F.coalesce(F.lag("hi").over(turn), F.lit(0))).withColumn("t", F.expr(f"(h_scan * all) div {MODULUS}") if scale else F.col("h_scan") * F.col("all") / float(MODULUS))
    picked = laid.filter(((F.col("all") > 0) & (F.col("t") < F.col("hi")) & (F.col("t") >= F.col("lo"))) | ((F.col("all") <= 0) & (F.col("nth") == 1)))
    return picked.withColumn("accepted", F.col("all") > 0).drop("mass", "hi", "all", "nth", "lo", "t", "h_scan", "slot", "answer")


def first_accepted(decided: DataFrame) -> DataFrame:
    """Of a walker's darts of one round the first accepted one, or else the last, with the
    counts of all darts up to it."""
    own = Window.partitionBy("walker")
    hit = F.min(F.when(F.col("accepted"), F.col("trial"))).over(own)
    thrown = decided.withColumn("kept", F.coalesce(hit, F.max("trial").over(own))).filter("trial <= kept")
    return thrown.withColumns({k: F.sum(k).over(own).cast("int") for k in COUNTS}).filter("trial = kept").drop("kept")


def _reason(ready: DataFrame, spec: WalkSpec, seed: int, stuck: Column) -> DataFrame:
    """Adds why a walker ends before its next dart, null if it goes on."""
    stuck = stuck | (F.col("deg") == 0) | ((F.col("wsum") == 0) if spec.sampler != "uniform" and not spec.folded else F.lit(False))
    reason = F.when(F.col("step") >= spec.length, "length")
    if spec.condition is not None:
        reason = reason.when(spec.condition(), "condition")
    if spec.stop and spec.coin == "before":
        ready = with_draws(ready.withColumn("_zero", F.lit(0)), seed, [F.col("walker"), F.col("step"), F.col("_zero")], {"h_stop": STOP}).drop("_zero")
        reason = reason.when((F.col("trial") == 0) & (F.col("h_stop") * spec.stop[1] < MODULUS * spec.stop[0]), "coin")
    return ready.withColumn("reason", reason.when(stuck, "dead_end")).drop("h_stop")


def _started(g: WalkGraph, spec: WalkSpec, walkers: DataFrame) -> DataFrame:
    facts = _facts(spec)
    info = g.vertices.select(F.col("v").alias("cur"), *facts)
    zero = {c: F.coalesce(F.col(c), F.lit(0).cast("int" if c == "deg" else "long")) for c in facts}
    zero |= {"step": F.lit(0), "trial": F.lit(0), "prev": F.lit(-1).cast("long"), "prev_w": F.lit(0).cast("long"), **{h: F.lit(-1).cast("long") for h in spec.history()}}
    state = walkers.withColumnRenamed("start", "cur").join(info, "cur", "left").withColumns(zero)
    return state.withColumns({k: f() for k, f in spec.init.items()}) if spec.init else state


def run(g: WalkGraph, spec: WalkSpec, walkers: DataFrame, seed: int = 42, max_rounds: int = 100_000, tail_threshold: int = 0, trials_per_round: int = 1, full_scan: bool = False, max_trials: int = 0, stratified: bool = False, dedup_queries: bool = False, prepared: Prepared | None = None) -> DataFrame:
    """The long log of the walk (rows 'move', 'stop', 'cost' as the kernel's).

    `walkers`: (walker, start[, scheme]). Each round is written once and read for the next, so
    lineage stays short and lost executors reread. Below `tail_threshold` walkers the round's
    few walkers are a broadcast side and nothing of the graph is shuffled. With
    `trials_per_round` each walker throws so many darts a round and keeps the first that is
    accepted: trial numbers key the draws, so the walk is the same in fewer rounds. `full_scan`
    evaluates every out-edge at every step; after `max_trials` darts a walker does so for one
    step; `stratified` draws among the edges of the wanted type.
    """
    if stratified and not spec.params.get("schemes"):
        raise ValueError("only typed walks can be stratified")
    ready = prepared or prepare(g, spec, full_scan, max_trials, stratified)
    state = _started(g, spec, walkers)
    plain = spec.kind() == "static" and not (full_scan or spec.condition or spec.init or spec.update or spec.order > 2)
    if plain and (spec.stop is None or spec.coin == "after"):
        return _run_static(g, spec, state, seed, ready, tail_threshold)
    facts = _facts(spec)
    own = [*spec.init, *spec.history()]
    carried = ["walker", *(["scheme"] if "scheme" in state.columns else []), *own]
    kept = [*carried, "cur", *facts, "step", "trial", "prev", "prev_w"]
    state, _ = written(state.select(*kept).withColumn("status", F.lit(None).cast("string")), "walkers")
    starts = state.select("walker", F.lit(0).alias("step"), F.col("cur").alias("v"))
    info = g.vertices.select(F.col("v").alias("dst"), *(F.col(c).alias(f"dst_{c}") for c in facts))
    paths: list[str] = []
    passing: list[str] = []  # tables that only their own round reads
    dynamic = spec.dynamic is not None
    for _ in range(max_rounds):
        alive = state.filter(F.col("status").isNull()).select(*kept)
        stuck = F.lit(False)
        if dynamic and spec.params.get("schemes"):
            alive = alive.withColumn("wanted", wanted_type(spec.params["schemes"])).join(ready.offered, ["cur", "wanted"], "left")
            stuck = F.col("tdeg").isNull()
        alive = _reason(alive, spec, seed, stuck)
        ended = alive.filter(F.col("reason").isNotNull()).select(*kept, F.col("reason").alias("status"))
        going = alive.filter(F.col("reason").isNull()).drop("reason")
        going = F.broadcast(going) if tail_threshold and going.limit(tail_threshold + 1).count() <= tail_threshold else _few(going)
        if full_scan:
            out = stage_scan(going, ready, spec, seed).withColumns({"darts": F.lit(1), "evals": F.col("seen"), "preaccepts": F.lit(0), "in_appendix": F.lit(0), "queries": F.lit(0), "appendix": F.lit(False), "lost": ~F.col("accepted")}).drop("seen")
        else:
            if trials_per_round > 1 and dynamic:
                last = F.col("trial") + F.lit(trials_per_round - 1)
                last = F.least(last, F.lit(max_trials - 1)) if max_trials else last
                going = going.withColumn("trial", F.explode(F.sequence(F.col("trial"), F.greatest(last, F.col("trial")))))
            darts = stage_candidates(going, ready.slots, spec, seed, stratified)
            darts = stage_screen(darts, g, spec, ready.wmax) if dynamic else darts.withColumns({"appendix": F.lit(False), "early": F.lit(False)})
            folds = dynamic and spec.fold_outliers and bool(spec.outliers)
            if folds or spec.query is not None:  # the branches below read the darts, not the slot table again
                darts, at = written(darts, "darts")
                passing.append(at)
            below = stage_answers(darts.filter(~F.col("appendix")) if folds else darts, ready.answers, spec, dedup_queries)
            out = stage_decide(_unlocated(below) if dynamic else below, spec, ready.wmax)
            if folds:
                above = stage_decide(stage_locate(darts.filter("appendix"), spec, ready), spec, ready.wmax)
                out = out.unionByName(_with_far_facts(above, info, facts))
            out = out.withColumns({"darts": F.lit(1), "preaccepts": F.col("early").cast("int"), "in_appendix": F.col("appendix").cast("int"), "queries": F.col("asked").cast("int"), "lost": F.lit(False)})
            out = first_accepted(out) if trials_per_round > 1 and dynamic else out
            out = out.select(*kept, "dst", "w", "etype", *(f"dst_{c}" for c in facts), "accepted", "appendix", "lost", *COUNTS)
            if max_trials and dynamic:
                out, at = written(out, "thrown")
                passing.append(at)
                worn = ~F.col("accepted") & (F.col("trial") + 1 >= max_trials)
                again = out.filter(worn).drop("dst", "w", "etype", *(f"dst_{c}" for c in facts), "accepted", "appendix", "lost")
                again = stage_scan(again, ready, spec, seed).withColumns({"evals": F.col("evals") + F.col("seen"), "appendix": F.lit(False), "lost": ~F.col("accepted")})
                out = out.filter(~worn).unionByName(again.select(*out.columns))
        ok = F.col("accepted")
        after = {f"next_{c}": F.when(ok, F.coalesce(f"dst_{c}", F.lit(0).cast("int" if c == "deg" else "long"))).otherwise(F.col(c)) for c in facts}
        after |= {"next_step": F.col("step") + ok.cast("int"), "next_trial": F.when(ok, 0).otherwise(F.col("trial") + F.lit(1)), "next_cur": F.when(ok, F.col("dst")).otherwise(F.col("cur"))}
        after |= {"next_prev": F.when(ok, F.col("cur")).otherwise(F.col("prev")), "next_prev_w": F.when(ok, F.col("w")).otherwise(F.col("prev_w"))}
        after |= {f"next_{h}": F.when(ok, F.col(b)).otherwise(F.col(h)) for b, h in zip(["prev", *spec.history()], spec.history(), strict=False)}
        after |= {f"next_{k}": F.when(ok, spec.update[k]()).otherwise(F.col(k)) if k in spec.update else F.col(k) for k in spec.init}
        out = out.withColumns(after)
        status = F.when(F.col("lost"), "dead_end")
        if spec.stop and spec.coin == "after":
            out = with_draws(out.withColumn("_zero", F.lit(0)), seed, [F.col("walker"), F.col("step"), F.col("_zero")], {"h_stop": STOP})
            status = status.when(ok & (F.col("h_stop") * spec.stop[1] < MODULUS * spec.stop[0]), "coin")
        fixed = [c for c in kept if f"next_{c}" not in after]
        new = out.select(*fixed, *(F.col(f"next_{c}").alias(c) for c in kept if f"next_{c}" in after), status.alias("status"), F.col("accepted").alias("moved"), "etype", *COUNTS)
        none = {"moved": F.lit(False), "etype": F.lit(None).cast("int"), **{c: F.lit(0) for c in COUNTS}}
        state, path = written(new.unionByName(ended.withColumns(none)), "round")
        paths.append(path)
        while passing:
            erased(state.sparkSession, passing.pop())
        if state.filter(F.col("status").isNull()).isEmpty():
            break
    else:
        raise RuntimeError("the walk did not end")
    rounds = g.edges.sparkSession.read.schema(state.schema).parquet(*paths)
    rows = rounds.select("walker", "step", F.col("cur").alias("v"), "etype", "status", "moved", *COUNTS)
    return _log(starts, rows)


def fits_parts(g: WalkGraph, spec: WalkSpec, plan: Plan | None, full_scan: bool = False, max_trials: int = 0, stratified: bool = False) -> bool:
    """Whether a walk can go over the parts of its graph. Typed walks, bounded trials, answers of the
    user's own and outliers that are scanned for go by joins."""
    plain = not (max_trials or stratified or spec.params.get("schemes") or (spec.query and spec.query.answers is not None))
    if g.parts is None or not plain or any(c.locate == "scan" for c in spec.outliers):
        return False
    return parted.can_scan(spec, plan) if full_scan else True


def run_parted(g: WalkGraph, spec: WalkSpec, walkers: DataFrame, plan: Plan | None, seed: int = 42, max_rounds: int = 100_000, trials_per_round: int = 1, full_scan: bool = False) -> DataFrame:
    """The long log of a walk over a graph in parts. A round brings walkers to the parts of their
    vertices, where their darts are drawn, and the askers to those of their previous vertices;
    the graph itself is not moved. A scan takes the previous vertex's destinations along."""
    spark, parts = g.edges.sparkSession, g.parts
    dynamic = spec.dynamic is not None
    own = [*spec.init, *spec.history()]
    kept = ["walker", *(["scheme"] if "scheme" in walkers.columns else []), *own, "cur", "step", "trial", "prev", "prev_w"]
    begun = walkers.withColumnRenamed("start", "cur").withColumns({"step": F.lit(0), "trial": F.lit(0), "prev": F.lit(-1).cast("long"), "prev_w": F.lit(0).cast("long"), **{h: F.lit(-1).cast("long") for h in spec.history()}})
    begun = begun.withColumns({k: f() for k, f in spec.init.items()}) if spec.init else begun
    near = ["near"] if full_scan else []
    begun = begun.withColumn("near", F.lit(None).cast("binary")) if full_scan else begun
    state, at = written(begun.select(*kept, *near).withColumn("status", F.lit(None).cast("string")), "walkers")
    starts = state.select("walker", F.lit(0).alias("step"), F.col("cur").alias("v"))
    first = written(starts, "starts")
    starts, passing, paths = first[0], [at], []
    darts = max(trials_per_round, parted.TRIALS) if dynamic else 1
    tables = Prepared(None, parts, None, None, parts, (g.vertices.agg(F.max("wmax")).first()[0] or 1) if spec.folded else 1)
    none = {"moved": F.lit(False), "etype": F.lit(None).cast("int"), **{c: F.lit(0) for c in COUNTS}}
    for _ in range(max_rounds):
        alive = state.filter(F.col("status").isNull()).select(*kept, *near)
        over = passing
        passing = []
        if full_scan:
            thrown = parted.scans(parts, alive, plan).withColumns({"deg": F.col("seen"), "wsum": F.lit(1).cast("long"), "nth": F.col("trial")})
        else:
            thrown = parted.throws(parts, alive, _folded_or(spec), seed, darts)
        thrown = _reason(thrown, spec, seed, F.lit(False))
        if dynamic and not full_scan:  # several branches read the darts below
            thrown, path = written(thrown, "darts")
            over = [*over, path]
            ended = thrown.filter(F.col("reason").isNotNull() & (F.col("nth") == F.col("trial"))).select(*kept, F.col("reason").alias("status")).withColumns(none)
            out = thrown.filter(F.col("reason").isNull()).drop("reason").withColumn("trial", F.col("nth")).drop("nth")
            lanes = {"h_high": HEIGHT, **({"h_app": APPENDIX} if spec.fold_outliers else {})}
            out = stage_screen(with_draws(out, seed, [F.col("walker"), F.col("step"), F.col("trial")], lanes), g, spec, tables.wmax)
            folds = spec.fold_outliers and bool(spec.outliers)
            below = stage_answers(out.filter(~F.col("appendix")) if folds else out, tables.answers, spec)
            decided = stage_decide(_unlocated(below), spec, tables.wmax)
            if folds:
                decided = decided.unionByName(stage_decide(stage_locate(out.filter("appendix"), spec, tables), spec, tables.wmax))
            out = first_accepted(decided.withColumns({"darts": F.lit(1), "preaccepts": F.col("early").cast("int"), "in_appendix": F.col("appendix").cast("int"), "queries": F.col("asked").cast("int")}))
            out = out.withColumns({"reason": F.lit(None).cast("string"), "lost": F.lit(False)})
        else:
            going = F.col("reason").isNull()
            seen = F.when(going, F.col("seen")).otherwise(0) if full_scan else F.lit(0)
            out = thrown.withColumns({"accepted": going & F.col("dst").isNotNull(), "lost": going & F.col("dst").isNull(), "darts": going.cast("int"), "evals": seen, **{c: F.lit(0) for c in COUNTS[2:]}})
            ended = None
        ok = F.col("accepted")
        after = {"next_step": F.col("step") + ok.cast("int"), "next_trial": F.when(ok, 0).when(F.col("reason").isNotNull(), F.col("trial")).otherwise(F.col("trial") + F.lit(1)), "next_cur": F.when(ok, F.col("dst")).otherwise(F.col("cur"))}
        after |= {"next_prev": F.when(ok, F.col("cur")).otherwise(F.col("prev")), "next_prev_w": F.when(ok, F.col("w")).otherwise(F.col("prev_w"))}
        after |= {f"next_{h}": F.when(ok, F.col(b)).otherwise(F.col(h)) for b, h in zip(["prev", *spec.history()], spec.history(), strict=False)}
        after |= {f"next_{k}": F.when(ok, spec.update[k]()).otherwise(F.col(k)) if k in spec.update else F.col(k) for k in spec.init}
        out = out.withColumns(after)
        status = F.coalesce("reason", F.when(F.col("lost"), "dead_end"))
        if spec.stop and spec.coin == "after":
            out = with_draws(out.withColumn("_zero", F.lit(0)), seed, [F.col("walker"), F.col("step"), F.col("_zero")], {"h_stop": STOP})
            status = F.coalesce(status, F.when(ok & (F.col("h_stop") * spec.stop[1] < MODULUS * spec.stop[0]), "coin"))
        new = out.select(*(F.col(f"next_{c}").alias(c) if f"next_{c}" in after else F.col(c) for c in kept), *(F.col("next_near").alias(c) for c in near), status.alias("status"), F.col("accepted").alias("moved"), F.when(ok, F.col("etype")).alias("etype"), *COUNTS)
        state, path = written(new.unionByName(ended) if ended is not None else new, "round")
        if full_scan:  # what is carried along is not kept
            passing = [path]
            path = written(state.drop("near"), "log")[1]
        paths.append(path)
        for p in over:
            erased(spark, p)
        if state.filter(F.col("status").isNull()).isEmpty():
            break
    else:
        raise RuntimeError("the walk did not end")
    for p in passing:
        erased(spark, p)
    rounds = spark.read.schema(state.drop("near").schema).parquet(*paths)
    return _log(starts, rounds.select("walker", "step", F.col("cur").alias("v"), "etype", "status", "moved", *COUNTS), summed=dynamic and not full_scan)


def _run_static(g: WalkGraph, spec: WalkSpec, state: DataFrame, seed: int, ready: Prepared, tail_threshold: int) -> DataFrame:
    """A walk whose darts are all accepted: STATIC_STEPS steps are one job, their moves an array."""
    state, _ = written(state.select("walker", "cur", "deg", "wsum", "step").withColumns({"status": F.lit(None).cast("string"), "moves": F.array().cast("array<struct<step:int,v:bigint,etype:int>>")}), "walkers")
    starts = state.select("walker", F.lit(0).alias("step"), F.col("cur").alias("v"))
    columns = state.columns
    paths: list[str] = []
    done = 0
    while True:
        steps = max(1, min(STATIC_STEPS, spec.length - done))
        going = state.filter(F.col("status").isNull()).withColumn("moves", F.array().cast("array<struct<step:int,v:bigint,etype:int>>"))
        going = F.broadcast(going) if tail_threshold and going.limit(tail_threshold + 1).count() <= tail_threshold else going
        for _ in range(steps if spec.length else 0):
            alive = _reason(going.withColumn("trial", F.lit(0)), spec, seed, F.lit(False)).withColumn("status", F.coalesce("status", "reason")).drop("reason")
            # Those that have ended look up a slot that no vertex has, and stay as they are.
            asked = alive.withColumns({"_deg": F.col("deg"), "_wsum": F.col("wsum"), "deg": F.when(F.col("status").isNull(), F.col("deg")).otherwise(F.lit(-1)), "wsum": F.when(F.col("status").isNull(), F.col("wsum")).otherwise(F.lit(-1).cast("long"))})
            hop = _static_hop(asked, ready.slots, spec, seed)
            if spec.stop:
                hop = with_draws(hop.withColumn("_zero", F.lit(0)), seed, [F.col("walker"), F.col("step"), F.col("_zero")], {"h_stop": STOP}).drop("_zero")
            ok = F.col("dst").isNotNull()
            coin = F.when(ok & (F.col("h_stop") * spec.stop[1] < MODULUS * spec.stop[0]), "coin") if spec.stop else F.lit(None).cast("string")
            step = F.col("step") + ok.cast("int")
            move = F.array(F.struct(step.alias("step"), F.col("dst").alias("v"), F.col("etype").alias("etype")))
            going = hop.select("walker", F.when(ok, F.col("dst")).otherwise(F.col("cur")).alias("cur"), F.when(ok, F.col("dst_deg")).otherwise(F.col("_deg")).alias("deg"), F.when(ok, F.col("dst_wsum")).otherwise(F.col("_wsum")).alias("wsum"), step.alias("step"), F.coalesce("status", coin).alias("status"), F.when(ok, F.concat("moves", move)).otherwise(F.col("moves")).alias("moves"))
        done += steps
        if done >= spec.length:
            going = _reason(going.withColumn("trial", F.lit(0)), spec, seed, F.lit(False)).withColumn("status", F.coalesce("status", "reason")).drop("reason", "trial")
        state, path = written(going.select(*columns), "round")
        paths.append(path)
        if done >= spec.length or state.filter(F.col("status").isNull()).isEmpty():
            break
    rounds = g.edges.sparkSession.read.schema(state.schema).parquet(*paths)
    count = {"darts": F.lit(1), **{c: F.lit(0) for c in COUNTS[1:]}}
    moved = rounds.select("walker", F.explode("moves").alias("m")).select("walker", "m.step", "m.v", "m.etype", F.lit(None).cast("string").alias("status"), F.lit(True).alias("moved")).withColumns(count)
    stops = rounds.filter("status is not null").select("walker", "step", F.col("cur").alias("v"), F.lit(None).cast("int").alias("etype"), "status", F.lit(False).alias("moved")).withColumns({c: F.lit(0) for c in COUNTS})
    return _log(starts, moved.unionByName(stops), summed=False)


def _static_hop(asked: DataFrame, slots: DataFrame, spec: WalkSpec, seed: int) -> DataFrame:
    """Adds dst, etype, dst_deg, dst_wsum of the drawn edge, null for walkers that have ended."""
    sampler = _folded_or(spec)
    drawn = with_draws(asked, seed, [F.col("walker"), F.col("step"), F.col("trial")], {"h_slot": SLOT, **({"h_coin": COIN} if sampler == "alias" else {})})
    far = slots.withColumnRenamed("v", "cur")
    if sampler == "prefix":
        drawn = drawn.withColumn("t", F.expr(f"(h_slot * wsum) div {MODULUS}")).withColumn("stretch", F.when(F.col("deg") < 0, -1).otherwise(F.floor(F.col("t") / bucket_width())).cast("long"))
        far = far.withColumnRenamed("cur", "f_cur").withColumnRenamed("stretch", "f_stretch").select("f_cur", "f_stretch", "lo", "hi", "dst", "etype", "dst_deg", "dst_wsum")
        drawn = _few(drawn)
        on = (drawn["cur"] == far["f_cur"]) & (drawn["stretch"] == far["f_stretch"]) & (drawn["t"] >= far["lo"]) & (drawn["t"] < far["hi"])
        return drawn.join(far, on, "left").drop("f_cur", "f_stretch", "lo", "hi", "t", "stretch", "h_slot")
    drawn = drawn.withColumn("slot", F.when(F.col("deg") < 0, -1).otherwise(F.coalesce(F.expr(f"(h_slot * deg) div {MODULUS}").cast("int"), F.lit(-1)))).drop("h_slot")
    out = _few(drawn).join(far, ["cur", "slot"], "left").drop("slot", "w")
    if sampler == "alias":
        own = F.expr(f"(h_coin * wsum) div {MODULUS}") < F.col("cut")
        out = out.withColumn("_own", own)
        for a, b in (("dst", "alt_dst"), ("etype", "alt_etype"), ("dst_deg", "alt_deg"), ("dst_wsum", "alt_wsum")):
            out = out.withColumn(a, F.when(F.col("_own"), F.col(a)).otherwise(F.col(b)))
        out = out.drop("_own", "h_coin", "cut", "alt_slot", "alt_dst", "alt_w", "alt_etype", "alt_deg", "alt_wsum")
    return out


def _log(starts: DataFrame, rounds: DataFrame, summed: bool = True) -> DataFrame:
    """Round tables as one log; a step's darts are summed when it ends in a move."""
    null = lambda t: F.lit(None).cast(t)
    counts = ("trials", "evals", "preaccepts", "appendix", "queries")
    empty = [null("int").alias(c) for c in counts]
    start = starts.select(F.lit("move").alias("what"), "walker", "step", "v", null("int").alias("etype"), null("string").alias("reason"), *empty)
    moves = rounds.filter("moved").select(F.lit("move").alias("what"), "walker", "step", "v", "etype", null("string").alias("reason"), *empty)
    stops = rounds.filter("status is not null").select(F.lit("stop").alias("what"), "walker", "step", null("long").alias("v"), null("int").alias("etype"), F.col("status").alias("reason"), *empty)
    at = (F.col("step") - F.col("moved").cast("int")).alias("at")
    names = dict(zip(COUNTS, counts, strict=True))
    dart = rounds.filter("moved or status is null").select("walker", at, "moved", *(F.col(c).cast("int").alias(n) for c, n in names.items()))
    sums = dart.groupBy("walker", "at").agg(*(F.sum(c).cast("int").alias(c) for c in counts), F.max("moved").alias("moved")).filter("moved") if summed else dart.filter("moved")
    costs = sums.select(F.lit("cost").alias("what"), "walker", F.col("at").alias("step"), null("long").alias("v"), null("int").alias("etype"), null("string").alias("reason"), *counts)
    return start.unionByName(moves).unionByName(stops).unionByName(costs)
