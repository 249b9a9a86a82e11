"""Headline walks on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

Times include walker and sampler initialisation and exclude loading and building the graph and
collecting traces; the graph is persisted and counted before. Walk times are to a noop sink and
means of RUNS runs; those of the shuffled mode, which writes every round, are of one run, with
its tables written before, as a stored graph has them.
"""

from __future__ import annotations

import json
import os
import sys
import time
from statistics import mean

from pyspark.sql import SparkSession


RUNS = 3


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("sparkwalk-bench").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from sparkwalk.operators import baselines, cost, supersteps
    from sparkwalk.operators import walks as W
    from sparkwalk.plans import spec as S
    from sparkwalk.plans.spec import cyclic_schemes
    from sparkwalk.sources import catalog as C

    def ready(g):
        g = g.cached()
        g.edges.count()
        g.vertices.count()
        return g

    plain = ready(C.retail(spark, sf_dir))
    heavy = ready(C.weighted(plain))
    kinds = ready(C.retyped(plain))
    schemes = cyclic_schemes(5, 5)
    counted: dict[str, dict] = {}

    packs: dict[int, object] = {}

    def run(g, name, walk, ledger=False, runs=RUNS, **more):
        if not more:
            if id(g) not in packs:
                packs[id(g)] = W.pack(g)
            more = {"packed": packs[id(g)]}
        took = []
        for _ in range(runs):
            began = time.perf_counter()
            walk(g, keep=("move",), **more).log.write.format("noop").mode("overwrite").save()
            took.append(time.perf_counter() - began)
        seconds[name] = round(mean(took), 3)
        if ledger:
            t = cost.ledger_totals(walk(g, keep=("cost",), **more).ledger).first().asDict()
            counted[name] = {"steps": t["moves"], "evals_per_step": round(t["evals"] / t["moves"], 3), "trials_per_step": round(t["trials"] / t["moves"], 3), "steps_per_s": round(cost.navigation_rate(t["moves"], seconds[name]))}

    def shuffled(g, name, spec, **options):
        ready = supersteps.prepare(g, spec)
        run(g, name, lambda g, keep, **o: W.walk(g, spec, prepared=ready, **options, **o), runs=1, mode="shuffle")
        ready.drop()

    seconds: dict[str, float] = {}
    run(plain, "warm_up", lambda g, **o: W.fixed_length_walk(g, 2, **o), runs=1)
    del seconds["warm_up"]
    run(plain, "fixed_length_unweighted", lambda g, **o: W.fixed_length_walk(g, 80, **o), True)
    run(heavy, "fixed_length_alias", lambda g, **o: W.fixed_length_walk(g, 80, weighted=True, **o))
    run(heavy, "fixed_length_prefix", lambda g, **o: W.fixed_length_walk(g, 80, weighted=True, sampler="prefix", **o))
    run(plain, "geometric_unweighted", lambda g, **o: W.geometric_walk(g, (1, 80), **o), True)
    run(heavy, "geometric_weighted", lambda g, **o: W.geometric_walk(g, (1, 80), weighted=True, **o))
    run(kinds, "typed_reject", lambda g, **o: W.typed_walk(g, schemes, 80, **o), True)
    run(kinds, "typed_stratified", lambda g, **o: W.typed_walk(g, schemes, 80, strategy="stratified", **o))
    run(plain, "second_order_floor", lambda g, **o: W.return_inout_walk(g, 2.0, 0.5, 80, **o), True)
    run(plain, "second_order_naive", lambda g, **o: W.return_inout_walk(g, 2.0, 0.5, 80, use_floor=False, **o), True)
    run(heavy, "second_order_weighted", lambda g, **o: W.return_inout_walk(g, 2.0, 0.5, 80, weighted=True, **o), True)
    for name, floor, fold in (("naive", False, False), ("L", True, False), ("O", False, True), ("LO", True, True)):
        run(plain, f"second_order_p05_q2_{name}", lambda g, f=floor, x=fold, **o: W.return_inout_walk(g, 0.5, 2.0, 80, use_floor=f, fold_outliers=x, **o), True)
    run(plain, "full_scan_2_steps", lambda g, **o: W.return_inout_walk(g, 2.0, 0.5, 2, full_scan=True, **o), True)
    shuffled(plain, "fixed_length_shuffle_8_steps", S.fixed_length(8))
    shuffled(plain, "second_order_shuffle_2_steps", S.return_inout(2.0, 0.5, 2))
    began = time.perf_counter()
    reached = baselines.bfs(plain, plain.vertices.first()[0]).count()
    seconds["bfs"] = round(time.perf_counter() - began, 3)
    saving = {}
    for name, g in {"retail": plain, "supply": ready(C.supply(spark, sf_dir))}.items():
        for on, threshold in (("off", 0), ("on", 4000)):
            shuffled(g, f"tail_geometric_{name}_{on}", S.geometric((149, 1000), cap=8), tail_threshold=threshold)
        saving[f"geometric_{name}"] = round(1 - seconds[f"tail_geometric_{name}_on"] / seconds[f"tail_geometric_{name}_off"], 3)
    # Scaling over cores: the same walkers in as many tasks as there are cores to use.
    scaling = {}
    starts = W.place(plain).persist()
    starts.count()
    for n in (1, 2, 4, int(cpus)):
        plan = W.kernel_plan(S.return_inout(2.0, 0.5, 80), 42)
        shipped = packs[id(plain)].broadcast(spark.sparkContext, plan.sampler)
        began = time.perf_counter()
        starts.repartition(n).mapInArrow(W.walk_batches(shipped, plan, ("move",)), W.LOG_SCHEMA).write.format("noop").mode("overwrite").save()
        scaling[n] = round(time.perf_counter() - began, 3)
    scan = counted["full_scan_2_steps"]
    extrapolated = seconds["full_scan_2_steps"] * 40
    summary = {"full_scan_80_steps_extrapolated_s": round(extrapolated, 1), "speedup_over_full_scan": round(extrapolated / seconds["second_order_floor"], 1), "scan_evals_per_step": scan["evals_per_step"], "bfs_vertices_per_s": round(reached / seconds["bfs"]), "tail_saving": saving, "seconds_by_tasks": scaling, "scaling": {n: round(scaling[1] / t, 2) for n, t in scaling.items()}}
    print(json.dumps({"metric": "seconds of all headline walks", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir).removeprefix("sf"), "counts": counted, "summary": summary}))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
