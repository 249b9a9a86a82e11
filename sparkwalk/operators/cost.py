"""Cost and accuracy measures over a walk's log and over exact laws."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def edges_per_step(ledger: DataFrame) -> DataFrame:
    """Dynamic-factor evaluations for each move."""
    return ledger.agg((F.sum("evals") / F.count(F.lit(1))).alias("edges_per_step"))


def trials_per_step(ledger: DataFrame) -> DataFrame:
    return ledger.agg((F.sum("trials") / F.count(F.lit(1))).alias("trials_per_step"), (F.count(F.lit(1)) / F.sum("trials")).alias("acceptance_rate"))


def ledger_totals(ledger: DataFrame) -> DataFrame:
    s = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c)
    return ledger.agg(F.count(F.lit(1)).alias("moves"), *(s(c) for c in ("trials", "evals", "preaccepts", "appendix", "queries")))


def ledger_cube(ledgers: DataFrame) -> DataFrame:
    """Totals by algorithm and graph with all roll-ups."""
    return ledgers.cube("algorithm", "graph").agg(F.count(F.lit(1)).alias("moves"), F.sum("trials").cast("long").alias("trials"), F.sum("evals").cast("long").alias("evals"))


def speedup_table(times: DataFrame) -> DataFrame:
    """(walk, graph, method, seconds) -> baseline, engine and their quotient."""
    wide = times.groupBy("walk", "graph").pivot("method", ["baseline", "engine"]).agg(F.avg("seconds"))
    return wide.withColumn("speedup", F.col("baseline") / F.col("engine"))


def extrapolate_runtime(samples: DataFrame, x: str = "walkers", y: str = "cost", at: float | None = None) -> DataFrame:
    """Least squares over (x, y): slope, intercept, r2 and the estimate at `at`."""
    fit = samples.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))
    return fit.withColumn("estimate", F.col("intercept") + F.col("slope") * F.lit(at)) if at is not None else fit


def active_curve(moves: DataFrame) -> DataFrame:
    """Walkers that make a move in each round (static walks go in lockstep: round = step)."""
    return moves.filter("step > 0").groupBy((F.col("step") - 1).alias("round")).agg(F.count(F.lit(1)).alias("active"))


def walk_lengths(stops: DataFrame) -> DataFrame:
    return stops.agg(F.count(F.lit(1)).alias("walkers"), F.max("steps").alias("longest"), F.avg("steps").alias("mean_steps"), F.percentile("steps", 0.5).alias("median"))


def law_distance(moves: DataFrame, law: DataFrame) -> DataFrame:
    """(prev, cur): total variation and chi-square between the steps seen and the exact law."""
    seen = moves.groupBy("prev", "cur", "dst").agg(F.count(F.lit(1)).alias("n"))
    total = seen.groupBy("prev", "cur").agg(F.sum("n").alias("all"))
    both = law.join(total, ["prev", "cur"]).join(seen, ["prev", "cur", "dst"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    want = F.col("prob") * F.col("all")
    return both.groupBy("prev", "cur").agg(F.first("all").alias("draws"), (F.sum(F.abs(F.col("n") / F.col("all") - F.col("prob"))) / 2).alias("tv"), F.sum(F.when(F.col("prob") > 0, (F.col("n") - want) ** 2 / want).otherwise(0.0)).alias("chi2"), F.sum((F.col("prob") > 0).cast("int")).alias("cells"))


def white_area(laws: DataFrame) -> DataFrame:
    """Share of the envelope above the bars, by state; rows need envelope, mass and bars."""
    return laws.withColumn("waste", 1 - F.col("bars") / F.col("envelope"))


def queries_by_step(ledger: DataFrame) -> DataFrame:
    """Moves, queries and messages (a query, its answer, a move) of each step of the walk."""
    return ledger.groupBy("step").agg(F.count(F.lit(1)).alias("moves"), F.sum("queries").cast("long").alias("queries"), (F.sum("queries") * 2 + F.count(F.lit(1))).cast("long").alias("messages"))


def navigation_rate(steps: int, seconds: float) -> float:
    """Vertices visited a second."""
    return steps / seconds


def message_model(ledger: DataFrame, mode: str = "coordinated") -> DataFrame:
    """Messages of a run: a query and its answer where one is needed, and a move; without
    coordination also a read of the vertex and of its edge list for every dart."""
    base = F.sum("queries") * 2 + F.count(F.lit(1))
    return ledger.agg((base if mode == "coordinated" else base + F.sum("trials") * 2).cast("long").alias("messages"))


def partition_balance(load: DataFrame, column: str = "load") -> DataFrame:
    return load.agg((F.max(column) / F.avg(column)).alias("imbalance"))


def sampler_footprint(slots: DataFrame, bytes_per_row: int = 90) -> DataFrame:
    return slots.groupBy("v").agg(F.count(F.lit(1)).alias("rows"), (F.count(F.lit(1)) * bytes_per_row).alias("bytes"))


def timed(run: Callable[[], DataFrame], runs: int = 5) -> float:
    """Mean seconds of full runs into a sink that keeps nothing."""
    seconds = []
    for _ in range(runs):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        seconds.append(time.perf_counter() - began)
    return mean(seconds)
