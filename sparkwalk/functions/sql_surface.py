"""The engine from SQL: a draw as a SQL function and walks as a table function."""

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType

from sparkwalk.functions.counter_rng import FIRST, MODULUS, SECOND, SHIFT
from sparkwalk.operators.kernel import PackedGraph, Plan, alias_row, run_walk
from sparkwalk.plans.spec import return_inout

WALK_ROW = StructType([StructField("walker", LongType()), StructField("step", IntegerType()), StructField("v", LongType())])


class RandomWalk:
    """random_walk(TABLE(edges), kind, length, seed): kinds 'fixed' and 'return_inout' (p = 2,
    q = 0.5). One instance takes the whole table argument, so it is for small graphs; the
    argument may be partitioned by component. Rows: walker, step, v."""

    def __init__(self):
        self.rows: list[tuple[int, int, int]] = []
        self.options: tuple = ("fixed", 10, 42)

    @staticmethod
    def analyze(row, kind, length, seed):
        from pyspark.sql.udtf import AnalyzeResult

        if kind.value not in ("fixed", "return_inout"):
            raise ValueError(f"unknown walk: {kind.value}")
        return AnalyzeResult(schema=WALK_ROW, withSinglePartition=True)

    def eval(self, row, kind, length, seed):
        self.options = kind, length, seed
        self.rows.append((row["src"], row["dst"], row["w"]))

    def terminate(self):
        kind, length, seed = self.options
        if not self.rows:
            return
        src, dst, w = (np.array(c, dtype=np.int64) for c in zip(*self.rows, strict=True))
        g = PackedGraph.pack(np.unique(np.concatenate([src, dst])), src, dst, w, np.zeros(len(src), dtype=np.int64))
        spec = return_inout(2.0, 0.5, length)
        plan = Plan("static", "uniform", length, seed) if kind == "fixed" else Plan("second", "uniform", length, seed, p=2.0, q=0.5, upper=spec.upper, lower=spec.lower, use_floor=True)
        walkers = np.arange(len(g.ids))
        moves, _, _ = run_walk(g, plan, walkers, walkers.copy())
        for walker, step, v, _ in moves:
            yield from zip(walker.tolist(), step.tolist(), v.tolist(), strict=True)


def register_functions(spark: SparkSession) -> None:
    """walk_draw(seed, walker, step, trial, lane), inlined by Catalyst, and random_walk(...)."""
    x = f"((h ^ k) * {FIRST}L) % {MODULUS}L"
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION walk_draw(seed BIGINT, walker BIGINT, step BIGINT, trial BIGINT, lane BIGINT) RETURNS BIGINT
      RETURN aggregate(array(walker, step, trial, lane), seed, (h, k) -> ((({x}) ^ shiftright({x}, {SHIFT})) * {SECOND}L) % {MODULUS}L)""")
    spark.udtf.register("random_walk", F.udtf(RandomWalk))


@F.pandas_udf(LongType())
def alias_pick(cuts: pd.Series, alts: pd.Series, total: pd.Series, h1: pd.Series, h2: pd.Series) -> pd.Series:
    """The slot that two draws pick from a vertex's packed alias table (cuts, partners, sum of weights)."""
    n = cuts.map(len).to_numpy()
    k = (h1.to_numpy() * n) // MODULUS
    keep = (h2.to_numpy() * total.to_numpy()) // MODULUS < np.array([c[i] for c, i in zip(cuts, k, strict=True)], dtype=np.int64)
    return pd.Series(np.where(keep, k, np.array([a[i] for a, i in zip(alts, k, strict=True)], dtype=np.int64)))


def total_variation(p: Column, q: Column) -> Column:
    """Half the sum of absolute differences of two columns of probabilities, as an aggregate."""
    return F.sum(F.abs(p - q)) / 2


def packed_alias(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """mapInArrow over (v, ws array<long>): one vertex a row, its cuts and partners in order."""
    for batch in batches:
        cuts, alts = zip(*(alias_row(np.array(w, dtype=np.int64)) for w in batch.column("ws").to_pylist()), strict=True) if batch.num_rows else ((), ())
        yield pa.RecordBatch.from_arrays([batch.column("v"), pa.array([c.tolist() for c in cuts], pa.list_(pa.int64())), pa.array([a.tolist() for a in alts], pa.list_(pa.int64()))], ["v", "cuts", "alts"])
