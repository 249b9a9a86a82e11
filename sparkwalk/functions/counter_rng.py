"""Counter-based draws: a pure function of (seed, walker, step, trial, lane).

The same integers come out of Spark columns, numpy and DuckDB, so a lost task recomputes the
same walk and SQL can check it. State h = seed; each key k turns it into
x = ((h xor k) * A) mod M, h = ((x xor (x >> 15)) * B) mod M. Products stay below 2^62.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed values of the generator.
MODULUS, FIRST, SECOND, SHIFT = 2147483647, 1597334677, 747796405, 15

SLOT, HEIGHT, COIN, STOP, APPENDIX, SCHEME, START, SCAN, GROUP = range(9)


def draw_np(seed: int, *keys) -> np.ndarray:
    h = np.int64(seed)
    for k in keys:
        x = ((h ^ np.asarray(k, dtype=np.int64)) * np.int64(FIRST)) % np.int64(MODULUS)
        h = ((x ^ (x >> np.int64(SHIFT))) * np.int64(SECOND)) % np.int64(MODULUS)
    return h


def _turn(x: Column) -> Column:
    return (x.bitwiseXOR(F.shiftright(x, SHIFT)) * F.lit(SECOND)) % F.lit(MODULUS)


def _stir(h: Column, k: Column) -> Column:
    return (h.bitwiseXOR(k.cast("long")) * F.lit(FIRST)) % F.lit(MODULUS)


def with_draws(df: DataFrame, seed: int, keys: list[Column], lanes: dict[str, int]) -> DataFrame:
    """Adds a column of draws for each lane; lanes share the work on the other keys. Each key
    is a projection of its own, so the expression does not double with every key."""
    h: Column = F.lit(seed).cast("long")
    for i, k in enumerate(keys):
        df = df.withColumn(f"_x{i}", _stir(h, k)).withColumn(f"_h{i}", _turn(F.col(f"_x{i}")))
        h = F.col(f"_h{i}")
    df = df.withColumns({f"_y{n}": _stir(h, F.lit(lane)) for n, lane in lanes.items()})
    df = df.withColumns({n: _turn(F.col(f"_y{n}")) for n in lanes})
    return df.drop(*[f"_{c}{i}" for i in range(len(keys)) for c in "xh"], *[f"_y{n}" for n in lanes])


def draw_expr(seed: int, *keys: Column) -> Column:
    """One draw as a single expression (a fold over the keys), for use outside hot loops."""
    return F.aggregate(F.array(*[k.cast("long") for k in keys]), F.lit(seed).cast("long"), lambda h, k: _turn(_stir(h, k)))


def draw_sql(seed: int, *keys: str) -> str:
    """The draw as DuckDB SQL."""
    x = f"((xor(h, k) * {FIRST}) % {MODULUS})"
    parts = ", ".join([f"{seed}::BIGINT", *(f"({k})::BIGINT" for k in keys)])
    return f"list_reduce([{parts}], lambda h, k: (xor({x}, {x} >> {SHIFT}) * {SECOND}) % {MODULUS})"
