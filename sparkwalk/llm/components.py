"""Connected components of an edge table by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkwalk.llm.common import release, stage


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for the nodes of `edges` (a, b: long). Self-loops are allowed.

    Each round moves a node to its least neighbour and the edges with it, drops what became a
    loop or a repeat, and goes on with the smaller graph; then the rounds' moves are composed
    from the last back. Minima combine before the shuffle, so a node with any number of
    edges is no hot key. Ids should be hashes: then a round keeps a fixed share of the nodes
    at most, also on long paths. Only a row count reaches the driver.
    """
    left = stage(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    moves: list[DataFrame] = []
    for _ in range(max_rounds):
        both = left.union(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        move = stage(both.groupBy("a").agg(F.min("b").alias("least")).select(F.col("a").alias("node"), F.least("a", "least").alias("to")), "moves")
        moves.append(move)
        at_a = move.select(F.col("node").alias("a"), F.col("to").alias("ta"))
        at_b = move.select(F.col("node").alias("b"), F.col("to").alias("tb"))
        moved = left.join(at_a, "a").join(at_b, "b").filter("ta <> tb")
        smaller = stage(moved.select(F.least("ta", "tb").alias("a"), F.greatest("ta", "tb").alias("b")).distinct(), "edges")
        release(left)
        left = smaller
        if left.isEmpty():
            break
    else:
        raise RuntimeError("components did not settle")
    found = moves[-1].withColumnRenamed("to", "component")
    for move in reversed(moves[:-1]):
        later = found.select(F.col("node").alias("to"), F.col("component").alias("later"))
        found = move.join(later, "to", "left").select("node", F.coalesce("later", "to").alias("component"))
    result = stage(found, "components")
    for used in (*moves, left):
        release(used)
    return result
