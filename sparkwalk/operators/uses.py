"""What walks are for: rankings, sentences, co-occurrence, similarity."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import MODULUS, SLOT, with_draws
from sparkwalk.operators import parted
from sparkwalk.plans.graph import WalkGraph, uniform_slots
from sparkwalk.plans.lineage import written


def walk_paths(moves: DataFrame) -> DataFrame:
    """(walker, path): vertices in order of step; walkers are short, so a path fits a row."""
    return moves.groupBy("walker").agg(F.transform(F.array_sort(F.collect_list(F.struct("step", "v"))), lambda x: x["v"]).alias("path"))


def walk_sentences(moves: DataFrame) -> DataFrame:
    return walk_paths(moves).select("walker", F.array_join(F.transform("path", lambda v: v.cast("string")), " ").alias("text"))


def skipgram_pairs(moves: DataFrame, window: int = 5) -> DataFrame:
    """(center, context, n) within `window` steps, by leads and lags of the walk's own row."""
    by_step = Window.partitionBy("walker").orderBy("step")
    near = F.array(*[F.lead("v", i).over(by_step) for i in range(1, window + 1)], *[F.lag("v", i).over(by_step) for i in range(1, window + 1)])
    rows = moves.withColumn("near", near).select(F.col("v").alias("center"), F.explode("near").alias("context")).filter("context is not null")
    return rows.groupBy("center", "context").agg(F.count(F.lit(1)).alias("n"))


def cooccurrence(moves: DataFrame, window: int = 5) -> DataFrame:
    """(a, b, n), a < b: how often two different vertices lie within `window` steps of a walk."""
    pairs = skipgram_pairs(moves, window).filter("center < context")
    return pairs.select(F.col("center").alias("a"), F.col("context").alias("b"), "n")


def embed_walks(moves: DataFrame, size: int = 64, window: int = 5, seed: int = 42, **options) -> DataFrame:
    """(v, vector): vertices as words, walks as sentences, by Spark's skip-gram trainer."""
    from pyspark.ml.feature import Word2Vec

    words = walk_paths(moves).select(F.transform("path", lambda v: v.cast("string")).alias("words"))
    model = Word2Vec(vectorSize=size, windowSize=window, inputCol="words", outputCol="vector", seed=seed, **({"minCount": 1} | options)).fit(words)
    return model.getVectors().select(F.col("word").cast("long").alias("v"), "vector")


def predicted_links(moves: DataFrame, edges: DataFrame, k: int, window: int = 5) -> DataFrame:
    """(a, b, score): the `k` best pairs of vertices that walks bring together and no edge joins yet;
    the score is their co-occurrence over the root of the product of their visits."""
    both = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    visits = visit_counts(moves)
    new = cooccurrence(moves, window).join(both, ["a", "b"], "left_anti")
    new = new.join(visits.select(F.col("v").alias("a"), F.col("visits").alias("va")), "a").join(visits.select(F.col("v").alias("b"), F.col("visits").alias("vb")), "b")
    return new.select("a", "b", F.round(F.col("n") / F.sqrt(F.col("va") * F.col("vb")), 9).alias("score")).orderBy(F.desc("score"), "a", "b").limit(k)


def visit_counts(moves: DataFrame) -> DataFrame:
    return moves.groupBy("v").agg(F.count(F.lit(1)).alias("visits"))


def edge_traffic(moves: DataFrame) -> DataFrame:
    by_step = Window.partitionBy("walker").orderBy("step")
    pairs = moves.withColumn("src", F.lag("v").over(by_step)).filter("src is not null")
    return pairs.groupBy("src", F.col("v").alias("dst")).agg(F.count(F.lit(1)).alias("n"))


def ppr_estimate(moves: DataFrame, stops: DataFrame, estimator: str = "visits") -> DataFrame:
    """(source, v, n, score) from geometric walks: shares of visits, or of end points."""
    source = moves.filter("step = 0").select("walker", F.col("v").alias("source"))
    if estimator == "visits":
        rows = moves.join(source, "walker")
    else:
        rows = moves.join(stops.select("walker", F.col("steps").alias("step")), ["walker", "step"]).join(source, "walker")
    counts = rows.groupBy("source", "v").agg(F.count(F.lit(1)).alias("n"))
    return counts.withColumn("score", F.col("n") / F.sum("n").over(Window.partitionBy("source")))


def ppr_topk(estimate: DataFrame, k: int) -> DataFrame:
    best = Window.partitionBy("source").orderBy(F.desc("n"), "v")
    return estimate.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("source", "rank", "v", "score")


def ppr_accuracy(estimate: DataFrame, exact: DataFrame, k: int = 10) -> DataFrame:
    """L1 distance and precision at k of (v, score) against exact (v, score)."""
    both = estimate.select("v", F.col("score").alias("est")).join(exact.select("v", F.col("score").alias("true")), "v", "full_outer").fillna(0.0)
    best = [F.broadcast(both.orderBy(F.desc(c), "v").limit(k).select("v", F.lit(1).alias(f"_{c}"))) for c in ("est", "true")]
    marked = both.join(best[0], "v", "left").join(best[1], "v", "left")
    return marked.agg(F.sum(F.abs(F.col("est") - F.col("true"))).alias("l1"), (F.count(F.col("_est") + F.col("_true")) / k).alias("precision_at_k"))


def label_purity(moves: DataFrame, labels: DataFrame) -> DataFrame:
    """Share of a walk's vertices that carry its start's label (labels: v, label)."""
    own = moves.join(labels, "v")
    first = own.filter("step = 0").select("walker", F.col("label").alias("home"))
    return own.filter("step > 0").join(first, "walker").groupBy("home").agg(F.count(F.lit(1)).alias("visits"), F.sum((F.col("label") == F.col("home")).cast("long")).alias("same"))


def return_rate(moves: DataFrame) -> DataFrame:
    """Moves that go straight back, and all moves after the first."""
    by_step = Window.partitionBy("walker").orderBy("step")
    back = moves.withColumn("two_ago", F.lag("v", 2).over(by_step)).filter("two_ago is not null")
    return back.agg(F.count(F.lit(1)).alias("moves"), F.sum((F.col("v") == F.col("two_ago")).cast("long")).alias("returns"))


def mean_distance(moves: DataFrame, levels: DataFrame) -> DataFrame:
    """Mean distance from the source of `levels` (v, level) by step."""
    return moves.join(levels, "v").groupBy("step").agg(F.avg("level").alias("mean_level"), F.count(F.lit(1)).alias("walkers"))


def simrank_mc(g: WalkGraph, pairs: DataFrame, decay: float = 0.6, length: int = 8, rounds: int = 20, seed: int = 42) -> DataFrame:
    """(a, b, score): decay to the power of the first meeting of two coupled reverse walks,
    averaged over rounds. Both walks of a pair follow one draw a vertex and step."""
    back = WalkGraph.from_edges(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w", "etype"), directed=True) if g.directed else g
    slots = uniform_slots(back).select("v", "slot", "dst", "deg").persist() if back.parts is None else None
    degs = slots.select("v", "deg").distinct() if slots is not None else None
    state = pairs.select("a", "b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(rounds - 1).cast("long"))).alias("round")).withColumns({"x": F.col("a"), "y": F.col("b"), "met": F.when(F.col("a") == F.col("b"), 0)})
    for step in range(1, length + 1):
        for c in ("x", "y"):
            if back.parts is not None:
                moved = parted.follows(back.parts, state.withColumn("_s", F.lit(step)), c, ["_at", "round", "_s"], seed)
                state = written(moved.drop("_s"), "pairs")[0]
                continue
            own = state.join(degs.select(F.col("v").alias(c), "deg"), c, "left").withColumn("_s", F.lit(step))
            own = with_draws(own, seed, [F.col(c), F.col("round"), F.col("_s")], {"h": SLOT}).withColumn("slot", F.expr(f"(h * deg) div {MODULUS}").cast("int"))
            hop = slots.select(F.col("v").alias(c), "slot", F.col("dst").alias("to"))
            state = own.join(hop, [c, "slot"], "left").withColumn(c, F.col("to")).select("a", "b", "round", "x", "y", "met")
        state = state.withColumn("met", F.when(F.col("met").isNull() & (F.col("x") == F.col("y")), step).otherwise(F.col("met")))
    return state.groupBy("a", "b").agg(F.avg(F.when(F.col("met").isNull(), 0.0).otherwise(F.pow(F.lit(decay), F.col("met")))).alias("score"))
