"""Graphs built from the given tables, and synthetic ones. All return WalkGraph."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sparkwalk.functions.counter_rng import MODULUS, draw_expr, draw_np
from sparkwalk.plans.graph import WalkGraph, dense_ids
from sparkwalk.plans.lineage import cleaned, erased, written
from sparkwalk.plans.parts import Parts
from sparkwalk.sources import wordpairs
from sparkwalk.sources.tables import load_table

COMMERCE_TYPES = {"placed_by": 0, "contains": 1, "supplied_by": 2, "located_in": 3, "home_of": 4}


def _edges(df: DataFrame, src: str, dst: str, w: str = "1", etype: int = 0) -> DataFrame:
    return df.select(F.expr(src).cast("long").alias("src"), F.expr(dst).cast("long").alias("dst"), F.expr(w).cast("long").alias("w"), F.lit(etype).alias("etype"))


def supply_edges(spark: SparkSession, sf: str, weight: str = "cast(sum(l_quantity) as bigint)") -> DataFrame:
    """Part 2p - supplier 2s + 1."""
    pairs = load_table(spark, sf, "lineitem").groupBy("l_partkey", "l_suppkey").agg(F.expr(weight).alias("w"))
    return _edges(pairs, "2 * l_partkey", "2 * l_suppkey + 1", "w")


def supply(spark: SparkSession, sf: str) -> WalkGraph:
    return WalkGraph.from_edges(supply_edges(spark, sf), bound=load_table(spark, sf, "lineitem").count)


def copurchase_edges(spark: SparkSession, sf: str) -> DataFrame:
    """Part 2p - part 2p' of one order, a row an order: the graph sums them. Orders are short, so
    the self-join of an order's distinct parts is bounded by its own size."""
    items = load_table(spark, sf, "lineitem").select("l_orderkey", "l_partkey").repartition("l_orderkey").distinct()
    other = items.withColumnRenamed("l_partkey", "other")
    return _edges(items.join(other, "l_orderkey").filter("l_partkey < other"), "2 * l_partkey", "2 * other")


def copurchases(spark: SparkSession, sf: str) -> int:
    """Pairs of lines of an order, from the sizes of orders: no fewer than copurchase_edges has."""
    sizes = load_table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"))
    with cleaned(spark):
        return sizes.agg(F.sum(F.expr("n * (n - 1) div 2"))).first()[0] or 0


def copurchase(spark: SparkSession, sf: str) -> WalkGraph:
    """w: the orders that hold both parts."""
    return WalkGraph.from_edges(copurchase_edges(spark, sf), bound=lambda: copurchases(spark, sf))


def retail(spark: SparkSession, sf: str) -> WalkGraph:
    """Triangles and hubs: co-purchase and supply (w: lines) together."""
    lines = _edges(load_table(spark, sf, "lineitem"), "2 * l_partkey", "2 * l_suppkey + 1")  # the graph counts them
    return WalkGraph.from_edges(copurchase_edges(spark, sf).unionByName(lines), bound=lambda: copurchases(spark, sf) + lines.count())


def commerce(spark: SparkSession, sf: str) -> WalkGraph:
    """Five edge types around a cycle; vertex 8 * key + kind (customer, order, part, supplier, nation)."""
    t = lambda n: load_table(spark, sf, n)
    lines = t("lineitem")
    parts = [
        _edges(t("orders"), "8 * o_custkey", "8 * o_orderkey + 1", etype=0),
        _edges(lines.select("l_orderkey", "l_partkey").distinct(), "8 * l_orderkey + 1", "8 * l_partkey + 2", etype=1),
        _edges(lines.select("l_partkey", "l_suppkey").distinct(), "8 * l_partkey + 2", "8 * l_suppkey + 3", etype=2),
        _edges(t("supplier"), "8 * s_suppkey + 3", "8 * s_nationkey + 4", etype=3),
        _edges(t("customer"), "8 * c_nationkey + 4", "8 * c_custkey", etype=4),
    ]
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return WalkGraph.from_edges(out)


def words_of_documents(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id, pos, word): the words of all documents."""
    docs = load_table(spark, sf, "documents").select("doc_id", F.expr(r"regexp_extract_all(lower(text), '([a-z]+)', 1)").alias("ws"))
    return docs.select("doc_id", F.posexplode("ws").alias("pos", "word"))


def wordnet(spark: SparkSession, sf: str, bound: int | None = None) -> WalkGraph:
    """Neighbouring words of documents (runs of a-z), numbered by alphabetical rank; w: how
    often. `bound` keeps at most so many neighbours of a vertex, by a draw on the pair."""
    words = words_of_documents(spark, sf)
    ranks = dense_ids(words, "word")
    after = words.withColumn("next", F.lead("word").over(Window.partitionBy("doc_id").orderBy("pos"))).filter("next is not null and next <> word")
    pairs = after.groupBy("word", "next").agg(F.count(F.lit(1)).alias("n"))
    e = pairs.join(ranks, "word").withColumnRenamed("id", "x").join(ranks.select(F.col("word").alias("next"), F.col("id").alias("y")), "next")
    e = e.select(F.least("x", "y").cast("long").alias("src"), F.greatest("x", "y").cast("long").alias("dst"), F.col("n").alias("w"), F.lit(0).alias("etype")).groupBy("src", "dst", "etype").agg(F.sum("w").alias("w"))
    return WalkGraph.from_edges(truncated(e, bound) if bound else e)


def parted_wordnet(spark: SparkSession, sf: str, bound: int) -> WalkGraph:
    """`wordnet` with a bound, in parts. Pairs are counted chunk by chunk under the chunk's own numbers of
    words, so what is moved is packed counts; `ranks` gives each chunk the numbers of its words."""
    docs = load_table(spark, sf, "documents").select(F.expr(r"regexp_extract_all(lower(text), '([a-z]+)', 1)").alias("ws"))
    chunks, at = written(docs.mapInArrow(wordpairs.counted, wordpairs.CHUNKS), "chunks")
    named = chunks.select("chunk", F.posexplode("words").alias("code", "word"))
    ranks = dense_ids(named, "word")
    ids = named.join(ranks, "word").select("chunk", "code", "id")
    counts = spark.read.schema(chunks.schema).parquet(at).select("chunk", "block")
    pairs = counts.groupBy("chunk").cogroup(ids.groupBy("chunk")).applyInArrow(wordpairs.numbered, "src long, dst long, w long, etype int")
    most = 2 * (chunks.agg(F.sum("pairs")).first()[0] or 0)
    whole = Parts.made(pairs, "sum", most)
    erased(spark, at)
    kept = Parts.made(whole.voted(bound), "both", whole.vertices.agg(F.sum(F.least("deg", F.lit(bound)))).first()[0] or 0)
    whole.drop()
    return WalkGraph(kept.vertices, kept.edges(), parts=kept)


def truncated(edges: DataFrame, bound: int, seed: int = 42) -> DataFrame:
    """Undirected edges (each once) that are among the first `bound` of both ends, in drawn order."""
    drawn = edges.withColumn("h", draw_expr(seed, F.col("src"), F.col("dst"), F.lit(2)))
    both = drawn.select(F.col("src").alias("v"), "src", "dst", "h").union(drawn.select(F.col("dst").alias("v"), "src", "dst", "h"))
    turn = F.row_number().over(Window.partitionBy("v").orderBy("h", "src", "dst"))
    kept = both.withColumn("turn", turn).filter(F.col("turn") <= bound).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("ends")).filter("ends = 2")
    return edges.join(kept.select("src", "dst"), ["src", "dst"])


def sessions(spark: SparkSession, sf: str, buckets: str | None = None) -> WalkGraph:
    """User of an event -> user of the next event, directed. The lead runs within a day and
    meets the next day's first event, so no window spans the table."""
    ev = load_table(spark, sf, "events").select("event_id", "ts", "user_id").withColumn("day", F.to_date("ts"))
    inside = ev.withColumn("next", F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id")))
    firsts = ev.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"))
    firsts = firsts.withColumn("prev_day", F.lag("day").over(Window.orderBy("day")))
    ends = inside.join(firsts.select(F.col("prev_day").alias("day"), "first_user"), "day", "left")
    moved = ends.withColumn("next", F.coalesce("next", "first_user")).filter("next is not null and next <> user_id")
    return WalkGraph.from_edges(_edges(moved.groupBy("user_id", "next").agg(F.count(F.lit(1)).alias("w")), "user_id", "next", "w"), directed=True)


def similar(spark: SparkSession, sf: str, k: int = 10, per_block: int = 2048) -> WalkGraph:
    """Vector -> its k nearest by cosine (ties by id), directed. Exact, so every vector meets
    every block of vectors; a block's best k are chosen before blocks meet."""
    v = load_table(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    v = v.withColumn("norm", F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, x: a + x * x)))
    blocks = max(1, -(-v.count() // per_block))
    a = v.select(F.col("vec_id").alias("src"), F.col("e").alias("ea"), F.col("norm").alias("na"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    b = v.select(F.col("vec_id").alias("dst"), F.col("e").alias("eb"), F.col("norm").alias("nb"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("block"))
    dot = F.aggregate(F.zip_with("ea", "eb", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    near = a.join(b, "block").filter("src <> dst").select("src", "dst", "block", (dot / (F.col("na") * F.col("nb"))).alias("cos"))

    def best(df: DataFrame, *keys: str) -> DataFrame:
        return df.withColumn("r", F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("cos"), "dst"))).filter(F.col("r") <= k)

    return WalkGraph.from_edges(_edges(best(best(near, "src", "block"), "src"), "src", "dst"), directed=True)


def hyperlinks(spark: SparkSession, sf: str) -> WalkGraph:
    """Page -> link target, directed; targets have no out-edges. Targets follow the pages, by rank."""
    pages = load_table(spark, sf, "pages")
    links = pages.select("page_id", F.explode(F.expr("""regexp_extract_all(html, 'href="([^"]*)"', 1)""")).alias("href"))
    base = (pages.agg(F.max("page_id")).first()[0] or 0) + 1
    ranks = dense_ids(links, "href", "t").withColumn("t", F.col("t") + base)
    e = links.join(ranks, "href").groupBy("page_id", "t").agg(F.count(F.lit(1)).alias("w"))
    return WalkGraph.from_edges(_edges(e, "page_id", "t", "w"), directed=True, vertices=pages.select(F.col("page_id").alias("v")))


def turns(spark: SparkSession, sf: str) -> WalkGraph:
    """Role -> next role of a conversation (assistant 0, system 1, user 2), directed."""
    c = load_table(spark, sf, "conversations").withColumn("next", F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn", "text"))).filter("next is not null")
    number = lambda x: f"case {x} when 'assistant' then 0 when 'system' then 1 else 2 end"
    return WalkGraph.from_edges(_edges(c, number("role"), number("next")), directed=True)


def hash_weights(edges: DataFrame, seed: int = 42, lo: int = 1000, span: int = 4000) -> DataFrame:
    """Weights lo .. lo + span - 1 (thousandths) drawn on the unordered pair."""
    h = draw_expr(seed, F.least("src", "dst"), F.greatest("src", "dst"), F.lit(0))
    return edges.withColumn("h", h).withColumn("w", F.lit(lo).cast("long") + F.expr(f"(h * {span}) div {MODULUS}")).drop("h")


def hash_types(edges: DataFrame, n: int = 5, seed: int = 42) -> DataFrame:
    h = draw_expr(seed, F.least("src", "dst"), F.greatest("src", "dst"), F.lit(1))
    return edges.withColumn("h", h).withColumn("etype", F.expr(f"(h * {n}) div {MODULUS}").cast("int")).drop("h")


def weighted(g: WalkGraph, seed: int = 42, lo: int = 1000, span: int = 4000) -> WalkGraph:
    """The same undirected graph with drawn weights; of one in parts, each part gets its own."""
    if g.parts is not None:
        parts = g.parts.weighed(lambda src, dst: lo + (draw_np(seed, np.minimum(src, dst), np.maximum(src, dst), 0) * span) // MODULUS)
        return WalkGraph(parts.vertices, parts.edges(), parts=parts)
    return WalkGraph.from_edges(hash_weights(g.edges.filter("src < dst"), seed, lo, span), bound=_half(g))


def _half(g: WalkGraph):
    """How many undirected edges a graph in parts has."""
    return (lambda: -(-g.parts.n_edges // 2)) if g.parts is not None else None


def retyped(g: WalkGraph, n: int = 5, seed: int = 42) -> WalkGraph:
    return WalkGraph.from_edges(hash_types(g.edges.filter("src < dst"), n, seed), bound=_half(g))


def ring_lattice(spark: SparkSession, n: int, degree: int) -> DataFrame:
    """Each of n vertices next to degree / 2 on either side; each edge once."""
    ring = spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(1), F.lit(degree // 2))).alias("o"))
    return _edges(ring.withColumn("dst", (F.col("src") + F.col("o")) % n), "src", "dst")


def with_hotspots(edges: DataFrame, n: int, hubs: int) -> DataFrame:
    """Adds `hubs` vertices linked to every one of 0 .. n - 1."""
    spark = edges.sparkSession
    if not hubs:
        return edges
    spokes = spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(n), F.lit(n + hubs - 1))).alias("dst"))
    return edges.unionByName(_edges(spokes, "src", "dst"))
