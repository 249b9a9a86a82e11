"""Mixing sources to target weights by capped water-filling. DataFrame only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sparkwalk.llm.common import SPACE_WORD, table

BUCKET_HEX = 3  # 16 ** 3 sampling buckets a source


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(SPACE_WORD)).cast("long")


def water_fill(sources: DataFrame, total: Column, max_epochs: float = 2.0) -> DataFrame:
    """Adds `target` to rows of (source, source_size, weight): total shared by weight, none
    above max_epochs times its size.

    A source is at its cap when the level (words a unit of weight) reaches cap / weight. In
    ascending order of that ratio, the level left when all before are capped is one prefix
    sum; the first source whose ratio exceeds it fixes the level. When the caps sum to less
    than the total, every source stops at its cap. One row per source enters the window.
    """
    cap = (F.col("source_size") * F.lit(max_epochs)).cast("double")
    full = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before = full.rowsBetween(Window.unboundedPreceding, -1)
    after = full.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    ranked = sources.withColumn("cap", cap).withColumn("ratio", F.col("cap") / F.col("weight")).withColumn("total", total)
    level = (F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after)
    levelled = ranked.withColumn("level", level)
    fixed = F.min(F.when(F.col("ratio") > F.col("level"), F.struct("ratio", "level"))).over(Window.partitionBy())["level"]
    return levelled.withColumn("fixed", fixed).withColumn("target", F.when(F.col("fixed").isNull(), F.col("cap")).otherwise(F.least("cap", F.col("fixed") * F.col("weight")))).drop("cap", "ratio", "total", "level", "fixed")


def cyclic_weights(sources: DataFrame, weights: tuple[float, ...]) -> DataFrame:
    """Weights repeat over the sources in code point order, null last."""
    at = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    return sources.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (at % len(weights) + 1).cast("int")))


def mix_sources(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), share: float = 1.5, max_epochs: float = 2.0, seed: int = 17, carry: tuple[str, ...] = ()) -> DataFrame:
    """Returns doc_id, size, source_size, target, taken (and `carry`) for every row.

    Each source repeats all of its documents floor(target / size) times; the rest of its
    target is the documents of a seeded order whose middle word lies before it. That order
    is cut in two steps, bucket sums and then the rows of a bucket, so a source of any size
    is spread over 4096 keys. Null text has size 0, null source is a source of its own, an
    empty source takes nothing; rows of one id follow each other in the order of their size,
    and repeated rows count one by one; a text of any length is taken whole. An empty table
    gives an empty result; other columns are ignored, whatever their names.
    """
    key = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).cast("binary"))
    rows = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), key.alias("draw"), *carry).withColumn("bucket", F.substring("draw", 1, BUCKET_HEX))
    buckets = rows.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    sources = cyclic_weights(buckets.groupBy("source").agg(F.sum("bucket_size").alias("source_size")), weights)
    filled = water_fill(sources, F.sum("source_size").over(Window.partitionBy()) * F.lit(share), max_epochs)
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0))
    goals = filled.select(F.col("source").alias("s"), "source_size", "target", whole.cast("long").alias("whole")).withColumn("rest", F.col("target") - F.col("whole") * F.col("source_size"))
    up_to = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = buckets.withColumn("before", F.coalesce(F.sum("bucket_size").over(up_to), F.lit(0))).join(goals, F.col("source").eqNullSafe(F.col("s")))
    offsets = offsets.select(F.col("source").alias("s"), F.col("bucket").alias("b"), "before", "source_size", "target", "whole", "rest")
    inside = Window.partitionBy("source", "bucket").orderBy("draw", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = rows.withColumn("up_to", F.sum("size").over(inside)).join(offsets, F.col("source").eqNullSafe(F.col("s")) & (F.col("bucket") == F.col("b")))
    middle = F.col("before") + F.col("up_to") - F.col("size") / 2
    return placed.withColumn("times", F.col("whole") + F.when(middle < F.col("rest"), 1).otherwise(0)).select("doc_id", "size", "source_size", "target", (F.col("times") * F.col("size")).cast("long").alias("taken"), "times", *carry)


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: each document as often as it is taken, with its own columns, nulls and
    repeated rows as `mix_sources` has them. An empty table gives an empty one."""
    held = F.struct(*docs.columns).alias("held")
    mixed = mix_sources(docs.withColumn("held", held), carry=("held",), **options)
    return mixed.withColumn("copy", F.explode(F.sequence(F.lit(1), F.greatest("times", F.lit(1))))).filter("times > 0").select("held.*")


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents")).drop("times")


OP3_SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5('17:' || coalesce(doc_id::VARCHAR, '')) AS draw FROM documents),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [5, 2, 1][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS weight
  FROM d GROUP BY source),
r AS (SELECT *, source_size * 2.0::DOUBLE AS cap, source_size * 2.0::DOUBLE / weight AS ratio,
             (sum(source_size) OVER ())::DOUBLE * 1.5::DOUBLE AS total FROM s),
l AS (
  SELECT *, (total - coalesce(sum(cap) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
       / sum(weight) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM r),
f AS (SELECT arg_min(level, ratio) AS fixed FROM l WHERE ratio > level),
t AS (SELECT source, source_size, CASE WHEN fixed IS NULL THEN cap ELSE least(cap, fixed * weight) END AS target FROM l LEFT JOIN f ON true),
g AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM t),
p AS (
  SELECT d.*, g.source_size, g.target, g.whole, g.target - g.whole * g.source_size AS rest,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY draw, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size / 2.0::DOUBLE AS middle
  FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target, (size * (whole + CASE WHEN middle < rest THEN 1 ELSE 0 END))::BIGINT AS taken FROM p
"""
