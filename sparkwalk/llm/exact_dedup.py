"""Exact duplicates with a log-structured merge index of text digests. DataFrame only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sparkwalk.llm.common import ascii_lower, probed, run_filters, shuffle_partitions, stage, table


def normal_text(text: Column) -> Column:
    return ascii_lower(F.coalesce(text, F.lit("")))


def sha256_digest(text: Column) -> Column:
    return F.unhex(F.sha2(text.cast("binary"), 256))


def _keyed(docs: DataFrame, key: Column, n_runs: int, *more: Column) -> DataFrame:
    """Each row with its digest and the run whose memtable takes it. Runs follow a hash of
    the id, so rows of one digest spread over all runs and equal ids meet in one."""
    keyed = docs.withColumn("digest", key)
    return keyed.select("row_id", "digest", F.pmod(F.xxhash64("row_id", F.when(F.col("row_id").isNull(), F.col("digest"))), F.lit(n_runs)).cast("int").alias("run"), *more)


def flush_runs(rows: DataFrame, n_runs: int, keep: str) -> DataFrame:
    """One memtable a run: a digest's best id and count, flushed as a sorted Parquet run."""
    best = F.max if keep == "largest" else F.min
    runs = rows.repartition(n_runs, "run").groupBy("run", "digest").agg(best("row_id").alias("head"), F.count(F.lit(1)).alias("n")).sortWithinPartitions("run", "digest")
    return stage(runs, "runs", **{"parquet.bloom.filter.enabled#digest": "true", "parquet.bloom.filter.max.bytes": str(1 << 20)})


def compact(runs: DataFrame, keep: str) -> DataFrame:
    """Merges the runs: for each (run, digest) the id that the whole index keeps and the count
    over all runs. A digest has at most one entry a run."""
    best = F.max if keep == "largest" else F.min
    merged = runs.groupBy("digest").agg(best("head").alias("keep_id"), F.sum("n").alias("group_size"), F.collect_list("run").alias("in_runs"))
    return merged.select("digest", "keep_id", "group_size", F.explode("in_runs").alias("run"))


def collisions(docs: DataFrame, located: DataFrame, n_runs: int, digest) -> DataFrame:
    """Digests whose rows differ in bytes. The filters of the runs say which rows can be hits, and
    of the others no text moves. Hits are compared run by run, then the runs' extremes with
    each other: no group meets in one task, and no text is paired."""
    several = located.filter("group_size > 1").select("run", "digest")
    texts = probed(_keyed(docs, digest(F.col("norm")), n_runs, F.col("norm")), stage(run_filters(several, n_runs), "filters"), n_runs).filter("maybe").drop("maybe")
    hits = texts.join(several, ["run", "digest"], "left_semi")
    by_run = hits.groupBy("run", "digest").agg(F.min("norm").alias("lo"), F.max("norm").alias("hi"))
    return by_run.groupBy("digest").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).filter("lo <> hi").select("digest")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest", n_runs: int | None = None, digest=sha256_digest) -> DataFrame:
    """Returns doc_id, keep_id, group_size, kept, text_sha256 for every row.

    Texts are equal when identical after lower-casing A-Z; null is empty. Of a group the row
    with the smallest (or largest) id stays; of rows that repeat that id one stays. Null ids
    are neither smallest nor largest unless the group has no other id: then keep_id is null
    and one row stays. Digest hits are verified by bytes; rows whose digest collides are
    indexed again by the text itself. Texts of any length are hashed whole. An empty table
    gives an empty result; other columns are ignored, whatever their names.
    """
    if keep not in ("smallest", "largest"):
        raise ValueError(keep)
    n_runs = n_runs or max(16, shuffle_partitions(docs.sparkSession))
    base = docs.select(F.col(id_col).alias("row_id"), normal_text(F.col(text_col)).alias("norm"))

    def resolve(part: DataFrame, key) -> tuple[DataFrame, DataFrame]:
        rows = stage(_keyed(part, key(F.col("norm")), n_runs, F.sha2(F.col("norm").cast("binary"), 256).alias("text_sha256")), "keys")
        located = compact(flush_runs(rows.select("row_id", "digest", "run"), n_runs, keep), keep)
        first = F.row_number().over(Window.partitionBy("run", "digest", "row_id").orderBy("row_id"))
        joined = rows.join(located, ["run", "digest"]).withColumn("first", first)
        kept = F.col("row_id").eqNullSafe(F.col("keep_id")) & (F.col("first") == 1)
        return joined.select(F.col("row_id").alias("doc_id"), "keep_id", "group_size", kept.alias("kept"), "text_sha256", "digest"), located

    found, located = resolve(base, digest)
    bad = stage(collisions(base, located, n_runs, digest), "collisions")
    if bad.isEmpty():
        return found.drop("digest")
    keyed = base.withColumn("digest", digest(F.col("norm")))
    again, _ = resolve(keyed.join(bad, "digest", "left_semi").select("row_id", "norm"), lambda c: c.cast("binary"))
    return found.join(bad, "digest", "left_anti").drop("digest").unionByName(again.drop("digest"))


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"), keep="largest")


OP7_SQL = """
WITH d AS (
  SELECT doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS text_sha256
  FROM documents)
SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
       doc_id = max(doc_id) OVER g AS kept, text_sha256
FROM d WINDOW g AS (PARTITION BY text_sha256)
"""
