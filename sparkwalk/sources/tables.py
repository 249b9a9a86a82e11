"""The given tables, edge lists in other formats, and sinks for walks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "conversations": "conv_id long, turn long, role string, text string",
    "labels": "doc_id long, quality int, toxic int",
    "benchmark": "item_id long, text string",
}

EDGE_SCHEMA = "src long, dst long, w long, etype int"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table with its explicit schema: no inference, and scans prune columns."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", sep: str = " ", comment: str = "#") -> DataFrame:
    """Edge lists (src, dst[, w[, etype]]) from csv, text, json, orc or parquet. Missing weights
    are 1, missing types 0."""
    if fmt == "text":
        cols = F.split(F.trim("value"), r"\s+")
        raw = spark.read.text(path).filter(~F.col("value").startswith(comment) & (F.trim("value") != ""))
        get = lambda i: F.try_element_at(cols, F.lit(i + 1))
        return raw.select(get(0).cast("long").alias("src"), get(1).cast("long").alias("dst"), F.coalesce(get(2).cast("long"), F.lit(1)).alias("w"), F.coalesce(get(3).cast("int"), F.lit(0)).alias("etype"))
    reader = spark.read.schema(EDGE_SCHEMA)
    if fmt == "csv":
        reader = reader.options(sep=sep, comment=comment)
    got = reader.format(fmt).load(path)
    return got.select("src", "dst", F.coalesce("w", F.lit(1)).alias("w"), F.coalesce("etype", F.lit(0)).alias("etype"))


def write_walks(moves: DataFrame, path: str, form: str = "long", fmt: str = "parquet", partition_by: str | None = None, mode: str = "overwrite") -> None:
    """Walks as rows of moves (long), one row a walker (wide), or one line of text (sentence)."""
    from sparkwalk.operators.uses import walk_paths, walk_sentences

    out = {"long": lambda m: m, "wide": walk_paths, "sentence": lambda m: walk_sentences(m).select("text")}[form](moves)
    if fmt == "csv" and form == "wide":
        out = out.withColumn("path", F.array_join("path", " "))
    writer = out.write.mode(mode)
    if partition_by:
        writer = writer.partitionBy(partition_by)
    writer.format("text" if form == "sentence" else fmt).save(path)
