"""A corpus pipeline of five stages; each works on what the one before it wrote.

Language identification rejects texts without a language; of each class of near duplicates
(five-word shingles, Jaccard 0.8) one document stays; documents with benchmark windows go; the
rest is mixed to target weights, which repeats and thins out documents; the mix is placed in
shards. All but the last stage return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from sparkwalk.llm.common import stage, table
from sparkwalk.llm.decontamination import clean_documents
from sparkwalk.llm.jaccard_join import one_of_each_class
from sparkwalk.llm.language_id import keep_identified, learn_profiles
from sparkwalk.llm.mixing import mixed_documents
from sparkwalk.llm.resharding import reshard


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_identified(docs, *learn_profiles(docs))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return one_of_each_class(docs, k=5, num=80, den=100)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return clean_documents(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixed_documents(docs)


def sharding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return reshard(docs)


STAGES = [
    ("language_id", language_stage),
    ("jaccard_join", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("mixing", mixing_stage),
    ("sharding", sharding_stage),
]

#: Language identification and the choice among copies by hash have no SQL; see tests/llm.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
