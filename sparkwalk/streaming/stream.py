"""Graphs from event streams, and walks served to a stream of requests.

The graph of a walk is static; a stream changes it between micro-batches.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from sparkwalk.operators.walks import walk
from sparkwalk.plans.graph import WalkGraph
from sparkwalk.plans.spec import WalkSpec
from sparkwalk.sources.tables import SCHEMAS


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """The events of a folder of Parquet files, file by file; ts as an event-time timestamp."""
    return spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_batch).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_degrees(events: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Events of a user in tumbling, sliding or session windows; late ones are dropped."""
    when = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", size)}[kind]()
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    return marked.groupBy(when.alias("win"), "user_id").agg(F.count(F.lit(1)).alias("deg")).select(F.col("win.start").alias("start"), F.col("win.end").alias("end"), "user_id", "deg")


def session_edges(events: DataFrame, key: str = "event_type") -> DataFrame:
    """(key, src, dst): user of an event -> user of the next event of the same key. The last
    user of a key is the state; rows of a micro-batch are put in event order first."""

    def step(name: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        users = ([state.get[0]] if state.exists else []) + rows["user_id"].tolist()
        state.update((int(users[-1]),))
        pairs = [(name[0], a, b) for a, b in zip(users, users[1:], strict=False) if a != b]
        yield pd.DataFrame(pairs, columns=[key, "src", "dst"])

    return events.select(key, "ts", "event_id", "user_id").groupBy(key).applyInPandasWithState(step, f"{key} string, src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def follow_edges(events: DataFrame, first: str = "view", then: str = "purchase", within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """(src, dst): a user who did `first` -> users who did `then` on the same value within a time."""
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    a = marked.filter(F.col("event_type") == first).select(F.col("user_id").alias("src"), F.col("ts").alias("t1"), F.get_json_object("props", "$.k").alias("k1"))
    b = marked.filter(F.col("event_type") == then).select(F.col("user_id").alias("dst"), F.col("ts").alias("t2"), F.get_json_object("props", "$.k").alias("k2"))
    return a.join(b, (F.col("k1") == F.col("k2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {within}"))).select("src", "dst", "t1", "t2")


def written_batches(rows: DataFrame, path: str):
    """A stream's writer of each micro-batch into its own folder of `path`, from the executors, so
    that no rows pass through the driver in any output mode. A repeated batch replaces its folder."""
    return rows.writeStream.foreachBatch(lambda batch, batch_id: batch.write.mode("overwrite").parquet(f"{path}/batch-{batch_id}"))


def distinct_requests(requests: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Requests (walker, start, ts), each walker once within the watermark."""
    return requests.withWatermark("ts", late).dropDuplicatesWithinWatermark(["walker"]) if requests.isStreaming else requests.dropDuplicates(["walker"])


def serve_walks(requests: DataFrame, g: WalkGraph, spec: WalkSpec, sink: Callable[[DataFrame, int], None], seed: int = 42, **options):
    """Answers each micro-batch of (walker, start) with the moves of its walks over the static graph."""

    def answer(batch: DataFrame, batch_id: int) -> None:
        sink(walk(g, spec, starts=batch.select("walker", "start"), seed=seed, **options).moves, batch_id)

    return requests.writeStream.foreachBatch(answer)
