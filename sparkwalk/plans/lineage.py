"""Cutting lineage with Parquet in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}
_made: list[tuple[SparkSession, str]] = []
_tables: dict[int, tuple[DataFrame, str, str]] = {}


def shared_dir(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = "file://" + tempfile.mkdtemp(prefix="sparkwalk-")
    return _own[app]


CLEANED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def cleaned(spark: SparkSession) -> Iterator[None]:
    """What runs inside leaves no shuffle files: what it wrote or returned is read instead."""
    before = spark.conf.get(CLEANED, None)
    spark.conf.set(CLEANED, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANED) if before is None else spark.conf.set(CLEANED, before)


def written(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """`df` as a table of the shared folder, and its path."""
    spark, path = df.sparkSession, f"{shared_dir(df.sparkSession)}/walk-{uuid.uuid4().hex[:12]}-{name}"
    _made.append((spark, path))
    with cleaned(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def bucketed(df: DataFrame, name: str, *keys: str, distinct: bool = False, dealt: bool = False) -> DataFrame:
    """`df` as a table in buckets by `keys`, as many as there are shuffle partitions: joins on
    the keys move the other side alone. With `distinct` one row of each key stays; `dealt` rows
    lie together by the keys already, and are not moved again."""
    spark = df.sparkSession
    table = f"walk_{uuid.uuid4().hex[:12]}_{name}"
    path = f"{shared_dir(spark)}/{table}"
    _made.append((spark, path))
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = df if dealt else df.repartition(n, *keys)
    rows = rows.dropDuplicates(list(keys)) if distinct else rows
    with cleaned(spark):
        rows.write.bucketBy(n, *keys).sortBy(*keys).option("path", path).saveAsTable(table)
    made = spark.table(table)
    _tables[id(made)] = made, table, path
    return made


def erased(spark: SparkSession, path: str) -> None:
    """Deletes what `written` wrote; frames over it cannot be read again."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def dropped(made: DataFrame) -> None:
    """Drops a table of `bucketed` with its files."""
    held = _tables.pop(id(made), None)
    if held:
        _, table, path = held
        spark = made.sparkSession
        spark.sql(f"DROP TABLE IF EXISTS {table}")
        erased(spark, path)


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        try:
            if spark.sparkContext._jsc is None:
                return
            where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # the session may be gone already
            return
