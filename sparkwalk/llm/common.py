"""What the operators of this subpackage share: tables, staged results, settings."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
FILTER_WORDS = 1 << 18  # of 64 bits, for the filters of all runs
SPACE_WORD = r"[^\x20\x09-\x0D]+"

_own_dirs: dict[str, str] = {}
_staged: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z alone; every other character stays."""
    return F.translate(c, UPPER, LOWER)


def id_remainder(c: Column, mod: int) -> Column:
    """crc32 of the id written as text, modulo `mod`; a null id counts as empty text."""
    return F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary")) % mod


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a local session gets one of its own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dirs:
        _own_dirs[app] = "file://" + tempfile.mkdtemp(prefix="sparkwalk-")
    return _own_dirs[app]


def stage_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/stage-{uuid.uuid4().hex[:12]}-{name}"
    _staged.append((spark, path))
    return path


def stage(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Writes `df` to the shared folder and reads it back: lineage ends here, and any
    lost executor costs a reread instead of a recomputation."""
    spark, path = df.sparkSession, stage_path(df.sparkSession, name)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def _filter_bits(n_runs: int) -> tuple[Column, Column]:
    """Word and bit of a digest in the filter of its run."""
    words = max(16, FILTER_WORDS // n_runs)
    return F.pmod(F.xxhash64("digest"), F.lit(words)).cast("int"), F.pmod(F.xxhash64(F.lit(1), "digest"), F.lit(64)).cast("int")


def run_filters(entries: DataFrame, n_runs: int) -> DataFrame:
    """(run, word, mask): the filter of each run over the digests of `entries` (run, digest). All
    filters together have FILTER_WORDS words (16 a run at least), however many digests there are."""
    word, bit = _filter_bits(n_runs)
    one = entries.select("run", word.alias("word"), bit.alias("bit")).groupBy("run", "word", "bit").agg(F.count(F.lit(1)).alias("n"))
    return one.groupBy("run", "word").agg(F.bit_or(F.expr("shiftleft(1L, bit)")).alias("mask"))


def probed(rows: DataFrame, filters: DataFrame, n_runs: int) -> DataFrame:
    """Adds `maybe`: false where the filter of the row's run has no such digest. The filters are
    broadcast; their size has a fixed bound."""
    word, bit = _filter_bits(n_runs)
    asked = rows.withColumns({"word": word, "bit": bit}).join(F.broadcast(filters), ["run", "word"], "left")
    return asked.withColumn("maybe", F.coalesce(F.expr("mask & shiftleft(1L, bit)"), F.lit(0).cast("long")) != 0).drop("word", "bit", "mask")


def columns_of(df: DataFrame) -> dict:
    """A small result on the driver as numpy columns."""
    got = df.toArrow()
    return {c: got.column(c).to_numpy() for c in got.column_names}


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(df: DataFrame) -> None:
    """Deletes the staged files that `df` reads, once nothing needs them."""
    roots = {f.rsplit("/", 1)[0] for f in df.inputFiles()}
    for spark, path in [x for x in _staged if any(r.endswith(x[1].split("/")[-1]) for r in roots)]:
        delete_path(spark, path)
        _staged.remove((spark, path))


@atexit.register
def _clean() -> None:
    for spark, path in _staged:
        try:
            if spark.sparkContext._jsc is not None:
                delete_path(spark, path)
        except Exception:  # the session may be gone already
            return
