"""Resharding by minimum-cost flow: few bytes move, shard sizes come out as asked."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, SparkSession, Window, WindowSpec
from pyspark.sql import functions as F

from sparkwalk.llm.common import shuffle_partitions, stage, stage_path, table


def min_cost_transfers(supply: list[int], capacity: list[int], cost=None) -> list[tuple[int, int, int]]:
    """(old, new, bytes) that place all of `supply` within `capacity` at the least total cost.

    Default cost of a byte: 0 where it is, 1 elsewhere. Successive shortest paths with
    potentials over the old x new bipartite graph; sizes are integers, so flows are too.
    """
    if sum(capacity) < sum(supply):
        raise ValueError("capacities are below the supply")
    n, m = len(supply), len(capacity)
    price = cost or (lambda i, j: 0 if i == j else 1)
    source, sink, size = n + m, n + m + 1, n + m + 2
    to: list[int] = []
    room: list[int] = []
    fee: list[float] = []
    out: list[list[int]] = [[] for _ in range(size)]

    def arc(a: int, b: int, cap: int, c: float) -> None:
        for x, y, r, f in ((a, b, cap, c), (b, a, 0, -c)):
            out[x].append(len(to))
            to.append(y)
            room.append(r)
            fee.append(f)

    for i, s in enumerate(supply):
        arc(source, i, s, 0)
    for j, c in enumerate(capacity):
        arc(n + j, sink, c, 0)
    first = len(to)
    for i in range(n):
        for j in range(m):
            arc(i, n + j, supply[i], price(i, j))
    height, left = [0.0] * size, sum(supply)
    while left:
        far, came = [float("inf")] * size, [-1] * size
        far[source] = 0
        heap = [(0.0, source)]
        while heap:
            d, x = heapq.heappop(heap)
            if d > far[x]:
                continue
            for e in out[x]:
                if room[e] and (nd := d + fee[e] + height[x] - height[to[e]]) < far[to[e]] - 1e-12:
                    far[to[e]], came[to[e]] = nd, e
                    heapq.heappush(heap, (nd, to[e]))
        height = [h + (f if f < float("inf") else 0) for h, f in zip(height, far, strict=True)]
        path, x = [], sink
        while x != source:
            path.append(came[x])
            x = to[came[x] ^ 1]
        push = min(left, *(room[e] for e in path))
        for e in path:
            room[e] -= push
            room[e ^ 1] += push
        left -= push
    return [(i, j, room[e ^ 1]) for i in range(n) for j in range(m) if room[(e := first + 2 * (i * m + j)) ^ 1]]


def equal_capacities(total: int, n: int) -> list[int]:
    return [total // n + (j < total % n) for j in range(n)]


def intervals(transfers: list[tuple[int, int, int]]) -> list[tuple[int, int, int, int]]:
    """(old, start, end, new): the bytes of an old shard in a row, those that stay first."""
    rows, at = [], {}
    for old, new, moved in sorted(transfers, key=lambda t: (t[0], t[0] != t[1], t[1])):
        start = at.get(old, 0)
        rows.append((old, start, start + moved, new))
        at[old] = start + moved
    return rows


def _rows(docs: DataFrame, n_old: int, n_blocks: int, old_shard: str | None, *more: str | Column) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    name = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null:"), F.crc32(text.cast("binary"))))
    where = F.col(old_shard) if old_shard else F.crc32(name.cast("binary")) % n_old
    return docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), where.cast("int").alias("old_shard"), F.pmod(F.xxhash64(name), F.lit(n_blocks)).cast("int").alias("block"), *more)


def _in_block() -> WindowSpec:
    return Window.partitionBy("old_shard", "block").orderBy("doc_id", "text_crc32", "size")


def _placement(docs: DataFrame, n_old: int = 12, n_new: int = 16, n_blocks: int = 1024, old_shard: str | None = None, capacities: list[int] | None = None) -> DataFrame:
    """Where each row goes, with its `turn` in its block."""
    spark = docs.sparkSession
    rows = _rows(docs, n_old, n_blocks, old_shard)
    blocks = stage(rows.groupBy("old_shard", "block").agg(F.sum("size").alias("block_size")), "blocks")
    sizes = {r["old_shard"]: r["s"] for r in blocks.groupBy("old_shard").agg(F.sum("block_size").alias("s")).collect()}
    supply = [sizes.get(i, 0) for i in range(n_old)]
    cuts = intervals(min_cost_transfers(supply, capacities or equal_capacities(sum(supply), n_new)))
    cut_rows = spark.createDataFrame([(a, int(s), int(e), b) for a, s, e, b in cuts], "cut_of int, cut_start long, cut_end long, shard int")
    offsets = blocks.withColumn("before", F.coalesce(F.sum("block_size").over(Window.partitionBy("old_shard").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("block_size")
    inside = _in_block().rowsBetween(Window.unboundedPreceding, Window.currentRow)
    lined = rows.withColumn("up_to", F.sum("size").over(inside)).withColumn("turn", F.row_number().over(inside)).join(offsets, ["old_shard", "block"])
    middle = F.col("before") + F.col("up_to") - F.expr("(size + 1) div 2")
    placed = lined.withColumn("middle", middle).join(F.broadcast(cut_rows), (F.col("old_shard") == F.col("cut_of")) & (F.col("middle") >= F.col("cut_start")) & (F.col("middle") < F.col("cut_end")))
    # Within a block the rows of one shard follow each other, so ranks are differences of turns.
    groups = placed.groupBy("shard", "old_shard", "block").agg(F.count(F.lit(1)).alias("rows"), F.min("turn").alias("from_turn"))
    earlier = Window.partitionBy("shard").orderBy("old_shard", "block").rowsBetween(Window.unboundedPreceding, -1)
    starts = groups.withColumn("first_slot", F.coalesce(F.sum("rows").over(earlier), F.lit(0))).drop("rows")
    slotted = placed.join(starts, ["shard", "old_shard", "block"])
    return slotted.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("first_slot") + F.col("turn") - F.col("from_turn")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "old_shard", "block", (F.col("shard") != F.col("old_shard")).alias("moved"), "turn")


def reshard(docs: DataFrame, **options) -> DataFrame:
    """Returns doc_id, size, text_crc32, law, shard, slot, grown_shard, old_shard, block, moved.

    Options: n_old, n_new, n_blocks an old shard, `old_shard` (a column with the present
    shard, by default the id's crc32 modulo n_old) and `capacities` of the new shards.
    The bytes of an old shard lie in a row, block after block, and the solved transfers cut
    that row: whole blocks move but for those at a cut, which split at a document. A document
    goes where its middle byte lies, so a cut is off by half a document at most. Sizes count
    UTF-8 bytes plus 1, so null and empty texts have a size too, and a text of any length is
    one document. Null ids go together by their text; repeated rows, alike in all that is
    compared, are placed one by one in any order. An empty table gives no row; other columns
    are ignored. Only the old shards' sizes and the cuts (at most n_old + n_new - 1 rows) are
    ever on the driver or broadcast.

    Equal texts may go to different shards, and under any of the laws they must: a group of a
    third of all bytes or rows is over five times a shard's share of a sixteenth, so neither
    sizes nor counts would come out even with the group in one shard, and where the id and the
    shard count alone decide, a text has no say.
    """
    return _placement(docs, **options).drop("turn")


def _free(name: str, taken: list[str]) -> str:
    while name.lower() in {t.lower() for t in taken}:
        name = f"new_{name}"
    return name


def rewrite_affected(docs: DataFrame, path: str, n_old: int = 12, n_blocks: int = 1024, old_shard: str | None = None, **options) -> DataFrame:
    """Writes the new files: of each (old shard, block) with a moved row, all rows, under
    shard=N and in slot order. Blocks that stay whole keep their files. Returns the placement.

    The placement is solved without texts. The touched blocks (n_old * n_blocks at most) are
    broadcast, so no other text moves, and a shard has as many writers as its rows need. A
    column of `docs` called shard or slot stays, the new ones then being new_shard, new_slot.
    """
    placed = stage(_placement(docs, n_old=n_old, n_blocks=n_blocks, old_shard=old_shard, **options), "placed")
    touched = placed.filter("moved").select("old_shard", "block").distinct()
    held = _rows(docs, n_old, n_blocks, old_shard, F.struct(*docs.columns).alias("held")).join(F.broadcast(touched), ["old_shard", "block"], "left_semi")
    moved = held.withColumn("turn", F.row_number().over(_in_block())).join(placed.select("old_shard", "block", "turn", "shard", "slot"), ["old_shard", "block", "turn"])
    n_files = shuffle_partitions(docs.sparkSession)
    rows_each = max(1, placed.count() // n_files)
    shard, slot = (_free(c, docs.columns) for c in ("shard", "slot"))
    dealt = moved.repartition(n_files, "shard", F.expr(f"slot div {rows_each}")).sortWithinPartitions("shard", "slot")
    dealt.select("held.*", F.col("shard").alias(shard), F.col("slot").alias(slot)).write.partitionBy(shard).parquet(path)
    return placed.drop("turn")


def op6_resharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rewrite_affected(table(spark, sf_dir, "documents"), stage_path(spark, "shards"))
