"""Graphs as DataFrames, and the slot tables that make a step one equi-join."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import TYPE_CHECKING

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

if TYPE_CHECKING:
    from sparkwalk.plans.parts import Parts

HUB_EDGES = 1 << 20  # out-edges from which on a vertex's windows are cut in blocks
BUCKET_SLOTS = 64  # about so many slots share a stretch of a prefix table
_BEFORE = (Window.unboundedPreceding, -1)


def hub_blocks(g: WalkGraph, share: int | None = None) -> DataFrame | None:
    """(v, lo, width, n_blocks) of the vertices with over HUB_EDGES out-edges, None without one: their
    destinations from lo on are cut in ranges of `width` ids. There are at most edges / HUB_EDGES."""
    share = share or HUB_EDGES
    big = g.vertices.filter(F.col("deg") > share).select("v", "deg")
    if big.isEmpty():
        return None
    span = g.edges.join(F.broadcast(big), g.edges["src"] == big["v"]).groupBy("v").agg(F.first("deg").alias("deg"), F.min("dst").alias("lo"), F.max("dst").alias("hi"))
    n = F.expr(f"deg div {share} + 1")
    return span.select("v", "lo", F.expr(f"(hi - lo) div ({f'deg div {share} + 1'}) + 1").alias("width"), n.alias("n_blocks"))


def running(rows: DataFrame, sums: dict[str, Column], order: list[Column], hubs: bool, inclusive: bool = True) -> DataFrame:
    """Adds running sums within v in `order`. Rows have a `block` that rises with the order: a
    hub's blocks are summed by tasks of their own, and their totals are put before."""
    inside = Window.partitionBy("v", "block").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow if inclusive else -1)
    own = rows.withColumns({k: F.coalesce(F.sum(x).over(inside), F.lit(0).cast("long")) for k, x in sums.items()})
    if not hubs:
        return own
    totals = rows.groupBy("v", "block").agg(*(F.sum(x).alias(f"_{k}") for k, x in sums.items()))
    earlier = Window.partitionBy("v").orderBy("block").rowsBetween(*_BEFORE)
    offsets = totals.select("v", "block", *(F.coalesce(F.sum(f"_{k}").over(earlier), F.lit(0)).alias(f"_{k}") for k in sums))
    return own.join(offsets, ["v", "block"]).withColumns({k: F.col(k) + F.col(f"_{k}") for k in sums}).drop(*(f"_{k}" for k in sums))


def first_ahead(rows: DataFrame, name: str, value: Column, lead: str, top: str, rest: list[Column], blocks: Column | None) -> DataFrame:
    """Adds `name`: the first non-null `value` after a row in the order of (lead, *rest) within v.
    `lead` lies in 0 .. top; `blocks` ranges of it are gone through apart, nearer ones first."""
    place = F.lit(0).cast("long") if blocks is None else F.expr(f"{lead} div ({top} div _blocks + 1)")
    cut = rows.withColumn("_blocks", blocks if blocks is not None else F.lit(1).cast("long")).withColumn("_place", place)
    back = Window.partitionBy("v", "_place").orderBy(F.col(lead).desc(), *(c.desc() for c in rest)).rowsBetween(*_BEFORE)
    own = cut.withColumn(name, F.last(value, ignorenulls=True).over(back))
    if blocks is not None:
        heads = cut.filter(value.isNotNull()).groupBy("v", "_place").agg(F.min_by(value, F.struct(F.col(lead), *rest)).alias("_head"))
        places = cut.select("v", "_place").distinct().join(heads, ["v", "_place"], "left")
        later = places.select("v", "_place", F.last("_head", ignorenulls=True).over(Window.partitionBy("v").orderBy(F.desc("_place")).rowsBetween(*_BEFORE)).alias("_later"))
        own = own.join(later, ["v", "_place"]).withColumn(name, F.coalesce(name, "_later")).drop("_later")
    return own.drop("_blocks", "_place")


def _cut(rows: DataFrame, hubs: DataFrame | None) -> DataFrame:
    """With hubs each pass over the blocks reads its input several times: from a written table."""
    from sparkwalk.plans.lineage import written

    return rows if hubs is None else written(rows, "hubs")[0]


def numbered_slots(g: WalkGraph, positive: bool = False) -> tuple[DataFrame, DataFrame | None]:
    """(v, slot, dst, w, etype, block): positions 0.. of a vertex's edges by (dst, etype), those
    without weight left out if `positive`; and the blocks of hubs."""
    e = g.edges.select(F.col("src").alias("v"), "dst", "w", "etype")
    e = e.filter("w > 0") if positive else e
    hubs = hub_blocks(g)
    if hubs is None:
        e = e.withColumn("block", F.lit(0).cast("long"))
    else:
        e = e.join(F.broadcast(hubs), "v", "left").withColumn("block", F.coalesce(F.expr("(dst - lo) div width"), F.lit(0).cast("long"))).drop("lo", "width", "n_blocks")
    e = running(e.withColumn("_one", F.lit(1).cast("long")), {"slot": F.col("_one")}, [F.col("dst"), F.col("etype")], hubs is not None)
    return e.select("v", (F.col("slot") - 1).cast("int").alias("slot"), "dst", "w", "etype", "block"), hubs


@dataclass
class Given:
    """Edges of an undirected graph as they were given, and what parallel ones become. `bound` counts
    them, or more, where that is cheaper than going through them."""

    edges: DataFrame
    combine: str
    bound: Callable[[], int] | None = None
    counted: int | None = None

    def most(self) -> int:
        """Stored edges at most."""
        if self.counted is None:
            self.counted = 2 * (self.bound() if self.bound else self.edges.count())
        return self.counted


@dataclass
class WalkGraph:
    """Vertices (v, deg, wsum, wmax) and simple edges (src, dst, w, etype), each stored at its
    source; an undirected edge is stored in both directions."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    given: Given | None = None  # what an undirected graph was made from
    parts: Parts | None = None

    @classmethod
    def from_edges(cls, edges: DataFrame, directed: bool = False, combine: str = "sum", vertices: DataFrame | None = None, bound: Callable[[], int] | None = None) -> WalkGraph:
        """`edges` (src, dst, w, etype), each undirected edge once or twice. `combine`: what
        parallel edges become: 'sum' of their weights, 'max', 'first' (keeps one of equal
        weight) or 'keep' (each stays). `vertices` (v) adds isolated ones. `bound`: see Given."""
        e = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), F.col("w").cast("long"), F.col("etype").cast("int"))
        how, given = {"sum": F.sum, "max": F.max, "first": F.min, "keep": None}[combine], None
        if how and directed:
            e = e.groupBy("src", "dst", "etype").agg(how("w").alias("w"))
        elif how:  # both directions of a pair meet in one exchange; the larger one's weight counts
            up = F.col("src") <= F.col("dst")
            given = Given(e, combine, bound) if vertices is None else None
            pairs = e.groupBy(F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi"), "etype").agg(how(F.when(up, F.col("w"))).alias("wu"), how(F.when(~up, F.col("w"))).alias("wd"))
            ends = F.array(F.struct(F.col("lo").alias("src"), F.col("hi").alias("dst")), F.struct(F.col("hi").alias("src"), F.col("lo").alias("dst")))
            both = pairs.select(F.explode(F.when(F.col("lo") == F.col("hi"), F.slice(ends, 1, 1)).otherwise(ends)).alias("e"), F.greatest("wu", "wd").alias("w"), "etype")
            e = both.select("e.src", "e.dst", "w", "etype")
        elif not directed:
            e = e.unionByName(e.filter("src <> dst").select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w", "etype"))
        e = e.select("src", "dst", "w", "etype")
        own = e.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).cast("int").alias("deg"), F.sum("w").alias("wsum"), F.max("w").alias("wmax"))
        every = e.select(F.col("dst").alias("v")).distinct() if directed else None
        if vertices is not None:
            every = vertices.select("v") if every is None else every.union(vertices.select("v")).distinct()
        if every is not None:
            own = own.join(every, "v", "full_outer").select("v", F.coalesce("deg", F.lit(0)).alias("deg"), F.coalesce("wsum", F.lit(0)).alias("wsum"), F.coalesce("wmax", F.lit(0)).alias("wmax"))
        return cls(own, e, directed, given)

    def parted(self) -> WalkGraph:
        """An undirected graph in packed parts, which its frames then read. One with a vertex too
        large for a part stays as it is."""
        from sparkwalk.plans.parts import HUB_LIMIT, Parts

        if self.parts is None and self.given is not None:
            made = Parts.made(self.given.edges, self.given.combine, self.given.most())
            if made.most > HUB_LIMIT:
                made.drop()
                return self
            self.parts, self.vertices, self.edges = made, made.vertices, made.edges()
        return self

    def kept(self, most: int) -> WalkGraph:
        """For several readings: persisted, or, with more than `most` edges given, in parts."""
        if self.given is not None and self.given.most() > most:
            self.parted()
        return self if self.parts is not None else self.cached()

    def cached(self) -> WalkGraph:
        if self.parts is not None:
            return self
        self.vertices, self.edges = self.vertices.persist(), self.edges.persist()
        return self

    def uncached(self) -> WalkGraph:
        if self.parts is not None:  # results may still read them
            return self
        self.vertices.unpersist()
        self.edges.unpersist()
        return self

    def save(self, name: str, buckets: int = 64) -> None:
        """Bucketed tables: slot lookups of later sessions need no shuffle of the graph."""
        uniform_slots(self).write.bucketBy(buckets, "v", "slot").sortBy("v", "slot").mode("overwrite").saveAsTable(f"{name}_slots")
        self.vertices.write.bucketBy(buckets, "v").sortBy("v").mode("overwrite").saveAsTable(f"{name}_vertices")

    @classmethod
    def load(cls, spark: SparkSession, name: str, directed: bool = False) -> WalkGraph:
        slots = spark.table(f"{name}_slots")
        return cls(spark.table(f"{name}_vertices"), slots.select(F.col("v").alias("src"), "dst", "w", "etype"), directed)


def _with_totals(slots: DataFrame, g: WalkGraph, positive: bool = False) -> DataFrame:
    """Adds deg and wsum of the source (of its edges with weight, if `positive`)."""
    if positive:
        own = g.edges.filter("w > 0").groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).cast("int").alias("deg"), F.sum("w").alias("wsum"))
    else:
        own = g.vertices.select("v", "deg", "wsum")
    return slots.join(own, "v")


def uniform_slots(g: WalkGraph) -> DataFrame:
    """(v, slot, dst, w, etype, deg, wsum): positions 0.. of a vertex's edges by (dst, etype)."""
    return _with_totals(numbered_slots(g)[0].drop("block"), g)


def prefix_slots(g: WalkGraph) -> DataFrame:
    """Adds [lo, hi): a slot's stretch of the vertex's weights laid in a row."""
    slots, hubs = numbered_slots(g)
    laid = running(slots, {"hi": F.col("w")}, [F.col("slot")], hubs is not None).drop("block")
    return _with_totals(laid.withColumn("lo", F.col("hi") - F.col("w")), g)


def bucket_width(deg: str = "deg", wsum: str = "wsum") -> Column:
    """Length of the stretches that a vertex's weights are cut in, for about BUCKET_SLOTS slots each."""
    return F.expr(f"greatest(1L, ({wsum} * {BUCKET_SLOTS}L) div greatest(1, {deg}))")


def prefix_buckets(g: WalkGraph) -> DataFrame:
    """The prefix table with a row for every stretch that a slot lies in: a draw meets the slots
    of one stretch, however many the vertex has. At most one row more for each stretch."""
    slots = prefix_slots(g).filter("w > 0").withColumn("_width", bucket_width())
    return slots.withColumn("stretch", F.explode(F.sequence(F.expr("lo div _width"), F.expr("(hi - 1) div _width")))).drop("_width")


def alias_slots(g: WalkGraph, positive: bool = True) -> DataFrame:
    """Adds cut and the partner (alt_*) that takes the rest of a slot's share of wsum. Edges without
    weight have no slot, or, if not `positive`, one that is never taken.

    Scaled weights deg * w are light (at most wsum) or heavy. Light deficits and heavy
    excesses each have a running sum; a light slot's partner is the first heavy slot whose
    sum exceeds the deficits before it, and a heavy slot passes what is left of it to the
    next heavy one. So the table comes from prefix sums and as-of matches over sorted
    windows, with no sequential pass over a vertex; a hub's windows are cut in blocks.
    """
    slots, hubs = numbered_slots(g, positive)
    s = _with_totals(slots, g, positive)
    scaled = s.withColumn("scaled", F.col("w") * F.col("deg")).withColumn("heavy", F.col("scaled") > F.col("wsum"))
    light = ~F.col("heavy")
    owed = F.when(light, F.col("wsum") - F.col("scaled")).otherwise(F.lit(0).cast("long"))
    spare = F.when(light, F.lit(0).cast("long")).otherwise(F.col("scaled") - F.col("wsum"))
    sums = running(scaled, {"deficit": owed, "excess": spare}, [F.col("slot")], hubs is not None)
    total = sums.groupBy("v").agg(F.max("deficit").alias("top")) if hubs is not None else None
    sums = sums.join(total, "v") if total is not None else sums.withColumn("top", F.lit(0).cast("long"))
    blocks = F.expr(f"deg div {HUB_EDGES} + 1").cast("long") if hubs is not None else None
    edge = F.struct("slot", "dst", "w", "etype")
    # One line of events by position: heavy slots at their running excess, light ones where their
    # deficits begin. Of equal places heavy rows come first, so one that just fits is not ahead.
    line = sums.withColumns({"at": F.when(light, F.col("deficit") - owed).otherwise(F.col("excess")), "at2": F.when(light, F.col("deficit")).otherwise(F.col("excess"))})
    line = line.withColumns({"_kind": F.when(F.col("heavy"), 0).otherwise(1), "_heavy": F.when(F.col("heavy"), edge), "_owed": F.when(light, F.col("deficit"))})
    later = [F.col("_kind"), F.col("slot")]
    ended = _cut(line, hubs)
    for name, value, lead, top, rest in (("to_heavy", "_heavy", "at", "top", later), ("next_heavy", "_heavy", "slot", "deg", [F.col("_kind")]), ("reached", "_owed", "at2", "top", later)):
        ended = _cut(first_ahead(ended, name, F.col(value), lead, top, rest, blocks), hubs)
    heavy_cut = F.when(F.col("next_heavy").isNull(), F.col("wsum")).otherwise(F.col("wsum") + F.col("excess") - F.col("reached"))
    cut = F.when(light, F.col("scaled")).otherwise(heavy_cut)
    alt = F.when(cut == F.col("wsum"), edge).when(light, F.col("to_heavy")).otherwise(F.col("next_heavy"))
    out = ended.withColumn("cut", cut).withColumn("alt", F.coalesce(alt, edge))
    return out.select("v", "slot", "dst", "w", "etype", "deg", "wsum", "cut", F.col("alt.slot").alias("alt_slot"), F.col("alt.dst").alias("alt_dst"), F.col("alt.w").alias("alt_w"), F.col("alt.etype").alias("alt_etype"))


def alias_of_rows(g: WalkGraph) -> DataFrame:
    """The same cuts and partners (v, slot, cut, alt_slot) by the sequential builder over a vertex's
    weights in one row: fewer exchanges, for graphs whose vertices all have fewer than HUB_EDGES edges."""
    from sparkwalk.functions.sql_surface import packed_alias

    if not g.vertices.filter(F.col("deg") > HUB_EDGES).isEmpty():
        raise ValueError(f"a vertex has over {HUB_EDGES} out-edges; use alias_slots")
    slots, _ = numbered_slots(g, positive=True)
    rows = slots.groupBy("v").agg(F.transform(F.array_sort(F.collect_list(F.struct("slot", "w"))), lambda x: x["w"]).alias("ws"))
    built = rows.mapInArrow(packed_alias, "v long, cuts array<long>, alts array<long>")
    return built.select("v", F.posexplode(F.arrays_zip("cuts", "alts")).alias("slot", "x")).select("v", "slot", F.col("x.cuts").alias("cut"), F.col("x.alts").cast("int").alias("alt_slot"))


def typed_slots(g: WalkGraph) -> DataFrame:
    """Slots within (v, etype): drawing among the edges of a wanted type needs no rejection."""
    e = g.edges.select(F.col("src").alias("v"), "dst", "w", "etype")
    own = Window.partitionBy("v", "etype")
    return e.select("v", "etype", (F.row_number().over(own.orderBy("dst")) - 1).alias("slot"), "dst", "w", F.count(F.lit(1)).over(own).cast("int").alias("deg"))


def group_slots(g: WalkGraph, n_groups: int) -> DataFrame:
    """(v, grp, lo, hi, wsum): the first phase of two: a group of edges by its mass."""
    masses = g.edges.groupBy(F.col("src").alias("v"), F.pmod("dst", F.lit(n_groups)).cast("int").alias("grp")).agg(F.sum("w").alias("mass"))
    hi = F.sum("mass").over(Window.partitionBy("v").orderBy("grp"))
    return masses.withColumn("hi", hi).withColumn("lo", F.col("hi") - F.col("mass")).withColumn("wsum", F.sum("mass").over(Window.partitionBy("v"))).drop("mass")


def degree_stats(g: WalkGraph) -> DataFrame:
    d = F.col("deg").cast("double")
    r = lambda c: F.round(c, 6)
    return g.vertices.agg(F.count(F.lit(1)).alias("vertices"), F.sum("deg").cast("long").alias("edges"), r(F.avg(d)).alias("deg_mean"), r(F.var_pop(d)).alias("deg_var"), F.max("deg").cast("long").alias("deg_max"), r(F.sum(d * d) / F.sum(d)).alias("deg_size_biased"))


def _two_level_rank(df: DataFrame, order: str, weight: Column, n_blocks: int = 64) -> DataFrame:
    """Adds `before`: the sum of `weight` over rows with smaller `order`, from block sums and
    windows within blocks, so no window spans the table. Blocks are ranges of ids that hold
    about equally many rows (by approximate quantiles), however the ids lie."""
    cuts = df.approxQuantile(order, [i / n_blocks for i in range(1, n_blocks)], 1 / (4 * n_blocks))
    cuts = F.array(*[F.lit(int(c)).cast("long") for c in sorted({int(c) for c in cuts})]) if cuts else F.array().cast("array<long>")
    rows = df.withColumn("_w", weight).withColumn("_b", F.size(F.filter(cuts, lambda c: c < F.col(order))))
    blocks = rows.groupBy("_b").agg(F.sum("_w").alias("_s")).withColumn("_o", F.coalesce(F.sum("_s").over(Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside = F.coalesce(F.sum("_w").over(Window.partitionBy("_b").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return rows.withColumn("_i", inside).join(F.broadcast(blocks.select("_b", "_o")), "_b").withColumn("before", F.col("_i") + F.col("_o")).drop("_w", "_b", "_i", "_o")


def dense_ids(words: DataFrame, column: str, name: str = "id", n_parts: int = 64) -> DataFrame:
    """(column, name): distinct values with their rank from 0 in sorted order. Ranges of values are
    ranked apart, and the counts of the ranges before are added, so no window spans them all."""
    from sparkwalk.plans.lineage import written

    dealt = words.select(column).distinct().repartitionByRange(n_parts, column)
    held, _ = written(dealt.withColumn("_p", F.spark_partition_id()), "ranges")
    sizes = held.groupBy("_p").agg(F.count(F.lit(1)).alias("_n"))
    offsets = sizes.select("_p", F.coalesce(F.sum("_n").over(Window.orderBy("_p").rowsBetween(*_BEFORE)), F.lit(0)).alias("_o"))
    rank = F.row_number().over(Window.partitionBy("_p").orderBy(column)) - 1
    return held.withColumn("_r", rank).join(F.broadcast(offsets), "_p").select(column, (F.col("_r") + F.col("_o")).cast("long").alias(name))


def ranked_vertices(g: WalkGraph) -> DataFrame:
    """(v, rank) with ranks 0.. in id order."""
    return _two_level_rank(g.vertices.select("v"), "v", F.lit(1).cast("long")).select("v", F.col("before").alias("rank"))


def balanced_partitions(g: WalkGraph, n: int) -> DataFrame:
    """(v, part): contiguous ranges of ids with about equal vertices + edges."""
    load = (F.lit(1) + F.col("deg")).cast("long")
    total = g.vertices.agg(F.sum(load)).first()[0] or 1
    placed = _two_level_rank(g.vertices.select("v", "deg"), "v", load)
    return placed.select("v", F.least(F.expr(f"(before * {n}) div {total}"), F.lit(n - 1)).cast("int").alias("part"))


def partition_load(g: WalkGraph, n: int) -> DataFrame:
    placed = balanced_partitions(g, n).join(g.vertices, "v")
    return placed.groupBy("part").agg(F.count(F.lit(1)).alias("vertices"), F.sum("deg").cast("long").alias("edges"), F.sum(F.lit(1) + F.col("deg")).cast("long").alias("load"))
