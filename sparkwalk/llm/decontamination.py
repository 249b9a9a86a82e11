"""Benchmark decontamination by Wu-Manber search over words."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkwalk.llm.common import table

WINDOW = 10
MOST_ITEMS, MOST_BYTES = 20_000, 16 << 20  # of the items that a search has in memory, about
#: Bytes that end a word: all of ASCII but digits and letters; capitals fold to small letters.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
SCHEMA = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"


def split_words(text: str | None) -> list[bytes]:
    """Lower-cased words; non-ASCII bytes always belong to one. Null has none."""
    return text.encode("utf-8", "surrogatepass").translate(_FOLD).split() if text else []


def item_windows(words: list[bytes], window: int = WINDOW) -> list[tuple[bytes, ...]]:
    if not words:
        return []
    n = min(window, len(words))
    return [tuple(words[i : i + n]) for i in range(len(words) - n + 1)]


class WuManber:
    """Search for many word strings of one length.

    `shift` has, for a block of words, how far the search window may jump when it ends in
    that block; blocks in no pattern allow the greatest jump. A block that may end a pattern
    has shift 0 and a bucket, keyed by the first word, of the patterns to compare in full.
    """

    def __init__(self, patterns: dict[tuple[bytes, ...], set]):
        self.m = len(next(iter(patterns)))
        self.block = min(2, self.m)
        self.most = self.m - self.block + 1
        self.shift: dict = {}
        self.bucket: dict = {}
        for pattern, items in patterns.items():
            for at in range(self.most):
                key = self._key(pattern, at)
                jump = self.most - 1 - at
                if jump < self.shift.get(key, self.most):
                    self.shift[key] = jump
            self.bucket.setdefault(self._key(pattern, self.most - 1), {}).setdefault(pattern[0], []).append((pattern, items))

    def _key(self, words, at: int):
        return words[at] if self.block == 1 else (words[at], words[at + 1])

    def find(self, words: list[bytes]) -> Iterator[tuple[int, set]]:
        """(first word, items) of every occurrence."""
        shift, most, m, back = self.shift.get, self.most, self.m, self.block - 1
        pairs = words if self.block == 1 else list(zip(words, words[1:], strict=False))
        at, end = m - 1 - back, len(pairs)
        while at < end:
            jump = shift(pairs[at], most)
            if jump:
                at += jump
                continue
            first = at + back - m + 1
            for pattern, items in self.bucket[pairs[at]].get(words[first], ()):
                if tuple(words[first : first + m]) == pattern:
                    yield first, items
            at += 1


def build_matchers(items: list[tuple[int, str]], window: int = WINDOW) -> list[WuManber]:
    """One searcher for each pattern length: items shorter than a window have their own."""
    by_length: dict[int, dict] = {}
    for item_id, text in items:
        for pattern in item_windows(split_words(text), window):
            by_length.setdefault(len(pattern), {}).setdefault(pattern, set()).add(item_id)
    return [WuManber(p) for _, p in sorted(by_length.items())]


def scan(words: list[bytes], matchers: list[WuManber]) -> tuple[int, set, np.ndarray | None]:
    """Hit words, items, and the mask of hit words (None without a hit)."""
    mask, found = None, set()
    for matcher in matchers:
        for first, items in matcher.find(words):
            if mask is None:
                mask = np.zeros(len(words), dtype=bool)
            mask[first : first + matcher.m] = True
            found |= items
    return (int(mask.sum()) if mask is not None else 0), found, mask


def items_digest(items) -> str:
    return hashlib.sha256(",".join(sorted(map(str, items))).encode()).hexdigest()


def _scanned(items: list[tuple[int, str]], window: int, spans: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matchers = build_matchers(items, window)
        for batch in batches:
            out: list[tuple] = []
            for doc_id, cell in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                words = split_words(cell.as_py())
                n_hit, found, mask = scan(words, matchers)
                edges = np.flatnonzero(np.diff(np.concatenate([[False], mask, [False]]).astype(np.int8))) if spans and mask is not None else []
                out.append((doc_id, len(words), n_hit, len(found), items_digest(found), n_hit > 0, [int(e) for e in edges], sorted(map(str, found))))
            kinds = [batch.schema.field("doc_id").type, pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_(), pa.list_(pa.int64()), pa.list_(pa.string())]
            names = ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "edges", "items"]
            n = len(names) - 2 * (not spans)
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kinds[i]) for i in range(n)], names[:n])

    return run


def _item_parts(benchmark: DataFrame, max_items: int, max_bytes: int) -> list[list[tuple[int, str]]]:
    """The items in parts of about `max_items` and `max_bytes` at most; a part is held whole, an item is
    never cut."""
    items = benchmark.select("item_id", "text").filter("text is not null").distinct()
    size = items.agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("text")).alias("b")).first()
    n_parts = max(1, -(-size["n"] // max_items), -(-(size["b"] or 0) // max_bytes))
    if n_parts == 1:
        return [[(r["item_id"], r["text"]) for r in items.collect()]]
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(n_parts))
    return [[(r["item_id"], r["text"]) for r in items.filter(part == i).collect()] for i in range(n_parts)]


def _searched(docs: DataFrame, items: list[tuple[int, str]], window: int, spans: bool) -> DataFrame:
    schema = SCHEMA.replace("doc_id long", f"doc_id {docs.schema['doc_id'].dataType.simpleString()}") + (", edges array<long>, items array<string>" if spans else "")
    return docs.select("doc_id", "text").mapInArrow(_scanned(items, window, spans), schema)


def _merged(docs: DataFrame, parts: list[list[tuple[int, str]]], window: int) -> DataFrame:
    """The same rows from a search a part: hit stretches and items of each distinct text are
    united before they are counted."""
    text = F.coalesce(F.col("text"), F.lit(""))
    texts = docs.select("doc_id", F.sha2(text.cast("binary"), 256).alias("name"), text.alias("text"))
    named = texts.select(F.col("name").alias("doc_id"), "text")
    found = None
    for i, items in enumerate(parts):
        own = _searched(named, items, window, True).filter("contaminated").groupBy("doc_id").agg(F.first("edges").alias("edges"), F.first("items").alias("items")).withColumn("part", F.lit(i))
        found = own if found is None else found.unionByName(own)
    pairs = F.transform(F.sequence(F.lit(0), F.size("edges") - 2, F.lit(2)), lambda i: F.struct(F.get("edges", i).alias("a"), F.get("edges", i + 1).alias("b")))
    by_text = found.withColumn("pairs", pairs).groupBy(F.col("doc_id").alias("name")).agg(F.array_sort(F.flatten(F.collect_list("pairs"))).alias("pairs"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    start = F.struct(F.lit(0).cast("long").alias("end"), F.array().cast("array<struct<a:bigint,b:bigint>>").alias("out"))

    def grown(state, x):
        """Appends a stretch, or lengthens the last one that it touches."""
        last = F.element_at(state["out"], -1)
        touches = (F.size(state["out"]) > 0) & (x["a"] <= state["end"])
        longer = F.struct(last["a"].alias("a"), F.greatest(state["end"], x["b"]).alias("b"))
        out = F.when(touches, F.concat(F.slice(state["out"], 1, F.greatest(F.size(state["out"]) - 1, F.lit(0))), F.array(longer))).otherwise(F.concat(state["out"], F.array(F.struct(x["a"].alias("a"), x["b"].alias("b")))))
        return F.struct(F.greatest(state["end"], x["b"]).alias("end"), out.alias("out"))

    by_text = by_text.withColumn("spans", F.aggregate("pairs", start, grown)["out"])
    n_words = _searched(named.distinct(), [], window, False).select(F.col("doc_id").alias("name"), "n_words")
    rows = texts.drop("text").join(n_words, "name").join(by_text, "name", "left")
    n_hit = F.coalesce(F.aggregate("spans", F.lit(0).cast("long"), lambda s, x: s + x["b"] - x["a"]), F.lit(0).cast("long"))
    items = F.coalesce("items", F.array().cast("array<string>"))
    edges = F.coalesce(F.flatten(F.transform("spans", lambda x: F.array(x["a"], x["b"]))), F.array().cast("array<bigint>"))
    return rows.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size(items).cast("long").alias("n_items"), F.sha2(F.concat_ws(",", items).cast("binary"), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"), edges.alias("edges"), items.alias("items"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, spans: bool = False, max_items: int = MOST_ITEMS, max_bytes: int = MOST_BYTES) -> DataFrame:
    """One row per document: how many of its words lie in occurrences of benchmark windows,
    and of which items. With `spans`, also `edges` (word offsets begin, end, begin, end, ...) and
    `items`.

    The benchmark is the query set: its items go to every task. The documents are read once
    and never shuffled. A benchmark over `max_items` or `max_bytes` is searched part by part,
    the documents being read once for each, and what the parts find in a text is united
    before it is counted. Null and empty texts have no words; an item without words matches
    nothing; repeated items count once by id; repeated documents are searched one by one,
    texts of any length whole. An empty table gives no row; other columns are ignored.
    """
    parts = _item_parts(benchmark, max_items, max_bytes)
    if len(parts) == 1:
        return _searched(docs, parts[0], window, spans)
    merged = _merged(docs, parts, window)
    return merged if spans else merged.drop("edges", "items")


def clean_documents(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, max_items: int = MOST_ITEMS, max_bytes: int = MOST_BYTES) -> DataFrame:
    """The rows of `docs`, with all their columns, that hold no benchmark window. Null and empty
    texts hold none; repeated rows are judged one by one; of a large benchmark each part
    searches what the part before has left."""

    def without(items: list[tuple[int, str]]):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            matchers = build_matchers(items, window)
            for batch in batches:
                clean = [not any(next(m.find(words), None) for m in matchers) for words in (split_words(c.as_py()) for c in batch.column("text"))]
                yield batch.filter(pa.array(clean, pa.bool_()))

        return run

    for items in _item_parts(benchmark, max_items, max_bytes):
        docs = docs.mapInArrow(without(items), docs.schema)
    return docs


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


OP1_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[0-9a-z\x{80}-\x{10FFFF}]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[0-9a-z\x{80}-\x{10FFFF}]+') AS w FROM benchmark),
p AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS s
      FROM b, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS u(i) WHERE len(w) > 0),
k AS (SELECT DISTINCT n FROM p),
o AS (SELECT doc_id, i, k.n, array_to_string(w[i : i + k.n - 1], ' ') AS s FROM d, k, unnest(range(1, len(w) - k.n + 2)) AS u(i)),
h AS (SELECT o.doc_id, o.i, o.n, p.item_id FROM o JOIN p ON o.n = p.n AND o.s = p.s),
c AS (SELECT doc_id, count(DISTINCT spot) AS n_hit FROM h, unnest(range(i, i + n)) AS u(spot) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM h) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN t USING (doc_id)
"""
