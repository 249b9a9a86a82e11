"""WARC archives with revisit records for payloads that were stored before."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkwalk.llm.common import probed, run_filters, shuffle_partitions, stage, stage_path, table

CRLF = "\r\n"
ARCHIVE_BYTES = 16 << 20  # from which on an archive file is closed
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
READ_SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, payload string"


def resolve_revisits(pages: DataFrame, min_bytes: int = 1000, n_runs: int | None = None) -> DataFrame:
    """Pages with their headers, record_type and refers_to.

    Headers alone are shuffled by payload digest: first within runs (a hash of the id), so a
    payload of a third of all pages is spread, then one entry a run and digest. Filters of
    the runs tell which pages can have a payload that occurs again: only those are joined
    with the original response, on (run, digest); all others are responses where they lie,
    and their payloads never move. Rows that repeat the largest id are all responses; null
    ids never are the original unless all ids of a payload are null. Null html is empty; an
    empty table gives no row; columns beside page_id, url and html are ignored.
    """
    n_runs = n_runs or max(16, shuffle_partitions(pages.sparkSession))
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    heads = pages.select("page_id", F.octet_length(payload).cast("long").alias("payload_bytes"), F.sha1(payload).alias("digest"), F.pmod(F.xxhash64("page_id"), F.lit(n_runs)).cast("int").alias("run"), "url", "html")
    large = heads.filter(F.col("payload_bytes") >= min_bytes)
    runs = large.groupBy("digest", "payload_bytes", "run").agg(F.max("page_id").alias("head"), F.count(F.lit(1)).alias("n"))
    originals = runs.groupBy("digest", "payload_bytes").agg(F.max("head").alias("original"), F.sum("n").alias("n"), F.collect_list("run").alias("in_runs")).filter("n > 1")
    located = stage(originals.select("digest", F.col("payload_bytes").alias("size"), F.explode("in_runs").alias("run"), "original"), "originals")
    asked = probed(heads, stage(run_filters(located, n_runs), "filters"), n_runs)
    several = asked.filter("maybe").join(located, ["run", "digest"], "left").withColumn("original", F.when(F.col("size") == F.col("payload_bytes"), F.col("original")))
    revisit = F.col("original").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("original"))
    out = ("page_id", "payload_bytes", F.col("digest").alias("payload_digest"))
    again = several.select(*out, F.when(revisit, "revisit").otherwise("response").alias("record_type"), F.when(revisit, F.col("original")).alias("refers_to"), "url", "html")
    once = asked.filter("not maybe").select(*out, F.lit("response").alias("record_type"), F.lit(None).cast(pages.schema["page_id"].dataType).alias("refers_to"), "url", "html")
    return once.union(again)


def record_text(date: str = "2024-01-01T00:00:00Z"):
    """A whole record but for its closing blank lines, as one string column."""
    one = lambda c: F.regexp_replace(F.coalesce(c.cast("string"), F.lit("")), r"[\r\n]+", " ")
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "), F.col("payload_bytes"), F.lit(CRLF + CRLF))
    revisit = F.col("record_type") == "revisit"
    block = F.when(revisit, http).otherwise(F.concat(http, F.coalesce("html", F.lit(""))))
    head = F.concat(
        F.lit(f"WARC/1.1{CRLF}WARC-Type: "), F.col("record_type"),
        F.lit(f"{CRLF}WARC-Record-ID: <urn:page:"), one(F.col("page_id")), F.lit(f">{CRLF}WARC-Date: {date}"),
        F.when(F.length(one(F.col("url"))) > 0, F.concat(F.lit(f"{CRLF}WARC-Target-URI: "), one(F.col("url")))).otherwise(F.lit("")),
        F.lit(f"{CRLF}WARC-Payload-Digest: sha1:"), F.col("payload_digest"),
        F.when(revisit, F.concat(F.lit(f"{CRLF}WARC-Profile: {REVISIT_PROFILE}{CRLF}WARC-Refers-To: <urn:page:"), F.col("refers_to").cast("string"), F.lit(">"))).otherwise(F.lit("")),
        F.lit(f"{CRLF}Content-Type: application/http; msgtype=response{CRLF}Content-Length: "), F.octet_length(block), F.lit(CRLF + CRLF),
    )
    return F.concat(head, block)


def _archived(gzip: bool):
    """Records as whole archive files: a gzip member a record, and what follows the last record
    of a file left out, as the writer puts it there."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[bytes] = []
        size = 0

        def closed() -> pa.RecordBatch:
            raw = b"".join(held)
            if gzip and raw[-1]:  # a last record of 16 MB and more: an empty member ends in 0
                raw += _member(b"")
            return pa.RecordBatch.from_arrays([pa.array([raw[: -len(_end(gzip))]], pa.binary())], ["value"])

        for batch in batches:
            for cell in batch.column("value"):
                record = cell.as_py().encode("utf-8", "surrogatepass") + b"\r\n\r\n"
                held.append(_member(record) if gzip else record)
                size += len(held[-1])
                if size >= ARCHIVE_BYTES:
                    yield closed()
                    held, size = [], 0
        if held:
            yield closed()

    return pack


def _member(raw: bytes) -> bytes:
    packer = zlib.compressobj(6, wbits=31)
    return packer.compress(raw) + packer.flush()


def _end(gzip: bool) -> str:
    """The writer's line separator: the last byte of a gzip member (the highest of its size), or
    the last blank line."""
    return "\0" if gzip else CRLF


def write_archives(pages: DataFrame, path: str, compression: str = "gzip", **options) -> None:
    """Writes archives through Spark's own writer, so to any store it knows. A row is a whole
    archive of ARCHIVE_BYTES or one record more, and a file; with gzip each record is a member
    of its own, so that a reader can begin at any of them. An empty table gives no archive."""
    gzip = compression == "gzip"
    packed = resolve_revisits(pages, **options).select(record_text().alias("value")).mapInArrow(_archived(gzip), "value binary")
    packed.select(F.col("value").cast("string").alias("value")).write.option("lineSep", _end(gzip)).option("maxRecordsPerFile", 1).text(path)


def members(raw: bytes) -> Iterator[bytes]:
    """The gzip members of an archive one after the other, or all of a plain one."""
    if raw[:2] != b"\x1f\x8b":
        yield raw
        return
    left = memoryview(raw)
    while len(left):
        unpacker = zlib.decompressobj(wbits=31)
        out = [unpacker.decompress(left[: 1 << 16])]
        at = 1 << 16
        while not unpacker.eof and at < len(left):
            out.append(unpacker.decompress(left[at : at + (1 << 16)]))
            at += 1 << 16
        if not unpacker.eof:
            raise ValueError("an archive is cut off")
        yield b"".join(out)
        left = left[min(at, len(left)) - len(unpacker.unused_data) :]


def records(raw: bytes) -> Iterator[tuple[dict[str, str], memoryview]]:
    """(headers, block) of each record of an archive. A block is taken by its stated length."""
    at, view = 0, memoryview(raw)
    while (begin := raw.find(b"WARC/1.", at)) >= 0:
        end = raw.index(b"\r\n\r\n", begin)
        lines = raw[begin:end].decode("utf-8", "replace").split(CRLF)
        head = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        size = int(head["content-length"])
        block = view[end + 4 : end + 4 + size]
        if len(block) != size:
            raise ValueError(f"record {head.get('warc-record-id')} is cut off")
        yield head, block
        at = end + 4 + size


def _page(urn: str | None) -> int | None:
    digits = (urn or "").removeprefix("<urn:page:").removesuffix(">")
    return int(digits) if digits else None


def _parsed(with_payload: bool):
    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import hashlib

        for batch in batches:
            for cell in batch.column("content"):
                out: list[tuple] = []
                held = 0
                for head, block in (x for raw in members(cell.as_py()) for x in records(raw)):
                    split = bytes(block[:4096]).find(b"\r\n\r\n") + 4
                    kind, payload = head["warc-type"], block[split:]
                    stated = head["warc-payload-digest"].removeprefix("sha1:")
                    if kind == "response":
                        size, digest = len(payload), hashlib.sha1(payload).hexdigest()
                        if digest != stated:
                            raise ValueError(f"payload of {head['warc-record-id']} differs from its digest")
                    else:
                        lines = bytes(block[:split]).decode().split(CRLF)
                        size = next(int(x.partition(":")[2]) for x in lines if x.lower().startswith("content-length"))
                        digest = stated
                    text = bytes(payload).decode("utf-8", "replace") if with_payload and kind == "response" else None
                    out.append((_page(head["warc-record-id"]), size, digest, kind, _page(head.get("warc-refers-to")), head.get("warc-target-uri"), text))
                    held += len(text or "") + 100
                    if held > 4 << 20:
                        yield _batch(out)
                        out, held = [], 0
                yield _batch(out)

    return parse


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string()]
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", "payload"]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names)


def read_archives(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """Every record of the archives under `path`. A response's size and digest come from its
    payload, whose digest must be the stated one; a revisit has no payload and takes both
    from its headers."""
    files = spark.read.format("binaryFile").load(path).select("content")
    return files.mapInArrow(_parsed(with_payload), READ_SCHEMA)


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = stage_path(spark, "warc")
    write_archives(table(spark, sf_dir, "pages"), path)
    return read_archives(spark, path).drop("url", "payload")


OP10_SQL = """
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
m AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest) AS original FROM p)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 1000 AND page_id <> original THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 1000 AND page_id <> original THEN original END AS refers_to
FROM m
"""
