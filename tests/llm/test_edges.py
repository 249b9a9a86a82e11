"""Every operator on nulls, empty and long texts, ties, repeated rows, clashing columns, no rows."""

import pytest
from pyspark.sql import functions as F

from sparkwalk.llm.common import id_remainder
from sparkwalk.llm.decontamination import clean_documents, decontaminate
from sparkwalk.llm.exact_dedup import exact_dedup
from sparkwalk.llm.jaccard_join import jaccard_classes, one_of_each_class
from sparkwalk.llm.language_id import identify, keep_identified, learn_profiles
from sparkwalk.llm.lm_scoring import score_lm, train_lm
from sparkwalk.llm.mixing import mix_sources, mixed_documents
from sparkwalk.llm.resharding import reshard, rewrite_affected
from sparkwalk.llm.token_counts import count_tokens
from sparkwalk.llm.toxicity import learn_toxicity, score_texts
from sparkwalk.llm.warc import read_archives, resolve_revisits, write_archives


def held(docs, mod=7, at=2):
    return docs.withColumn("held_out", id_remainder(F.col("doc_id"), mod) == at)


def lm(docs):
    return score_lm(held(docs), train_lm(held(docs).filter("not held_out"), n_shards=3))


def languages(docs):
    return identify(docs, *learn_profiles(docs))


def toxicity(docs):
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("toxic"))
    return score_texts(docs, learn_toxicity(docs, labels))


def benchmark(docs):
    return docs.sparkSession.createDataFrame([(1, "quick brown fox jumps over the lazy dog and runs away"), (2, "one"), (3, None), (4, ""), (2, "one")], "item_id long, text string")


PER_ROW = {
    "exact": exact_dedup, "mix": mix_sources, "reshard": reshard, "tokens": count_tokens, "lm": lm, "languages": languages,
    "toxicity": toxicity, "classes": jaccard_classes, "decontaminate": lambda d: decontaminate(d, benchmark(d)),
}


@pytest.mark.parametrize("name", PER_ROW)
def test_one_row_for_each_row(edge_docs, no_docs, name):
    out = PER_ROW[name](edge_docs).collect()
    assert len(out) == 13
    assert sorted(r["doc_id"] or -1 for r in out) == sorted(r["doc_id"] or -1 for r in edge_docs.select("doc_id").collect())
    assert PER_ROW[name](no_docs).collect() == []


@pytest.mark.parametrize("keep", ["largest", "smallest"])
def test_exact_dedup_of_edges(edge_docs, keep):
    out = exact_dedup(edge_docs, keep=keep).collect()
    fox = [r for r in out if r["group_size"] == 4]
    assert {r["keep_id"] for r in fox} == {3 if keep == "largest" else 2} and len(fox) == 4
    empty = [r for r in out if r["group_size"] == 3]
    assert {r["keep_id"] for r in empty} == {5 if keep == "largest" else 4}
    assert sum(r["kept"] for r in out) == len({r["text_sha256"] for r in out})


def test_exact_dedup_verifies_bytes(edge_docs):
    weak = exact_dedup(edge_docs, digest=lambda c: F.substring(F.sha2(c, 256), 1, 1).cast("binary")).drop("x").collect()
    strong = exact_dedup(edge_docs).collect()
    assert sorted(map(tuple, weak), key=repr) == sorted(map(tuple, strong), key=repr)


def test_jaccard_edges(edge_docs):
    out = jaccard_classes(edge_docs, k=4, num=85).collect()
    fox = [r for r in out if r["doc_id"] in (2, 3)]
    assert {r["component_id"] for r in fox} == {2} and len(fox) == 3
    assert [r["component_id"] for r in out if r["doc_id"] in (9, 10)] == [9, 9]
    assert all(r["n_shingles"] == 0 and r["component_id"] == r["doc_id"] for r in out if r["doc_id"] in (4, 5))
    kept = one_of_each_class(edge_docs, k=4, num=85)
    assert kept.columns == edge_docs.columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert 2 in ids and 3 not in ids and 10 not in ids and {4, 5, 9}.issubset(ids)
    assert one_of_each_class(edge_docs.limit(0)).collect() == []


def test_stages_keep_columns(edge_docs, no_docs):
    for docs in (edge_docs, no_docs):
        for out in (keep_identified(docs, *learn_profiles(docs)), clean_documents(docs, benchmark(docs)), mixed_documents(docs)):
            assert out.schema == docs.schema
            out.collect()
    kept = [r["doc_id"] for r in keep_identified(edge_docs, *learn_profiles(edge_docs)).collect()]
    assert 8 not in kept and 4 not in kept and 5 not in kept and {1, 2, 6, 7}.issubset(kept)
    clean = [r["doc_id"] for r in clean_documents(edge_docs, benchmark(edge_docs)).collect()]
    assert 2 not in clean and 9 not in clean and {1, 4, 5, 6}.issubset(clean)


def test_und_without_letters(edge_docs):
    out = {r["doc_id"]: r for r in languages(edge_docs).collect() if r["doc_id"]}
    assert all(out[i]["lang_pred"] == "und" for i in (4, 5, 8))
    assert out[1]["lang_pred"] == "de" and out[6]["lang_pred"] == "en"


def test_decontamination_of_short_items(edge_docs):
    out = {r["doc_id"]: r for r in decontaminate(edge_docs, benchmark(edge_docs), spans=True).collect() if r["doc_id"]}
    assert out[9]["n_hit"] == 1 and out[9]["n_items"] == 1 and out[9]["edges"] == [0, 1]
    assert out[2]["n_hit"] == 11 and out[2]["edges"] == [1, 12]
    assert out[5]["n_words"] == 0 and not out[5]["contaminated"]


def test_resharding_files(spark, edge_docs, tmp_path):
    placed = rewrite_affected(edge_docs, f"file://{tmp_path}/shards", n_old=3, n_new=4)
    out = placed.collect()
    for shard in range(4):
        slots = sorted(r["slot"] for r in out if r["shard"] == shard)
        assert slots == list(range(len(slots)))
    touched = {(r["old_shard"], r["block"]) for r in out if r["moved"]}
    expected = sum((r["old_shard"], r["block"]) in touched for r in out)
    written = spark.read.parquet(f"file://{tmp_path}/shards").count() if expected else 0
    assert written == expected


def test_warc_edges(spark, tmp_path):
    big = "é" * 600
    rows = [(1, "http://a/", big, 7), (2, "http://b/\r\nx: y", big, 7), (3, None, None, 7), (4, "u", "small", 7), (5, "u", "small", 7), (None, "n", "z\r\n\r\nWARC/1.1 w", 7), (2, "again", "other " * 300, 7), (6, "long", "q" * 3_000_000, 7)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, run int")
    for compression in ("gzip", "none"):
        path = f"file://{tmp_path}/{compression}"
        write_archives(pages, path, compression)
        out = read_archives(spark, path, with_payload=True).collect()
        assert len(out) == len(rows)
        by = {r["page_id"]: r for r in out}
        assert by[1]["record_type"] == "revisit" and by[1]["refers_to"] == 2 and by[1]["payload_bytes"] == 1200
        assert {r["record_type"] for r in out if r["page_id"] in (2, 3, 4, 5, 6, None)} == {"response"}
        assert by[None]["payload"] == "z\r\n\r\nWARC/1.1 w" and by[3]["payload_bytes"] == 0 and len(by[6]["payload"]) == 3_000_000
    assert resolve_revisits(pages.limit(0)).collect() == []
    write_archives(pages.limit(0), f"file://{tmp_path}/none-at-all")
    assert read_archives(spark, f"file://{tmp_path}/none-at-all").collect() == []


def test_parts_of_a_benchmark_add_up(spark, edge_docs):
    """However small the parts, the same spans, counts and digests."""
    rows = [(i, f"quick brown fox jumps over the lazy dog and runs away at once w{i}") for i in range(9)] + [(20, "one"), (21, "jumps over"), (22, "dog and runs"), (23, None), (24, "")]
    items = spark.createDataFrame(rows, "item_id long, text string")
    whole = decontaminate(edge_docs, items, spans=True)
    for options in ({"max_items": 2}, {"max_bytes": 100}):
        parts = decontaminate(edge_docs, items, spans=True, **options)
        assert sorted(map(repr, parts.select(*whole.columns).collect())) == sorted(map(repr, whole.collect()))
        kept = clean_documents(edge_docs, items, **options).collect()
        assert sorted(map(repr, kept)) == sorted(map(repr, clean_documents(edge_docs, items).collect()))
        assert decontaminate(edge_docs.limit(0), items, **options).collect() == []


def test_archives_are_bounded_and_have_a_member_a_record(spark, tmp_path, monkeypatch):
    import zlib

    from sparkwalk.llm import warc

    monkeypatch.setattr(warc, "ARCHIVE_BYTES", 5000)
    rows = [(i, f"http://a/{i}", ("same " if i % 3 else f"own{i} ") * 400) for i in range(60)] + [(100, "http://big/", "é" * 9_000_000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    write_archives(pages, f"file://{tmp_path}/w")
    files = [f for f in (tmp_path / "w").glob("part-*") if f.stat().st_size]
    assert len(files) > 3
    n = 0
    for f in files:
        raw = f.read_bytes()
        while raw:
            one = zlib.decompressobj(wbits=31)
            text = one.decompress(raw)
            raw = one.unused_data
            assert text.count(b"WARC/1.1") == 1 and text.endswith(b"\r\n\r\n") if text else len(raw) == 0
            n += bool(text)
    assert n == 61
    out = {r["page_id"]: r for r in read_archives(spark, f"file://{tmp_path}/w").collect()}
    assert len(out) == 61 and out[100]["payload_bytes"] == 18_000_000
    assert all((out[i]["record_type"], out[i]["refers_to"]) == (("revisit", 59) if i % 3 and i < 59 else ("response", None)) for i in range(60))


def test_only_possible_copies_move(spark):
    """Filters of the runs keep the text of other rows out of the exchange."""
    from sparkwalk.llm.common import probed, run_filters

    rows = spark.range(2000).select((F.col("id") % 4).cast("int").alias("run"), F.sha2(F.col("id").cast("string"), 256).alias("digest"), "id")
    held = rows.filter("id < 50").select("run", "digest")
    out = probed(rows, run_filters(held, 4), 4)
    assert out.filter("id < 50 and not maybe").isEmpty() and out.filter("maybe").count() < 60 and out.count() == 2000


def test_rewriting_keeps_columns_that_clash(spark, tmp_path):
    docs = spark.range(500).select(F.col("id").alias("doc_id"), F.expr("repeat('x', cast(id as int))").alias("text"), F.lit(5).alias("shard"), F.lit("a").alias("slot"))
    placed = rewrite_affected(docs, f"file://{tmp_path}/s", n_old=2, n_new=5, n_blocks=8)
    files = spark.read.parquet(f"file://{tmp_path}/s")
    assert {"doc_id", "text", "shard", "slot", "new_shard", "new_slot"} == set(files.columns)
    want = {r["doc_id"]: (r["shard"], r["slot"]) for r in placed.collect()}
    got = files.collect()
    assert got and all((r["new_shard"], r["new_slot"]) == want[r["doc_id"]] and len(r["text"]) == r["doc_id"] for r in got)
    assert {r["doc_id"] for r in got} >= {r["doc_id"] for r in placed.filter("moved").collect()}


def test_long_texts_count_whole(spark):
    """Trigrams, words and shingles of a text of several chunks are those of its parts."""
    import numpy as np
    import pyarrow as pa

    from sparkwalk.llm import language_id
    from sparkwalk.llm.textkernel import CHUNK_BYTES

    text = "Älpha bêta gamma " * (CHUNK_BYTES // 4)
    ((_, ids, counts),) = list(language_id.ngram_features(pa.array([text])))
    code, inside = language_id._trigrams(np.frombuffer(text.encode(), dtype=np.uint8))
    want = np.bincount(code[inside], minlength=language_id.BUCKETS)
    assert (want[ids] == counts).all() and counts.sum() == want.sum()
