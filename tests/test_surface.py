import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from sparkwalk import workloads
from sparkwalk.operators import walks as W
from sparkwalk.plans import spec as S
from sparkwalk.plans.lineage import shared_dir
from sparkwalk.sources import catalog as C
from sparkwalk.sources import walk_source
from sparkwalk.sources.tables import load_table, read_edges, write_walks
from sparkwalk.streaming import stream

SF = "/root/testdata/sf0.001"
QUICK = ["graph_stats_turns", "alias_table_supply", "second_order_unweighted", "second_order_weighted_alias", "outlier_ablation", "typed_walk_hashed_types", "fullscan_second_order", "expected_trials_toy", "udtf_walk", "sql_draw"]


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


@pytest.mark.parametrize("name", QUICK)
def test_queries_agree_with_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    tidy = lambda r: tuple(round(v, 6) if isinstance(v, float) else v for _, v in sorted(r.items()))
    got = sorted(tidy(r.asDict()) for r in workloads.QUERIES[name](spark, SF).collect())
    want = sorted(tidy(r) for r in con.execute(workloads.ORACLES[name]).to_arrow_table().to_pylist())
    assert got == want


def test_ablation_reproduces_the_order(spark):
    rows = {r["variant"]: r["evals"] / r["moves"] for r in workloads.QUERIES["outlier_ablation"](spark, SF).collect()}
    assert rows["naive"] > rows["L"] > rows["O"] > rows["L+O"]
    split = {(r["law"], r["max_w"], r["variant"]): r["trials"] / r["moves"] for r in workloads.QUERIES["static_split_ablation"](spark, SF).collect()}
    assert split["power", 32, "folded"] > split["power", 8, "folded"] > split["uniform", 8, "folded"] > split["uniform", 2, "folded"]
    assert abs(split["uniform", 2, "split"] - split["uniform", 32, "split"]) < 0.1


def test_edge_lists_and_sinks(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# comment\n1 2\n2 3 7\n3 1 2 4\n")
    rows = [tuple(r) for r in read_edges(spark, f"file://{tmp_path}/e.txt", "text").orderBy("src").collect()]
    assert rows == [(1, 2, 1, 0), (2, 3, 7, 0), (3, 1, 2, 4)]
    (tmp_path / "e.csv").write_text("1 2 3 0\n2 3 7 1\n")
    assert read_edges(spark, f"file://{tmp_path}/e.csv").count() == 2
    moves = W.fixed_length_walk(C.turns(spark, SF), 3).moves
    for form, fmt in (("long", "parquet"), ("wide", "json"), ("wide", "csv"), ("sentence", "text"), ("long", "orc")):
        write_walks(moves, f"file://{tmp_path}/{form}-{fmt}", form, fmt)
    assert spark.read.parquet(f"file://{tmp_path}/long-parquet").count() == moves.count()
    assert all(len(r["value"].split()) <= 4 for r in spark.read.text(f"file://{tmp_path}/sentence-text").collect())


def test_requests_served_from_a_stream(spark, tmp_path):
    walk_source.register(spark)
    g = C.turns(spark, SF).cached()
    got = []
    requests = spark.readStream.format("walk_starts").options(vertices="3", walkers="25", per_batch="10").load()
    run = stream.serve_walks(requests, g, S.fixed_length(4), lambda df, i: got.append(df.collect()), mode="broadcast").option("checkpointLocation", f"file://{tmp_path}/c").start()
    for _ in range(100):
        run.processAllAvailable()
        if sum(len(x) for x in got) >= 125:
            break
    run.stop()
    served = {(r["walker"], r["step"], r["v"]) for x in got for r in x}
    starts = spark.range(25).select(F.col("id").alias("walker"), (F.col("id") % 3).alias("start"))
    assert served == {(r["walker"], r["step"], r["v"]) for r in W.fixed_length_walk(g, 4, starts=starts).moves.collect()}


def test_session_edges_of_a_stream(spark):
    import uuid

    base = f"{shared_dir(spark)}/t-{uuid.uuid4().hex[:8]}"
    events = load_table(spark, SF, "events")
    events.orderBy("ts", "event_id").coalesce(1).write.parquet(f"{base}/in")
    name = f"edges_{uuid.uuid4().hex[:8]}"
    run = stream.session_edges(stream.event_stream(spark, f"{base}/in")).writeStream.outputMode("append").format("memory").queryName(name).option("checkpointLocation", f"{base}/c").trigger(availableNow=True).start()
    run.awaitTermination()
    want = duckdb.sql(f"SELECT event_type, user_id, nxt FROM (SELECT event_type, user_id, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS nxt FROM '{SF}/events.parquet') WHERE nxt <> user_id").fetchall()
    assert sorted(map(tuple, spark.table(name).collect())) == sorted(want)


@pytest.mark.parametrize("name", ["expected_trials_toy", "folded_envelope_toy", "scheme_assignment", "sql_draw", "walk_starts_source"])
def test_queries_read_a_given_table(spark, name):
    assert "parquet" in workloads.QUERIES[name](spark, SF)._jdf.queryExecution().analyzed().toString()


def test_streamed_windows_stay_off_the_driver(spark):
    """A memory sink keeps its rows on the driver and leaves a view of them; files leave none."""
    before = {t.name for t in spark.catalog.listTables() if t.isTemporary}
    assert workloads.QUERIES["stream_equals_batch"](spark, SF).collect() == [("windows", 0, 0)]
    assert {t.name for t in spark.catalog.listTables() if t.isTemporary} == before


def test_stream_operators_in_batch(spark):
    events = load_table(spark, SF, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    assert stream.windowed_degrees(events, "sliding").count() >= stream.windowed_degrees(events).count()
    assert stream.windowed_degrees(events, "session").agg(F.sum("deg")).first()[0] == events.count()
    assert all(r["t2"] >= r["t1"] for r in stream.follow_edges(events, within="1 day").collect())
    asked = spark.createDataFrame([(1, 2), (1, 2), (3, 4)], "walker long, start long").withColumn("ts", F.current_timestamp())
    assert stream.distinct_requests(asked).count() == 2


def test_no_cross_products_in_supersteps(spark):
    from sparkwalk.operators import supersteps

    g = C.turns(spark, SF)
    spec = S.return_inout(2.0, 0.5, 3)
    slots = supersteps.prepare_slots(g, spec)
    state = W.place(g).withColumnRenamed("start", "cur").join(g.vertices.select(F.col("v").alias("cur"), "deg", "wsum"), "cur").withColumns({"step": F.lit(0), "trial": F.lit(0), "prev": F.lit(-1).cast("long"), "prev_w": F.lit(0).cast("long")})
    darts = supersteps.stage_screen(supersteps.stage_candidates(state, slots, spec, 42), g, spec, 1)
    plan = supersteps.stage_answers(darts, supersteps.prepare_answers(g, spec), spec)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_word_graph_of_all_documents(spark):
    """Long documents and those without n_chars count as well, and the sweep has all bounds."""
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    assert con.execute("SELECT count(*) FROM documents WHERE coalesce(n_chars >= 4000, true)").fetchone()[0] > 0
    want = con.execute(workloads.ORACLES["graph_stats_wordnet"]).fetchall()
    names = [c[0] for c in con.description]
    got = workloads.QUERIES["graph_stats_wordnet"](spark, SF).first()
    assert [round(got[c], 6) for c in names] == [round(v, 6) for v in want[0]]
    n_words = con.execute(r"SELECT count(DISTINCT w) FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents)").fetchone()[0]
    assert C.words_of_documents(spark, SF).select("word").distinct().count() == n_words
    sweep = workloads.QUERIES["overhead_by_truncation"](spark, SF).collect()
    assert {(r["bound"], r["method"]) for r in sweep} == {(b, m) for b in (25, 100, 400, 1600, 6400) for m in ("rejection", "full_scan")}
