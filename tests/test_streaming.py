"""Streams of slices give what a batch of all gives; restarts lose and repeat nothing; the replay source and SQL functions."""

import json

import pytest
from pyspark.sql import functions as F

from pagesieve.functions import sqlreg
from pagesieve.operators import lifecycle, match, relax
from pagesieve.plans import lang
from pagesieve.sources import ingest, replay
from pagesieve.streaming import service
from pagesieve.workloads.fixtures import as_literals

TEXTS = ["alpha beta gamma", "nothing here", "beta and the rest of it", "alpha", "delta alpha beta", "gamma ray"]


def drop(spark, folder, ids):
    rows = [(i, TEXTS[i % len(TEXTS)], f"2024-01-01 {i:02}:00:00") for i in ids]
    spark.createDataFrame(rows, "doc_id long, text string, at string").select("doc_id", "text", F.to_timestamp("at").alias("ts")).coalesce(1).write.mode("append").parquet(folder)


def run(query):
    started = query.trigger(availableNow=True).start()
    started.awaitTermination(120)
    return started


@pytest.fixture()
def store(spark, tmp_path):
    made = lifecycle.FilterStore(spark, str(tmp_path / "store"))
    rows = lang.to_rows(spark, {1: lang.attr("text").contains("alpha"), 2: lang.attr("text").contains("beta"), 3: lang.attr("text").contains("gamma ray")})
    made.upload(rows.withColumn("client_id", F.col("filter_id") % 2), 0)
    return made


def test_slices_and_restarts_equal_one_batch(spark, tmp_path, store):
    service.compact(store)
    drops, out, check = (str(tmp_path / n) for n in ("drops", "out", "check"))
    drop(spark, drops, range(3))
    stream = lambda: service.match_stream(service.read_drops(spark, drops, most_files=1), store, out, check)
    run(stream())
    drop(spark, drops, range(3, 5))
    drop(spark, drops, [5])
    run(stream())
    told = {(r.client_id, r.doc_id, tuple(r.filter_ids)) for r in spark.read.parquet(out).collect()}
    docs = spark.read.parquet(drops)
    filters = store.current()
    from pagesieve.operators import notify

    whole = {(r.client_id, r.doc_id, tuple(r.filter_ids)) for r in notify.by_client(match.naive(docs, filters), filters).collect()}
    assert told == whole
    assert spark.read.parquet(out).count() == len(whole)


def test_changes_reach_the_stream_and_move_into_generations(spark, tmp_path, store):
    service.compact(store)
    drops, out, check = (str(tmp_path / n) for n in ("drops", "out", "check"))
    drop(spark, drops, [0])
    run(service.match_stream(service.read_drops(spark, drops), store, out, check, compact_every=1))
    store.modify(lang.to_rows(spark, {1: lang.attr("text").contains("delta")}).withColumn("version", F.lit(2).cast("long")), 1)
    drop(spark, drops, [4])
    run(service.match_stream(service.read_drops(spark, drops), store, out, check, compact_every=1))
    got = {(r.doc_id, f) for r in spark.read.parquet(out).collect() for f in r.filter_ids}
    assert got == {(0, 1), (0, 2), (4, 1), (4, 2)}
    base, generation, upto = store.base()
    assert generation >= 1 and upto == 1 and {r.version for r in base.where("filter_id = 1").collect()} == {2}


def test_static_stream_is_the_batch(spark, tmp_path):
    drops = str(tmp_path / "drops")
    drop(spark, drops, range(6))
    held = as_literals(spark.createDataFrame([(1, "alpha beta"), (2, "the rest of it"), (3, "gamma ray")], "filter_id long, literal string"))
    anchors = relax.prefix(held, 8).cache()
    query = service.static_stream(service.read_drops(spark, drops), anchors, 8).writeStream.format("memory").queryName("static_hits").outputMode("append")
    run(query)
    got = {(r.doc_id, r.filter_id) for r in spark.table("static_hits").collect()}
    assert got == {(r.doc_id, r.filter_id) for r in match.staged_literals(spark.read.parquet(drops), anchors).collect()}


def test_repeats_windows_and_sessions(spark, tmp_path):
    drops = str(tmp_path / "drops")
    drop(spark, drops, [0, 1, 2, 2, 5])
    docs = service.read_drops(spark, drops)
    run(service.fresh(docs).writeStream.format("memory").queryName("fresh_docs").outputMode("append"))
    assert sorted(r.doc_id for r in spark.table("fresh_docs").collect()) == [0, 1, 2, 5]
    hits = docs.select("ts", F.lit(7).cast("long").alias("filter_id"), F.lit(3).cast("long").alias("client_id"))
    run(service.hit_rates(hits, "3 hours").writeStream.format("memory").queryName("rates").outputMode("complete"))
    assert sorted(r.n for r in spark.table("rates").collect()) == [1, 4]
    run(service.sessions(hits, "90 minutes").writeStream.format("memory").queryName("bursts").outputMode("complete"))
    assert sorted(r.n for r in spark.table("bursts").collect()) == [1, 4]


def test_hot_anchors_are_told_once(spark, tmp_path):
    folder = str(tmp_path / "seen")
    for _ in range(3):
        spark.createDataFrame([("common", 10, 9), ("rare", 10, 1)], "anchor string, docs long, df long").coalesce(1).write.mode("append").parquet(folder)
    seen = spark.readStream.schema("anchor string, docs long, df long").option("maxFilesPerTrigger", 1).parquet(folder)
    run(service.hot_anchors(seen, 0.5).writeStream.format("memory").queryName("hot").outputMode("append"))
    assert [(r.anchor, r.docs) for r in spark.table("hot").collect()] == [("common", 20)]


def test_replay_source(spark, tmp_path):
    for k in range(3):
        lines = [json.dumps({"doc_id": 10 * k + i, "text": TEXTS[i], "mimetype": "text/plain"}) for i in range(2)]
        (tmp_path / f"part{k}.jsonl").write_text("\n".join(lines) + "\n")
    spark.dataSource.register(replay.ReplaySource)
    rows = spark.read.format("replay").option("path", str(tmp_path)).load()
    assert rows.count() == 6 and {r.doc_id for r in rows.where("text = 'alpha beta gamma'").collect()} == {0, 10, 20}


def test_sql_functions_and_views(spark):
    sqlreg.register(spark)
    assert spark.sql("SELECT required_literals('ab+cd.*ef') AS x").first().x == ["ab", "cd", "ef"]
    assert spark.sql("SELECT anchor('abcdef', 3) AS x").first().x == "abc"
    assert [r.gram for r in spark.sql("SELECT * FROM grams('ababa', 2)").collect()] == ["ab", "ba"]
    sqlreg.views(filters=spark.range(3))
    assert spark.sql("SELECT count(*) AS n FROM filters").first().n == 3


def test_ingest_reads_pages_and_uploads(spark, tmp_path):
    pages = ingest.pages(spark, "/root/testdata/sf0.001").limit(5).collect()
    assert all(r.mimetype == "text/html" and r.host and r.text for r in pages)
    assert all("track(" not in r.text for r in pages)
    (tmp_path / "phrases.txt").write_text("one phrase\n\nanother\n")
    rows = ingest.read_phrases(spark, str(tmp_path / "phrases.txt"), 5)
    assert sorted(r.preds[0].s for r in rows.collect()) == ["another", "one phrase"] and {r.client_id for r in rows.collect()} == {5}
    filters = lang.to_rows(spark, {1: lang.parse("text CONTAINS 'x' AND content_length > 3")})
    filters.write.json(str(tmp_path / "up"))
    assert ingest.read_filters(spark, str(tmp_path / "up")).collect() == filters.collect()
