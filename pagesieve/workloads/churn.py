"""Filters that change batch by batch, and events as a stream of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.operators import index, lifecycle, match, partition
from pagesieve.sources import ingest
from pagesieve.storage import materialise
from pagesieve.workloads.fixtures import PROTECTED_SQL, documents, filters_of, protected, table

BATCHES, SEEN = 5, 2


def change_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All protected sentences uploaded in batch 0; in a later batch drawn for each, a third deleted, a third cut to 25 signs."""
    held = protected(spark, sf_dir).select("filter_id", "literal")
    d = partition.drawn(F.col("filter_id"))
    uploads = filters_of(held).withColumns({"change": F.lit("upload"), "batch": F.lit(0)})
    later = held.withColumn("batch", (1 + d % (BATCHES - 1)).cast("int")).withColumn("kind", d % 3).where("kind < 2")
    second = F.lit(2).cast("long")
    cut = filters_of(later.where("kind = 1").withColumn("literal", F.substring("literal", 1, 25))).withColumns({"version": second, "change": F.lit("modify")}).join(later.select("filter_id", "batch"), "filter_id")
    gone = filters_of(later.where("kind = 0")).withColumns({"version": second, "change": F.lit("delete")}).join(later.select("filter_id", "batch"), "filter_id")
    return materialise(uploads.unionByName(cut).unionByName(gone))


def w17_current_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lifecycle.current(change_log(spark, sf_dir)).select("filter_id", "version", F.expr("preds[0].s").alias("literal"))


def w17_naive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.naive(documents(spark, sf_dir), lifecycle.current(change_log(spark, sf_dir)))


def w17_overflow_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base holds batches up to SEEN; later changes are matched naively."""
    log = change_log(spark, sf_dir)
    base = materialise(lifecycle.current(log.where(F.col("batch") <= SEEN)))
    return lifecycle.match_with_overflow(documents(spark, sf_dir), base, log, SEEN)


def w17_compacted_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One generation later: changes that are a batch old have moved into the base."""
    log = change_log(spark, sf_dir)
    base = materialise(lifecycle.current(log.where(F.col("batch") <= SEEN)))
    base, upto = lifecycle.compact(base, log, SEEN, now=BATCHES - 1)
    return lifecycle.match_with_overflow(documents(spark, sf_dir), materialise(base), log, upto)


def w17_in_force(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, filter_id, version: hits of the version of each filter that was in force when the document came, in one of the batches."""
    docs = documents(spark, sf_dir).withColumn("batch", F.pmod("doc_id", F.lit(BATCHES)).cast("int"))
    return lifecycle.match_as_of(docs, change_log(spark, sf_dir))


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def ev_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _events(spark, sf_dir).groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return rows.select(F.unix_timestamp("w.start").alias("start_s"), "event_type", "n")


def ev_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _events(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"), F.max("value").alias("top"))
    return rows.select(F.unix_timestamp("w.start").alias("start_s"), "n", "top")


def ev_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, sessions, longest: stretches of a user's events with gaps under 12 hours."""
    rows = _events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count("*").alias("n"))
    return rows.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def ev_match_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """day_s, filter_id, n: hits of value filters for each day of the stream."""
    events = _events(spark, sf_dir).select(F.col("event_id").alias("doc_id"), "ts", "value")
    picked = spark.range(10).select(F.col("id").alias("filter_id"), ingest.predicate("value", "gt", n=F.col("id") * 20.0).alias("p"))
    hits = index.number_hits(events.select("doc_id", "value"), picked).join(events.select("doc_id", "ts"), "doc_id")
    return hits.groupBy(F.unix_timestamp(F.date_trunc("day", "ts")).alias("day_s"), "filter_id").agg(F.count("*").alias("n"))


def ev_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k, n: the number inside each event's properties."""
    rows = table(spark, sf_dir, "events").select(F.from_json("props", "k long").alias("p"))
    return rows.groupBy("p.k").agg(F.count("*").alias("n"))


QUERIES = {f.__name__: f for f in (w17_current_filters, w17_naive, w17_overflow_match, w17_compacted_match, w17_in_force, ev_tumbling, ev_sliding, ev_session, ev_match_counts, ev_json)}

_LOG = f"""WITH {PROTECTED_SQL.strip()}, drawn AS (SELECT *, CAST('0x' || substr(md5(CAST(filter_id AS VARCHAR)), 1, 8) AS BIGINT) AS d FROM p),
log AS (SELECT filter_id, s, 1 AS version, 'upload' AS change, 0 AS batch FROM drawn UNION ALL
SELECT filter_id, CASE WHEN d % 3 = 1 THEN left(s, 25) ELSE s END, 2, CASE WHEN d % 3 = 1 THEN 'modify' ELSE 'delete' END, 1 + d % {BATCHES - 1} FROM drawn WHERE d % 3 < 2),
now AS (SELECT filter_id, arg_max(s, version) AS s, max(version) AS version, arg_max(change, version) AS change FROM log GROUP BY 1)"""
_NOW = f"{_LOG} SELECT doc_id, filter_id FROM documents JOIN now ON change <> 'delete' AND contains(text, s)"
ORACLES = {
    "w17_current_filters": f"{_LOG} SELECT filter_id, CAST(version AS BIGINT) AS version, s AS literal FROM now WHERE change <> 'delete'",
    "w17_naive": _NOW, "w17_overflow_match": _NOW, "w17_compacted_match": _NOW,
    "w17_in_force": f"""{_LOG}, times AS (SELECT unnest(range({BATCHES})) AS t),
held AS (SELECT t, filter_id, max(version) AS version, arg_max(change, version) AS change, arg_max(s, version) AS s FROM times JOIN log ON log.batch <= t GROUP BY 1, 2)
SELECT doc_id, filter_id, CAST(version AS BIGINT) AS version FROM documents JOIN held ON doc_id % {BATCHES} = t AND change <> 'delete' AND contains(text, s)""",
    "ev_tumbling": "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "ev_sliding": "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) - 3600 * k AS start_s, count(*) AS n, max(value) AS top FROM events, generate_series(0, 1) g(k) GROUP BY 1",
    "ev_session": """WITH gaps AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOURS THEN 0 ELSE 1 END AS fresh FROM events),
marked AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM gaps)
SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM marked GROUP BY 1, 2) GROUP BY 1""",
    "ev_match_counts": "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS day_s, i AS filter_id, count(*) AS n FROM events JOIN generate_series(0, 9) g(i) ON value > i * 20 GROUP BY 1, 2",
    "ev_json": "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1",
}
