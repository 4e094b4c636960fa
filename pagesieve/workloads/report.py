"""Pods, notifications, bandwidth and the summary of applications."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.operators import match, metrics, notify, partition, relax
from pagesieve.sources import ingest
from pagesieve.storage import materialise
from pagesieve.workloads.apps import _NAMES, _SIGS, html, names, patterns_as_filters, signatures
from pagesieve.workloads.fixtures import PROTECTED_SQL, documents, protected, table

PODS, WEIGHTS, CLIENTS = 12, (1.0, 2.0, 3.0, 2.0), 7


def pods_assign(spark: SparkSession, sf_dir: str) -> DataFrame:
    return partition.pods(documents(spark, sf_dir), PODS).select("doc_id", F.col("pod_id").cast("long").alias("pod_id"))


def pods_weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return partition.pods_weighted(ingest.documents(spark, sf_dir).select("doc_id", "sample_u"), list(WEIGHTS)).select("doc_id", F.col("pod_id").cast("long").alias("pod_id"))


def pods_rebalanced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pod_id, load, weight: characters that each pod got by its weight, and the weight that draws it towards the mean."""
    docs = ingest.documents(spark, sf_dir).select("doc_id", "sample_u", "content_length")
    dealt = partition.pods_weighted(docs, list(WEIGHTS)).join(docs, "doc_id").groupBy("pod_id").agg(F.sum("content_length").alias("load"))
    load = {r["pod_id"]: r["load"] for r in dealt.collect()}  # one row for each pod
    held = [float(load.get(i, 0)) for i in range(len(WEIGHTS))]
    after = partition.rebalance_weights(held, list(WEIGHTS))
    rows = [(i, int(x), round(w, 6)) for i, (x, w) in enumerate(zip(held, after, strict=True))]
    return spark.createDataFrame(rows, "pod_id long, load long, weight double")


def _owned(spark: SparkSession, sf_dir: str):
    """Protected sentences dealt to clients, and their hits in the documents."""
    held = materialise(protected(spark, sf_dir).withColumn("client_id", F.pmod("filter_id", F.lit(CLIENTS))))
    return held, match.staged_literals(documents(spark, sf_dir), relax.prefix(held, 32, short="tier"))


def _joined(events: DataFrame) -> DataFrame:
    return events.withColumn("filter_ids", F.array_join(F.col("filter_ids").cast("array<string>"), ","))


def notify_by_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _joined(notify.collect(_owned(spark, sf_dir)[1]))


def notify_by_client(spark: SparkSession, sf_dir: str) -> DataFrame:
    held, hits = _owned(spark, sf_dir)
    return _joined(notify.by_client(hits, held))


def bandwidth_remote(spark: SparkSession, sf_dir: str) -> DataFrame:
    held, hits = _owned(spark, sf_dir)
    return metrics.bandwidth(hits, held, documents(spark, sf_dir))


def bandwidth_local(spark: SparkSession, sf_dir: str) -> DataFrame:
    held, hits = _owned(spark, sf_dir)
    return metrics.bandwidth(hits, held, documents(spark, sf_dir), mode="local")


def app_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    """docs_hit, labelled, wanted: of documents with copied sentences, those labelled as good."""
    return metrics.app_precision(_owned(spark, sf_dir)[1], table(spark, sf_dir, "labels").select("doc_id", "quality"), "quality")


def hits_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lang, source, hits over all combinations of the two and their totals."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source")
    return _owned(spark, sf_dir)[1].join(docs, "doc_id").cube("lang", "source").agg(F.count("*").alias("hits"), F.grouping_id().cast("long").alias("level"))


def hits_distinct_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """docs, close: documents hit by a sketch of distinct ids, and whether that is within a tenth of the count."""
    hits = _owned(spark, sf_dir)[1]
    return hits.agg(F.hll_sketch_estimate(F.hll_sketch_agg("doc_id")).alias("e"), F.countDistinct("doc_id").alias("docs")).select("docs", (F.abs(F.col("e") - F.col("docs")) <= 0.1 * F.col("docs")).alias("close"))


def table3_like(spark: SparkSession, sf_dir: str) -> DataFrame:
    """app, filters, relaxed and staged hit rates, false positives for each document."""
    docs, pages = documents(spark, sf_dir), html(spark, sf_dir)
    copies = materialise(protected(spark, sf_dir))
    copies_anchors = relax.prefix(copies, 32)
    rows = [("copies", docs, copies.count(), match.relaxed(docs, copies_anchors), match.staged_literals(docs, copies_anchors))]
    for name, over, made in (("names", docs, names(spark, sf_dir)), ("signatures", pages, signatures(spark, sf_dir))):
        filters = materialise(patterns_as_filters(made))
        partial = match.partial(over, materialise(relax.longest(relax.literals(filters), 32)))
        rows.append((name, over, filters.count(), partial, match.staged_patterns(over, filters)))
    out = None
    for name, over, n_filters, partial, exact in rows:
        n = over.count()
        row = metrics.accuracy(partial, exact, n).select(
            F.lit(name).alias("app"), F.lit(n_filters).cast("long").alias("filters"), F.round(F.col("docs_partial") / F.lit(n), 6).alias("relaxed_rate"), F.round("fp_per_doc", 6).alias("fp_per_doc"), F.round(F.col("docs_exact") / F.lit(n), 6).alias("staged_rate")
        )
        out = row if out is None else out.unionByName(row)
    return out


QUERIES = {f.__name__: f for f in (pods_assign, pods_weighted, pods_rebalanced, notify_by_doc, notify_by_client, bandwidth_remote, bandwidth_local, app_precision, hits_cube, hits_distinct_sketch, table3_like)}

_U = "CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT)"
_HITS = f"WITH {PROTECTED_SQL.strip()}, h AS (SELECT doc_id, filter_id, filter_id % {CLIENTS} AS client_id FROM documents JOIN p ON contains(text, s))"
_edges = [sum(WEIGHTS[: i + 1]) / sum(WEIGHTS) for i in range(len(WEIGHTS) - 1)]
ORACLES = {
    "pods_assign": f"SELECT doc_id, {_U} % {PODS} AS pod_id FROM documents",
    "pods_weighted": f"SELECT doc_id, CAST(CASE {' '.join(f'WHEN {_U} / 4294967296.0 < {e} THEN {i}' for i, e in enumerate(_edges))} ELSE {len(WEIGHTS) - 1} END AS BIGINT) AS pod_id FROM documents",
    "pods_rebalanced": f"""WITH dealt AS (SELECT n_chars, CASE {' '.join(f'WHEN {_U} / 4294967296.0 < {e} THEN {i}' for i, e in enumerate(_edges))} ELSE {len(WEIGHTS) - 1} END AS pod_id FROM documents),
held AS (SELECT pod_id, CAST(coalesce(sum(n_chars), 0) AS BIGINT) AS load, max(w) AS w FROM (VALUES {', '.join(f'({i}, {w})' for i, w in enumerate(WEIGHTS))}) v(pod_id, w) LEFT JOIN dealt USING (pod_id) GROUP BY 1),
moved AS (SELECT *, w * (0.5 + 0.5 * (avg(load) OVER ()) / load) AS m FROM held) SELECT CAST(pod_id AS BIGINT) AS pod_id, load, round(m / sum(m) OVER (), 6) AS weight FROM moved""",
    "notify_by_doc": f"{_HITS} SELECT doc_id, array_to_string(list_sort(list(DISTINCT filter_id)), ',') AS filter_ids FROM h GROUP BY 1",
    "notify_by_client": f"{_HITS} SELECT client_id, doc_id, array_to_string(list_sort(list(DISTINCT filter_id)), ',') AS filter_ids FROM h GROUP BY 1, 2",
    "bandwidth_remote": f"{_HITS} SELECT client_id, count(*) AS notifications, count(*) * 20 AS bytes FROM (SELECT DISTINCT client_id, doc_id FROM h) GROUP BY 1",
    "bandwidth_local": f"{_HITS} SELECT client_id, count(*) AS notifications, CAST(sum(strlen(text)) AS BIGINT) AS bytes FROM (SELECT DISTINCT client_id, doc_id FROM h) JOIN documents USING (doc_id) GROUP BY 1",
    "app_precision": f"{_HITS}, d AS (SELECT DISTINCT doc_id FROM h) SELECT count(*) AS docs_hit, count(quality) AS labelled, CAST(sum(coalesce(quality, 0)) AS BIGINT) AS wanted FROM d LEFT JOIN labels USING (doc_id)",
    "hits_cube": f"{_HITS} SELECT lang, source, count(*) AS hits, CAST(grouping(lang, source) AS BIGINT) AS level FROM h JOIN documents USING (doc_id) GROUP BY CUBE (lang, source)",
    "hits_distinct_sketch": f"{_HITS} SELECT count(DISTINCT doc_id) AS docs, true AS close FROM h",
    "table3_like": f"""{_NAMES}, {_SIGS.removeprefix('WITH ')}, {PROTECTED_SQL.strip()}, nd AS (SELECT count(*) AS n FROM documents), np AS (SELECT count(*) AS n FROM pages),
cp AS (SELECT doc_id, filter_id FROM documents JOIN p ON contains(text, left(s, 32))), ce AS (SELECT doc_id, filter_id FROM documents JOIN p ON contains(text, s)),
na AS (SELECT doc_id, filter_id FROM documents JOIN names ON contains(text, CASE WHEN length(a) > length(b) OR (length(a) = length(b) AND a <= b) THEN a ELSE b END)),
ne AS (SELECT doc_id, filter_id FROM documents JOIN names ON regexp_matches(text, a || '[^\\n\\r]{{1,20}}' || b)),
sp AS (SELECT page_id AS doc_id, filter_id FROM pages JOIN sigs ON contains(html, '<meta charset="utf-8"><title>'))
SELECT 'copies' AS app, (SELECT count(*) FROM p) AS filters, round((SELECT count(DISTINCT doc_id) FROM cp) / (SELECT n FROM nd), 6) AS relaxed_rate, round(((SELECT count(*) FROM cp) - (SELECT count(*) FROM ce)) / (SELECT n FROM nd), 6) AS fp_per_doc, round((SELECT count(DISTINCT doc_id) FROM ce) / (SELECT n FROM nd), 6) AS staged_rate
UNION ALL SELECT 'names', (SELECT count(*) FROM names), round((SELECT count(DISTINCT doc_id) FROM na) / (SELECT n FROM nd), 6), round(((SELECT count(*) FROM na) - (SELECT count(*) FROM ne)) / (SELECT n FROM nd), 6), round((SELECT count(DISTINCT doc_id) FROM ne) / (SELECT n FROM nd), 6)
UNION ALL SELECT 'signatures', (SELECT count(*) FROM sigs), round((SELECT count(DISTINCT doc_id) FROM sp) / (SELECT n FROM np), 6), round(((SELECT count(*) FROM sp) - (SELECT count(*) FROM found)) / (SELECT n FROM np), 6), round((SELECT count(DISTINCT doc_id) FROM found) / (SELECT n FROM np), 6)""",
}
