"""Matches gathered by document, told to clients, and written."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def collect(hits: DataFrame) -> DataFrame:
    """doc_id, filter_ids (sorted, each once)."""
    return hits.groupBy("doc_id").agg(F.sort_array(F.collect_set("filter_id")).alias("filter_ids"))


def by_client(hits: DataFrame, filters: DataFrame) -> DataFrame:
    """client_id, doc_id, filter_ids: one event for each client and document."""
    return hits.join(filters.select("filter_id", "client_id"), "filter_id").groupBy("client_id", "doc_id").agg(F.sort_array(F.collect_set("filter_id")).alias("filter_ids"))


def payload(events: DataFrame, docs: DataFrame, mode: str = "remote") -> DataFrame:
    """Remote clients get references, those in the same place the text as well."""
    return events if mode == "remote" else events.join(docs.select("doc_id", "text"), "doc_id")


def sink(events: DataFrame, path: str, batch_id: int, buckets: int = 16) -> None:
    """Events by bucket of clients; a batch that is written again replaces itself, so a retry tells nobody twice."""
    rows = events.withColumn("bucket", F.pmod(F.xxhash64("client_id"), F.lit(buckets)).cast("int"))
    rows.write.mode("overwrite").partitionBy("bucket").parquet(f"{path.rstrip('/')}/batch={batch_id}")
