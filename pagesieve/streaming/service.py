"""Standing filters over a stream of documents, with Structured Streaming.

``match_stream`` handles each micro-batch: filters of the newest generation through their index, changes since then
naively, events written under the batch's number so that a replay replaces them, and counts for each anchor kept for the
monitor. ``static_stream`` is the plan without per-batch work: a stream joined with fixed filters, for the lowest latency.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.functions.grams import windows
from pagesieve.operators import lifecycle, match, notify

DROP_SCHEMA = "doc_id long, text string, ts timestamp"


def read_drops(spark: SparkSession, path: str, schema: str = DROP_SCHEMA, most_files: int = 8) -> DataFrame:
    """Documents as files arrive in ``path``; ``most_files`` a batch is the backpressure."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", most_files).parquet(path)


def fresh(docs: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each document once within the watermark; a page that is fetched again later counts anew."""
    return docs.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["doc_id"])


def match_batch(batch: DataFrame, store: lifecycle.FilterStore, k: int = 32) -> tuple[DataFrame, DataFrame]:
    """Hits of a batch, and the filters they come from."""
    found = store.base()
    log = store.log()
    if found is None:
        now = lifecycle.current(log)
        return match.naive(batch, now), now
    base, _, upto = found
    return lifecycle.match_with_overflow(batch, base, log, upto, k), lifecycle.current(log)


def match_stream(docs: DataFrame, store: lifecycle.FilterStore, out: str, checkpoint: str, k: int = 32, compact_every: int = 0):
    """Start matching; every ``compact_every`` batches stable changes move into a new generation."""

    def handle(batch: DataFrame, batch_id: int) -> None:
        held = batch.persist()
        try:
            hits, filters = match_batch(held, store, k)
            notify.sink(notify.by_client(hits, filters), out, batch_id)
            if compact_every and batch_id % compact_every == compact_every - 1:
                compact(store)
        finally:
            held.unpersist()

    return docs.writeStream.foreachBatch(handle).option("checkpointLocation", checkpoint)


def compact(store: lifecycle.FilterStore, least_age: int = 0) -> int | None:
    """Write the next generation from all changes at least ``least_age`` batches old; its number."""
    log = store.log()
    newest = log.agg(F.max("batch")).first()[0]
    if newest is None:
        return None
    found = store.base()
    if found is None:
        store.publish(lifecycle.current(log.where(F.col("batch") <= newest - least_age)), 0, newest - least_age)
        return 0
    base, generation, upto = found
    following, reached = lifecycle.compact(base, log, upto, newest, least_age)
    store.publish(following, generation + 1, reached)
    return generation + 1


def static_stream(docs: DataFrame, anchors: DataFrame, k: int = 32, attr: str = "text") -> DataFrame:
    """doc_id, filter_id: windows of streamed documents joined with fixed anchors (filter_id, anchor, literal), compared in full."""
    mine = anchors.where(F.col("k") == k).select("filter_id", F.col("anchor").alias("gram"), "literal")
    found = windows(docs, attr, k, "doc_id", attr).join(mine, "gram").where(F.contains(attr, "literal"))
    return found.select("doc_id", "filter_id")


def hit_rates(hits: DataFrame, width: str = "1 hour", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Hits of each filter by event time (column ts), tumbling or sliding; rows later than the watermark are dropped."""
    span = F.window("ts", width, slide) if slide else F.window("ts", width)
    return hits.withWatermark("ts", delay).groupBy(span.alias("w"), "filter_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "filter_id", "n")


def sessions(hits: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """Bursts of hits of each client: stretches with gaps under ``gap``."""
    return hits.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "client_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "client_id", "n")


def hot_anchors(seen: DataFrame, share: float, least: int = 20) -> DataFrame:
    """anchor, df, docs: told once for each anchor that passes ``share`` of the documents seen; ``seen``: anchor, docs (documents of the row's
    batch), df (those that contain it). The counts are kept as state, so only what is new is told."""

    def each(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        df, docs, told = state.get if state.exists else (0, 0, False)
        for frame in frames:
            df, docs = df + int(frame["df"].sum()), docs + int(frame["docs"].sum())
        now = not told and docs >= least and df > share * docs
        state.update((df, docs, told or now))
        if now:
            yield pd.DataFrame({"anchor": [key[0]], "df": [df], "docs": [docs]})

    return seen.groupBy("anchor").applyInPandasWithState(each, "anchor string, df long, docs long", "df long, docs long, told boolean", "append", "NoTimeout")
