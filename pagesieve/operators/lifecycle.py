"""Filters that change: a log of changes, an overflow that is matched naively, and generations of the indexed base."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pagesieve.model import CHANGE
from pagesieve.operators import match

UPLOAD, MODIFY, DELETE = "upload", "modify", "delete"


class FilterStore:
    """Append-only change log and numbered generations under one folder, in any store that Spark can write."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _append(self, filters: DataFrame, change: str, batch: int) -> None:
        rows = filters.select("filter_id", "client_id", "preds", "staging", "version", F.lit(change).alias("change"), F.lit(batch).alias("batch"))
        rows.write.mode("append").partitionBy("batch").parquet(f"{self.path}/log")

    def upload(self, filters: DataFrame, batch: int) -> None:
        self._append(filters, UPLOAD, batch)

    def modify(self, filters: DataFrame, batch: int) -> None:
        self._append(filters, MODIFY, batch)

    def delete(self, filter_ids: DataFrame, batch: int) -> None:
        """``filter_ids``: filter_id, version."""
        kinds = {f.name: f.dataType for f in CHANGE.fields}
        empty = [F.lit(None).cast(kinds[c]).alias(c) for c in ("client_id", "preds", "staging")]
        self._append(filter_ids.select("filter_id", *empty, "version"), DELETE, batch)

    def log(self) -> DataFrame:
        return self.spark.read.schema(CHANGE).parquet(f"{self.path}/log")

    def current(self, before: int | None = None) -> DataFrame:
        log = self.log()
        return current(log if before is None else log.where(F.col("batch") <= before))

    def publish(self, base: DataFrame, generation: int, upto: int) -> None:
        """Write a generation, then the pointer to it; readers see the old one until the pointer is there."""
        base.write.mode("overwrite").parquet(f"{self.path}/generation={generation}")
        self.spark.createDataFrame([(generation, upto)], "generation int, upto int").coalesce(1).write.mode("append").parquet(f"{self.path}/pointer")

    def base(self) -> tuple[DataFrame, int, int] | None:
        """Filters of the newest generation, its number, and the batch up to which it holds changes."""
        try:
            newest = self.spark.read.parquet(f"{self.path}/pointer").orderBy(F.desc("generation")).first()
        except Exception as error:  # noqa: BLE001
            if "PATH_NOT_FOUND" in str(error):
                return None
            raise
        return self.spark.read.parquet(f"{self.path}/generation={newest['generation']}"), newest["generation"], newest["upto"]


def current(log: DataFrame) -> DataFrame:
    """The newest version of each filter, deleted ones left out."""
    latest = log.groupBy("filter_id").agg(F.max_by(F.struct("client_id", "preds", "staging", "version", "change"), F.struct("version", "batch")).alias("now"))
    return latest.where(F.col("now.change") != DELETE).select("filter_id", "now.client_id", "now.preds", "now.staging", "now.version")


def spans(log: DataFrame) -> DataFrame:
    """filter_id, version, change, since, until: from which batch on, and before which (null: still), each version is in force."""
    seen = Window.partitionBy("filter_id").orderBy("batch", "version").rowsBetween(Window.unboundedPreceding, -1)
    newest = F.max(F.struct("version", "batch")).over(seen)
    # a change that comes late, with a version lower than one already there, is never in force
    rows = log.withColumn("_newest", newest).where(F.col("_newest").isNull() | (F.struct("version", "batch") >= F.col("_newest")))
    after = Window.partitionBy("filter_id").orderBy("batch", "version")
    rows = rows.withColumn("until", F.lead("batch").over(after))
    return rows.where("until is null or until > batch").withColumn("since", F.col("batch")).drop("_newest", "batch")


def in_force(hits: DataFrame, spans_: DataFrame, time_col: str = "batch") -> DataFrame:
    """Rows of ``hits`` (filter_id, version, ``time_col`` ...) whose version was in force at that time: an as-of join by filter."""
    held = spans_.where(F.col("change") != DELETE).select("filter_id", "version", F.col("since").alias("_since"), F.col("until").alias("_until"))
    at = F.col(time_col)
    return hits.join(held, ["filter_id", "version"]).where((at >= F.col("_since")) & (F.col("_until").isNull() | (at < F.col("_until")))).drop("_since", "_until")


def match_as_of(docs: DataFrame, log: DataFrame, time_col: str = "batch", k: int = 32) -> DataFrame:
    """doc_id, filter_id, version: what each document matches among the versions in force when it came.

    Every version is matched as a filter of its own, so hits, not pairs of documents and filters, meet the spans.
    """
    from pagesieve.operators.partition import ranks
    from pagesieve.storage import materialise

    held = spans(log)
    numbered = materialise(ranks(held.where(F.col("change") != DELETE), "filter_id", "version").withColumnRenamed("filter_id", "owner"))
    hits = match.run(docs.drop(time_col), numbered.withColumn("filter_id", F.col("rank")), k)
    owned = hits.join(numbered.select(F.col("rank").alias("filter_id"), "owner", "version"), "filter_id")
    rows = owned.select("doc_id", F.col("owner").alias("filter_id"), "version").join(docs.select("doc_id", time_col), "doc_id")
    return in_force(rows, held, time_col).select("doc_id", "filter_id", "version")


def overflow(log: DataFrame, upto: int) -> DataFrame:
    """Changes that the base doesn't have yet: filter_id and, unless deleted, the newest filter."""
    late = log.where(F.col("batch") > upto).select("filter_id").distinct()
    return current(log).join(late, "filter_id", "left_semi")


def touched(log: DataFrame, upto: int) -> DataFrame:
    return log.where(F.col("batch") > upto).select("filter_id").distinct()


def match_with_overflow(docs: DataFrame, base: DataFrame, log: DataFrame, upto: int, k: int = 32, engine: str = "auto") -> DataFrame:
    """doc_id, filter_id: base filters that haven't changed through their index, changed and new ones naively."""
    stale = touched(log, upto)
    indexed = match.run(docs, base.join(stale, "filter_id", "left_anti"), k, engine=engine)
    return indexed.unionByName(match.naive(docs, overflow(log, upto)))


def compact(base: DataFrame, log: DataFrame, upto: int, now: int, least_age: int = 1) -> tuple[DataFrame, int]:
    """The next base, and the batch up to which it holds changes: changes of at least ``least_age`` batches ago are taken in."""
    stable = now - least_age
    late = log.where((F.col("batch") > upto) & (F.col("batch") <= stable))
    held = base.join(late.select("filter_id").distinct(), "filter_id", "left_anti")
    return held.unionByName(current(log.where(F.col("batch") <= stable)).join(late.select("filter_id").distinct(), "filter_id", "left_semi")), max(upto, stable)
