"""Anchors that overload: shared by too many filters, or found in too many documents; and replacements."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pagesieve.operators import relax


def collision_sets(anchors: DataFrame) -> DataFrame:
    """anchor, n_filters."""
    return anchors.groupBy("anchor").agg(F.countDistinct("filter_id").alias("n_filters"))


def histogram(anchors: DataFrame) -> DataFrame:
    """size, n_anchors: how many anchors are shared by how many filters."""
    return collision_sets(anchors).groupBy(F.col("n_filters").alias("size")).agg(F.count("*").alias("n_anchors"))


def collisions(anchors: DataFrame, most: int) -> DataFrame:
    """Anchors of more than ``most`` filters."""
    return collision_sets(anchors).where(F.col("n_filters") > most)


def hot(docs: DataFrame, anchors: DataFrame, share: float, attr: str = "text") -> DataFrame:
    """anchor, df: anchors that more than ``share`` of ``docs`` contain, counted on all of ``docs``."""
    n = docs.count()
    return relax.document_frequency(docs, anchors, attr).where(F.col("df") >= share * n)


def anomalous(stats: DataFrame, deviations: float = 6.0) -> DataFrame:
    """anchor, df of ``stats`` that lie far over the median, measured by the median distance from it.

    Anchors are counted by df first, so the medians are exact and few rows meet."""
    mid = stats.agg(F.percentile("df", F.lit(0.5)).alias("m")).first()["m"] or 0
    away = stats.agg(F.percentile(F.abs(F.col("df") - mid), F.lit(0.5)).alias("a")).first()["a"] or 0
    return stats.where(F.col("df") > mid + deviations * max(1, away))


def reselect(rows: DataFrame, docs: DataFrame, k: int, most: int, share: float, tries: int = 4, step: int = 8, attr: str = "text") -> tuple[DataFrame, DataFrame]:
    """Anchors for ``rows`` (literals) of which none is shared by over ``most`` filters or hot, and the filters rejected.

    Each filter's candidates are windows of its literals from the start on, ``step`` apart and up to ``tries`` after the first of a
    literal, those of longer literals before those of shorter ones. Round by round, filters whose anchor is blacklisted take their next
    one that isn't. A filter is rejected when none is left, or ``tries`` rounds don't help.
    """
    from pagesieve.storage import materialise

    drawn = relax.candidates(rows, k, step)
    drawn = drawn.where(F.col("start") <= tries * step).withColumn("rank", F.row_number().over(Window.partitionBy("filter_id", "pred_no").orderBy(F.length("literal").desc(), "literal", "start")))
    frequent = hot(docs, drawn, share, attr).select("anchor")
    drawn = materialise(drawn.join(frequent, "anchor", "left_anti"))
    for _ in range(tries + 1):
        first = Window.partitionBy("filter_id", "pred_no").orderBy("rank")
        chosen = materialise(drawn.withColumn("_r", F.row_number().over(first)).where("_r = 1").drop("_r"))
        shared = materialise(collisions(chosen, most).select("anchor"))
        if shared.isEmpty():
            break
        drawn = materialise(drawn.join(shared, "anchor", "left_anti"))
    else:
        chosen = chosen.join(shared, "anchor", "left_anti")
    chosen = materialise(chosen.select("filter_id", "pred_no", "attr", "anchor", "k", F.lit("reselected").alias("policy"), "literal"))
    rejected = rows.select("filter_id", "literal").join(chosen.select("filter_id"), "filter_id", "left_anti").distinct()
    return chosen, rejected
