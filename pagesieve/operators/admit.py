"""Which uploaded filters are accepted, and why others aren't."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.functions.rxlit import literals_column
from pagesieve.model import KINDS, READS

SMALLEST = 4


def check(
    filters: DataFrame, hot_literals: DataFrame | None = None, expected: DataFrame | None = None, budget: float | None = None, attributes: dict[str, str] = KINDS
) -> DataFrame:
    """filter_id, status, reason. ``attributes``: kinds by name, as model.attributes reads them from a schema.

    Rejected: unknown attributes or operators; filters with nothing that can be indexed, as all their predicates are
    patterns or phrases without a required literal of SMALLEST characters; filters of which every literal is hot
    (``hot_literals``: literal); filters above the budget of matches for each document (``expected``: filter_id, share).
    """
    rows = filters.select("filter_id", F.explode("preds").alias("p"))
    allowed = F.create_map(*[x for op, kinds in READS.items() for x in (F.lit(op), F.array(*(F.lit(a) for a, k in attributes.items() if k in kinds)).cast("array<string>"))])
    known = F.coalesce(F.array_contains(allowed[F.col("p.op")], F.col("p.attr")), F.lit(False))
    found = F.when(F.col("p.op") == "matches", literals_column(F.when(F.col("p.op") == "matches", F.col("p.s")))).when(F.col("p.op") == "contains", F.array("p.s"))
    rows = rows.select("filter_id", known.alias("known"), F.col("p.op").isin("matches", "contains").alias("textual"), F.filter(F.coalesce(found, F.array().cast("array<string>")), lambda x: F.length(x) >= SMALLEST).alias("literals"))
    if hot_literals is not None:
        each = rows.select("filter_id", F.explode("literals").alias("literal")).join(hot_literals.select("literal").withColumn("hot", F.lit(True)), "literal", "left")
        cool = each.groupBy("filter_id").agg(F.sum(F.when(F.col("hot").isNull(), 1).otherwise(0)).alias("cool"))
    else:
        cool = None
    per = rows.groupBy("filter_id").agg(F.min(F.col("known")).alias("known"), F.max(~F.col("textual")).alias("other"), F.sum(F.size("literals")).alias("literals"))
    reason = F.when(~F.col("known"), "unknown attribute or operator").when(~F.col("other") & (F.col("literals") == 0), "no required literal")
    if cool is not None:
        per = per.join(cool, "filter_id", "left")
        reason = reason.when(~F.col("other") & (F.coalesce("cool", F.lit(0)) == 0), "only hot literals")
    if expected is not None and budget is not None:
        per = per.join(expected.select("filter_id", "share"), "filter_id", "left")
        reason = reason.when(F.col("share") > budget, "over the budget of matches")
    return per.select("filter_id", F.when(reason.isNull(), "accepted").otherwise("rejected").alias("status"), F.coalesce(reason, F.lit("")).alias("reason"))
