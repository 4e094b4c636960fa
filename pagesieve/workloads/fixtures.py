"""Filter sets made from the tables.

Sentences: pieces of every document between full stops, marks and line ends, of 40 characters and
more, each once. The first document that has a sentence owns it; a hit of the sentence is another
document that contains it. Nothing is sampled: all documents own sentences and all are matched.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.operators.partition import ranks
from pagesieve.sources import ingest
from pagesieve.storage import small_batches

SHORTEST, PROTECTED_SHORTEST = 40, 20
STOPS = r"[.!?\n]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, text."""
    small_batches(spark)
    return table(spark, sf_dir, "documents").select("doc_id", "text")


def numbered(rows: DataFrame, *order: str, within: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """``rows`` with filter_id 1, 2, ... in the order of the columns; ``within`` as in partition.ranks."""
    return ranks(rows, *order, within=within).withColumn("filter_id", (F.col("rank") + 1).cast("long")).drop("rank")


def pieces(rows: DataFrame, text: str, shortest: int, *keys: str) -> DataFrame:
    cut = rows.select(*keys, F.explode(F.split(text, STOPS)).alias("literal")).withColumn("literal", F.trim("literal"))
    return cut.where(F.length("literal") >= shortest)


def _owned(found: DataFrame, key: str) -> DataFrame:
    """filter_id, literal, owner: each literal once. Literals are dealt in their order and merged where they lie, so texts are shuffled once."""
    return numbered(found, "literal", within=lambda rows: rows.groupBy("literal").agg(F.min(key).alias("owner")))


def sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, literal, owner, and the columns that anchors are made from; numbering has written them, so they are made once."""
    return as_literals(_owned(pieces(documents(spark, sf_dir), "text", SHORTEST, "doc_id"), "doc_id"))


def protected(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same of the table benchmark, owned by its items, not by documents."""
    return as_literals(_owned(pieces(table(spark, sf_dir, "benchmark"), "text", PROTECTED_SHORTEST, "item_id"), "item_id"))


def as_literals(rows: DataFrame, attr: str = "text") -> DataFrame:
    return rows.withColumns({"client_id": F.lit(0).cast("long"), "pred_no": F.lit(0), "attr": F.lit(attr), "op": F.lit("contains")})


def filters_of(literals: DataFrame, client: Column | None = None, attr: str = "text") -> DataFrame:
    return ingest.phrase_filters(literals.select("filter_id", F.col("literal").alias("phrase"), *([] if client is None else [client.alias("_client")])), None if client is None else F.col("_client"), attr)


def others_only(literals: DataFrame) -> DataFrame:
    """The same filters, which don't count hits in their owner."""
    return literals.withColumn("not_in", F.col("owner"))


def of_others(hits: DataFrame, literals: DataFrame) -> DataFrame:
    """Hits in documents other than the filter's owner."""
    return hits.join(literals.select("filter_id", "owner"), "filter_id").where("doc_id <> owner").select("doc_id", "filter_id")


SENTENCES_SQL = r"""
cut AS (SELECT doc_id, trim(unnest(regexp_split_to_array(text, '[.!?\n]+'))) AS s FROM documents),
owned AS (SELECT s, min(doc_id) AS owner FROM cut WHERE length(s) >= 40 GROUP BY s),
f AS (SELECT row_number() OVER (ORDER BY s) AS filter_id, s, owner FROM owned)"""
PROTECTED_SQL = r"""
cut AS (SELECT item_id, trim(unnest(regexp_split_to_array(text, '[.!?\n]+'))) AS s FROM benchmark),
owned AS (SELECT s, min(item_id) AS owner FROM cut WHERE length(s) >= 20 GROUP BY s),
p AS (SELECT row_number() OVER (ORDER BY s) AS filter_id, s, owner FROM owned)"""
EXACT_SQL = "exact AS (SELECT d.doc_id, f.filter_id FROM documents d JOIN f ON contains(d.text, f.s) AND d.doc_id <> f.owner)"


def partial_sql(k: int, name: str = "part") -> str:
    return f"{name} AS (SELECT d.doc_id, f.filter_id FROM documents d JOIN f ON contains(d.text, left(f.s, {k})) AND d.doc_id <> f.owner)"
