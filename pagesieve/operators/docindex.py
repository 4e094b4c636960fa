"""The document-index baseline: gather a batch of N documents, index it by word, run every filter against it, and forget it.

Each batch has an index of its own: words, how many of the batch's documents have them, and postings. Every filter is
looked up in every batch by the word of it that is rarest there, so small batches pay for the filters again and again, and
large ones keep documents waiting until they are full. Batches are keyed, so that any number of them is one job.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.operators.partition import ranks
from pagesieve.storage import materialise

TOKEN = r"[^\p{L}\p{N}]+"


def dealt(docs: DataFrame, n: int) -> DataFrame:
    """doc_id, batch, wait: batches of ``n`` documents in order of their ids, and the documents that each waits for."""
    return ranks(docs.select("doc_id"), "doc_id").select("doc_id", F.floor(F.col("rank") / n).alias("batch"), (n - 1 - F.col("rank") % n).alias("wait"))


def build(docs: DataFrame, attr: str = "text") -> DataFrame:
    """batch, token, doc_id: the inverted indexes of all batches (docs: doc_id, batch, attr), each posting once."""
    words = F.array_distinct(F.filter(F.split(attr, TOKEN), lambda w: w != ""))
    return docs.select("batch", "doc_id", F.explode(words).alias("token")).where("token is not null").select("batch", "token", "doc_id")


def inner_tokens(literals: DataFrame) -> DataFrame:
    """filter_id, token: words of a literal that stand between separators, so that every match has them whole."""
    words = F.split("literal", TOKEN)
    inner = F.array_distinct(F.filter(F.slice(words, 2, F.greatest(F.size(words) - 2, F.lit(0))), lambda w: w != ""))
    return literals.select("filter_id", F.explode(inner).alias("token"))


def picks(index: DataFrame, literals: DataFrame) -> DataFrame:
    """batch, filter_id, token, df: the rarest inner word of each filter in each batch that has all its inner words."""
    df = index.groupBy("batch", "token").agg(F.count("*").alias("df"))
    inner = inner_tokens(literals)
    wanted = inner.join(inner.groupBy("filter_id").agg(F.count("*").alias("words")), "filter_id")
    found = wanted.join(df, "token").groupBy("batch", "filter_id").agg(F.count("*").alias("there"), F.first("words").alias("words"), F.min(F.struct("df", "token")).alias("best"))
    return found.where("there = words").select("batch", "filter_id", "best.token", "best.df")


def query(index: DataFrame, docs: DataFrame, literals: DataFrame, attr: str = "text") -> DataFrame:
    """doc_id, filter_id: the documents of each pick compared in full; filters without an inner word run naively."""
    maybe = picks(index, literals).join(index, ["batch", "token"]).select("doc_id", "filter_id")
    held = literals.select("filter_id", "literal")
    found = maybe.join(held, "filter_id").join(docs.select("doc_id", attr), "doc_id").where(F.contains(attr, "literal")).select("doc_id", "filter_id")
    rest = held.join(inner_tokens(literals).select("filter_id"), "filter_id", "left_anti")
    plain = docs.select("doc_id", attr).join(rest, F.contains(attr, "literal")).select("doc_id", "filter_id")
    return found.unionByName(plain)


def run(docs: DataFrame, literals: DataFrame, n: int, attr: str = "text", keep: bool = False) -> DataFrame:
    """doc_id, filter_id, by batches of ``n`` documents. ``keep``: the index stays in the executors' memory, as an ablation, instead of on disk."""
    batched = materialise(docs.select("doc_id", attr).join(dealt(docs, n).select("doc_id", "batch"), "doc_id"))
    index = build(batched, attr)
    return query(index.persist() if keep else materialise(index), batched, literals, attr)


def work(docs: DataFrame, literals: DataFrame, n: int, attr: str = "text") -> DataFrame:
    """n, batches, postings, terms, lookups, candidates, mean_wait: indexing work, query work and freshness for batches of ``n``.

    ``terms``: words of the batches' dictionaries; ``lookups``: filters looked up, once in each batch; ``candidates``: documents compared in full.
    """
    deal = materialise(dealt(docs, n))
    index = materialise(build(docs.select("doc_id", attr).join(deal, "doc_id"), attr))
    sizes = index.agg(F.count("*").alias("postings"), F.countDistinct("batch", "token").alias("terms"))
    waits = deal.agg(F.countDistinct("batch").alias("batches"), F.avg("wait").alias("mean_wait"))
    read = picks(index, literals).agg(F.coalesce(F.sum("df"), F.lit(0)).alias("candidates"))
    asked = inner_tokens(literals).agg(F.countDistinct("filter_id").alias("asked"))
    one = sizes.join(waits).join(read).join(asked)
    return one.select(F.lit(n).cast("long").alias("n"), "batches", "postings", "terms", (F.col("asked") * F.col("batches")).alias("lookups"), "candidates", "mean_wait")


def batches(docs: DataFrame, n: int) -> DataFrame:
    """batch, n_docs, mean_wait: how long a document waits for its batch to fill, in documents."""
    return dealt(docs, n).groupBy("batch").agg(F.count("*").alias("n_docs"), F.avg("wait").alias("mean_wait"))
