"""What is measured: hit rates, false positives, footprints, throughput, capacity, balance, selectivity, bandwidth."""

from __future__ import annotations

import time
from collections.abc import Callable
from math import ceil

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pagesieve.operators.trie import node_counts


def accuracy(partial: DataFrame, exact: DataFrame, n_docs: int) -> DataFrame:
    """partial_hits, exact_hits, docs_partial, docs_exact, fp_per_doc, false_doc_share."""
    a = partial.agg(F.count("*").alias("partial_hits"), F.countDistinct("doc_id").alias("docs_partial"))
    b = exact.agg(F.count("*").alias("exact_hits"), F.countDistinct("doc_id").alias("docs_exact"))
    both = a.join(b)
    return both.select(
        "partial_hits", "exact_hits", "docs_partial", "docs_exact", ((F.col("partial_hits") - F.col("exact_hits")) / F.lit(n_docs)).alias("fp_per_doc"),
        F.when(F.col("docs_partial") > 0, 1 - F.col("docs_exact") / F.col("docs_partial")).alias("false_doc_share"),
    )


def throughput(make: Callable[[], DataFrame], n_docs: int) -> float:
    """Documents a second of the work behind a frame, none of it kept."""
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return n_docs / (time.perf_counter() - began)


def footprint(anchors: DataFrame, staged: bool) -> DataFrame:
    """trie_nodes, index_chars, index_bytes, stage_bytes: nodes of a trie over the anchors, their characters, bytes of the scanned index
    (a hash, an owner and the anchor each), and bytes of what stage two keeps."""
    nodes = node_counts(anchors)
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    size = anchors.groupBy("anchor").agg(F.count("*").alias("owners")).agg(total(F.length("anchor")).alias("index_chars"), total(F.octet_length("anchor") + 8 + 8 * F.col("owners")).alias("index_bytes"))
    kept = anchors.agg(total(F.octet_length("literal")).alias("s"))
    return nodes.join(size).join(kept).select("trie_nodes", "index_chars", "index_bytes", (F.col("s") if staged else F.lit(0).cast("long")).alias("stage_bytes"))


def capacity(filters: int, docs_per_s: float, node_docs_per_s: float, filters_per_node: int) -> dict[str, float]:
    """Pods, nodes of a pod, machines; and the machines of one pod's rate without rounding."""
    pods, nodes = ceil(docs_per_s / node_docs_per_s), max(1, ceil(filters / filters_per_node))
    return {"pods": pods, "nodes_per_pod": nodes, "machines": pods * nodes, "fractional": docs_per_s / node_docs_per_s}


def stage2_per_doc(partial: DataFrame, n_docs: int, counted: str | None = None) -> DataFrame:
    """``counted``: a column with the number of hits that a row stands for."""
    hits = F.count("*") if counted is None else F.coalesce(F.sum(counted), F.lit(0))
    return partial.agg(hits.alias("partial_hits")).withColumn("per_doc", F.col("partial_hits") / F.lit(n_docs))


def node_curve(cost: DataFrame) -> DataFrame:
    """place, shard_id, cost, throughput relative to the slowest node; cost: shard_id, cost (one row for each node)."""
    order = Window.orderBy(F.desc("cost"), "shard_id")
    worst = cost.agg(F.max("cost").alias("worst"))
    return cost.withColumn("place", F.row_number().over(order)).join(worst).select("place", "shard_id", "cost", (F.col("worst") / F.col("cost")).alias("relative"))


def imbalance(cost: DataFrame) -> DataFrame:
    """How much slower the slowest node is than the fastest: 1 - its throughput over the other's."""
    return cost.agg((1 - F.min("cost") / F.max("cost")).alias("imbalance"))


def filters_hit(hits: DataFrame, n_filters: int) -> DataFrame:
    return hits.agg(F.countDistinct("filter_id").alias("filters_hit")).withColumn("share", F.col("filters_hit") / F.lit(n_filters))


def hits_per_doc(hits: DataFrame) -> DataFrame:
    """n_hits, n_docs."""
    return hits.groupBy("doc_id").agg(F.count("*").alias("n_hits")).groupBy("n_hits").agg(F.count("*").alias("n_docs"))


def hit_shares(hits: DataFrame, many: int = 6) -> DataFrame:
    """Of the documents hit, the share with one hit and the share with over ``many``."""
    per = hits.groupBy("doc_id").agg(F.count("*").alias("n"))
    share = lambda c: F.avg(c.cast("int"))
    return per.agg(share(F.col("n") == 1).alias("one"), share(F.col("n") > many).alias("many"))


def top_filters(hits: DataFrame, n: int = 10) -> DataFrame:
    """place, filter_id, n_hits of the ``n`` filters with the most hits: a report."""
    counts = hits.groupBy("filter_id").agg(F.count("*").alias("n_hits")).orderBy(F.desc("n_hits"), "filter_id").limit(n)
    return counts.withColumn("place", F.row_number().over(Window.orderBy(F.desc("n_hits"), "filter_id"))).select("place", "filter_id", "n_hits")


def client_selectivity(hits: DataFrame, filters: DataFrame, n_docs: int) -> DataFrame:
    """client_id, n_filters, docs, selectivity: the share of documents that each client gets."""
    owned = filters.groupBy("client_id").agg(F.countDistinct("filter_id").alias("n_filters"))
    got = hits.join(filters.select("filter_id", "client_id"), "filter_id").groupBy("client_id").agg(F.countDistinct("doc_id").alias("docs"))
    return owned.join(got, "client_id", "left").select("client_id", "n_filters", F.coalesce("docs", F.lit(0)).alias("docs"), (F.coalesce("docs", F.lit(0)) / F.lit(n_docs)).alias("selectivity"))


def docs_by_client(hits: DataFrame, wanted: DataFrame) -> DataFrame:
    """client_id, docs: in how many documents each client's filters hit. ``wanted``: client_id, filter_id (or null), filters being shared by clients.

    Clients with the same filters hear of the same documents, so hits are counted once for each different set of filters.
    """
    from pagesieve.operators.partition import ranks
    from pagesieve.storage import materialise

    # collect_set leaves nulls out
    held = materialise(wanted.groupBy("client_id").agg(F.array_sort(F.collect_set("filter_id")).alias("filters")))
    sets = ranks(held.select("filters").distinct(), "filters")
    # a set's number travels with the hits, not its filters
    docs = sets.select("rank", F.explode("filters").alias("filter_id")).join(hits, "filter_id").select("rank", "doc_id").distinct().groupBy("rank").agg(F.count("doc_id").alias("docs"))
    counts = sets.join(docs, "rank", "left").select("filters", F.coalesce("docs", F.lit(0)).alias("docs"))
    return held.join(counts, "filters").select("client_id", "docs")


def docindex_delay(n: int, docs_per_s: float, index_s: float, query_s: float) -> dict[str, float]:
    """Seconds until a document's matches are known when batches of ``n`` are indexed: half a batch to gather, then the work."""
    return {"gather_s": n / docs_per_s / 2, "work_s": index_s + query_s, "fresh_s": n / docs_per_s / 2 + index_s + query_s}


def app_precision(hits: DataFrame, labels: DataFrame, label: str) -> DataFrame:
    """docs_hit, labelled, wanted: of the documents hit, how many have a label, and for how many it is set."""
    docs = hits.select("doc_id").distinct()
    return docs.join(labels, "doc_id", "left").agg(F.count("*").alias("docs_hit"), F.count(label).alias("labelled"), F.sum(F.coalesce(F.col(label), F.lit(0))).cast("long").alias("wanted"))


def bandwidth(hits: DataFrame, filters: DataFrame, docs: DataFrame, mode: str = "remote", attr: str = "text") -> DataFrame:
    """client_id, notifications, bytes: references (20 bytes each) for remote clients, whole texts for those next door."""
    told = hits.join(filters.select("filter_id", "client_id"), "filter_id").select("client_id", "doc_id").distinct()
    if mode == "remote":
        return told.groupBy("client_id").agg(F.count("*").alias("notifications"), (F.count("*") * 20).alias("bytes"))
    sizes = docs.select("doc_id", F.octet_length(attr).cast("long").alias("size"))
    return told.join(sizes, "doc_id").groupBy("client_id").agg(F.count("*").alias("notifications"), F.sum("size").alias("bytes"))
