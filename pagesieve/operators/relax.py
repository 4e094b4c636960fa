"""Relaxation: from a filter to a short anchor that every match must contain.

Anchor tables have filter_id, pred_no, attr, anchor, k, policy, and not_in if the literals have it: a document
that the filter doesn't count, or null. Filters with not_in are one literal each. Every policy only ever
takes a substring of something required, so a relaxed filter can add matches but never lose one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagesieve.functions.grams import tier
from pagesieve.functions.rxlit import folded_literals_column, literals_column
from pagesieve.model import INDEX_OF, TIERS


def literals(filters: DataFrame) -> DataFrame:
    """filter_id, client_id, pred_no, attr, op, literal: every required literal of the text predicates, one row each."""
    rows = filters.select("filter_id", "client_id", F.posexplode("preds").alias("pred_no", "p")).where(F.col("p.op").isin("contains", "matches"))
    plain = rows.where("p.op = 'contains'").select("filter_id", "client_id", "pred_no", "p.attr", "p.op", F.col("p.s").alias("literal"))
    regex = rows.where("p.op = 'matches'").select("filter_id", "client_id", "pred_no", "p.attr", "p.op", F.explode(literals_column(F.col("p.s"))).alias("literal"))
    return plain.unionByName(regex).where("length(literal) > 0")


def folded_literals(filters: DataFrame) -> DataFrame:
    """The same for patterns that ignore case: literals in lower case, to be sought in the attribute in lower case."""
    rows = filters.select("filter_id", "client_id", F.posexplode("preds").alias("pred_no", "p")).where(F.col("p.op") == "matches")
    return rows.select("filter_id", "client_id", "pred_no", "p.attr", "p.op", F.explode(folded_literals_column(F.col("p.s"))).alias("literal"))


def byte_literals(filters: DataFrame) -> DataFrame:
    """The same for sequences of bytes, each byte a sign of an 8-bit set; to be sought in ``as_signs`` of the attribute."""
    rows = filters.select("filter_id", "client_id", F.posexplode("preds").alias("pred_no", "p")).where("p.op = 'contains_bytes' and octet_length(p.bin) > 0")
    return rows.select("filter_id", "client_id", "pred_no", "p.attr", "p.op", F.decode(F.col("p.bin"), "ISO-8859-1").alias("literal"))


def as_signs(attr: str, kind: str) -> Column:
    """The bytes of an attribute (of a string those of its UTF-8) as signs of an 8-bit set."""
    return F.decode(F.col(attr) if kind == "binary" else F.encode(attr, "UTF-8"), "ISO-8859-1")


def _own(rows: DataFrame) -> list[str]:
    return ["not_in"] if "not_in" in rows.columns else []


def _anchored(rows: DataFrame, start: Column, k: int, policy: str, short: str) -> DataFrame:
    """The k characters from ``start`` (0 ...) on, or a literal shorter than k as ``short`` says: whole, or its tier. Every literal gets an anchor."""
    n = F.length("literal")
    size = F.when(n >= k, F.lit(k)).otherwise(n if short == "whole" else tier(n, TIERS, k))
    at = F.when(n >= k, start).otherwise(F.lit(0))
    out = rows.withColumn("k", size.cast("int")).withColumn("anchor", F.substring(F.col("literal"), (at + 1).cast("int"), F.col("k")))
    return out.where("k is not null").select("filter_id", "pred_no", "attr", "anchor", "k", F.lit(policy).alias("policy"), "literal", *_own(rows))


def identity(rows: DataFrame) -> DataFrame:
    """No relaxation: the anchor is the whole literal."""
    return rows.select("filter_id", "pred_no", "attr", F.col("literal").alias("anchor"), F.length("literal").alias("k"), F.lit("identity").alias("policy"), "literal", *_own(rows))


def prefix(rows: DataFrame, k: int = 32, short: str = "whole") -> DataFrame:
    return _anchored(rows, F.lit(0), k, f"prefix{k}", short)


def offset_of(filter_id: Column, length: Column, k: int, seed: int = 0) -> Column:
    """A start that depends on the filter's id alone, so that it can be found again."""
    drawn = F.conv(F.substring(F.md5(F.concat(filter_id.cast("string"), F.lit(f":{seed}"))), 1, 8), 16, 10).cast("long")
    return F.pmod(drawn, F.greatest(length - k + 1, F.lit(1)))


def random_window(rows: DataFrame, k: int = 32, seed: int = 0, short: str = "whole") -> DataFrame:
    return _anchored(rows, offset_of(F.col("filter_id"), F.length("literal"), k, seed), k, f"random{k}", short)


def longest(rows: DataFrame, k: int | None = None) -> DataFrame:
    """Of several required literals of a predicate the longest (first in order of text among equals), cut to k if given."""
    best = Window.partitionBy("filter_id", "pred_no").orderBy(F.length("literal").desc(), "literal")
    rows = rows.withColumn("_r", F.row_number().over(best)).where("_r = 1").drop("_r")
    return identity(rows).withColumn("policy", F.lit("longest")) if k is None else prefix(rows, k).withColumn("policy", F.lit(f"longest{k}"))


def candidates(rows: DataFrame, k: int = 32, step: int = 1) -> DataFrame:
    """All k-windows of each literal (a shorter literal whole): filter_id, pred_no, attr, literal, start, anchor, k."""
    n = F.length("literal")
    starts = F.when(n >= k, F.sequence(F.lit(0), n - k, F.lit(step))).otherwise(F.array(F.lit(0)))
    out = rows.select("filter_id", "pred_no", "attr", "literal", *_own(rows), F.explode(starts).alias("start"))
    return out.withColumn("anchor", F.substring(F.col("literal"), F.col("start") + 1, F.lit(k))).withColumn("k", F.length("anchor"))


def _found_windows(docs: DataFrame, anchors: DataFrame, attr: str) -> tuple[DataFrame, DataFrame]:
    """The distinct anchors as gram; doc_id, gram, chars of windows that nearly all are anchors: one pass over the texts for all sizes of anchors."""
    from pagesieve.operators import index

    distinct = anchors.select(F.col("anchor").alias("gram"), "k").where("k > 0").distinct()
    held = lambda k: distinct.where(F.col("k") == k).select(F.col("gram").alias("anchor"))
    sieves = {k: index.sieve_of(index.anchor_hashes(held(k), k)) for k in index.sizes_of(distinct)}
    none = docs.select("doc_id", F.lit("").alias("gram"), F.lit(0).cast("long").alias("chars")).where("false")
    return distinct.select("gram"), index.sifted_sizes(docs, attr, sieves) if sieves else none


def document_frequency(docs: DataFrame, anchors: DataFrame, attr: str = "text") -> DataFrame:
    """anchor, df: in how many of ``docs`` each distinct anchor occurs; anchors that occur nowhere are left out.

    Tasks count what they have found before the shuffle, so what is moved grows with the anchors, not with their hits. Only if rows
    share an id, which makes them one document, are pairs of document and anchor moved.
    """
    distinct, seen = _found_windows(docs, anchors, attr)
    if not docs.groupBy("doc_id").count().where("count > 1").isEmpty():
        seen = seen.select("doc_id", "gram").distinct()
    return seen.groupBy("gram").agg(F.count("*").alias("df")).join(distinct, "gram", "left_semi").select(F.col("gram").alias("anchor"), "df")


def anchor_load(docs: DataFrame, anchors: DataFrame, attr: str = "text") -> DataFrame:
    """anchor, hits, chars: the rows of ``docs`` with each distinct anchor and the characters of their texts; anchors that occur nowhere are left out."""
    distinct, seen = _found_windows(docs, anchors, attr)
    counts = seen.groupBy("gram").agg(F.count("*").alias("hits"), F.sum("chars").alias("chars"))
    return counts.join(distinct, "gram", "left_semi").select(F.col("gram").alias("anchor"), "hits", "chars")


def rarest(rows: DataFrame, docs: DataFrame, k: int = 32, step: int = 8) -> DataFrame:
    """The candidate window that the fewest of ``docs`` contain; the first of equals."""
    drawn = candidates(rows, k, step)
    scored = drawn.join(document_frequency(docs, drawn), "anchor", "left").withColumn("df", F.coalesce("df", F.lit(0)))
    best = Window.partitionBy("filter_id", "pred_no").orderBy("df", "start")
    chosen = scored.withColumn("_r", F.row_number().over(best)).where("_r = 1")
    return chosen.select("filter_id", "pred_no", "attr", "anchor", "k", F.lit(f"rarest{k}").alias("policy"), "literal", *_own(rows))


def rarest_literal(rows: DataFrame, docs: DataFrame, k: int | None = None, attr: str = "text") -> DataFrame:
    """Of several required literals of a predicate the one, cut to k if given, that the fewest of ``docs`` contain; of equals the longest, then the first in order of text."""
    cut = identity(rows) if k is None else prefix(rows, k)
    scored = cut.join(document_frequency(docs, cut, attr), "anchor", "left").withColumn("df", F.coalesce("df", F.lit(0)))
    best = Window.partitionBy("filter_id", "pred_no").orderBy("df", F.length("literal").desc(), "literal")
    chosen = scored.withColumn("_r", F.row_number().over(best)).where("_r = 1")
    return chosen.select("filter_id", "pred_no", "attr", "anchor", "k", F.lit("rarest literal").alias("policy"), "literal", *_own(rows))


def pick_predicate(filters: DataFrame, selectivity: DataFrame | None = None) -> DataFrame:
    """The one predicate of each conjunction to be indexed: the most selective that an index serves.

    ``selectivity``: filter_id, pred_no, share of documents; without it, operators are ranked: equality of strings,
    long literals, patterns, numbers. Returns filter_id, client_id, pred_no, index, p.
    """
    rows = filters.select("filter_id", "client_id", F.posexplode("preds").alias("pred_no", "p"))
    serves = F.create_map(*[x for op, index in INDEX_OF.items() for x in (F.lit(op), F.lit(index))])
    rows = rows.withColumn("index", serves[F.col("p.op")])
    guess = (
        F.when(F.col("p.op") == "contains", F.lit(1.0) / F.pow(F.lit(2.0), F.length("p.s") / 2)).when(F.col("p.op") == "contains_bytes", F.lit(1.0) / F.pow(F.lit(2.0), F.octet_length("p.bin") / 2))
        .when(F.col("p.op") == "matches", F.lit(0.05)).when(F.col("p.op") == "sample", F.coalesce("p.n", F.lit(1.0))).when(F.col("p.op") == "eq_bytes", F.lit(0.01))
        .when(F.col("p.op").isin("eq", "in_set"), F.lit(0.2)).when(F.col("p.op").isin("is_true", "is_false"), F.lit(0.5)).when(F.col("p.op") == "ne", F.lit(0.95)).otherwise(F.lit(0.3))
    )
    if selectivity is not None:
        rows = rows.join(selectivity.select("filter_id", "pred_no", "share"), ["filter_id", "pred_no"], "left").withColumn("share", F.coalesce("share", guess))
    else:
        rows = rows.withColumn("share", guess)
    best = Window.partitionBy("filter_id").orderBy(F.col("index").isNull(), "share", "pred_no")
    return rows.withColumn("_r", F.row_number().over(best)).where("_r = 1").drop("_r")
