"""Tables and uploads as documents and filters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.model import CHANGE, FILTER

SCRIPT, MARKUP = r"(?is)<(script|style)[^>]*>.*?</\1>|<!--.*?-->", r"(?s)<[^>]*>"


def sample_u(doc_id: Column) -> Column:
    """A number from 0 to under 1 fixed by the document's id, the same in every retry."""
    return F.conv(F.substring(F.md5(doc_id.cast("string")), 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)


def visible_text(html: Column) -> Column:
    """Markup, scripts, styles and comments out; the common entities back to their signs."""
    out = F.regexp_replace(F.regexp_replace(html, SCRIPT, " "), MARKUP, " ")
    for name, sign in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        out = F.replace(out, F.lit(name), F.lit(sign))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table documents with every attribute of a document; columns that aren't used are pruned from the scan."""
    return from_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def from_documents(rows: DataFrame) -> DataFrame:
    none = F.lit(None).cast("string")
    return rows.select(
        "doc_id", none.alias("url"), none.alias("host"), F.col("text").alias("raw"), "text", none.alias("title"), F.lit("text/plain").alias("mimetype"),
        F.col("n_chars").cast("long").alias("content_length"), "lang", "source", F.lit(True).alias("is_textual"), sample_u(F.col("doc_id")).alias("sample_u"),
        F.encode("text", "UTF-8").alias("raw_bytes"),
    )


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table pages as documents; ``raw`` is the html, ``text`` what a reader sees of it."""
    rows = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return rows.select(
        F.col("page_id").alias("doc_id"), "url", F.lower(F.regexp_extract("url", r"://([^/?#]*)", 1)).alias("host"), F.col("html").alias("raw"), visible_text(F.col("html")).alias("text"),
        F.regexp_extract("html", "<title>([^<]*)", 1).alias("title"), F.lit("text/html").alias("mimetype"), F.length("html").cast("long").alias("content_length"),
        F.regexp_extract("html", '<html lang="([a-z]*)"', 1).alias("lang"), F.lit(None).cast("string").alias("source"), F.lit(True).alias("is_textual"), sample_u(F.col("page_id")).alias("sample_u"),
        F.encode("html", "UTF-8").alias("raw_bytes"),
    )


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of embeddings as documents without text: what the textual gate holds back."""
    none = F.lit(None).cast("string")
    return spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(
        F.col("vec_id").alias("doc_id"), *(none.alias(c) for c in ("url", "host", "raw", "text", "title")), F.lit("application/octet-stream").alias("mimetype"),
        (F.size("embedding") * 4).cast("long").alias("content_length"), none.alias("lang"), none.alias("source"), F.lit(False).alias("is_textual"), sample_u(F.col("vec_id")).alias("sample_u"),
        F.lit(None).cast("binary").alias("raw_bytes"),
    )


def textual(docs: DataFrame) -> DataFrame:
    """Only documents with text are matched by content."""
    return docs.where("is_textual")


def read_filters(spark: SparkSession, path: str, form: str = "json") -> DataFrame:
    """Uploaded filters; ``form`` json or parquet, with the schema given, never guessed."""
    return spark.read.schema(FILTER).format(form).load(path)


def read_changes(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    return spark.read.schema(CHANGE).format(form).load(path)


def read_phrases(spark: SparkSession, path: str, client_id: int, form: str = "text") -> DataFrame:
    """A text file of phrases, one a line, or a csv of filter_id and phrase: one ``contains`` filter each."""
    if form == "csv":
        rows = spark.read.schema("filter_id long, phrase string").csv(path)
    else:
        rows = spark.read.text(path).select(F.xxhash64(F.lit(client_id), "value").alias("filter_id"), F.col("value").alias("phrase"))
    return phrase_filters(rows.where("length(phrase) > 0"), F.lit(client_id))


def phrase_filters(rows: DataFrame, client: Column | None = None, attr: str = "text") -> DataFrame:
    """``rows``: filter_id, phrase. Filters that look for the phrase."""
    return rows.select(
        F.col("filter_id").cast("long").alias("filter_id"), (F.lit(0) if client is None else client).cast("long").alias("client_id"),
        F.array(predicate(attr, "contains", s=F.col("phrase"))).alias("preds"), F.lit("always").alias("staging"), F.lit(1).cast("long").alias("version"),
    )


def predicate(attr: str, op: str, s: Column | None = None, n: Column | None = None, lo: Column | None = None, hi: Column | None = None, set_: Column | None = None) -> Column:
    """A predicate column of the model's type."""
    absent = lambda c, kind: (F.lit(None) if c is None else c).cast(kind)
    return F.struct(
        F.lit(attr).alias("attr"), F.lit(op).alias("op"), absent(s, "string").alias("s"), absent(n, "double").alias("n"), absent(lo, "double").alias("lo"), absent(hi, "double").alias("hi"),
        F.lit(None).cast("boolean").alias("b"), F.lit(None).cast("binary").alias("bin"), absent(set_, "array<string>").alias("set"),
    )
