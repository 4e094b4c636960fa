"""Filters on numbers, values, sets and truth, conjunctions, widening, admission and the textual form."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.operators import admit, index, match
from pagesieve.plans import lang
from pagesieve.sources import ingest
from pagesieve.storage import materialise
from pagesieve.workloads.fixtures import PROTECTED_SQL, protected, table

SETS = {1: ["click", "view"], 2: ["purchase"], 3: ["error", "signup", "view"]}
#: Share of documents from which on a word that they begin with is hot.
HOT_SHARE = 0.01
#: Filters in their textual form; fixed values.
WRITTEN = {
    1: "lang = 'en' AND content_length > 8000",
    2: "text CONTAINS 'License' AND source = 'src0'",
    3: "text MATCHES 'under the [A-Z][a-z]+ License' AND content_length BETWEEN 100 AND 5000",
    4: "lang IN ('de', 'fr') AND content_length <= 300",
    5: "SAMPLE 0.05 AND is_textual IS TRUE",
    6: "content_length >= 20000",
}


def _numbers(spark: SparkSession, n: int, step: float, attr: str, op: str) -> DataFrame:
    """filter_id 0 ... n-1 with thresholds ``step`` apart."""
    return spark.range(n).select(F.col("id").alias("filter_id"), ingest.predicate(attr, op, n=F.col("id") * step).alias("p"))


def w16_size_gt(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.number_hits(ingest.documents(spark, sf_dir).select("doc_id", "content_length"), _numbers(spark, 41, 500.0, "content_length", "gt"))


def w16_value_gt(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("doc_id"), "value")
    return index.number_hits(events, _numbers(spark, 20, 10.0, "value", "gt"))


def w16_value_run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same thresholds as filters on an attribute that only events have, matched like any others."""
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("doc_id"), "value")
    filters = lang.to_rows(spark, {i: lang.attr("value", "number").gt(10.0 * i) for i in range(20)})
    return match.run(events, filters)


def w16_price_between(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select((F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("doc_id"), "l_extendedprice")
    bounds = spark.range(20).select(F.col("id").alias("filter_id"), ingest.predicate("l_extendedprice", "between", lo=F.col("id") * 5000.0, hi=F.col("id") * 5000.0 + 2500.0).alias("p"))
    return index.number_hits(lines, bounds).groupBy("filter_id").agg(F.count("*").alias("hits"), F.sum("doc_id").alias("ids"))


def w16_eq(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event types as sources: filter_id by the type's place in the alphabet."""
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("doc_id"), F.col("event_type").alias("source"))
    kinds = events.select("source").distinct().groupBy().agg(F.sort_array(F.collect_set("source")).alias("k")).select(F.posexplode("k").alias("i", "s"))
    return index.equal_hits(events, kinds.select(F.col("i").cast("long").alias("filter_id"), ingest.predicate("source", "eq", s=F.col("s")).alias("p")))


def w16_in_set(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("doc_id"), F.col("event_type").alias("source"))
    rows = spark.createDataFrame(list(SETS.items()), "filter_id long, s array<string>")
    return index.equal_hits(events, rows.select("filter_id", ingest.predicate("source", "in_set", set_=F.col("s")).alias("p")))


def w16_bool(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and vectors (ids from -1 down) by whether they have text: the textual gate."""
    have = ["doc_id", "is_textual"]
    both = ingest.documents(spark, sf_dir).select(*have).unionByName(ingest.vectors(spark, sf_dir).select((-1 - F.col("doc_id")).alias("doc_id"), "is_textual"))
    rows = spark.createDataFrame([(1, "is_true"), (2, "is_false")], "filter_id long, op string")
    p = F.when(F.col("op") == "is_true", ingest.predicate("is_textual", "is_true")).otherwise(ingest.predicate("is_textual", "is_false"))
    return index.equal_hits(both, rows.select("filter_id", p.alias("p")))


def w19_gate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """textual, n: what passes the gate before any content is matched."""
    both = ingest.documents(spark, sf_dir).select("is_textual").unionByName(ingest.vectors(spark, sf_dir).select("is_textual"))
    return both.groupBy(F.col("is_textual").alias("textual")).agg(F.count("*").alias("n"))


def conjunctions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Protected sentences in English documents of over 1,000 characters."""
    held = protected(spark, sf_dir)
    return held.select(
        "filter_id", F.lit(0).cast("long").alias("client_id"),
        F.array(ingest.predicate("lang", "eq", s=F.lit("en")), ingest.predicate("text", "contains", s=F.col("literal")), ingest.predicate("content_length", "gt", n=F.lit(1000.0))).alias("preds"),
        F.lit("always").alias("staging"), F.lit(1).cast("long").alias("version"),
    )


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ingest.documents(spark, sf_dir).select("doc_id", "text", "lang", "source", "content_length", "is_textual", "sample_u")


def conj_naive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.naive(_docs(spark, sf_dir), conjunctions(spark, sf_dir))


def conj_relaxed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.run(_docs(spark, sf_dir), materialise(conjunctions(spark, sf_dir)), verify=False)


def conj_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.run(_docs(spark, sf_dir), materialise(conjunctions(spark, sf_dir)))


def conj_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.conj_intersect(_docs(spark, sf_dir), materialise(conjunctions(spark, sf_dir)))


def widen_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each protected phrase as the conjunction of its words."""
    held = protected(spark, sf_dir)
    words = F.filter(F.array_distinct(F.split("literal", " ")), lambda w: w != "")
    one = ingest.predicate("text", "contains", s=F.lit(""))
    preds = F.transform(words, lambda w: one.withField("s", w))
    filters = materialise(held.select("filter_id", F.lit(0).cast("long").alias("client_id"), preds.alias("preds"), F.lit("always").alias("staging"), F.lit(1).cast("long").alias("version")))
    return match.run(_docs(spark, sf_dir), filters)


def written(spark: SparkSession) -> DataFrame:
    return lang.to_rows(spark, {i: lang.parse(text) for i, text in WRITTEN.items()})


def lang_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.run(_docs(spark, sf_dir), materialise(written(spark)))


def admission(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, status, reason of mixed uploads, one for each document, of a kind by its id: its first word as a phrase, an unknown attribute,
    a pattern without a literal, a number, or a phrase and a value. Hot literals: words that HOT_SHARE of the documents begin with."""
    rows = table(spark, sf_dir, "documents").select("doc_id", F.regexp_extract(F.coalesce("text", F.lit("")), "[A-Za-z]+", 0).alias("word"), F.coalesce("lang", F.lit("")).alias("lang"))
    hot = rows.groupBy(F.col("word").alias("literal")).agg(F.count("*").alias("n")).where(F.col("n") >= HOT_SHARE * rows.count())
    kind, phrase = F.pmod("doc_id", F.lit(5)), ingest.predicate("text", "contains", s=F.col("word"))
    capitals = ingest.predicate("text", "matches", s=F.concat(F.lit("[A-Z]{"), F.length("word").cast("string"), F.lit("}")))
    size = ingest.predicate("content_length", "gt", n=F.length("word").cast("double"))
    preds = (
        F.when(kind == 0, F.array(phrase)).when(kind == 1, F.array(ingest.predicate("colour", "contains", s=F.col("word")))).when(kind == 2, F.array(capitals))
        .when(kind == 3, F.array(size)).otherwise(F.array(phrase, ingest.predicate("lang", "eq", s=F.col("lang"))))
    )
    return admit.check(rows.select(F.col("doc_id").alias("filter_id"), preds.alias("preds")), hot)


QUERIES = {f.__name__: f for f in (w16_size_gt, w16_value_gt, w16_value_run, w16_price_between, w16_eq, w16_in_set, w16_bool, w19_gate, conj_naive, conj_relaxed, conj_staged, conj_intersect, widen_words, lang_match, admission)}

_P = f"WITH {PROTECTED_SQL.strip()}"
_CONJ = f"{_P} SELECT d.doc_id, p.filter_id FROM documents d JOIN p ON lang = 'en' AND n_chars > 1000 AND contains(text, s)"
_U = "CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT) / 4294967296.0"
ORACLES = {
    "w16_size_gt": "SELECT doc_id, i AS filter_id FROM documents JOIN generate_series(0, 40) g(i) ON n_chars > i * 500",
    "w16_value_gt": "SELECT event_id AS doc_id, i AS filter_id FROM events JOIN generate_series(0, 19) g(i) ON value > i * 10",
    "w16_value_run": "SELECT event_id AS doc_id, i AS filter_id FROM events JOIN generate_series(0, 19) g(i) ON value > i * 10",
    "w16_price_between": "SELECT i AS filter_id, count(*) AS hits, CAST(sum(l_orderkey * 10 + l_linenumber) AS BIGINT) AS ids FROM lineitem JOIN generate_series(0, 19) g(i) ON l_extendedprice BETWEEN i * 5000 AND i * 5000 + 2500 GROUP BY 1",
    "w16_eq": "SELECT event_id AS doc_id, k.i AS filter_id FROM events JOIN (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS i FROM (SELECT DISTINCT event_type FROM events)) k USING (event_type)",
    "w16_in_set": " UNION ALL ".join(f"SELECT event_id AS doc_id, CAST({k} AS BIGINT) AS filter_id FROM events WHERE event_type IN ({', '.join(repr(x) for x in v)})" for k, v in SETS.items()),
    "w16_bool": "SELECT doc_id, CAST(1 AS BIGINT) AS filter_id FROM documents UNION ALL SELECT -1 - vec_id, 2 FROM embeddings",
    "w19_gate": "SELECT true AS textual, count(*) AS n FROM documents UNION ALL SELECT false, count(*) FROM embeddings",
    "conj_naive": _CONJ, "conj_staged": _CONJ, "conj_intersect": _CONJ,
    "conj_relaxed": f"{_P} SELECT d.doc_id, p.filter_id FROM documents d JOIN p ON contains(text, left(s, 32))",
    "widen_words": f"{_P} SELECT d.doc_id, p.filter_id FROM documents d JOIN p ON len(list_filter(string_split(s, ' '), lambda w: w <> '' AND NOT contains(text, w))) = 0",
    "lang_match": f"""SELECT doc_id, CAST(1 AS BIGINT) AS filter_id FROM documents WHERE lang = 'en' AND n_chars > 8000
UNION ALL SELECT doc_id, 2 FROM documents WHERE contains(text, 'License') AND source = 'src0'
UNION ALL SELECT doc_id, 3 FROM documents WHERE regexp_matches(text, 'under the [A-Z][a-z]+ License') AND n_chars BETWEEN 100 AND 5000
UNION ALL SELECT doc_id, 4 FROM documents WHERE lang IN ('de', 'fr') AND n_chars <= 300
UNION ALL SELECT doc_id, 5 FROM documents WHERE {_U} < 0.05
UNION ALL SELECT doc_id, 6 FROM documents WHERE n_chars >= 20000""",
    "admission": f"""WITH w AS (SELECT doc_id, doc_id % 5 AS kind, coalesce(regexp_extract(text, '[A-Za-z]+'), '') AS word FROM documents),
hot AS (SELECT word FROM w GROUP BY word HAVING count(*) >= {HOT_SHARE} * (SELECT count(*) FROM w)),
why AS (SELECT doc_id, CASE WHEN kind = 1 THEN 'unknown attribute or operator' WHEN kind = 2 OR kind = 0 AND length(word) < 4 THEN 'no required literal' WHEN kind = 0 AND word IN (SELECT word FROM hot) THEN 'only hot literals' ELSE '' END AS reason FROM w)
SELECT doc_id AS filter_id, CASE WHEN reason = '' THEN 'accepted' ELSE 'rejected' END AS status, reason FROM why""",
}
