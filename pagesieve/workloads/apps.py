"""Applications: name alerts, copied text, signatures, research sampling, keyword alerts of many clients."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.operators import admit, blacklist, match, metrics, relax
from pagesieve.sources import ingest
from pagesieve.storage import materialise
from pagesieve.workloads.copies import reselect_sql
from pagesieve.workloads.fixtures import PROTECTED_SQL, SENTENCES_SQL, as_literals, documents, filters_of, numbered, protected, sentences, table

TOP = 10
#: Patterns sought in documents; fixed values.
SECRETS = {1: r'token = "[0-9a-f]{40}"', 2: r"@mail[0-9]\.example\.com", 3: r"under the [^\n\r]{1,40} License"}
SAMPLE = 0.01
#: Signatures: an anchor may be shared by so many of them, and found in so large a share of pages.
SHARED, HOT_SHARE = 100, 0.5


def patterns_as_filters(rows: DataFrame, attr: str = "text") -> DataFrame:
    """``rows``: filter_id, pattern."""
    return rows.select("filter_id", F.lit(0).cast("long").alias("client_id"), F.array(ingest.predicate(attr, "matches", s=F.col("pattern"))).alias("preds"), F.lit("always").alias("staging"), F.lit(1).cast("long").alias("version"))


def names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, first, last, pattern: the distinct two-word names of parts, up to 20 signs between the words."""
    rows = table(spark, sf_dir, "part").select("p_name").distinct()
    rows = numbered(rows, "p_name").select("filter_id", F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("last"))
    return rows.withColumn("pattern", F.concat("first", F.lit(r"[^\n\r]{1,20}"), "last"))


def _patterns_hits(docs: DataFrame, rows: DataFrame, how: str, k: int = 32) -> DataFrame:
    filters = materialise(patterns_as_filters(rows))
    if how == "naive":
        return match.naive(docs, filters)
    if how == "staged":
        return match.staged_patterns(docs, filters, k)
    return match.partial(docs, materialise(relax.longest(relax.literals(filters), k)))


def w10_names_naive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _patterns_hits(documents(spark, sf_dir), names(spark, sf_dir), "naive")


def w10_names_relaxed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _patterns_hits(documents(spark, sf_dir), names(spark, sf_dir), "relaxed")


def w10_names_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _patterns_hits(documents(spark, sf_dir), names(spark, sf_dir), "staged")


def w10_names_alternation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.alternation_prefilter(documents(spark, sf_dir), names(spark, sf_dir))


def w10_common_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """word, df: how many documents contain each word of a name, anywhere: short common names let much through."""
    rows = names(spark, sf_dir)
    words = materialise(rows.select(F.explode(F.array("first", "last")).alias("anchor")).distinct().withColumn("k", F.length("anchor")))
    return relax.document_frequency(documents(spark, sf_dir), words).select(F.col("anchor").alias("word"), "df")


def sentence_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, first, last, pattern: the first and third words of all sentences, as thousands of names of two words."""
    words = F.split("literal", " ")
    rows = sentences(spark, sf_dir).select(F.get(words, F.lit(0)).alias("first"), F.get(words, F.lit(2)).alias("last"))
    rows = rows.where(F.rlike("first", F.lit("^[A-Za-z]{3,}$")) & F.rlike("last", F.lit("^[A-Za-z]{3,}$"))).distinct()
    return numbered(rows, "first", "last").withColumn("pattern", F.concat("first", F.lit(r"[^\n\r]{1,20}"), "last"))


def w10_sentence_names_relaxed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _patterns_hits(documents(spark, sf_dir), sentence_names(spark, sf_dir), "relaxed")


def w10_sentence_names_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns to their required literals of up to 32 signs, of these the rarest, then the pattern itself."""
    return _patterns_hits(documents(spark, sf_dir), sentence_names(spark, sf_dir), "staged")


def _copies(docs: DataFrame, held: DataFrame) -> DataFrame:
    return match.staged_literals(docs, relax.prefix(held, 32, short="tier"))


def html(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, text: pages as they come."""
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.col("html").alias("text"))


def w11_copies_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _copies(documents(spark, sf_dir), materialise(protected(spark, sf_dir)))


def w11_copies_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _copies(html(spark, sf_dir), materialise(protected(spark, sf_dir)))


def w11_hits_per_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.hits_per_doc(w11_copies_docs(spark, sf_dir))


def w11_hit_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.hit_shares(w11_copies_docs(spark, sf_dir)).select(F.round("one", 6).alias("one"), F.round("many", 6).alias("many"))


def w11_filters_hit(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = materialise(protected(spark, sf_dir))
    return metrics.filters_hit(_copies(documents(spark, sf_dir), held), held.count()).select("filters_hit", F.round("share", 6).alias("share"))


def signatures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, pattern: boilerplate, a capital, the rest of a title's first word, up to 20 signs, its third word.

    The longest required literal is the boilerplate that every page has: the hot case.
    """
    title = F.split(F.regexp_extract("html", "<title>([^<]*)", 1), " ")
    rows = table(spark, sf_dir, "pages").select(F.get(title, F.lit(0)).alias("a"), F.get(title, F.lit(2)).alias("c"))
    rows = rows.where(F.rlike("a", F.lit("^[A-Za-z]{4,}$")) & F.rlike("c", F.lit("^[A-Za-z]{4,}$")))
    rows = rows.select(F.substring("a", 2, 100).alias("a"), "c").distinct()
    rows = rows.withColumn("pattern", F.concat(F.lit('<meta charset="utf-8"><title>[A-Z]'), "a", F.lit(r"[^\n\r]{0,20}"), "c"))
    return numbered(rows, "a", "c")


def w12_signatures_naive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _patterns_hits(html(spark, sf_dir), signatures(spark, sf_dir), "naive")


def w12_signatures_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _patterns_hits(html(spark, sf_dir), signatures(spark, sf_dir), "staged")


def w12_signatures_relaxed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Longest literals: boilerplate, so each signature hits every page."""
    return _patterns_hits(html(spark, sf_dir), signatures(spark, sf_dir), "relaxed")


def w12_signatures_unhot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partial hits once literals that half of the pages contain are blacklisted: the next longest literal is the anchor."""
    pages = html(spark, sf_dir)
    literals = materialise(relax.literals(patterns_as_filters(signatures(spark, sf_dir))))
    cut = relax.identity(literals)
    frequent = relax.document_frequency(pages, cut).where(F.col("df") >= 0.5 * pages.count())
    return match.partial(pages, relax.longest(literals.join(frequent.select(F.col("anchor").alias("literal")), "literal", "left_anti")))


def w12_signatures_reselected(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partial hits after blacklisting by the index itself: hot or shared anchors give way to the next window or literal of the signature."""
    pages = html(spark, sf_dir)
    literals = materialise(relax.literals(patterns_as_filters(signatures(spark, sf_dir))))
    chosen, _ = blacklist.reselect(literals, pages, 32, SHARED, HOT_SHARE)
    return match.partial(pages, chosen)


def w12_tracks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A signature for each page's own call: track, its number in brackets."""
    rows = table(spark, sf_dir, "pages").select(F.col("page_id").alias("filter_id"), F.concat(F.lit(r"track\("), F.col("page_id").cast("string"), F.lit(r"\);")).alias("pattern")).distinct()
    return _patterns_hits(html(spark, sf_dir), rows, "staged")


def w12_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.createDataFrame(list(SECRETS.items()), "filter_id long, pattern string")
    return _patterns_hits(documents(spark, sf_dir), rows, "staged")


def w12_rejected(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, status, reason of a pattern for each document: its first word and digits, or, of odd ids, as many capitals, which require no literal."""
    word = F.regexp_extract(F.coalesce("text", F.lit("")), "[A-Za-z]+", 0)
    pattern = F.when(F.col("doc_id") % 2 == 0, F.concat(word, F.lit(r"[0-9]{1,20}"))).otherwise(F.concat(F.lit("[A-Z]{"), F.length(word).cast("string"), F.lit("}")))
    return admit.check(patterns_as_filters(documents(spark, sf_dir).select(F.col("doc_id").alias("filter_id"), pattern.alias("pattern"))))


def w12_top_signatures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten signatures with the most hits: a report."""
    return metrics.top_filters(w12_signatures_staged(spark, sf_dir), TOP).select(F.col("place").cast("long").alias("place"), "filter_id", "n_hits")


def w13_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The research client's sample of the stream: a hundredth, by the number fixed for each document."""
    return ingest.documents(spark, sf_dir).where(F.col("sample_u") < SAMPLE).select("doc_id")


def w13_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = ingest.pages(spark, sf_dir).select("doc_id", "url", "raw")
    made = [(1, "raw", "<br><p>"), (2, "raw", "&amp;"), (3, "url", "spam-farm")]
    rows = spark.createDataFrame(made, "filter_id long, attr string, literal string")
    filters = None
    for attr in ("raw", "url"):
        part = filters_of(rows.where(F.col("attr") == attr), attr=attr)
        filters = part if filters is None else filters.unionByName(part)
    return match.run(docs, filters)


def alerts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Five phrases for each customer, the first three words of protected sentences in turn: client_id, filter_id (of the phrase); and the
    different phrases, which stand in the index once however many clients want them: filter_id, literal."""
    held = protected(spark, sf_dir).select(F.col("filter_id").alias("filter_no"), F.concat_ws(" ", F.slice(F.split("literal", " "), 1, 3)).alias("literal"))
    n = held.count()
    phrases = as_literals(numbered(held.select("literal").distinct(), "literal"))
    wanted = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("client_id"), F.explode(F.sequence(F.lit(0), F.lit(4))).alias("j"))
    wanted = wanted.select("client_id", (F.pmod(F.col("client_id") * 5 + F.col("j"), F.lit(n or None).cast("long")) + 1).alias("filter_no"))
    return wanted.join(held.join(phrases.select("literal", "filter_id"), "literal").select("filter_no", "filter_id"), "filter_no", "left").select("client_id", "filter_id"), phrases


def w14_alerts_by_client(spark: SparkSession, sf_dir: str) -> DataFrame:
    """client_id, docs: documents that each client hears of."""
    wanted, phrases = alerts(spark, sf_dir)
    return metrics.docs_by_client(match.staged_literals(documents(spark, sf_dir), relax.prefix(phrases, 16)), wanted)


def w18_messages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id (conversation and turn), filter_id: words of part names in a feed of messages."""
    feed = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")
    words = names(spark, sf_dir).select(F.explode(F.array("first", "last")).alias("literal")).distinct()
    held = materialise(as_literals(numbered(words, "literal")))
    return match.staged_literals(feed, relax.prefix(held, 32))


def w15_client_selectivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """class, filters, docs, selectivity of four kinds of clients."""
    docs = ingest.documents(spark, sf_dir).select("doc_id", "text", "sample_u")
    n = docs.count()
    copies, (wanted, phrases) = materialise(protected(spark, sf_dir)), alerts(spark, sf_dir)
    keywords = phrases.join(wanted.select("filter_id").distinct(), "filter_id", "left_semi")
    secrets = spark.createDataFrame(list(SECRETS.items()), "filter_id long, pattern string")
    out = None
    for name, hits, size in (
        ("copies", _copies(docs, copies), copies.count()), ("keywords", match.staged_literals(docs, relax.prefix(keywords, 16)), wanted.count()),
        ("signatures", _patterns_hits(docs, secrets, "staged"), len(SECRETS)), ("research", docs.where(F.col("sample_u") < SAMPLE).select("doc_id", F.lit(1).cast("long").alias("filter_id")), 1),
    ):
        row = hits.agg(F.lit(name).alias("class"), F.lit(size).cast("long").alias("filters"), F.countDistinct("doc_id").alias("docs")).withColumn("selectivity", F.round(F.col("docs") / F.lit(n), 6))
        out = row if out is None else out.unionByName(row)
    return out


QUERIES = {f.__name__: f for f in (
    w10_names_naive, w10_names_relaxed, w10_names_staged, w10_names_alternation, w10_common_names, w10_sentence_names_relaxed, w10_sentence_names_staged, w11_copies_docs, w11_copies_pages, w11_hits_per_doc, w11_hit_shares, w11_filters_hit,
    w12_signatures_naive, w12_signatures_relaxed, w12_signatures_staged, w12_signatures_unhot, w12_signatures_reselected, w12_tracks, w12_secrets, w12_rejected, w12_top_signatures, w13_sample, w13_features, w14_alerts_by_client, w15_client_selectivity, w18_messages,
)}

_NAMES = """WITH names AS (SELECT row_number() OVER (ORDER BY p_name) AS filter_id, split_part(p_name, ' ', 1) AS a, split_part(p_name, ' ', 2) AS b FROM (SELECT DISTINCT p_name FROM part))"""
_SENTENCE_NAMES = f"""WITH {SENTENCES_SQL.strip()}, pairs AS (SELECT string_split(s, ' ') AS ws FROM f),
names AS (SELECT row_number() OVER (ORDER BY a, b) AS filter_id, a, b FROM (SELECT DISTINCT ws[1] AS a, ws[3] AS b FROM pairs WHERE regexp_matches(ws[1], '^[A-Za-z]{{3,}}$') AND regexp_matches(ws[3], '^[A-Za-z]{{3,}}$')))"""
_NAME_HITS = rf"{_NAMES} SELECT d.doc_id, n.filter_id FROM documents d JOIN names n ON regexp_matches(d.text, a || '[^\n\r]{{1,20}}' || b)"
_SIGS = r"""WITH titles AS (SELECT string_split(regexp_extract(html, '<title>([^<]*)', 1), ' ') AS t FROM pages),
parts AS (SELECT DISTINCT substr(t[1], 2) AS a, t[3] AS c FROM titles WHERE regexp_matches(t[1], '^[A-Za-z]{4,}$') AND regexp_matches(t[3], '^[A-Za-z]{4,}$')),
sigs AS (SELECT row_number() OVER (ORDER BY a, c) AS filter_id, a, c FROM parts),
found AS (SELECT page_id AS doc_id, filter_id FROM pages JOIN sigs ON contains(html, a) AND contains(html, c) AND regexp_matches(html, '<meta charset="utf-8"><title>[A-Z]' || a || '[^\n\r]{0,20}' || c))"""
_P = f"WITH {PROTECTED_SQL.strip()}"
_SECRETS = " UNION ALL ".join(f"SELECT doc_id, CAST({k} AS BIGINT) AS filter_id FROM documents WHERE regexp_matches(text, '{v}')" for k, v in SECRETS.items())
_ALERTS = f"""{_P}, phrases AS (SELECT filter_id AS no, array_to_string(string_split(s, ' ')[1:3], ' ') AS phrase FROM p), size AS (SELECT count(*) AS n FROM p),
wanted AS (SELECT c_custkey AS client_id, (c_custkey * 5 + j) % (SELECT n FROM size) + 1 AS no FROM customer, generate_series(0, 4) g(j)),
seen AS (SELECT doc_id, no FROM documents JOIN phrases ON contains(text, phrase))"""
ORACLES = {
    "w10_names_naive": _NAME_HITS, "w10_names_staged": _NAME_HITS, "w10_names_alternation": _NAME_HITS,
    "w10_names_relaxed": f"{_NAMES} SELECT d.doc_id, n.filter_id FROM documents d JOIN names n ON contains(d.text, CASE WHEN length(a) > length(b) OR (length(a) = length(b) AND a <= b) THEN a ELSE b END)",
    "w10_common_names": f"{_NAMES}, words AS (SELECT a AS word FROM names UNION SELECT b FROM names) SELECT word, count(*) AS df FROM words JOIN documents ON contains(text, word) GROUP BY word",
    "w11_copies_docs": f"{_P} SELECT d.doc_id, p.filter_id FROM documents d JOIN p ON contains(d.text, p.s)",
    "w11_copies_pages": f"{_P} SELECT d.page_id AS doc_id, p.filter_id FROM pages d JOIN p ON contains(d.html, p.s)",
    "w11_hits_per_doc": f"{_P} SELECT n_hits, count(*) AS n_docs FROM (SELECT d.doc_id, count(*) AS n_hits FROM documents d JOIN p ON contains(d.text, p.s) GROUP BY 1) GROUP BY 1",
    "w11_hit_shares": f"{_P} SELECT round(avg(CASE WHEN n = 1 THEN 1.0 ELSE 0 END), 6) AS one, round(avg(CASE WHEN n > 6 THEN 1.0 ELSE 0 END), 6) AS many FROM (SELECT d.doc_id, count(*) AS n FROM documents d JOIN p ON contains(d.text, p.s) GROUP BY 1)",
    "w11_filters_hit": f"{_P} SELECT count(DISTINCT p.filter_id) AS filters_hit, round(count(DISTINCT p.filter_id) / (SELECT count(*) FROM p), 6) AS share FROM documents d JOIN p ON contains(d.text, p.s)",
    "w12_signatures_naive": f"{_SIGS} SELECT * FROM found", "w12_signatures_staged": f"{_SIGS} SELECT * FROM found",
    "w12_signatures_relaxed": f"{_SIGS} SELECT page_id AS doc_id, filter_id FROM pages JOIN sigs ON contains(html, '<meta charset=\"utf-8\"><title>')",
    "w12_signatures_unhot": f"""{_SIGS}, lits AS (SELECT filter_id, unnest([a, c]) AS lit FROM sigs), few AS (SELECT lit FROM (SELECT DISTINCT lit FROM lits) JOIN pages ON contains(html, lit) GROUP BY lit HAVING count(*) < 0.5 * (SELECT count(*) FROM pages)),
best AS (SELECT filter_id, lit, row_number() OVER (PARTITION BY filter_id ORDER BY length(lit) DESC, lit) AS r FROM lits WHERE lit IN (SELECT lit FROM few))
SELECT page_id AS doc_id, filter_id FROM pages JOIN best ON r = 1 AND contains(html, lit)""",
    "w12_signatures_reselected": f"""{_SIGS}, lits AS (SELECT DISTINCT filter_id, unnest([a, c, '<meta charset="utf-8"><title>']) AS a FROM sigs),
hot AS (SELECT l.a FROM (SELECT DISTINCT a FROM lits) l JOIN pages ON contains(html, l.a) GROUP BY 1 HAVING count(*) >= {HOT_SHARE} * (SELECT count(*) FROM pages)),
{reselect_sql("SELECT filter_id, a, row_number() OVER (PARTITION BY filter_id ORDER BY length(a) DESC, a) AS place FROM lits WHERE a NOT IN (SELECT a FROM hot)", SHARED, 5)}
SELECT page_id AS doc_id, filter_id FROM pages JOIN chosen ON contains(html, chosen.a)""",
    "w10_sentence_names_relaxed": f"{_SENTENCE_NAMES} SELECT d.doc_id, n.filter_id FROM documents d JOIN names n ON contains(d.text, CASE WHEN length(a) > length(b) OR (length(a) = length(b) AND a <= b) THEN a ELSE b END)",
    "w10_sentence_names_staged": f"""{_SENTENCE_NAMES}, starts AS (SELECT doc_id, i, substr(text, i, 3) AS w FROM documents, unnest(range(1, length(text) - 1)) t(i)), firsts AS (SELECT DISTINCT a, left(a, 3) AS w FROM names),
longest AS (SELECT max(length(a)) + max(length(b)) + 20 AS n FROM names), seen AS (SELECT doc_id, i, substr(text, i, (SELECT n FROM longest)) AS x FROM starts JOIN documents USING (doc_id) WHERE w IN (SELECT w FROM firsts)),
after AS (SELECT DISTINCT doc_id, a, regexp_extract(substr(x, length(a) + 1), '^[^\n\r]*') AS rest FROM seen JOIN firsts ON left(x, 3) = w AND starts_with(x, a))
SELECT DISTINCT doc_id, filter_id FROM after JOIN names USING (a) WHERE contains(substr(rest, 2, 19 + length(b)), b)""",
    "w12_tracks": "SELECT a.page_id AS doc_id, b.page_id AS filter_id FROM pages a JOIN pages b ON contains(a.html, 'track(' || b.page_id || ');')",
    "w12_secrets": _SECRETS,
    "w12_rejected": """WITH w AS (SELECT doc_id, doc_id % 2 = 0 AND length(regexp_extract(text, '[A-Za-z]+')) >= 4 AS good FROM documents)
SELECT doc_id AS filter_id, CASE WHEN good THEN 'accepted' ELSE 'rejected' END AS status, CASE WHEN good THEN '' ELSE 'no required literal' END AS reason FROM w""",
    "w12_top_signatures": f"{_SIGS}, top AS (SELECT filter_id, count(*) AS n_hits FROM found GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT {TOP}) SELECT row_number() OVER (ORDER BY n_hits DESC, filter_id) AS place, filter_id, n_hits FROM top",
    "w13_sample": f"SELECT doc_id FROM documents WHERE CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT) / 4294967296.0 < {SAMPLE}",
    "w13_features": "SELECT page_id AS doc_id, CAST(1 AS BIGINT) AS filter_id FROM pages WHERE contains(html, '<br><p>') UNION ALL SELECT page_id, 2 FROM pages WHERE contains(html, '&amp;') UNION ALL SELECT page_id, 3 FROM pages WHERE contains(url, 'spam-farm')",
    "w14_alerts_by_client": f"{_ALERTS} SELECT client_id, count(DISTINCT doc_id) AS docs FROM wanted LEFT JOIN seen USING (no) GROUP BY 1",
    "w18_messages": f"{_NAMES}, words AS (SELECT a AS word FROM names UNION SELECT b FROM names), ids AS (SELECT word, row_number() OVER (ORDER BY word) AS filter_id FROM words) SELECT conv_id * 1000 + turn AS doc_id, filter_id FROM conversations JOIN ids ON contains(text, word)",
    "w15_client_selectivity": f"""{_ALERTS}, rows AS (
SELECT 'copies' AS class, (SELECT count(*) FROM p) AS filters, (SELECT count(DISTINCT d.doc_id) FROM documents d JOIN p ON contains(d.text, p.s)) AS docs
UNION ALL SELECT 'keywords', (SELECT count(*) FROM wanted), (SELECT count(DISTINCT doc_id) FROM wanted JOIN seen USING (no))
UNION ALL SELECT 'signatures', {len(SECRETS)}, (SELECT count(DISTINCT doc_id) FROM ({_SECRETS}))
UNION ALL SELECT 'research', 1, (SELECT count(*) FROM documents WHERE CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT) / 4294967296.0 < {SAMPLE}))
SELECT class, filters, docs, round(docs / (SELECT count(*) FROM documents), 6) AS selectivity FROM rows""",
}
