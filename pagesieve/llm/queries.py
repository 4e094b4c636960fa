"""The registered queries of these operators, each over its whole table, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.llm import block_names, byte_bpe, chat_windows, licenses, mixing, mpeg_audio, recompression, simhash, toxicity, url_rules


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_mpeg_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mpeg_audio.digest(mpeg_audio.parse_media(mpeg_audio.store(_table(spark, sf_dir, "documents"))))


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents"))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pagesieve import _tokenizer_assets

    ranks = byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    coded = byte_bpe.encode(_table(spark, sf_dir, "documents"), ranks, _tokenizer_assets.PATTERN)
    return byte_bpe.decoded_digest(coded, ranks)


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_groups(_table(spark, sf_dir, "documents")).select("doc_id", "fingerprint", "component_id")


def op5_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = [(chat_windows.PROBE_ID, k, role, chat_windows.PROBE_TEXT) for k, role in enumerate(("user", "assistant"))]
    turns = turns.unionByName(spark.createDataFrame(probe, "conv_id long, turn long, role string, text string"))
    back = chat_windows.read_back(chat_windows.windows(turns))
    digest = lambda c: F.sha2(F.encode(c, "UTF-8"), 256)
    return back.select("conv_id", "n_turns", digest("transcript").alias("turns_sha256"), F.length("targets").cast("long").alias("loss_chars"), digest("targets").alias("loss_sha256"), "formatted_chars")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = _table(spark, sf_dir, "labels").select("doc_id", "toxic")
    return toxicity.judge(_table(spark, sf_dir, "documents"), labels)


def op7_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge(_table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op8_block_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return block_names.exact_groups(_table(spark, sf_dir, "documents"))


def op9_recompression(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = recompression.remove_repeats(_table(spark, sf_dir, "documents"))
    return made.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(_table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_mpeg_audio, op2_mixing, op3_byte_bpe, op4_simhash, op5_chat, op6_toxicity, op7_url_rules, op8_block_names, op9_recompression, op10_licenses)}


def _chat_sql() -> str:
    """Windows by the same rule over turns in order; lengths of escaped texts, digests of plain ones."""
    c = chat_windows
    escaped = (
        r"regexp_replace(regexp_replace(regexp_replace(regexp_replace({x}, '&((?:amp;)*(?:lt|#91);)', '&amp;\1', 'g'), '<(\||/?s>|</?SYS>|/?SYS>)', '&lt;\1', 'g'), '<(\||/?s>|</?SYS>|/?SYS>)', '&lt;\1', 'g'), '\[(/?INST\])', '&#91;\1', 'g')"
    )
    return rf"""
WITH raw AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT {c.PROBE_ID}, k, r, '{c.PROBE_TEXT}' FROM (VALUES (0, 'user'), (1, 'assistant')) v(k, r)),
sized AS (SELECT *, len(regexp_extract_all(text, '[\p{{L}}\p{{N}}]+|[^\s\p{{L}}\p{{N}}]')) + 2 AS tokens,
  {len(c.TURN) + len(c.BREAK) + len(c.END)} + length({escaped.format(x="role")}) + length({escaped.format(x="text")}) AS chars FROM raw),
laid AS (SELECT *, row_number() OVER o - 1 AS pos, sum(tokens) OVER (o ROWS UNBOUNDED PRECEDING) - tokens AS before FROM sized WINDOW o AS (PARTITION BY conv_id ORDER BY turn, role, text)),
led AS (SELECT laid.*, l.tokens AS lead, l.chars AS lead_chars FROM laid LEFT JOIN (SELECT conv_id, tokens, chars FROM laid WHERE pos = 0 AND role = 'system') l USING (conv_id)),
dealt AS (SELECT *, floor((before + tokens - 1) / greatest(1, floor(({c.BUDGET_TOKENS - c.HISTORY_TOKENS} - coalesce(lead, 0)) / 2))) AS w FROM led),
firsts AS (SELECT conv_id, w, min(before) AS f, min(pos) AS p, max(lead_chars) AS head, lead(min(before)) OVER (PARTITION BY conv_id ORDER BY w) AS next_f FROM dealt GROUP BY conv_id, w),
repeated AS (SELECT conv_id, sum(chars) AS n FROM dealt JOIN firsts USING (conv_id, w) WHERE next_f - before <= {c.HISTORY_TOKENS} AND NOT (pos = 0 AND lead IS NOT NULL) GROUP BY conv_id),
heads AS (SELECT conv_id, sum(head) AS n FROM firsts WHERE p > 0 GROUP BY conv_id)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY pos)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY pos) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(chars) + coalesce(max(repeated.n), 0) + coalesce(max(heads.n), 0) AS BIGINT) AS formatted_chars
FROM dealt LEFT JOIN repeated USING (conv_id) LEFT JOIN heads USING (conv_id) GROUP BY conv_id"""


def _licenses_sql() -> str:
    """Every unit against every template whose size is within bounds."""
    quoted = lambda x: "'" + x.replace("'", "''") + "'"
    rows = []
    for name, text in sorted(licenses.TEMPLATES.items()):
        grams = licenses.bigrams_of(text)
        low, high = licenses.size_bounds(len(grams), licenses.THRESHOLD)
        rows.append(f"({quoted(name)}, {len(grams)}, {low}, {high}, {licenses.shared_bound(len(grams), licenses.THRESHOLD)}, {len(licenses.words_of(text))}, [{', '.join(map(quoted, grams))}])")
    return rf"""
WITH tpl(name, n, low, high, need, words, grams) AS (VALUES {", ".join(rows)}),
cut AS (SELECT doc_id, t, string_split(regexp_replace(t, '([.!?])[ \t\r]+', '\1' || chr(10), 'g'), chr(10)) AS s, string_split(t, chr(10)) AS l, regexp_split_to_array(t, '\n[ \t\r]*\n') AS b
  FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)),
units AS (SELECT doc_id, 'sentence' AS unit, unnest(s) AS x FROM cut UNION ALL SELECT doc_id, 'line', unnest(l) FROM cut WHERE len(l) <> len(s)
  UNION ALL SELECT doc_id, 'block', unnest(b) FROM cut WHERE len(b) <> len(l) AND len(b) > 1 UNION ALL SELECT doc_id, 'document', t FROM cut WHERE len(s) > 1),
words AS (SELECT doc_id, unit, string_split(trim(regexp_replace(lower(x), '[^\p{{L}}\p{{N}}]+', ' ', 'g')), ' ') AS w FROM units),
sets AS (SELECT doc_id, unit, list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS a FROM words WHERE len(w) > 1),
whole AS (SELECT doc_id, list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) AS p FROM (SELECT doc_id, string_split(trim(regexp_replace(lower(t), '[^\p{{L}}\p{{N}}]+', ' ', 'g')), ' ') AS w FROM cut)),
starts AS (SELECT doc_id, i, name FROM (SELECT doc_id, unnest(range(1, len(p) + 1)) AS i, unnest(p) AS x FROM whole) JOIN (SELECT name, unnest(grams) AS x FROM tpl) USING (x)),
near AS (SELECT doc_id, name FROM whole JOIN tpl ON len(list_intersect(p, grams)) >= need),
wins AS (SELECT doc_id, 'window' AS unit, name, n, max(2.0 * len(list_intersect(p[i:i + words - 2], grams)) / (len(list_distinct(p[i:i + words - 2])) + n)) AS dice
  FROM near JOIN starts USING (doc_id, name) JOIN whole USING (doc_id) JOIN tpl USING (name) GROUP BY ALL),
scored AS (SELECT doc_id, unit, name, n, 2.0 * len(list_intersect(a, grams)) / (len(a) + n) AS dice FROM sets JOIN tpl ON len(a) BETWEEN low AND high UNION ALL SELECT doc_id, unit, name, n, dice FROM wins),
ranked AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY dice DESC, n DESC, name, unit DESC) AS r, count(*) OVER (PARTITION BY doc_id) AS m FROM scored WHERE dice >= {licenses.THRESHOLD})
SELECT d.doc_id, name AS license, round(dice, 6) AS dice, unit, coalesce(m, 0) AS n_matches FROM (SELECT DISTINCT doc_id FROM documents) d LEFT JOIN ranked ON ranked.doc_id = d.doc_id AND r = 1"""


ORACLES = {
    "op7_url_rules": r"""
WITH parts AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), places AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*(/[^?#]*)', 1) AS path FROM parts
), rules(verdict, rhost, rpath) AS (
  VALUES ('allow', 'com', '/'), ('block', 'example.com', '/en/'), ('allow', 'www.example.com', '/en/'), ('block', 'net', '/es/'), ('block', 'net', '/fr/')
), fits AS (
  SELECT page_id, rhost || rpath AS rule, verdict,
         row_number() OVER (PARTITION BY page_id ORDER BY length(rhost || rpath) DESC, length(rhost) DESC, verdict DESC) AS k
  FROM places JOIN rules ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath)
)
SELECT p.page_id, p.host, p.path, f.rule, coalesce(f.verdict, 'allow') AS verdict
FROM places p LEFT JOIN fits f ON f.page_id = p.page_id AND f.k = 1
""",
    "op8_block_names": """
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size, doc_id = max(doc_id) OVER same AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW same AS (PARTITION BY coalesce(text, ''))
""",
    "op5_chat": _chat_sql(),
    "op9_recompression": r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (SELECT doc_id, i, array_to_string(ws[i:i + 12], ' ') AS g FROM w, unnest(range(1, len(ws) - 11)) t(i)),
firsts AS (SELECT g, min(doc_id) AS d FROM win GROUP BY g),
gone AS (SELECT DISTINCT doc_id, i + k AS j FROM win JOIN firsts USING (g), range(0, 13) r(k) WHERE d < doc_id),
words AS (SELECT doc_id, j, ws[j] AS word FROM w, unnest(range(1, len(ws) + 1)) t(j)),
kept AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY j) AS s FROM words ANTI JOIN gone USING (doc_id, j) GROUP BY doc_id)
SELECT w.doc_id, len(ws) AS n_words, len(ws) - coalesce(n, 0) AS n_removed, sha256(coalesce(s, '')) AS kept_sha256 FROM w LEFT JOIN kept USING (doc_id)
""",
    "op10_licenses": _licenses_sql(),
}
