"""URL filters by rules indexed under their rarest literal token (operator 7), with DataFrame functions only.

A rule has a host, a path prefix and a verdict; in host and path a "*" stands for any signs of theirs. Its literal
tokens are the whole labels of the host and the path segments that a "/" closes, those with a "*" left out. The rule is filed under the
one that the fewest urls of the corpus contain; the tokens of a url fetch the rules
filed under them, and only those run their regular expression. A rule without
tokens is fetched by every url.

Defined cases: a null url, or one without "://", has an empty host and path and
gets the default verdict; other columns of the table are not read; repeated rows
are judged alike; of rules that fit, the longest host and path win, then the longest
host, then block before allow; an empty table gives no rows.
"""

from __future__ import annotations

import re
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Up to this many rules the index is a constant of the plan; more are joined by token.
CONSTANT_RULES = 2000


class Rule(NamedTuple):
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    def tokens(self) -> list[str]:
        segments = self.path.split("/")[1:-1]  # the last one may go on in the url
        return [f"h:{x}" for x in self.host.split(".") if x and "*" not in x] + [f"p:{x}" for x in segments if x and "*" not in x]

    def pattern(self) -> str:
        quoted = lambda text, any_: any_.join(re.sub(r"([^A-Za-z0-9/])", r"\\\1", x) for x in text.split("*"))
        return (r"(?s)^(?:[^/]*\.)?" if self.host else r"(?s)^[^/]*") + quoted(self.host, "[^/]*") + quoted(self.path, ".*")


#: Fixed values.
RULES = (
    Rule("allow", "com", "/"),
    Rule("block", "example.com", "/en/"),
    Rule("allow", "www.example.com", "/en/"),
    Rule("block", "net", "/es/"),
    Rule("block", "net", "/fr/"),
)


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z in lower case) and path; both empty for a null url or one without "://"."""
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(_url, instr(_url, '://') + 3)")).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1), UPPER, LOWER)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*(/[^?#]*)", 1)
    return host, path


def url_tokens() -> Column:
    """Distinct tokens of the columns host and path; only segments closed by "/" are whole."""
    labels = F.transform(F.split("host", r"\."), lambda x: F.concat(F.lit("h:"), x))
    closed = F.split(F.regexp_replace("path", r"(?s)[^/]*$", ""), "/")
    return F.array_distinct(F.concat(labels, F.transform(closed, lambda x: F.concat(F.lit("p:"), x))))


def token_counts(urls: DataFrame, rules) -> dict[str, int]:
    """In how many urls each token of a rule is found; one row for each rule token at most reaches the driver."""
    wanted = sorted({t for r in rules for t in r.tokens()})
    if not wanted:
        return {}
    seen = urls.select(F.explode(F.array_intersect(url_tokens(), F.array(*map(F.lit, wanted)))).alias("token"))
    return {r["token"]: r["n"] for r in seen.groupBy("token").agg(F.count("*").alias("n")).collect()}


def judge(pages: DataFrame, rules=RULES, id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """page_id, host, path, rule, verdict for each row, and n_candidates, the regular expressions it ran."""
    rules = list(dict.fromkeys(rules))
    urls = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).cast("string").alias("_url"))
    host, path = url_parts(F.col("_url"))
    urls = urls.select("page_id", host.alias("host"), path.alias("path"))
    counts = token_counts(urls, rules)
    index: dict[str, list[Rule]] = {}
    for rule in rules:
        token = min(rule.tokens(), key=lambda t: (counts.get(t, 0), t), default="")
        index.setdefault(token, []).append(rule)
    if len(rules) > CONSTANT_RULES:
        return _judge_by_join(urls, index, default)

    def held(rule: Rule) -> Column:
        fits = F.col("location").rlike(rule.pattern())
        # a rank: longest name, then longest host, then block
        rank = F.struct(F.lit(len(rule.name)).alias("size"), F.lit(len(rule.host)).alias("host_size"), F.lit(int(rule.verdict == "block")).alias("blocks"), F.lit(rule.name).alias("rule"), F.lit(rule.verdict).alias("verdict"))
        return F.when(fits, rank)

    rows = urls.withColumn("location", F.concat("host", "path")).withColumn("tokens", url_tokens())
    for k, (token, filed) in enumerate(index.items()):
        fetched = F.array_contains("tokens", token) if token else F.lit(True)
        best = held(filed[0]) if len(filed) == 1 else F.greatest(*map(held, filed))
        rows = rows.withColumn(f"_c{k}", F.when(fetched, F.lit(len(filed))).otherwise(0)).withColumn(f"_b{k}", F.when(fetched, best))
    bests = [F.col(f"_b{k}") for k in range(len(index))]
    rows = rows.withColumn("best", bests[0] if len(bests) == 1 else F.greatest(*bests)) if bests else rows.withColumn("best", F.lit(None).cast("struct<rule:string,verdict:string>"))
    n = sum((F.col(f"_c{k}") for k in range(len(index))), F.lit(0))
    return rows.select("page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"), n.cast("long").alias("n_candidates"))


def _judge_by_join(urls: DataFrame, index: dict[str, list[Rule]], default: str) -> DataFrame:
    """The same for many rules: distinct locations are judged once, the rules joined by token."""
    filed = urls.sparkSession.createDataFrame(
        [(t, r.name, r.verdict, r.pattern(), len(r.name), len(r.host), int(r.verdict == "block")) for t, rs in index.items() for r in rs],
        "token string, rule string, verdict string, pattern string, size int, host_size int, blocks int",
    )
    places = urls.select("host", "path").distinct()
    fetched = places.select("host", "path", F.explode(F.concat(url_tokens(), F.array(F.lit("")))).alias("token")).join(filed, "token")
    fits = F.expr("concat(host, path) rlike pattern")
    judged = fetched.groupBy("host", "path").agg(F.max(F.when(fits, F.struct("size", "host_size", "blocks", "rule", "verdict"))).alias("best"), F.count("*").alias("n"))
    return urls.join(judged, ["host", "path"], "left").select(
        "page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"), F.coalesce("n", F.lit(0)).cast("long").alias("n_candidates")
    )
