"""Second stage: filters evaluated in full, and whether to."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pagesieve.model import attributes
from pagesieve.storage import materialise


def as_number(name: str, kind: T.DataType) -> Column:
    """A numeric attribute as a double; days and points in time as seconds."""
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return F.col(name).cast("timestamp").cast("double")
    return F.col(name).cast("double")


def _attribute(p: Column, columns: dict[str, Column]) -> Column:
    out = None
    for name, value in columns.items():
        out = F.when(p["attr"] == name, value) if out is None else out.when(p["attr"] == name, value)
    return F.lit(None) if out is None else out


def holds(p: Column, schema: T.StructType) -> Column:
    """Does predicate ``p`` hold for the attributes of a row of ``schema``? False where an attribute is null, unknown or of another kind."""
    known, types = attributes(schema), {f.name: f.dataType for f in schema.fields}
    of = lambda kind, value: _attribute(p, {a: value(a) for a, k in known.items() if k == kind})
    s, n = of("string", F.col).cast("string"), of("number", lambda a: as_number(a, types[a])).cast("double")
    b, raw = of("boolean", F.col).cast("boolean"), of("binary", F.col).cast("binary")
    op = p["op"]
    out = (
        F.when(op == "eq", s == p["s"]).when(op == "eq_n", n == p["n"]).when(op == "ne", n != p["n"]).when(op == "lt", n < p["n"]).when(op == "le", n <= p["n"]).when(op == "gt", n > p["n"]).when(op == "ge", n >= p["n"])
        .when(op == "between", (n >= p["lo"]) & (n <= p["hi"])).when(op == "sample", n < p["n"]).when(op == "is_true", b).when(op == "is_false", ~b).when(op == "in_set", F.array_contains(p["set"], s))
        .when(op == "contains", F.contains(s, p["s"])).when(op == "contains_bytes", F.contains(F.coalesce(raw, F.encode(s, "UTF-8")), p["bin"])).when(op == "eq_bytes", raw == p["bin"])
        .when(op == "matches", F.rlike(s, p["s"]))
    )
    # a number that isn't one compares with nothing
    return F.coalesce(out, F.lit(False)) & ~F.coalesce(F.isnan(n), F.lit(False))


def verify(partial: DataFrame, docs: DataFrame, filters: DataFrame, staged: Column | None = None) -> DataFrame:
    """Rows of ``partial`` (doc_id, filter_id) whose filter holds in full; where ``staged`` is false a row passes unseen."""
    hits = partial.join(filters.select("filter_id", "preds", *([] if staged is None else [staged.alias("_staged")])), "filter_id")
    rows = hits.join(docs, "doc_id")
    ok = F.forall("preds", lambda p: holds(p, docs.schema))
    return rows.where(ok if staged is None else ~F.col("_staged") | ok).select("doc_id", "filter_id")


def sifted(partial: DataFrame, docs: DataFrame, filters: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The different rows of ``partial`` (doc_id, filter_id), written, and nearly only the ``docs`` and ``filters`` that they name: others don't travel."""
    from pagesieve.operators import index

    found = materialise(partial.select("doc_id", "filter_id").distinct())
    return found, index.only(docs, "doc_id", found), index.only(filters, "filter_id", found)


def verify_literals(partial: DataFrame, docs: DataFrame, literals: DataFrame, attr: str = "text") -> DataFrame:
    """The same for filters that are one literal each (filter_id, literal). A text travels only if its document has a partial hit."""
    found, texts, held = sifted(partial, docs.select("doc_id", attr), literals.select("filter_id", "literal"))
    return found.join(held, "filter_id").join(texts, "doc_id").where(F.contains(attr, "literal")).select("doc_id", "filter_id")


def decide(stats: DataFrame, handling_cost: float, stage_cost: float) -> DataFrame:
    """filter_id, staged: staging pays if the false hits of a document cost more to handle than all partial hits to check.

    ``stats``: filter_id, staging (always, never, auto), partial (partial hits per document), exact (true ones).
    """
    pays = (F.col("partial") - F.col("exact")) * handling_cost > F.col("partial") * stage_cost
    return stats.select("filter_id", F.when(F.col("staging") == "always", True).when(F.col("staging") == "never", False).otherwise(pays).alias("staged"))
