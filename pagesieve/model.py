"""Schemas. A document is a row of named attributes; a filter is a conjunction of predicates over them."""

from __future__ import annotations

from pyspark.sql import types as T

PREDICATE = T.StructType(
    [
        T.StructField("attr", T.StringType()),
        T.StructField("op", T.StringType()),
        T.StructField("s", T.StringType()),
        T.StructField("n", T.DoubleType()),
        T.StructField("lo", T.DoubleType()),
        T.StructField("hi", T.DoubleType()),
        T.StructField("b", T.BooleanType()),
        T.StructField("bin", T.BinaryType()),
        T.StructField("set", T.ArrayType(T.StringType())),
    ]
)
FILTER = T.StructType(
    [
        T.StructField("filter_id", T.LongType()),
        T.StructField("client_id", T.LongType()),
        T.StructField("preds", T.ArrayType(PREDICATE)),
        T.StructField("staging", T.StringType()),
        T.StructField("version", T.LongType()),
    ]
)
CHANGE = T.StructType([*FILTER.fields, T.StructField("change", T.StringType()), T.StructField("batch", T.IntegerType())])
DOCUMENT = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("url", T.StringType()),
        T.StructField("host", T.StringType()),
        T.StructField("raw", T.StringType()),
        T.StructField("text", T.StringType()),
        T.StructField("title", T.StringType()),
        T.StructField("mimetype", T.StringType()),
        T.StructField("content_length", T.LongType()),
        T.StructField("lang", T.StringType()),
        T.StructField("source", T.StringType()),
        T.StructField("is_textual", T.BooleanType()),
        T.StructField("sample_u", T.DoubleType()),
        T.StructField("raw_bytes", T.BinaryType()),
    ]
)
#: The attributes that pages and documents always have; others are known by the type of their column.
STRINGS = ("url", "host", "raw", "text", "title", "mimetype", "lang", "source")
NUMBERS = ("content_length", "sample_u")
BOOLEANS = ("is_textual",)
BINARIES = ("raw_bytes",)
KINDS = {name: kind for kind, names in (("string", STRINGS), ("number", NUMBERS), ("boolean", BOOLEANS), ("binary", BINARIES)) for name in names}
#: Which kinds of attribute an operator reads.
READS = {
    "contains": ("string",), "matches": ("string",), "eq": ("string",), "in_set": ("string",), "contains_bytes": ("string", "binary"), "eq_bytes": ("binary",),
    "lt": ("number",), "le": ("number",), "gt": ("number",), "ge": ("number",), "ne": ("number",), "eq_n": ("number",), "between": ("number",), "sample": ("number",),
    "is_true": ("boolean",), "is_false": ("boolean",),
}
#: The index that serves an operator; the rest are scanned.
INDEX_OF = {
    "contains": "gram", "contains_bytes": "gram", "matches": "gram", "eq": "equal", "eq_bytes": "equal", "eq_n": "number", "in_set": "equal", "is_true": "equal", "is_false": "equal",
    "lt": "number", "le": "number", "gt": "number", "ge": "number", "between": "number", "sample": "number", "ne": "number",
}
HITS = "doc_id long, filter_id long"
#: Sizes of anchors; every literal fills one of them, as the smallest is a single sign.
TIERS = (1, 2, 3, 4, 8, 16, 32, 64)


def kind_of(kind: T.DataType) -> str | None:
    """Which kind of attribute a column holds; None for what filters can't read. Points in time count as seconds."""
    if isinstance(kind, T.StringType):
        return "string"
    if isinstance(kind, (T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType)):
        return "number"
    if isinstance(kind, T.BooleanType):
        return "boolean"
    return "binary" if isinstance(kind, T.BinaryType) else None


def attributes(schema: T.StructType, id_col: str = "doc_id") -> dict[str, str]:
    """The attributes of documents with this schema, by kind."""
    return {f.name: kind for f in schema.fields if f.name != id_col and (kind := kind_of(f.dataType)) is not None}
