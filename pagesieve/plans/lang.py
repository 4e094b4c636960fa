"""The filter language: a builder, a textual form, and widening.

    attr("text").contains("x") & attr("mimetype").eq("text/html")
    parse("text CONTAINS 'x' AND mimetype = 'text/html' AND content_length BETWEEN 10 AND 20")
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from pagesieve.model import FILTER, KINDS, PREDICATE, READS


class FilterError(ValueError):
    """A filter that can't be accepted as it stands."""


@dataclass(frozen=True)
class Predicate:
    attr: str
    op: str
    s: str | None = None
    n: float | None = None
    lo: float | None = None
    hi: float | None = None
    b: bool | None = None
    bin: bytes | None = None
    set: tuple[str, ...] | None = None
    #: Kind of an attribute that isn't one of model.KINDS.
    kind: str | None = field(default=None, compare=False)

    def check(self) -> None:
        if self.op not in READS:
            raise FilterError(f"no operator {self.op}")
        if (self.kind or KINDS.get(self.attr)) not in READS[self.op]:
            raise FilterError(f"{self.op} can't be used on {self.attr}")
        if self.op == "matches":
            try:
                re.compile(self.s or "")
            except re.error as error:
                raise FilterError(f"not a pattern: {error}") from None

    def row(self) -> tuple:
        return tuple(list(getattr(self, f.name)) if f.name == "set" and self.set is not None else getattr(self, f.name) for f in PREDICATE.fields)


@dataclass(frozen=True)
class Filter:
    preds: tuple[Predicate, ...] = field(default=())

    def __and__(self, other: Filter) -> Filter:
        return Filter(self.preds + other.preds)

    def check(self) -> Filter:
        if not self.preds:
            raise FilterError("a filter needs a predicate")
        for p in self.preds:
            p.check()
        return self


@dataclass(frozen=True)
class attr:  # noqa: N801
    """An attribute, from which predicates are built; ``kind`` (string, number, boolean, binary) for one that not all documents have."""

    name: str
    kind: str | None = None

    def _made(self, op: str, **value) -> Filter:
        return Filter((Predicate(self.name, op, **value, kind=self.kind),)).check()

    def contains(self, s: str) -> Filter:
        return self._made("contains", s=s)

    def contains_bytes(self, b: bytes) -> Filter:
        return self._made("contains_bytes", bin=b)

    def matches(self, pattern: str) -> Filter:
        return self._made("matches", s=pattern)

    def eq(self, value) -> Filter:
        if isinstance(value, bool):
            return self.is_true() if value else self.is_false()
        if isinstance(value, bytes):
            return self._made("eq_bytes", bin=value)
        return self._made("eq", s=value) if isinstance(value, str) else self._made("eq_n", n=float(value))

    def in_set(self, values) -> Filter:
        return self._made("in_set", set=tuple(values))

    def lt(self, n: float) -> Filter:
        return self._made("lt", n=float(n))

    def le(self, n: float) -> Filter:
        return self._made("le", n=float(n))

    def gt(self, n: float) -> Filter:
        return self._made("gt", n=float(n))

    def ge(self, n: float) -> Filter:
        return self._made("ge", n=float(n))

    def ne(self, n: float) -> Filter:
        return self._made("ne", n=float(n))

    def between(self, lo: float, hi: float) -> Filter:
        return self._made("between", lo=float(lo), hi=float(hi))

    def is_true(self) -> Filter:
        return self._made("is_true")

    def is_false(self) -> Filter:
        return self._made("is_false")


def sample(p: float) -> Filter:
    """A share ``p`` of all documents."""
    return Filter((Predicate("sample_u", "sample", n=float(p)),)).check()


_TOKEN = re.compile(r"\s*(?:(?P<str>'(?:[^']|'')*')|(?P<num>-?\d+(?:\.\d+)?)|(?P<word>[A-Za-z_]\w*)|(?P<sign><=|>=|!=|<>|[=<>(),]))")
_SIGNS = {"<": "lt", "<=": "le", ">": "gt", ">=": "ge", "!=": "ne", "<>": "ne"}


def parse(text: str, attributes: dict[str, str] | None = None) -> Filter:
    """Predicates joined by AND: CONTAINS, MATCHES, =, <, <=, >, >=, !=, BETWEEN .. AND .., IN (..), IS TRUE, IS FALSE, SAMPLE p.

    ``attributes``: kinds of further attributes by name.
    """
    tokens, at = [], 0
    text = text.rstrip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise FilterError(f"can't read {text[at:at + 20]!r}")
        tokens.append((m.lastgroup, m[m.lastgroup]))
        at = m.end()
    tokens.append(("end", ""))
    place = 0

    def take(kind: str | None = None, word: str | None = None) -> str:
        nonlocal place
        k, v = tokens[place]
        if kind and k != kind or word and v.upper() != word:
            raise FilterError(f"{word or kind} is missing before {v!r}")
        place += 1
        return v[1:-1].replace("''", "'") if k == "str" else v

    out = Filter()
    while True:
        name = take("word")
        if name.upper() == "SAMPLE":
            out &= sample(float(take("num")))
        else:
            kind, value = tokens[place]
            place += 1
            a, op = attr(name, (attributes or {}).get(name)), value.upper()
            if op == "CONTAINS":
                out &= a.contains(take("str"))
            elif op == "MATCHES":
                out &= a.matches(take("str"))
            elif op == "IN":
                take("sign", "(")
                values = [take("str")]
                while tokens[place][1] == ",":
                    take("sign")
                    values.append(take("str"))
                take("sign", ")")
                out &= a.in_set(values)
            elif op == "BETWEEN":
                low = float(take("num"))
                take("word", "AND")
                out &= a.between(low, float(take("num")))
            elif op == "IS":
                out &= a.is_true() if take("word").upper() == "TRUE" else a.is_false()
            elif op == "=":
                out &= a.eq(take("str")) if tokens[place][0] == "str" else a.eq(float(take("num")))
            elif op in _SIGNS:
                out &= a._made(_SIGNS[op], n=float(take("num")))
            else:
                raise FilterError(f"no operator {value!r}")
        if tokens[place][0] == "end":
            return out.check()
        take("word", "AND")


def widen(f: Filter) -> Filter:
    """Each phrase becomes the conjunction of its words: more documents match, none is lost."""
    out = []
    for p in f.preds:
        words = p.s.split() if p.op == "contains" and p.s else []
        out += [Predicate(p.attr, "contains", s=w) for w in dict.fromkeys(words)] if len(words) > 1 else [p]
    return Filter(tuple(out)).check()


def to_rows(spark: SparkSession, filters: dict[int, Filter], client_id: int = 0, staging: str = "always") -> DataFrame:
    """A table of filters by id."""
    rows = [(i, client_id, [p.row() for p in f.check().preds], staging, 1) for i, f in filters.items()]
    return spark.createDataFrame(rows, FILTER)
