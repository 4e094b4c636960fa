"""Windows of k characters as rows, in time linear in the text.

``substring`` walks a UTF-8 string from its start, so taking windows from a whole text costs the
square of its length. The text is first split into pieces of PIECE characters, each with the first k-1
characters of the next, and the windows are taken from those.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagesieve.model import TIERS

PIECE = 128


def pieces(text: Column, k: int, piece: int = PIECE) -> Column:
    size = max(piece, k)
    cut = F.split(text, rf"(?s)(?<=\G.{{{size}}})")
    return F.transform(cut, lambda p, i: F.concat(p, F.coalesce(F.substring(F.get(cut, i + 1), 1, k - 1), F.lit(""))))


def windows(rows: DataFrame, text: str, k: int, *keys: str) -> DataFrame:
    """``keys`` and gram: every k-character window, with repeats."""
    cut = rows.select(*keys, F.split(F.col(text), rf"(?s)(?<=\G.{{{max(PIECE, k)}}})").alias("_cut"))
    whole = F.transform("_cut", lambda p, i: F.concat(p, F.coalesce(F.substring(F.get("_cut", i + 1), 1, k - 1), F.lit(""))))
    each = cut.select(*keys, F.explode(whole).alias("_piece")).where(F.length("_piece") >= k)
    starts = F.sequence(F.lit(1), F.length("_piece") - (k - 1))
    return each.select(*keys, F.explode(F.transform(starts, lambda i: F.substring(F.col("_piece"), i, F.lit(k)))).alias("gram"))


def anchor_of(literal: Column, k: int) -> Column:
    """The first k characters; the whole of a shorter literal."""
    return F.substring(literal, 1, k)


def tier(length: Column, tiers=TIERS, most: int = 64) -> Column:
    """The largest tier that a literal of this length fills, ``most`` at the outside; null for an empty one."""
    out = F.lit(None).cast("int")
    for t in (t for t in tiers if t <= most):
        out = F.when(length >= t, F.lit(t)).otherwise(out)
    return out
