"""Which engine serves a set of anchors, from counts that are cheap to take."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.operators import rolling

#: Bytes of a trie node: a small dictionary and its links.
NODE_BYTES = 250
#: Bytes of an index that is sent without being asked for: the driver makes it and holds it several times over. ``rolling.prepare`` takes more.
SENT_BYTES = 112 << 20
#: Characters of an anchor, on average, up to which it is like a word: texts have one in nearly every place, and each is that of many filters.
WORD = 12


@dataclass(frozen=True)
class Choice:
    engine: str
    anchors: int
    bytes: int
    reason: str


def choose(anchors: DataFrame, budget_bytes: int = SENT_BYTES, most_sizes: int = 80, verify: bool = False, passes: bool = False) -> Choice:
    """Rolling scan while the index fits the budget and anchors have few sizes, a trie for few nodes of many sizes, else windows joined.

    With ``passes``, where all hits are wanted, anchors as short as words are scanned for in several passes instead of joined.

    Only what has been sized here is sent to tasks. Beyond the budget anchors meet windows of the texts, of which a sieve of bits holds back those that are no anchor's.
    """
    n, chars, sizes = anchors.agg(F.count("*"), F.coalesce(F.sum(F.length("anchor").cast("long")), F.lit(0)), F.countDistinct("k")).first()
    size = rolling.size_of(anchors, verify)
    if size <= budget_bytes and sizes <= most_sizes:
        return Choice("rolling", n, size, "the index fits a task")
    if NODE_BYTES * chars <= budget_bytes:
        return Choice("trie", n, NODE_BYTES * chars, "many anchor sizes, few characters")
    if passes and sizes <= most_sizes and chars <= WORD * n:
        return Choice("passes", n, size, "windows of short anchors would be moved more often than texts are read")
    return Choice("joined", n, size, "the index is too large to send")


def passes(index_bytes: int, budget_bytes: int, window_bytes: float, scan_bytes: float) -> str:
    """Shards scanned one after the other, or windows shuffled once: whichever moves less.

    ``window_bytes``: what all windows take in a shuffle; ``scan_bytes``: what one pass over the documents reads.
    """
    n = -(-index_bytes // budget_bytes)
    return "shards" if n * scan_bytes <= window_bytes else "shuffle"
