"""A multi-pattern trie with failure links, built from scratch.

Nodes are numbers; the edges of all nodes are one sorted array of (node, sign) keys, so a trie
is a few arrays that travel cheaply. Building goes through the sorted patterns, so each distinct prefix
is made once and the number of nodes is the number of distinct prefixes.
"""

from __future__ import annotations

from collections import deque

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.storage import Shared

#: Nodes up to which a trie is sent to every task.
MOST_NODES = 4_000_000


class Trie:
    def __init__(self, patterns: list[tuple[str, list[int]]]):
        """``patterns``: (text, filter ids)."""
        edges: list[dict[str, int]] = [{}]
        ends: dict[int, list[int]] = {}
        for text, owners in patterns:
            node = 0
            for sign in text:
                at = edges[node].get(sign)
                if at is None:
                    at = edges[node][sign] = len(edges)
                    edges.append({})
                node = at
            if text:
                ends.setdefault(node, []).extend(owners)
        self.edges, self.fail, self.out = edges, [0] * len(edges), ends
        # ``next_end``: the nearest node on the failure path at which a pattern ends, 0 if none
        self.next_end = [0] * len(edges)
        queue = deque(edges[0].values())
        while queue:
            node = queue.popleft()
            for sign, child in edges[node].items():
                back = self.fail[node]
                while back and sign not in edges[back]:
                    back = self.fail[back]
                self.fail[child] = edges[back].get(sign, 0)
                queue.append(child)
            back = self.fail[node]
            self.next_end[node] = back if back in ends else self.next_end[back]

    def __len__(self) -> int:
        return len(self.edges)

    def scan(self, text: str) -> set[int]:
        edges, fail, out, next_end = self.edges, self.fail, self.out, self.next_end
        node, seen = 0, set()
        for sign in text:
            while node and sign not in edges[node]:
                node = fail[node]
            node = edges[node].get(sign, 0)
            at = node if node in out else next_end[node]
            while at and at not in seen:
                seen.add(at)
                at = next_end[at]
        return {f for at in seen for f in out[at]}


def build(anchors: DataFrame, most_nodes: int = MOST_NODES) -> Trie:
    """A trie of all anchors; no more nodes than they have characters, which ``most_nodes`` bounds."""
    if (chars := characters(anchors)) > most_nodes:
        raise ValueError(f"a trie of up to {chars} nodes isn't sent to tasks; let planner.choose pick an engine, or shard the filters")
    rows = anchors.groupBy("anchor").agg(F.collect_list("filter_id").alias("own")).collect()
    return Trie(sorted((r["anchor"], sorted(r["own"])) for r in rows))


def characters(anchors: DataFrame) -> int:
    return anchors.select("anchor").distinct().agg(F.coalesce(F.sum(F.length("anchor").cast("long")), F.lit(0))).first()[0]


def hits(docs: DataFrame, anchors: DataFrame, attr: str = "text") -> DataFrame:
    """doc_id, filter_id, each pair once."""
    table = Shared(docs.sparkSession, build(anchors))

    def each(batches):
        import pyarrow as pa

        trie = table.value
        for batch in batches:
            ids = batch.column(0)
            found = [sorted(trie.scan(t)) for t in batch.column(1).to_pylist()]
            keys = [k for k, f in zip(ids.to_pylist(), found, strict=True) for _ in f]
            yield pa.RecordBatch.from_arrays([pa.array(keys, ids.type), pa.array([x for f in found for x in f], pa.int64())], ["doc_id", "filter_id"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", attr).where(F.col(attr).isNotNull()).mapInArrow(each, f"doc_id {kind}, filter_id long")


def node_counts(anchors: DataFrame, *keys: str) -> DataFrame:
    """``keys``, trie_nodes: nodes besides the root that a trie of each group's anchors has, without building any."""
    prefixes = F.transform(F.sequence(F.lit(1), F.length("anchor")), lambda i: F.substring(F.col("anchor"), F.lit(1), i))
    each = anchors.select(*keys, "anchor").distinct().select(*keys, F.explode(prefixes).alias("prefix"))
    return each.distinct().groupBy(*keys).agg(F.count("*").alias("trie_nodes"))
