"""Documents over pods, filters over the nodes of a pod, and moving filters from slow nodes to fast ones."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

POLICIES = ("random", "alphabetic")
#: Alphabetic over the anchors that blacklisting leaves (operators.blacklist.reselect).
BLACKLISTED = "alphabetic_blacklisted"
#: Bits of a row's place in monotonically_increasing_id.
STRETCH_BITS = 33


def drawn(key: Column) -> Column:
    """A number from 0 to 2^32 - 1 that depends on the key alone."""
    return F.conv(F.substring(F.md5(key.cast("string")), 1, 8), 16, 10).cast("long")


def pods(docs: DataFrame, n: int) -> DataFrame:
    """doc_id, pod_id: each document goes to one pod."""
    return docs.select("doc_id", F.pmod(drawn(F.col("doc_id")), F.lit(n)).cast("int").alias("pod_id"))


def pods_weighted(docs: DataFrame, weights: list[float]) -> DataFrame:
    """The same with a share of the documents for each pod."""
    total, held, out = sum(weights), 0.0, None
    for i, w in enumerate(weights[:-1]):
        held += w / total
        out = (F.when if out is None else out.when)(F.col("sample_u") < held, F.lit(i))
    return docs.select("doc_id", (F.lit(0) if out is None else out.otherwise(len(weights) - 1)).cast("int").alias("pod_id"))


def rebalance_weights(load: list[float], weights: list[float], gain: float = 0.5) -> list[float]:
    """Weights drawn towards equal load: a pod with twice the mean load loses part of what it has too much."""
    mean = sum(load) / len(load)
    moved = [w * (1 - gain + gain * (mean / x if x else 1.0)) for w, x in zip(weights, load, strict=True)]
    return [w / sum(moved) for w in moved]


def shards(anchors: DataFrame, n: int, policy: str = "random") -> DataFrame:
    """filter_id, anchor, shard_id: whole filters on ``n`` nodes. Alphabetic: equal stretches in order of the anchors.

    The order is global, so ranks are counted in two levels: anchors are dealt by range, each stretch counts its own, and
    the counts before it (one row for each stretch) are added.
    """
    rows = anchors.select("filter_id", "anchor").distinct()
    if policy == "random":
        return rows.withColumn("shard_id", F.pmod(drawn(F.col("filter_id")), F.lit(n)).cast("int"))
    if policy != "alphabetic":
        raise ValueError(policy)
    total = rows.count()
    size, larger = divmod(total, n)
    ranked = ranks(rows, "anchor", "filter_id")
    # as ntile deals: the first ``larger`` shards have one filter more
    edge = larger * (size + 1)
    shard = F.when(F.col("rank") < edge, F.floor(F.col("rank") / (size + 1))).otherwise(larger + F.floor((F.col("rank") - edge) / max(size, 1)))
    return ranked.select("filter_id", "anchor", shard.cast("int").alias("shard_id"))


def ranks(rows: DataFrame, *order: str, within: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """``rows`` with rank (0 ...) in the order of the columns, without one task seeing all rows.

    Rows are dealt by range, once, and written in order with their place in their stretch. ``within`` is applied to rows that have been
    dealt and may merge those of the same order columns. The driver sees one count for each stretch.
    """
    from pagesieve.storage import materialise

    parts = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = rows.repartitionByRange(parts, *order)
    dealt = (dealt if within is None else within(dealt)).sortWithinPartitions(*order)
    # the number of a stretch in the high bits, a row's place in it in the others
    dealt = materialise(dealt.withColumn("_id", F.monotonically_increasing_id()))
    stretch = F.shiftright("_id", STRETCH_BITS)
    counts, edges, before = dict(dealt.groupBy(stretch.alias("s")).agg(F.count("*").alias("n")).collect()), [], 0
    for s in range(max(counts, default=-1) + 1):
        edges.append(before)
        before += counts.get(s, 0)
    first = F.get(F.array(*map(F.lit, edges)).cast("array<bigint>"), stretch.cast("int"))
    return dealt.withColumn("rank", first + F.col("_id").bitwiseAND(F.lit((1 << STRETCH_BITS) - 1))).drop("_id")


def prefix_sums(rows: DataFrame, value: str, *order: str) -> DataFrame:
    """``rows`` with before, the sum of ``value`` over all rows earlier in the order, in the same two levels."""
    from pagesieve.storage import materialise

    parts = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = materialise(rows.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()))
    sums = dealt.groupBy("_part").agg(F.sum(value).alias("s"))
    earlier = sums.withColumn("_before", F.coalesce(F.sum("s").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("_part", "_before")
    inner = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return dealt.withColumn("_s", F.sum(value).over(inner) - F.col(value)).join(earlier, "_part").withColumn("before", F.col("_before") + F.col("_s")).drop("_part", "_s", "_before")


def pack(anchors: DataFrame, capacity: int) -> DataFrame:
    """filter_id, anchor, cost, shard_id: nodes filled in order of the anchors; a node's filters begin within its stretch of ``capacity`` characters."""
    rows = anchors.select("filter_id", "anchor").distinct().withColumn("cost", F.length("anchor").cast("long"))
    placed = prefix_sums(rows, "cost", "anchor", "filter_id")
    return placed.select("filter_id", "anchor", "cost", F.floor(F.col("before") / capacity).cast("int").alias("shard_id"))


def node_load(load: DataFrame, shards_: DataFrame) -> DataFrame:
    """shard_id, n_filters, partial_hits, stage2_chars: what each node does, from its filters' anchors and ``load`` (relax.anchor_load), without a row for a hit."""
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    held = shards_.groupBy("shard_id", "anchor").agg(F.count("*").alias("n"))
    work = held.join(load, "anchor", "left").groupBy("shard_id").agg(zero(F.col("n") * F.col("hits")).alias("partial_hits"), zero(F.col("n") * F.col("chars")).alias("stage2_chars"))
    return shards_.groupBy("shard_id").agg(F.countDistinct("filter_id").alias("n_filters")).join(work, "shard_id").select("shard_id", "n_filters", "partial_hits", "stage2_chars")


def node_cost(load: DataFrame, scanned_chars: int, per_char: float = 1.0, per_hit: float = 500.0, per_stage2_char: float = 0.25) -> DataFrame:
    """shard_id, cost: a linear model of a node's time; the constants stand for measured ones."""
    return load.select("shard_id", (F.lit(float(scanned_chars)) * per_char + F.col("partial_hits") * per_hit + F.col("stage2_chars") * per_stage2_char).alias("cost"))


def rebalance_rounds(shards_: DataFrame, load: DataFrame, rounds: int, groups_per_shard: int = 8, most_moves: int = 4) -> list[DataFrame]:
    """Placements (filter_id, anchor, shard_id), the given one and that after each round of moving, groups being cut anew in each."""
    from pagesieve.storage import materialise

    out = [shards_]
    for _ in range(rounds):
        out.append(materialise(rebalance(out[-1], load, groups_per_shard, most_moves).drop("moved")))
    return out


def rebalance(shards_: DataFrame, load: DataFrame, groups_per_shard: int = 8, most_moves: int = 4) -> DataFrame:
    """filter_id, anchor, shard_id, moved: groups of neighbouring anchors go from the slowest node to the fastest while that narrows the gap.

    ``load``: filter_id, load. The driver sees one row for each group: nodes times ``groups_per_shard``.
    """
    order = Window.partitionBy("shard_id").orderBy("anchor", "filter_id")
    grouped = shards_.select("filter_id", "anchor", "shard_id").withColumn("group_no", F.ntile(groups_per_shard).over(order))
    sums = grouped.join(load, "filter_id", "left").groupBy("shard_id", "group_no").agg(F.coalesce(F.sum("load"), F.lit(0)).cast("double").alias("load")).collect()
    place = {(r["shard_id"], r["group_no"]): r["shard_id"] for r in sums}
    weight = {(r["shard_id"], r["group_no"]): r["load"] for r in sums}
    total: dict[int, float] = {}
    for key, shard in place.items():
        total[shard] = total.get(shard, 0.0) + weight[key]
    for _ in range(most_moves):
        slow, fast = max(total, key=lambda s: (total[s], -s)), min(total, key=lambda s: (total[s], s))
        fitting = [k for k, s in place.items() if s == slow and 0 < weight[k] < total[slow] - total[fast]]
        if not fitting:
            break
        best = min(fitting, key=lambda k: (abs((total[slow] - total[fast]) / 2 - weight[k]), k))
        place[best] = fast
        total[slow] -= weight[best]
        total[fast] += weight[best]
    moved = [(k[0], k[1], s) for k, s in place.items() if s != k[0]]
    if not moved:
        return grouped.select("filter_id", "anchor", "shard_id", F.lit(False).alias("moved"))
    moves = shards_.sparkSession.createDataFrame(moved, "shard_id int, group_no int, to_shard int")
    return grouped.join(moves, ["shard_id", "group_no"], "left").select("filter_id", "anchor", F.coalesce("to_shard", "shard_id").alias("shard_id"), F.col("to_shard").isNotNull().alias("moved"))
