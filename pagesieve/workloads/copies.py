"""Copied sentences: execution strategies, relaxation, placement, blacklisting, the document-index baseline."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagesieve.operators import blacklist, docindex, match, metrics, partition, relax, stage
from pagesieve.operators.trie import node_counts
from pagesieve.sources import ingest
from pagesieve.storage import materialise
from pagesieve.workloads.fixtures import EXACT_SQL, PROTECTED_SQL, SENTENCES_SQL, as_literals, documents, filters_of, numbered, of_others, others_only, partial_sql, protected, sentences

#: Documents a second of a node, and filters that it holds.
NODE = 9_000, 400_000
KS, NODES, MOST_SHARED, HOT = (8, 16, 24, 32, 64), 24, 4, 0.01
BATCH_SIZES, ROUNDS, TRIES, STEP = (50, 100, 250, 1000), 3, 4, 8
WITH = f"WITH {SENTENCES_SQL.strip()}"
EXACT = f"{WITH}, {EXACT_SQL} SELECT doc_id, filter_id FROM exact"


def _hits(spark: SparkSession, sf_dir: str, strategy) -> DataFrame:
    """Hits in documents other than the owner of a sentence, which each strategy leaves out by itself."""
    return strategy(documents(spark, sf_dir), others_only(sentences(spark, sf_dir)))


def w1_naive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, match.naive_literals)


def w1_indexed_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.indexed(d, s, engine="trie"))


def w1_indexed_gram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.indexed(d, s, engine="gram"))


def w1_relaxed(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.relaxed(d, relax.prefix(s, k)))


def w1_staged(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.staged_literals(d, relax.prefix(s, k, short="tier")))


def w1_rolling_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.staged_literals(d, relax.prefix(s, 32, short="tier"), engine="rolling"))


def w1_joined_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The way of an index that is too large to be sent: minimizers, and windows for short literals."""
    return _hits(spark, sf_dir, lambda d, s: match.staged_literals(d, relax.prefix(s, 32, short="tier"), engine="joined"))


def w1_relaxed_random32(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.relaxed(d, relax.random_window(s, 32)))


def w1_relaxed_rarest32(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.relaxed(d, relax.rarest(s, d, 32)))


def w1_relaxed_gram32(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.relaxed(d, relax.prefix(s, 32), engine="gram"))


def w1_relaxed_trie32(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.relaxed(d, relax.prefix(s, 32), engine="trie"))


def w1_staged_gram32(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.staged_literals(d, relax.prefix(s, 32), engine="gram"))


def w1_minimizer_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hits(spark, sf_dir, match.minimizer)


def w1_partially_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Filters with literals of 100 characters and more are staged, the others pass their partial hits."""

    def strategy(docs: DataFrame, held: DataFrame) -> DataFrame:
        which = F.length(F.expr("preds[0].s")) >= 100
        return match.staged(docs, relax.prefix(held, 16), filters_of(held), which=which)

    return _hits(spark, sf_dir, strategy)


def w1_auto_staged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """filter_id, staged: staging decided for each filter by what its false hits cost."""
    held = sentences(spark, sf_dir)
    docs = documents(spark, sf_dir)
    count = lambda hits, name: of_others(hits, held).groupBy("filter_id").agg(F.count("*").alias(name))
    stats = held.select("filter_id", F.lit("auto").alias("staging")).join(count(match.relaxed(docs, relax.prefix(held, 16)), "partial"), "filter_id").join(count(match.staged_literals(docs, relax.prefix(held, 16)), "exact"), "filter_id", "left")
    return stage.decide(stats.fillna(0, ["exact"]), handling_cost=5.0, stage_cost=1.0)


def w1_bytes32(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Anchors of 32 bytes sought in the text's bytes, here as signs of an 8-bit set, then whole sentences compared."""

    def strategy(docs: DataFrame, held: DataFrame) -> DataFrame:
        as_signs = lambda c: F.decode(F.encode(c, "UTF-8"), "ISO-8859-1")
        anchors = relax.prefix(held.withColumn("literal", as_signs(F.col("literal"))), 32)
        return match.staged_literals(docs.withColumn("text", as_signs(F.col("text"))), anchors)

    return _hits(spark, sf_dir, strategy)


def w2_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k, partial, docs, fp: what each anchor size lets through."""
    held = others_only(sentences(spark, sf_dir))
    docs = documents(spark, sf_dir)
    counted = F.coalesce(F.sum("n"), F.lit(0)).cast("long")
    exact = materialise(match.staged_literals(docs, relax.prefix(held, 64, short="tier")).agg(F.count("*").alias("n"))).first()["n"]
    out = None
    for k in KS:
        hits = match.partial_counts(docs, relax.prefix(held, k))
        # written at once, so that one index at a time is at the tasks
        row = materialise(hits.agg(F.lit(k).cast("long").alias("k"), counted.alias("partial"), F.countDistinct("doc_id").alias("docs"), (counted - exact).alias("fp")))
        out = row if out is None else out.unionByName(row)
    return out


def w3_footprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """strategy, trie_nodes, index_chars, index_bytes, stage_bytes: prefixes, and random windows of 32 characters."""
    held = sentences(spark, sf_dir)
    none = F.lit(0).cast("long")
    out = held.agg(F.lit("naive").alias("strategy"), none.alias("trie_nodes"), none.alias("index_chars"), none.alias("index_bytes"), F.sum(F.octet_length("literal")).cast("long").alias("stage_bytes"))
    drawn = relax.random_window(held, 32)
    made = (
        ("indexed", relax.identity(held), False), ("relaxed64", relax.prefix(held, 64), False), ("relaxed32", relax.prefix(held, 32), False),
        ("staged32", relax.prefix(held, 32), True), ("relaxed_random32", drawn, False), ("staged_random32", drawn, True),
    )
    for name, anchors, staged in made:
        out = out.unionByName(metrics.footprint(anchors, staged).select(F.lit(name).alias("strategy"), "trie_nodes", "index_chars", "index_bytes", "stage_bytes"))
    return out


def w1_short_literals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, filter_id: words of one to three signs, from protected sentences: shorter than any window, and none is lost."""
    words = protected(spark, sf_dir).select(F.explode(F.split("literal", " ")).alias("literal")).where("length(literal) between 1 and 3").distinct()
    held = materialise(as_literals(numbered(words, "literal")))
    return match.staged_literals(documents(spark, sf_dir), relax.prefix(held, 32, short="tier"))


def w1_raw_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, filter_id: the bytes of protected sentences sought in a column of bytes, through the index of any filters."""
    held = protected(spark, sf_dir)
    one = ingest.predicate("raw_bytes", "contains_bytes").withField("bin", F.encode("literal", "UTF-8"))
    filters = held.select("filter_id", F.lit(0).cast("long").alias("client_id"), F.array(one).alias("preds"), F.lit("always").alias("staging"), F.lit(1).cast("long").alias("version"))
    return match.run(ingest.documents(spark, sf_dir).select("doc_id", "raw_bytes"), materialise(filters))


def w4_evaluations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """strategy, evaluations, per_doc, times_fewer: exact evaluations that the naive loop and the staged index need for all documents."""
    held = sentences(spark, sf_dir)
    docs = documents(spark, sf_dir)
    n, f = docs.count(), held.count()
    hits = match.partial_counts(docs, relax.prefix(held, 32)).agg(F.lit("staged32").alias("strategy"), F.coalesce(F.sum("n"), F.lit(0)).alias("evaluations"))
    both = hits.unionByName(spark.createDataFrame([("naive", n * f)], "strategy string, evaluations long"))
    return both.select("strategy", "evaluations", F.round(F.col("evaluations") / F.lit(n), 6).alias("per_doc"), F.round(F.lit(n * f) / F.col("evaluations"), 6).alias("times_fewer"))


def w4_capacity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pods, nodes_per_pod, machines that match all documents within a second against all their sentences, at the published rates of a node."""
    c = metrics.capacity(sentences(spark, sf_dir).count(), documents(spark, sf_dir).select("doc_id").count(), *NODE)
    return spark.createDataFrame([(c["pods"], c["nodes_per_pod"], c["machines"])], "pods long, nodes_per_pod long, machines long")


def _placed(spark: SparkSession, sf_dir: str, policy: str, k: int = 32) -> DataFrame:
    return partition.shards(relax.prefix(sentences(spark, sf_dir), k), NODES, policy)


def w5_shards(spark: SparkSession, sf_dir: str, policy: str) -> DataFrame:
    return _placed(spark, sf_dir, policy).select("filter_id", F.col("shard_id").cast("long").alias("shard_id"))


def w5_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = partition.pack(relax.prefix(sentences(spark, sf_dir), 32), 20_000)
    return packed.groupBy(F.col("shard_id").cast("long").alias("shard_id")).agg(F.count("*").alias("n_filters"), F.sum("cost").alias("chars"))


def w5_trie_nodes_by_policy(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for policy in partition.POLICIES:
        nodes = node_counts(_placed(spark, sf_dir, policy), "shard_id").agg(F.lit(policy).alias("policy"), F.sum("trie_nodes").alias("trie_nodes"))
        out = nodes if out is None else out.unionByName(nodes)
    return out


def w5_sharded_equals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """shard_id, hits: every document against each of 4 shards."""
    held = sentences(spark, sf_dir)
    anchors = relax.prefix(held, 32)
    shards = materialise(partition.shards(anchors, 4, "alphabetic"))
    hits = match.sharded(documents(spark, sf_dir), anchors, shards, verify=True)
    return hits.join(held.select("filter_id", "owner"), "filter_id").where("doc_id <> owner").groupBy(F.col("shard_id").cast("long").alias("shard_id")).agg(F.count("*").alias("hits"))


def w6_stage2_per_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k, partial_hits, per_doc: what stage two has to evaluate, own sentences included."""
    held = sentences(spark, sf_dir)
    docs = documents(spark, sf_dir)
    n, out = docs.count(), None
    for k in KS:
        row = materialise(metrics.stage2_per_doc(match.partial_counts(docs, relax.prefix(held, k)), n, "n").select(F.lit(k).cast("long").alias("k"), "partial_hits", F.round("per_doc", 6).alias("per_doc")))
        out = row if out is None else out.unionByName(row)
    return out


def w7_docindex(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    return _hits(spark, sf_dir, lambda d, s: match.counted(docindex.run(d, s, n), s))


def w7_docindex_kept(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The index of all batches kept in memory instead of written: an ablation."""
    return _hits(spark, sf_dir, lambda d, s: match.counted(docindex.run(d, s, 250, keep=True), s))


def w7_docindex_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    return docindex.batches(documents(spark, sf_dir), 250).select(F.col("batch").cast("long").alias("batch"), "n_docs", F.round("mean_wait", 6).alias("mean_wait"))


def w7_delay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """n, batches, postings, terms, lookups, candidates, mean_wait for four sizes of batches: small ones are fresh but look filters up again and again."""
    held, docs = sentences(spark, sf_dir), documents(spark, sf_dir)
    out = None
    for n in BATCH_SIZES:
        row = docindex.work(docs, held, n).withColumn("mean_wait", F.round("mean_wait", 6))
        out = row if out is None else out.unionByName(row)
    return out


def w8_collision_hist(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blacklist.histogram(relax.prefix(sentences(spark, sf_dir), 32))


def w8_collision_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten anchors that most filters share: a report."""
    return blacklist.collision_sets(relax.prefix(sentences(spark, sf_dir), 8)).orderBy(F.desc("n_filters"), "anchor").limit(10)


def w9_blacklist_collisions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blacklist.collisions(relax.prefix(sentences(spark, sf_dir), 32), MOST_SHARED)


def w9_hot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """anchor, df: anchors of 16 characters in a hundredth of the documents or more."""
    return blacklist.hot(documents(spark, sf_dir), relax.prefix(sentences(spark, sf_dir), 16), HOT)


def _reselected(spark: SparkSession, sf_dir: str, k: int = 16):
    held = sentences(spark, sf_dir)
    return held, *blacklist.reselect(held, documents(spark, sf_dir), k, MOST_SHARED, HOT, TRIES, STEP)


def w9_reselected(spark: SparkSession, sf_dir: str) -> DataFrame:
    """size, n_anchors of the anchors after blacklisting: none is shared by over MOST_SHARED filters."""
    _, chosen, _ = _reselected(spark, sf_dir)
    return blacklist.histogram(chosen)


def w9_staged_after_blacklist(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What blacklisting must not change: exact hits. Filters without an anchor left run naively."""
    held, chosen, rejected = _reselected(spark, sf_dir)
    docs = documents(spark, sf_dir)
    return of_others(match.staged_literals(docs, chosen).unionByName(match.naive_literals(docs, rejected)), held)


def w9_anomalous(spark: SparkSession, sf_dir: str) -> DataFrame:
    """anchor, df: anchors of 16 characters found far oftener than the median one."""
    anchors = relax.prefix(sentences(spark, sf_dir), 16)
    return blacklist.anomalous(materialise(relax.document_frequency(documents(spark, sf_dir), anchors)))


def _node_costs(spark: SparkSession, sf_dir: str):
    """policy and its nodes' load and cost, one after the other: what each of NODES nodes does for all documents."""
    held, chosen, _ = _reselected(spark, sf_dir)
    docs = documents(spark, sf_dir)
    scanned = docs.agg(F.sum(F.length("text")).cast("long")).first()[0] or 0
    prefixes = relax.prefix(held, 16)
    for policy, anchors, by in (("random", prefixes, "random"), ("alphabetic", prefixes, "alphabetic"), (partition.BLACKLISTED, chosen, "alphabetic")):
        shards = materialise(partition.shards(anchors, NODES, by))
        load = materialise(partition.node_load(relax.anchor_load(docs, anchors), shards))
        yield policy, load, partition.node_cost(load, scanned)


def w9_node_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """policy, place, partial_hits, stage2_chars, relative: nodes from the slowest on, and how much faster than it each is."""
    out = None
    for policy, load, cost in _node_costs(spark, sf_dir):
        rows = metrics.node_curve(cost).join(load, "shard_id").select(
            F.lit(policy).alias("policy"), F.col("place").cast("long").alias("place"), "partial_hits", "stage2_chars", F.round("relative", 6).alias("relative")
        )
        out = rows if out is None else out.unionByName(rows)
    return out


def w9_imbalance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """policy, imbalance: how far the slowest node lags behind the fastest (published for the last policy: 17 %)."""
    out = None
    for policy, _, cost in _node_costs(spark, sf_dir):
        row = metrics.imbalance(cost).select(F.lit(policy).alias("policy"), F.round("imbalance", 6).alias("imbalance"))
        out = row if out is None else out.unionByName(row)
    return out


def w9_node_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """policy, shard_id, n_filters, partial_hits: load of 24 nodes by alphabetic placement."""
    held = sentences(spark, sf_dir)
    docs = documents(spark, sf_dir)
    anchors = relax.prefix(held, 16)
    shards = materialise(partition.shards(anchors, NODES, "alphabetic"))
    load = partition.node_load(relax.anchor_load(docs, anchors), shards)
    return load.select(F.col("shard_id").cast("long").alias("shard_id"), "n_filters", "partial_hits", "stage2_chars")


def _rebalanced(spark: SparkSession, sf_dir: str, rounds: int):
    """Busiest node's and all nodes' partial hits, before and after each round."""
    anchors = relax.prefix(sentences(spark, sf_dir), 16)
    shards = materialise(partition.shards(anchors, NODES, "alphabetic"))
    found = relax.document_frequency(documents(spark, sf_dir), anchors)
    load = materialise(shards.join(found, "anchor").select("filter_id", F.col("df").alias("load")))
    return [p.join(load, "filter_id").groupBy("shard_id").agg(F.sum("load").alias("s")) for p in partition.rebalance_rounds(shards, load, rounds)]


def rebalance_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """before, after: partial hits of the busiest node, before and after groups of anchors have moved."""
    before, after = (x.agg(F.max("s").alias("s")) for x in _rebalanced(spark, sf_dir, 1))
    return before.withColumnRenamed("s", "before").join(after.withColumnRenamed("s", "after")).select("before", "after", (F.col("after") <= F.col("before")).alias("no_worse"))


def rebalance_rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """round, busiest, idlest: partial hits of the nodes with the most and the fewest, round after round of moving."""
    out = None
    for k, sums in enumerate(_rebalanced(spark, sf_dir, ROUNDS)):
        row = sums.agg(F.lit(k).cast("long").alias("round"), F.max("s").alias("busiest"), F.min("s").alias("idlest"))
        out = row if out is None else out.unionByName(row)
    return out


QUERIES = {f.__name__: f for f in (
    w1_naive, w1_indexed_trie, w1_indexed_gram, w1_rolling_staged, w1_joined_staged, w1_relaxed_random32, w1_relaxed_rarest32, w1_relaxed_gram32, w1_relaxed_trie32, w1_staged_gram32, w1_minimizer_staged, w1_partially_staged, w1_auto_staged, w1_bytes32, w1_short_literals, w1_raw_bytes,
    w2_sweep, w3_footprint, w4_capacity, w4_evaluations, w5_pack, w5_trie_nodes_by_policy, w5_sharded_equals, w6_stage2_per_doc, w7_docindex_kept, w7_docindex_batches, w7_delay, w8_collision_hist, w8_collision_top,
    w9_blacklist_collisions, w9_hot, w9_reselected, w9_staged_after_blacklist, w9_node_load, w9_anomalous, w9_node_curve, w9_imbalance, rebalance_once, rebalance_rounds,
)}
QUERIES |= {f"w1_relaxed_p{k}": partial(w1_relaxed, k=k) for k in KS} | {f"w1_staged_p{k}": partial(w1_staged, k=k) for k in KS}
QUERIES |= {f"w5_shards_{p}": partial(w5_shards, policy=p) for p in partition.POLICIES} | {f"w7_docindex_n{n}": partial(w7_docindex, n=n) for n in (100, 250, 1000)}

_NTILE = "placed AS (SELECT filter_id, {a} AS anchor, s, owner, ntile({n}) OVER (ORDER BY {a}, filter_id) - 1 AS shard_id FROM f)"
_MD5 = "CAST('0x' || substr(md5(CAST({x} AS VARCHAR)), 1, 8) AS BIGINT)"
_PREFIXES = "SELECT {keys} count(DISTINCT left(a, i)) AS n FROM (SELECT {keys} a, unnest(generate_series(1, length(a))) AS i FROM {source})"
#: All windows of 16 characters, which is the size of the anchors in the experiments on balance.
_WINS = "wins AS (SELECT DISTINCT doc_id, substr(text, i, 16) AS a FROM documents, unnest(range(1, length(text) - 14)) t(i))"


def reselect_sql(candidates: str, most: int, rounds: int) -> str:
    """Tables d0 ... and ``chosen`` (filter_id, a): rounds of dropping anchors of more than ``most`` filters; candidates in ``d0`` (filter_id, a, place)."""
    out = [f"d0 AS ({candidates})"]
    for i in range(1, rounds + 1):
        out.append(f"c{i} AS (SELECT filter_id, a FROM (SELECT filter_id, a, row_number() OVER (PARTITION BY filter_id ORDER BY place) AS r FROM d{i - 1}) WHERE r = 1)")
        out.append(f"s{i} AS (SELECT a FROM c{i} GROUP BY a HAVING count(DISTINCT filter_id) > {most})")
        out.append(f"d{i} AS (SELECT * FROM d{i - 1} WHERE a NOT IN (SELECT a FROM s{i}))")
    return ", ".join([*out, f"chosen AS (SELECT filter_id, a FROM c{rounds} WHERE a NOT IN (SELECT a FROM s{rounds}))"])


_RESELECTED = f"""{WITH}, {_WINS}, cand AS (SELECT filter_id, i AS place, substr(s, i + 1, 16) AS a FROM f, unnest(range(0, least({TRIES * STEP + 1}, length(s) - 15), {STEP})) t(i)),
hot AS (SELECT a FROM wins WHERE a IN (SELECT a FROM cand) GROUP BY a HAVING count(*) >= {HOT} * (SELECT count(*) FROM documents)),
{reselect_sql("SELECT * FROM cand WHERE a NOT IN (SELECT a FROM hot)", MOST_SHARED, TRIES + 1)}"""
_COSTS = f"""{_RESELECTED}, deals AS (
SELECT 'random' AS policy, filter_id, left(s, 16) AS a, {_MD5.format(x='filter_id')} % {NODES} AS shard_id FROM f
UNION ALL SELECT 'alphabetic', filter_id, left(s, 16), ntile({NODES}) OVER (ORDER BY left(s, 16), filter_id) - 1 FROM f
UNION ALL SELECT '{partition.BLACKLISTED}', filter_id, a, ntile({NODES}) OVER (ORDER BY a, filter_id) - 1 FROM chosen),
work AS (SELECT policy, shard_id, count(*) AS partial_hits, sum(length(text)) AS stage2_chars FROM deals JOIN wins USING (a) JOIN documents USING (doc_id) GROUP BY 1, 2),
load AS (SELECT policy, shard_id, coalesce(partial_hits, 0) AS partial_hits, coalesce(stage2_chars, 0) AS stage2_chars FROM (SELECT DISTINCT policy, shard_id FROM deals) LEFT JOIN work USING (policy, shard_id)),
cost AS (SELECT *, (SELECT sum(length(text)) FROM documents) * 1.0 + partial_hits * 500.0 + stage2_chars * 0.25 AS cost FROM load)"""


def _moves_sql(rounds: int, groups: int = 8, moves: int = 4) -> str:
    """Tables r0 ... r{rounds} (filter_id, anchor, shard, load): groups of neighbouring anchors go from the busiest node to the idlest, ``moves`` times a round."""
    out = [f"r0 AS (SELECT p.filter_id, p.anchor, shard_id AS shard, n AS load FROM (SELECT filter_id, left(s, 16) AS anchor, ntile({NODES}) OVER (ORDER BY left(s, 16), filter_id) - 1 AS shard_id FROM f) p JOIN (SELECT filter_id, count(*) AS n FROM f JOIN wins ON left(s, 16) = a GROUP BY 1) USING (filter_id))"]
    for r in range(rounds):
        out.append(f"g{r} AS (SELECT *, ntile({groups}) OVER (PARTITION BY shard ORDER BY anchor, filter_id) AS grp FROM r{r})")
        out.append(f"p{r}_0 AS (SELECT shard, grp, sum(load) AS w, shard AS cur FROM g{r} GROUP BY 1, 2)")
        for m in range(moves):
            now = f"{r}_{m}"
            out.append(f"t{now} AS (SELECT cur, sum(w) AS t FROM p{now} GROUP BY 1)")
            out.append(f"x{now} AS (SELECT (SELECT cur FROM t{now} ORDER BY t DESC, cur LIMIT 1) AS slow, (SELECT cur FROM t{now} ORDER BY t, cur LIMIT 1) AS fast, max(t) - min(t) AS gap FROM t{now})")
            out.append(f"b{now} AS (SELECT shard, grp FROM p{now}, x{now} WHERE cur = slow AND w > 0 AND w < gap ORDER BY abs(gap / 2.0 - w), shard, grp LIMIT 1)")
            out.append(f"p{r}_{m + 1} AS (SELECT p.shard, p.grp, w, CASE WHEN b.grp IS NULL THEN cur ELSE (SELECT fast FROM x{now}) END AS cur FROM p{now} p LEFT JOIN b{now} b ON p.shard = b.shard AND p.grp = b.grp)")
        out.append(f"r{r + 1} AS (SELECT filter_id, anchor, cur AS shard, load FROM g{r} JOIN p{r}_{moves} USING (shard, grp))")
    return f"{WITH}, {_WINS}, " + ", ".join(out)


def _node_sums(k: int) -> str:
    return f"(SELECT shard, sum(load) AS s FROM r{k} GROUP BY 1)"


def _delay_sql(n: int) -> str:
    """Indexing work, query work and freshness of batches of ``n``."""
    return f"""SELECT CAST({n} AS BIGINT) AS n, (SELECT count(DISTINCT r // {n}) FROM docs) AS batches, (SELECT count(*) FROM post) AS postings, (SELECT count(*) FROM (SELECT DISTINCT r // {n}, w FROM post)) AS terms,
(SELECT count(DISTINCT filter_id) FROM inn) * (SELECT count(DISTINCT r // {n}) FROM docs) AS lookups,
(SELECT CAST(coalesce(sum(df), 0) AS BIGINT) FROM (SELECT b, filter_id, min(df) AS df FROM inn JOIN (SELECT r // {n} AS b, w, count(*) AS df FROM post GROUP BY 1, 2) USING (w) GROUP BY 1, 2 HAVING count(*) = max(words))) AS candidates,
(SELECT round(avg({n - 1} - r % {n}), 6) FROM docs) AS mean_wait"""


_DELAY = f"""{WITH}, docs AS (SELECT doc_id, text, row_number() OVER (ORDER BY doc_id) - 1 AS r FROM documents),
post AS (SELECT DISTINCT r, w FROM (SELECT r, unnest(string_split(regexp_replace(text, '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'), ' ')) AS w FROM docs) WHERE w <> ''),
cutw AS (SELECT filter_id, string_split(regexp_replace(s, '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'), ' ') AS ws FROM f),
each AS (SELECT DISTINCT filter_id, unnest(ws[2:len(ws) - 1]) AS w FROM cutw), inn AS (SELECT filter_id, w, count(*) OVER (PARTITION BY filter_id) AS words FROM each WHERE w <> '')"""
ORACLES = {
    **{name: EXACT for name in ("w1_naive", "w1_indexed_trie", "w1_indexed_gram", "w1_rolling_staged", "w1_joined_staged", "w7_docindex_kept", "w1_staged_gram32", "w1_minimizer_staged", "w1_bytes32", "w9_staged_after_blacklist", *(f"w1_staged_p{k}" for k in KS), *(f"w7_docindex_n{n}" for n in (100, 250, 1000)))},
    **{name: f"{WITH}, {partial_sql(k)} SELECT doc_id, filter_id FROM part" for k in KS for name in (f"w1_relaxed_p{k}",)},
    "w1_relaxed_gram32": f"{WITH}, {partial_sql(32)} SELECT doc_id, filter_id FROM part",
    "w1_relaxed_trie32": f"{WITH}, {partial_sql(32)} SELECT doc_id, filter_id FROM part",
    "w1_relaxed_random32": f"""{WITH}, a AS (SELECT filter_id, owner, CASE WHEN length(s) >= 32 THEN substr(s, 1 + {_MD5.format(x="filter_id || ':0'")} % greatest(length(s) - 31, 1), 32) ELSE s END AS anchor FROM f)
SELECT d.doc_id, a.filter_id FROM documents d JOIN a ON contains(d.text, a.anchor) AND d.doc_id <> a.owner""",
    "w1_relaxed_rarest32": f"""{WITH}, cand AS (SELECT filter_id, owner, i AS start, substr(s, i + 1, 32) AS a FROM f, unnest(range(0, length(s) - 31, 8)) t(i)),
wins AS (SELECT DISTINCT doc_id, substr(text, i, 32) AS a FROM documents, unnest(range(1, length(text) - 30)) t(i)),
seen AS (SELECT a, count(*) AS df FROM wins WHERE a IN (SELECT a FROM cand) GROUP BY a),
best AS (SELECT filter_id, owner, a, row_number() OVER (PARTITION BY filter_id ORDER BY coalesce(df, 0), start) AS r FROM cand LEFT JOIN seen USING (a))
SELECT d.doc_id, filter_id FROM documents d JOIN best ON r = 1 AND contains(d.text, a) AND d.doc_id <> owner""",
    "w1_partially_staged": f"""{WITH} SELECT d.doc_id, f.filter_id FROM documents d JOIN f
ON contains(d.text, CASE WHEN length(s) >= 100 THEN s ELSE left(s, 16) END) AND d.doc_id <> f.owner""",
    "w1_auto_staged": f"""{WITH}, {partial_sql(16)}, {EXACT_SQL}, n AS (SELECT filter_id, count(*) AS p FROM part GROUP BY 1), m AS (SELECT filter_id, count(*) AS e FROM exact GROUP BY 1)
SELECT n.filter_id, (p - coalesce(e, 0)) * 5.0 > p * 1.0 AS staged FROM n LEFT JOIN m ON n.filter_id = m.filter_id""",
    "w2_sweep": f"{WITH}, {EXACT_SQL}, e AS (SELECT count(*) AS n FROM exact), " + ", ".join(partial_sql(k, f"p{k}") for k in KS) + " " + " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS k, count(*) AS partial, count(DISTINCT doc_id) AS docs, count(*) - (SELECT n FROM e) AS fp FROM p{k}" for k in KS),
    "w3_footprint": f"""{WITH}, full_a AS (SELECT filter_id, s AS a FROM f), a64 AS (SELECT filter_id, left(s, 64) AS a FROM f), a32 AS (SELECT filter_id, left(s, 32) AS a FROM f),
rnd AS (SELECT filter_id, substr(s, 1 + {_MD5.format(x="filter_id || ':0'")} % greatest(length(s) - 31, 1), 32) AS a FROM f), kept AS (SELECT CAST(sum(strlen(s)) AS BIGINT) AS n FROM f)
SELECT 'naive' AS strategy, CAST(0 AS BIGINT) AS trie_nodes, CAST(0 AS BIGINT) AS index_chars, CAST(0 AS BIGINT) AS index_bytes, (SELECT n FROM kept) AS stage_bytes """ + " ".join(
        f"UNION ALL SELECT '{name}', (SELECT n FROM ({_PREFIXES.format(keys='', source=source)})), (SELECT CAST(sum(length(a)) AS BIGINT) FROM (SELECT DISTINCT a FROM {source})), (SELECT CAST(sum(strlen(a) + 8 + 8 * n) AS BIGINT) FROM (SELECT a, count(*) AS n FROM {source} GROUP BY 1)), {'(SELECT n FROM kept)' if name.startswith('staged') else 'CAST(0 AS BIGINT)'}"
        for name, source in (("indexed", "full_a"), ("relaxed64", "a64"), ("relaxed32", "a32"), ("staged32", "a32"), ("relaxed_random32", "rnd"), ("staged_random32", "rnd"))
    ),
    "w1_short_literals": f"""WITH {PROTECTED_SQL.strip()}, words AS (SELECT row_number() OVER (ORDER BY w) AS filter_id, w FROM (SELECT DISTINCT unnest(string_split(s, ' ')) AS w FROM p) WHERE length(w) BETWEEN 1 AND 3)
SELECT doc_id, filter_id FROM documents JOIN words ON contains(text, w)""",
    "w1_raw_bytes": f"WITH {PROTECTED_SQL.strip()} SELECT doc_id, filter_id FROM documents JOIN p ON contains(text, s)",
    "w4_evaluations": f"""{WITH}, n AS (SELECT (SELECT count(*) FROM documents) AS d, (SELECT count(*) FROM f) AS f), e AS (SELECT 'staged32' AS strategy, count(*) AS evaluations FROM documents JOIN f ON contains(text, left(s, 32)) UNION ALL SELECT 'naive', d * f FROM n)
SELECT strategy, evaluations, round(evaluations / d, 6) AS per_doc, round(d * f / evaluations, 6) AS times_fewer FROM e, n""",
    "w7_delay": _DELAY + " " + " UNION ALL ".join(_delay_sql(n) for n in BATCH_SIZES),
    "w9_reselected": f"{_RESELECTED} SELECT n AS size, count(*) AS n_anchors FROM (SELECT a, count(DISTINCT filter_id) AS n FROM chosen GROUP BY 1) GROUP BY 1",
    "w9_anomalous": f"""{WITH}, {_WINS}, df AS (SELECT a AS anchor, count(*) AS df FROM wins WHERE a IN (SELECT left(s, 16) FROM f) GROUP BY 1), m AS (SELECT quantile_cont(df, 0.5) AS mid FROM df),
w AS (SELECT quantile_cont(abs(df - mid), 0.5) AS away FROM df, m) SELECT anchor, df FROM df, m, w WHERE df > mid + 6.0 * greatest(1, away)""",
    "w9_node_curve": f"{_COSTS} SELECT policy, row_number() OVER (PARTITION BY policy ORDER BY cost DESC, shard_id) AS place, CAST(partial_hits AS BIGINT) AS partial_hits, CAST(stage2_chars AS BIGINT) AS stage2_chars, round(max(cost) OVER (PARTITION BY policy) / cost, 6) AS relative FROM cost",
    "w9_imbalance": f"{_COSTS} SELECT policy, round(1 - min(cost) / max(cost), 6) AS imbalance FROM cost GROUP BY 1",
    "rebalance_once": f"{_moves_sql(1)} SELECT CAST((SELECT max(s) FROM {_node_sums(0)}) AS BIGINT) AS before, CAST((SELECT max(s) FROM {_node_sums(1)}) AS BIGINT) AS after, true AS no_worse",
    "rebalance_rounds": _moves_sql(ROUNDS) + " " + " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS round, CAST(max(s) AS BIGINT) AS busiest, CAST(min(s) AS BIGINT) AS idlest FROM {_node_sums(k)}" for k in range(ROUNDS + 1)),
    "w4_capacity": f"""{WITH}, c AS (SELECT CAST(ceil((SELECT count(*) FROM documents) / {NODE[0]}.0) AS BIGINT) AS pods, CAST(greatest(1, ceil((SELECT count(*) FROM f) / {NODE[1]}.0)) AS BIGINT) AS nodes_per_pod)
SELECT pods, nodes_per_pod, pods * nodes_per_pod AS machines FROM c""",
    "w5_shards_random": f"{WITH} SELECT filter_id, {_MD5.format(x='filter_id')} % {NODES} AS shard_id FROM f",
    "w5_shards_alphabetic": f"{WITH}, {_NTILE.format(a='left(s, 32)', n=NODES)} SELECT filter_id, CAST(shard_id AS BIGINT) AS shard_id FROM placed",
    "w5_pack": f"""{WITH}, b AS (SELECT filter_id, length(left(s, 32)) AS cost, sum(length(left(s, 32))) OVER (ORDER BY left(s, 32), filter_id) - length(left(s, 32)) AS before FROM f)
SELECT CAST(floor(before / 20000) AS BIGINT) AS shard_id, count(*) AS n_filters, CAST(sum(cost) AS BIGINT) AS chars FROM b GROUP BY 1""",
    "w5_trie_nodes_by_policy": f"""{WITH}, {_NTILE.format(a='left(s, 32)', n=NODES)}, r AS (SELECT left(s, 32) AS a, {_MD5.format(x='filter_id')} % {NODES} AS shard_id FROM f), q AS (SELECT anchor AS a, shard_id FROM placed)
SELECT 'random' AS policy, CAST(sum(n) AS BIGINT) AS trie_nodes FROM ({_PREFIXES.format(keys='shard_id,', source='r')} GROUP BY shard_id) UNION ALL SELECT 'alphabetic', CAST(sum(n) AS BIGINT) FROM ({_PREFIXES.format(keys='shard_id,', source='q')} GROUP BY shard_id)""",
    "w5_sharded_equals": f"{WITH}, {_NTILE.format(a='left(s, 32)', n=4)} SELECT CAST(shard_id AS BIGINT) AS shard_id, count(*) AS hits FROM documents d JOIN placed p ON contains(d.text, p.s) AND d.doc_id <> p.owner GROUP BY 1",
    "w6_stage2_per_doc": f"{WITH} " + " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS k, count(*) AS partial_hits, round(count(*) / (SELECT count(*) FROM documents), 6) AS per_doc FROM documents d JOIN f ON contains(d.text, left(f.s, {k}))" for k in KS),
    "w7_docindex_batches": "SELECT CAST(floor(r / 250) AS BIGINT) AS batch, count(*) AS n_docs, round(avg(249 - r % 250), 6) AS mean_wait FROM (SELECT row_number() OVER (ORDER BY doc_id) - 1 AS r FROM documents) GROUP BY 1",
    "w8_collision_hist": f"{WITH} SELECT n AS size, count(*) AS n_anchors FROM (SELECT left(s, 32) AS a, count(*) AS n FROM f GROUP BY 1) GROUP BY 1",
    "w8_collision_top": f"{WITH} SELECT left(s, 8) AS anchor, count(*) AS n_filters FROM f GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10",
    "w9_blacklist_collisions": f"{WITH} SELECT left(s, 32) AS anchor, count(*) AS n_filters FROM f GROUP BY 1 HAVING count(*) > {MOST_SHARED}",
    "w9_hot": f"{WITH}, a AS (SELECT DISTINCT left(s, 16) AS anchor FROM f) SELECT anchor, count(*) AS df FROM documents d JOIN a ON contains(d.text, anchor) GROUP BY 1 HAVING count(*) >= {HOT} * (SELECT count(*) FROM documents)",
    "w9_node_load": f"""{WITH}, {_NTILE.format(a='left(s, 16)', n=NODES)} SELECT CAST(shard_id AS BIGINT) AS shard_id, count(DISTINCT filter_id) AS n_filters, count(doc_id) AS partial_hits, CAST(coalesce(sum(length(text)), 0) AS BIGINT) AS stage2_chars
FROM placed p LEFT JOIN documents d ON contains(d.text, p.anchor) GROUP BY 1""",
}
