"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Every query is run whole, its rows written nowhere; fixtures are made before the clock starts, as the
filters of a running service are in memory when documents come. ``docs_per_s`` tells the rate of the main strategies.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
#: The naive loop is timed on this many documents only, as it takes time for each filter and document.
NAIVE_DOCS = 100
KS = (8, 16, 24, 32, 64)
#: Crawl rate of the published configuration, and documents a batch of the document index.
CRAWL_DOCS_PER_S, BATCHES = 100_000, (500, 1000, 2500, 10_000)
#: The stream is all documents so many times over, so that the rate isn't that of starting a job.
REPEATS = 5


def timed(make, again: int = 2) -> float:
    """Best of ``again`` runs after the first, which compiles code."""
    best = float("inf")
    for _ in range(again):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        best = min(best, time.perf_counter() - began)
    return best


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "16g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.files.maxPartitionBytes", "4m").config("spark.sql.files.openCostInBytes", "64k").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from pagesieve.operators import blacklist, docindex, match, metrics, partition, relax, rolling
    from pagesieve.operators.trie import node_counts
    from pagesieve.storage import materialise
    from pagesieve.workloads import apps, fixtures

    held = materialise(fixtures.sentences(spark, SF_DIR))
    docs = materialise(fixtures.documents(spark, SF_DIR).repartition(4 * int(CPUS))).cache()
    n_docs, n_filters = docs.count(), held.count()
    anchors = {k: materialise(relax.prefix(held, k, short="tier")) for k in KS}
    protected = materialise(relax.prefix(fixtures.protected(spark, SF_DIR), 32, short="tier"))
    names = materialise(apps.patterns_as_filters(apps.names(spark, SF_DIR)))
    few = docs.orderBy("doc_id").limit(NAIVE_DOCS).repartition(int(CPUS)).cache()
    few.count()
    many = docs.select("*", F.explode(F.sequence(F.lit(0), F.lit(REPEATS - 1))).alias("_copy")).select((F.col("doc_id") * REPEATS + F.col("_copy")).alias("doc_id"), "text").cache()
    many.count()
    began = time.perf_counter()
    ready = {k: rolling.prepare(a, verify=True) for k, a in anchors.items()}
    prepared_s = time.perf_counter() - began
    loose, copies = rolling.prepare(anchors[32]), rolling.prepare(protected, verify=True)
    runs = {
        "w1_staged_p32": lambda: rolling.hits(docs, ready[32]),
        "w1_staged_p32_stream": lambda: rolling.hits(many, ready[32]),
        "w1_relaxed_p32_stream": lambda: rolling.hits(many, loose),
        **{f"w1_staged_p{k}": lambda k=k: rolling.hits(docs, ready[k]) for k in KS if k != 32},
        "w1_staged_gram32": lambda: match.staged_literals(docs, anchors[32], engine="gram"),
        "w1_minimizer_staged": lambda: match.minimizer(docs, held),
        **{f"w7_docindex_n{n}": lambda n=n: docindex.run(docs, held, n) for n in BATCHES},
        "w1_joined32": lambda: match.staged_literals(docs, anchors[32], engine="joined"),
        "w11_copies_stream": lambda: rolling.hits(many, copies),
        "w10_names_staged": lambda: match.staged(docs, relax.longest(relax.literals(names), 32), names),
        "w5_trie_nodes": lambda: node_counts(partition.shards(anchors[32], 24, "alphabetic"), "shard_id"),
        "w8_collision_hist": lambda: blacklist.histogram(anchors[32]),
        f"w1_naive_{NAIVE_DOCS}_docs": lambda: match.naive_literals(few, held),
    }
    took = {}
    for name, make in runs.items():
        took[name] = round(timed(make, 1 if "naive" in name or "docindex" in name else 3), 3)
    rate = {k: round((NAIVE_DOCS if "naive" in k else n_docs * (REPEATS if "stream" in k else 1)) / v, 1) for k, v in took.items() if k.startswith(("w1", "w7", "w10", "w11"))}
    # what stage two has to evaluate at each anchor size, and the rate at that load
    load = {k: match.relaxed(docs, anchors[k]).count() / n_docs for k in KS}
    curve = {f"p{k}": {"stage2_per_doc": round(load[k], 1), "docs_per_s": rate[f"w1_staged_p{k}"]} for k in KS}
    # machines for the crawl rate and all filters here, each holding them all
    nodes = {name: metrics.capacity(n_filters, CRAWL_DOCS_PER_S, rate[key], n_filters)["pods"] for name, key in (("naive", f"w1_naive_{NAIVE_DOCS}_docs"), ("staged", "w1_staged_p32_stream"))}
    # how old a match is when documents come at the crawl rate of one machine and wait for their batch
    came = rate["w1_staged_p32_stream"]
    fresh = {f"n{n}": {k: round(v, 3) for k, v in metrics.docindex_delay(n, came, 0.0, took[f"w7_docindex_n{n}"] * min(n, n_docs) / n_docs).items()} for n in BATCHES}
    print(json.dumps({"nodes_for_crawl": nodes, "stage2_curve": curve, "docindex_delay_s": fresh, "metric": "total of headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR, "docs": n_docs, "filters": n_filters, "docs_per_s": rate, "index_build_s": round(prepared_s, 3)}))
    spark.stop()


if __name__ == "__main__":
    main()
