"""SimHash near-dedup by pigeonhole blocks (operator 4).

Each text gets a 64-bit fingerprint: bit b is set where more than half of its word
shingles (with repeats) have bit b set in their hash. The distinct fingerprints,
not the documents, are compared: they are cut into BLOCKS blocks, and two that
differ in at most ``distance`` bits agree in some ``BLOCKS - distance`` of them, so
each is filed under every such choice of blocks, fingerprints filed together are
joined, and the Hamming distance decides. A drawer with more than ``drawer``
fingerprints isn't paired off; there, fingerprints within 2 bits share a point one
flip away from both, and all that share a point are within 2 bits of each other,
so each is linked with the smallest of that point. That is exact too, and grows with
the drawer's size instead of its square.

Defined cases: a null text counts as empty; texts without words have fingerprint
zero and are linked like any other; a null id ranks above all others and is reported as
it is, and its text links others like any other; a component of null ids only has a null name; repeated rows and ties get equal fingerprints and one component; texts are
read whole; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from functools import partial
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.llm.packing import fresh, small_batches
from pagesieve.storage import discard, materialise

#: Fixed values of the contract: shingle length, hash seed, largest distance.
SHINGLE, SEED, DISTANCE = 3, 42, 2
BLOCKS, DRAWER = 5, 48


def shingle_hashes(body: bytes, shingle: int = SHINGLE, seed: int = SEED):
    """Hash of every word shingle of UTF-8 ``body``, with repeats; a text of fewer words, or none, is one shingle."""
    import numpy as np
    import xxhash

    words = body.lower().split()  # bytes: A-Z only, and only the ASCII separators
    if len(words) < shingle:
        grams = iter([b" ".join(words)])
        n = 1
    else:
        grams = map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))
        n = len(words) - shingle + 1
    return np.fromiter(map(partial(xxhash.xxh64_intdigest, seed=seed), grams), dtype=np.uint64, count=n)


def simhash(body: bytes, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """Fingerprint of UTF-8 ``body`` as a signed 64-bit integer."""
    return majority(shingle_hashes(body, shingle, seed)) if body.split() else 0


def majority(hashed) -> int:
    """Of each bit whether more than half of the hashes have it, as a signed 64-bit integer."""
    import numpy as np

    n = len(hashed)
    hashed = hashed.astype(">u8").view(np.uint8).reshape(n, 8)
    counts = np.zeros(64, dtype=np.int64)
    for at in range(0, n, 1 << 15):
        counts += np.unpackbits(hashed[at : at + (1 << 15)], axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > n).view(">i8")[0])


def body_of(text_col: str):
    return F.encode(F.coalesce(F.col(text_col).cast("string"), F.lit("")), "UTF-8")


def _fingerprinted(docs: DataFrame, id_col: str, text_col: str, shingle: int, seed: int) -> DataFrame:
    """doc_id, key (64-bit hash of the text), sign (another hash), fp: one row for each row of ``docs``."""
    small_batches(docs.sparkSession)

    def each(batches):
        import pyarrow as pa

        for batch in batches:
            fps = [simhash(b.as_py(), shingle, seed) for b in batch.column(3)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(fps, pa.int64())], ["doc_id", "key", "sign", "fp"])

    rows = docs.select(F.col(id_col).alias("doc_id"), body_of(text_col).alias("body"))
    kind = docs.schema[id_col].dataType.simpleString()
    return rows.select("doc_id", F.xxhash64("body").alias("key"), F.hash("body").alias("sign"), "body").mapInArrow(each, f"doc_id {kind}, key long, sign int, fp long")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """doc_id, fp (long): one row for each row of ``docs``."""
    return _fingerprinted(docs, id_col, text_col, shingle, seed).select("doc_id", "fp")


def masks(blocks: int, distance: int) -> list[int]:
    edges = [round(i * 64 / blocks) for i in range(blocks + 1)]
    parts = [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(blocks)]
    return [sum(chosen) for chosen in combinations(parts, blocks - distance)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(points: DataFrame, distance: int = DISTANCE, blocks: int = BLOCKS, drawer: int = DRAWER) -> DataFrame:
    """``points``: distinct fp with rep. Returns pairs (a, b) of reps, enough to connect all within ``distance``."""
    held = masks(blocks, distance)
    filed = points.select("fp", "rep", F.posexplode(F.array(*(F.col("fp").bitwiseAND(F.lit(_signed(m))) for m in held))).alias("choice", "key"))
    sizes = filed.groupBy("choice", "key").agg(F.count("*").alias("n")).where("n > 1")
    filed = materialise(filed.join(sizes, ["choice", "key"]))
    few = filed.where(F.col("n") <= drawer) if distance == 2 else filed
    left, right = (few.select("choice", "key", F.col("fp").alias(f"fp_{x}"), F.col("rep").alias(x)) for x in "ab")
    near = left.join(right, ["choice", "key"]).where((F.col("fp_a") < F.col("fp_b")) & (F.bit_count(F.col("fp_a").bitwiseXOR(F.col("fp_b"))) <= distance)).select("a", "b")
    if distance != 2:
        return near.distinct()
    many = filed.where(F.col("n") > drawer)
    free = F.array(*(F.array(*(F.lit(_signed(1 << i)) for i in range(64) if not m >> i & 1)) for m in held))
    flips = F.concat(F.array(F.lit(0).cast("long")), F.get(free, F.col("choice")))
    shared = many.select("rep", F.explode(F.transform(flips, lambda f: F.col("fp").bitwiseXOR(f))).alias("point")).distinct()
    least = shared.groupBy("point").agg(F.min("rep").alias("a"), F.count("*").alias("n")).where("n > 1").select("point", "a")
    stars = shared.join(least, "point").where("a < rep").select("a", F.col("rep").alias("b"))
    return near.unionByName(stars).distinct()


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """``edges``: a, b (long). Returns v, label: the smallest vertex that each can reach.

    Every round takes the smallest label next door, then follows that label's own
    label, so the labels of long chains fall in about the logarithm of their length.
    """
    both = materialise(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = materialise(both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m")).select("v", F.least("v", "m").alias("label")))
    written = labels
    for _ in range(most_rounds):
        told = both.join(labels, both["b"] == labels["v"]).groupBy("a").agg(F.min("label").alias("m"))
        lower = labels.join(told, labels["v"] == told["a"], "left").select("v", F.col("label").alias("old"), F.least("label", "m").alias("new"))
        jump = labels.select(F.col("v").alias("_v"), F.col("label").alias("further"))
        after = materialise(lower.join(jump, lower["new"] == jump["_v"], "left").select("v", "old", F.least("new", "further").alias("label")))
        if after.where("label < old").isEmpty():
            return after.select("v", "label")
        discard(written)
        written, labels = after, after.select("v", "label")
    raise RuntimeError(f"labels still fell after {most_rounds} rounds")


def _linked(rows: DataFrame, distance: int, blocks: int, drawer: int) -> DataFrame:
    """fp, label (the smallest fp of the component), rep (the smallest id), n_same. Fingerprints are linked, whatever their ids."""
    points = materialise(rows.groupBy("fp").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n_same")))
    found = components(links(points.select("fp", F.col("fp").alias("rep")), distance, blocks, drawer))
    return points.join(found, points["fp"] == found["v"], "left").select("fp", F.coalesce("label", "fp").alias("label"), "rep", "n_same")


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, seed: int = SEED, distance: int = DISTANCE, blocks: int = BLOCKS, drawer: int = DRAWER) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id, n_same (rows with this fingerprint)."""
    rows = materialise(fingerprints(docs, id_col, text_col, shingle, seed))
    linked = materialise(_linked(rows, distance, blocks, drawer))
    named = linked.join(linked.groupBy("label").agg(F.min("rep").alias("component_id")), "label").select("fp", "component_id", "n_same")
    return rows.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "n_same")


def _survivors(docs: DataFrame, id_col: str, text_col: str, rows: DataFrame) -> DataFrame:
    """Rows of ``docs`` less those of ``rows`` (doc_id, key, label) that another row of their label precedes: smaller id, null last, then smaller key."""
    rank = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")
    least = rows.groupBy("label").agg(F.min(rank).alias("first"))
    other = ~(F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("key") == F.col("first.key")))
    gone = materialise(rows.join(least, "label").where(other).select(F.col("doc_id").alias("_gone"), F.col("key").alias("_key")).distinct())
    key = fresh(docs.columns, "key_of_text")
    keyed = docs.withColumn(key, F.xxhash64(body_of(text_col)))
    stay = keyed.join(gone, (keyed[key] == gone["_key"]) & keyed[id_col].eqNullSafe(gone["_gone"]), "left_anti").drop(key)
    repeated = rows.groupBy("doc_id", "key").count().where("count > 1").limit(1)
    return stay if repeated.isEmpty() else stay.dropDuplicates([id_col, text_col])


def _one_text_each(rows: DataFrame) -> bool:
    """Do all rows differ in key? Raises where two texts share one, which 64 bits make most unlikely."""
    same = rows.groupBy("key").agg(F.count("*").alias("n"), F.min("sign").alias("low"), F.max("sign").alias("high")).where("n > 1")
    found = same.agg(F.count("*").alias("n"), F.count(F.when(F.col("low") != F.col("high"), 1)).alias("clash")).first()
    if found["clash"]:
        raise RuntimeError("two different texts have one 64-bit hash")
    return not found["n"]


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, seed: int = SEED, distance: int = DISTANCE, blocks: int = BLOCKS, drawer: int = DRAWER) -> DataFrame:
    """Of each component the row with the smallest id (null last, then by a hash of the text), with all its columns.

    Rows are told apart by id and text: rows that share an id, or have none, stay unless their own texts are near another's.
    """
    rows = materialise(_fingerprinted(docs, id_col, text_col, shingle, seed))
    _one_text_each(rows)
    return _survivors(docs, id_col, text_col, rows.join(_linked(rows, distance, blocks, drawer).select("fp", "label"), "fp").select("doc_id", "key", "label"))
