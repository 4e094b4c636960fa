"""Near-dedup by SimHash and exact shingle similarity, for the pipeline.

Two texts are near copies if the Jaccard similarity of their sets of five-word shingles is at least
``similarity``. Candidates come first from operator 4: fingerprints of these shingles that it links. As near copies
of 0.8 may lie far more bits apart than blocks can file, every text is also filed under BANDS hashes of ROWS minimum
hashes each: two texts of similarity s share none of them with probability (1 - s^ROWS)^BANDS, 3 in a million at 0.8 and less above.
Every candidate is decided by the sets themselves, so no text goes that isn't a near copy.

Before texts are moved for a candidate of the bands, it has to pass a bound that loses nothing: a text's sketch tells of
SKETCH classes of shingles whether it has an odd number, so two sketches differ in at most as many bits as there are shingles that only one
of the texts has, and those are at most (1 - s) / (1 + s) of the shingles of both. Texts that share a passage, but not 0.8 of their
shingles, are told apart so while drawers are joined. Then only texts that are in a pair are dealt out.

In a drawer of more than ``drawer`` texts not all are paired off: each is compared with the first of them, then with the first
that the links so far leave outside the drawer's largest component, and so on for some rounds; what is still outside is
compared with all. That finds the same groups as all pairs would.

Defined cases: a null text counts as empty; texts without words are alike; a text of fewer words than a shingle
is one shingle; a null id ranks last; rows are told apart by id and text; an empty table gives no rows.
"""

from __future__ import annotations

from functools import partial, reduce
from operator import add

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.llm import simhash
from pagesieve.llm.packing import small_batches
from pagesieve.operators import index
from pagesieve.storage import discard, materialise

SHINGLE, SIMILARITY, DRAWER = 5, 0.8, 48
BANDS, ROWS, STARS = 24, 4, 3
#: Bits of a sketch, a multiple of 64. Keys of texts that are sent to all tasks; of more, a sieve is.
SKETCH, MOST_SENT = 512, 1 << 20


def multipliers(n: int, seed: int):
    """Odd numbers that spread hashes in ``n`` ways, the same for every run."""
    import numpy as np
    import xxhash

    return np.array([xxhash.xxh64_intdigest(f"{seed}:{i}") | 1 for i in range(n)], np.uint64)


def bands(grams, spread, rows: int = ROWS):
    """Hashes of runs of ``rows`` minimum hashes of a set."""
    import numpy as np

    least = np.full(len(spread), ~np.uint64(0))
    for at in range(0, len(grams), 512):
        mixed = grams[at : at + 512, None] * spread[None, :]
        least = np.minimum(least, (mixed ^ (mixed >> np.uint64(32))).min(axis=0))
    out = np.zeros(len(spread) // rows, np.uint64)
    for j in range(rows):
        out = (out ^ least[j::rows]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    # bands are told apart by their number in the low bits
    return ((out & ~np.uint64(31)) | np.arange(len(out), dtype=np.uint64)).view(np.int64)


def sketch(grams):
    """Of each of SKETCH classes whether a set has an odd number of members there, as signed 64-bit integers."""
    import numpy as np

    place = (grams * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - (SKETCH - 1).bit_length())
    odd = np.bincount(place.astype(np.int64), minlength=SKETCH) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def _described(docs: DataFrame, id_col: str, text_col: str, shingle: int, seed: int) -> DataFrame:
    """doc_id, key, sign, fp, n (distinct shingles), bands, sketch: one row for each row of ``docs``."""
    small_batches(docs.sparkSession)

    def each(batches):
        import numpy as np
        import pyarrow as pa

        spread = multipliers(BANDS * ROWS, seed)
        for batch in batches:
            fps, sizes, found, drawn = [], [], [], []
            for body in batch.column(3):
                body = body.as_py()
                hashed = simhash.shingle_hashes(body, shingle, seed)
                grams = np.unique(hashed)
                fps.append(simhash.majority(hashed) if body.split() else 0)
                sizes.append(len(grams))
                found.append(bands(grams, spread))
                drawn.append(sketch(grams))
            lists = [pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * n), pa.array(np.concatenate(x) if x else np.zeros(0, np.int64))) for x, n in ((found, BANDS), (drawn, SKETCH // 64))]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(fps, pa.int64()), pa.array(sizes, pa.int64()), *lists], ["doc_id", "key", "sign", "fp", "n", "bands", "sketch"])

    rows = docs.select(F.col(id_col).alias("doc_id"), simhash.body_of(text_col).alias("body"))
    kind = docs.schema[id_col].dataType.simpleString()
    return rows.select("doc_id", F.xxhash64("body").alias("key"), F.hash("body").alias("sign"), "body").mapInArrow(each, f"doc_id {kind}, key long, sign int, fp long, n long, bands array<long>, sketch array<long>")


def _wanted(texts: DataFrame, pairs: DataFrame) -> DataFrame:
    """Those of ``texts`` whose key is in ``pairs`` (written), and few others, told before anything is dealt."""
    keys = materialise(pairs.select(F.explode(F.array("a", "b")).alias("key")).distinct())
    if keys.count() <= MOST_SENT:
        return texts.join(F.broadcast(keys), "key", "left_semi")
    return index.only(texts.select("key", "body"), "key", keys)


def _alike(pairs: DataFrame, texts: DataFrame, shingle: int, seed: int, similarity: float) -> DataFrame:
    """Those of ``pairs`` (a, b: keys) whose sets reach the similarity."""
    pairs = materialise(pairs)
    texts = _wanted(texts, pairs)

    def each(batches):
        import numpy as np
        import pyarrow as pa

        made = partial(simhash.shingle_hashes, shingle=shingle, seed=seed)
        known, grams = None, None
        for batch in batches:
            good = []
            for a, left, right in zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3), strict=True):
                if a != known:
                    known, grams = a, np.unique(made(left.as_py()))
                other = np.unique(made(right.as_py()))
                both = len(np.intersect1d(grams, other, assume_unique=True))
                good.append(both >= similarity * (len(grams) + len(other) - both) - 1e-9)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(good, pa.bool_()))

    rows = pairs.join(texts.select(F.col("key").alias("b"), F.col("body").alias("right")), "b").join(texts.select(F.col("key").alias("a"), F.col("body").alias("left")), "a")
    return materialise(rows.select("a", "b", "left", "right").mapInArrow(each, "a long, b long"))


def _possible(left: DataFrame, right: DataFrame, sketches: DataFrame, similarity: float) -> DataFrame:
    """Pairs of one drawer whose sizes and sketches allow the similarity and that aren't linked yet."""
    told = sketches.select(F.col("key").alias("_key"), *(F.col("sketch")[i].alias(f"s{i}") for i in range(SKETCH // 64)))
    parts = told.columns[1:]
    l, r = (x.join(told, F.col("key") == F.col("_key")).select(*(F.col(c).alias(f"{c}_{s}") for c in ("band", "key", "n", "label", *parts))) for x, s in ((left, "l"), (right, "r")))
    fits = F.least("n_l", "n_r") >= F.greatest("n_l", "n_r") * F.lit(similarity) - F.lit(1e-6)
    differ = reduce(add, (F.bit_count(F.col(f"{c}_l").bitwiseXOR(F.col(f"{c}_r"))) for c in parts))
    near = differ <= (F.col("n_l") + F.col("n_r")) * F.lit((1 - similarity) / (1 + similarity)) + F.lit(1e-6)
    other = F.col("key_l") < F.col("key_r") if left is right else F.lit(True)
    both = l.join(r, (F.col("band_l") == F.col("band_r")) & (F.col("label_l") != F.col("label_r")) & other & fits & near)
    return both.select(F.least("key_l", "key_r").alias("a"), F.greatest("key_l", "key_r").alias("b")).distinct()


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY, seed: int = simhash.SEED, drawer: int = DRAWER) -> DataFrame:
    """doc_id, key (hash of the text), label: rows of one label are near copies, directly or through others."""
    rows = materialise(_described(docs, id_col, text_col, shingle, seed))
    texts = docs.select(simhash.body_of(text_col).alias("body")).select(F.xxhash64("body").alias("key"), "body")
    once = rows.select("key", "n", "bands", "sketch")
    if not simhash._one_text_each(rows):
        texts, once = materialise(texts.dropDuplicates(["key"])), once.dropDuplicates(["key"])

    filed = once.select("key", "n", F.explode("bands").alias("band"))
    shared = filed.groupBy("band").agg(F.count("*").alias("c"), F.min("key").alias("least")).where("c > 1")
    filed = materialise(filed.join(shared, "band"))
    hot = F.col("c") > drawer

    points = materialise(rows.groupBy("fp").agg(F.min("key").alias("rep")))
    same = rows.join(points, "fp").where("rep != key").select(F.col("rep").alias("a"), F.col("key").alias("b"))
    linked = simhash.links(points).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    stars = filed.where(hot & (F.col("key") != F.col("least"))).select(F.col("least").alias("a"), F.col("key").alias("b"))
    sure = _alike(linked.unionByName(same).unionByName(stars).distinct(), texts, shingle, seed, similarity)

    for _ in range(STARS):
        found = simhash.components(sure)
        placed = materialise(filed.join(found, filed["key"] == found["v"], "left").select("band", "key", "n", "c", F.coalesce("label", "key").alias("label")))
        few, many = placed.where(~hot), placed.where(hot)
        sizes = many.groupBy("band", "label").agg(F.count("*").alias("k")).groupBy("band").agg(F.max(F.struct("k", "label")).alias("main"), F.sum("k").alias("all")).select("band", F.col("main.label").alias("main"), "all")
        rest = materialise(many.join(sizes, "band").where("label != main").drop("main"))
        # once the pairs left are about as few as the texts filed, they are all compared
        left = rest.groupBy("band").agg((F.count("*") * F.max("all")).alias("pairs")).agg(F.sum("pairs")).first()[0] or 0
        if left <= 4 * drawer * max(1, rest.count()):
            break
        centres = rest.groupBy("band").agg(F.min("key").alias("centre"))
        told = many.join(centres, "band").where("key != centre").select(F.least("centre", "key").alias("a"), F.greatest("centre", "key").alias("b")).distinct()
        sure = sure.unionByName(_alike(told, texts, shingle, seed, similarity))
    pairs = _possible(few, few, once, similarity).unionByName(_possible(rest, many, once, similarity)).distinct()
    found = simhash.components(sure.unionByName(_alike(pairs, texts, shingle, seed, similarity)))
    discard(filed)
    return rows.join(found, rows["key"] == found["v"], "left").select("doc_id", "key", F.coalesce("label", "key").alias("label"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """Of each group of near copies the row with the smallest id, with all its columns."""
    return simhash._survivors(docs, id_col, text_col, materialise(groups(docs, id_col, text_col, **how)))
