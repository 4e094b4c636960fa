"""Exact dedup by deterministic block naming (operator 8), with DataFrame functions only.

A text is cut into blocks of ``block_bytes`` bytes. Every distinct block gets an
integer name; then adjacent names are paired and the pairs named, level by level,
until one name is left. Two texts are equal exactly when they took the same number
of levels and end in the same name.

A name is the pair (bucket, ordinal): the bucket is the 64-bit hash that deals the
block, the ordinal its rank among the *different* blocks of that bucket in sorted
order. Names depend on the content alone, so lost tasks recompute the same ones,
and no two contents share one: the blocks themselves are brought together and
compared. Only the blocks with ordinal above zero have to be looked up again, so
the text is shuffled once, after equal blocks have been merged within each task.

Defined cases: a null text counts as empty and equals an empty one; rows with a null
id take part, and a null id ranks below all others; of identical rows with one id
exactly one is kept; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagesieve.llm.packing import fresh, small_batches
from pagesieve.storage import materialise

BLOCK_BYTES = 4096
NO_SIBLING = (-1, -1)


def _bucket(key: Column, hash_bits: int) -> Column:
    hashed = F.xxhash64(key)
    return hashed if hash_bits >= 64 else hashed.bitwiseAND(F.lit((1 << hash_bits) - 1).cast("long"))


def _later_names(keys: DataFrame, hash_bits: int) -> DataFrame | None:
    """(bucket, key, ordinal) of the keys whose ordinal isn't zero; None if there are none."""
    distinct = keys.select(_bucket(F.col("key"), hash_bits).alias("bucket"), "key").distinct()
    shared = distinct.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").select("bucket")
    if hash_bits >= 64:
        shared = materialise(shared)
        if shared.isEmpty():
            return None
    ranked = distinct.join(shared, "bucket").withColumn("ordinal", F.row_number().over(Window.partitionBy("bucket").orderBy("key")) - 1)
    return materialise(ranked.where("ordinal > 0"))


def _names(rows: DataFrame, hash_bits: int) -> DataFrame:
    """``rows``: rid, keys (array) and more. Replaces keys by names: array<struct<bucket, ordinal>>."""
    later = _later_names(rows.select(F.explode("keys").alias("key")), hash_bits)
    first = F.transform("keys", lambda k: F.struct(_bucket(k, hash_bits).alias("bucket"), F.lit(0).alias("ordinal")))
    if later is None:
        return rows.withColumn("names", first).drop("keys")
    rows = materialise(rows)  # the same rid on both sides of the join
    found = rows.select("rid", F.posexplode("keys").alias("pos", "key")).withColumn("bucket", _bucket(F.col("key"), hash_bits)).join(later, ["bucket", "key"])
    found = found.groupBy("rid").agg(F.map_from_entries(F.collect_list(F.struct("pos", "ordinal"))).alias("later"))
    fixed = F.transform("names", lambda n, i: F.struct(n["bucket"].alias("bucket"), F.coalesce(F.try_element_at("later", i), n["ordinal"]).alias("ordinal")))
    return rows.withColumn("names", first).drop("keys").join(found, "rid", "left").withColumn("names", fixed).drop("later")


def identities(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = BLOCK_BYTES, hash_bits: int = 64) -> DataFrame:
    """rid, doc_id, text_sha256, levels, bucket, ordinal: one row for each row of ``docs``.

    ``hash_bits`` below 64 makes buckets collide, for tests of the ordinals.
    """
    small_batches(docs.sparkSession)
    body = F.encode(F.coalesce(F.col(text_col).cast("string"), F.lit("")), "UTF-8")
    n = F.greatest(F.lit(1), F.ceil(F.octet_length("body") / F.lit(block_bytes))).cast("int")
    cut = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.substring(F.col("body"), i * block_bytes + 1, F.lit(block_bytes)))
    base = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).alias("doc_id"), body.alias("body"))
    base = base.select("rid", "doc_id", F.sha2("body", 256).alias("text_sha256"), F.lit(0).alias("levels"), cut.alias("keys"))
    rows = materialise(_names(base, hash_bits))
    done = None
    level = 0
    while True:
        name = F.col("names")[0]
        ended = rows.where("size(names) = 1").select("rid", "doc_id", "text_sha256", "levels", name["bucket"].alias("bucket"), name["ordinal"].alias("ordinal"))
        done = ended if done is None else done.unionByName(ended)
        rows = rows.where("size(names) > 1")
        if rows.isEmpty():
            return done
        level += 1
        absent = F.struct(F.lit(NO_SIBLING[0]).cast("long").alias("bucket"), F.lit(NO_SIBLING[1]).alias("ordinal"))
        pairs = F.transform(
            F.sequence(F.lit(0), F.floor((F.size("names") - 1) / 2).cast("int")),
            lambda i: F.struct(F.get("names", i * 2).alias("left"), F.coalesce(F.get("names", i * 2 + 1), absent).alias("right")),
        )
        rows = materialise(_names(rows.withColumn("keys", pairs).drop("names").withColumn("levels", F.lit(level)), hash_bits))


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = BLOCK_BYTES, hash_bits: int = 64) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: of equal texts the row with the largest id stays."""
    rows = identities(docs, id_col, text_col, block_bytes, hash_bits)
    key = ["levels", "bucket", "ordinal"]
    # written, so that the join below deals both sides itself and can split a large group
    groups = materialise(rows.groupBy(*key).agg(F.max(F.struct("doc_id", "rid")).alias("last"), F.count("*").alias("group_size")))
    return rows.join(groups, key).select(
        "doc_id", F.col("last.doc_id").alias("keep_id"), "group_size", (F.col("rid") == F.col("last.rid")).alias("kept"), "text_sha256"
    )


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    kept = materialise(exact_groups(docs, id_col, text_col).where("kept").select("doc_id", "text_sha256").distinct())
    sign = fresh(docs.columns, "text_sha256")
    keyed = docs.withColumn(sign, F.sha2(F.encode(F.coalesce(F.col(text_col), F.lit("")), "UTF-8"), 256))
    stay = keyed.join(kept, keyed[id_col].eqNullSafe(kept["doc_id"]) & (keyed[sign] == kept["text_sha256"]), "left_semi").drop(sign)
    repeated = docs.groupBy(id_col).count().where("count > 1").limit(1)
    return stay if repeated.isEmpty() else stay.dropDuplicates([id_col, text_col])
