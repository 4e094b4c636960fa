"""Indexes on filters as joins, one for each kind of operator.

Substrings meet as equal windows, equal values as equal keys, thresholds and intervals as equal buckets
of the number line with the exact comparison left for the edge. All are equi-joins: small indexes are
broadcast by their size, large ones are shuffled, and no plan pairs every document with every filter.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagesieve.model import attributes
from pagesieve.operators.rolling import _groups, codes_of, doublings, hashes_of, joined_hashes, window_hashes
from pagesieve.operators.stage import as_number
from pagesieve.storage import Shared, small_batches

#: A sieve has 2 ** PIECES pieces, each made by one task, and at most 2 ** MOST_BITS bits; PROBES of them stand for a hash, from stretches that begin APART bits after one another.
PIECES, MOST_BITS, PROBES, APART = 6, 29, 3, 11
#: Hashes whose places a task packs at once.
PACKED = 1 << 18
#: Characters from the start of an anchor on that a hit must share with the literal before any text is moved for it.
AHEAD = (32, 64)


def sizes_of(anchors: DataFrame) -> list[int]:
    return sorted(r["k"] for r in anchors.select("k").distinct().collect())


class Sieve:
    """PROBES bits for each of many 64-bit hashes: what lacks one of its bits is in no index, and needn't be sent anywhere."""

    def __init__(self, bits: int, held):
        self.bits, self.held = bits, held

    def passed(self, hashes):
        """Positions of the ``hashes`` (uint64) whose bits are all set."""
        import numpy as np

        found = None
        for probe in range(PROBES):
            at = place_of(hashes if found is None else hashes[found], self.bits, probe)
            there = np.flatnonzero(self.held[(at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8) & 1)
            found = there if found is None else found[there]
        return found


def place_of(hashes, bits: int, probe: int):
    """The bit of a sieve of 2 ** ``bits`` that a hash (uint64) has at one of its probes."""
    import numpy as np

    return (hashes << np.uint64(APART * probe)) >> np.uint64(64 - bits)


def sieve_of(keys: DataFrame) -> Shared:
    """``keys``: one column of hashes (long). The bits are put together in tasks; the driver sees nothing else."""
    import numpy as np

    bits = max(PIECES + 10, min(MOST_BITS, keys.count().bit_length() + 5))
    low = bits - PIECES

    def packed(batches):
        """piece, at: the different places in each piece, laid end to end."""
        import numpy as np
        import pyarrow as pa

        def made(hashes):
            places = np.unique(np.concatenate([place_of(hashes, bits, probe) for probe in range(PROBES)]))
            pieces, starts = np.unique(places >> np.uint64(low), return_index=True)
            each = np.split((places & np.uint64((1 << low) - 1)).astype(np.uint32), starts[1:])
            return pa.RecordBatch.from_arrays([pa.array(pieces.astype(np.int32)), pa.array([x.tobytes() for x in each], pa.binary())], ["piece", "at"])

        held, n = [], 0
        for batch in batches:
            held.append(batch.column(0).to_numpy().view(np.uint64))
            n += len(held[-1])
            if n >= PACKED:
                yield made(np.concatenate(held))
                held, n = [], 0
        if n:
            yield made(np.concatenate(held))

    def piece(group):
        import numpy as np
        import pyarrow as pa

        held = np.zeros(1 << (low - 3), np.uint8)
        for places in group.column(1):
            at = np.frombuffer(places.as_py(), np.uint32)
            for bit in range(8):
                held[at[at & 7 == bit] >> 3] |= np.uint8(1 << bit)
        return pa.table({"piece": group.column(0)[:1].cast(pa.int32()), "held": pa.array([held.tobytes()], pa.binary())})

    held = np.zeros(1 << (bits - 3), np.uint8)
    for row in keys.mapInArrow(packed, "piece int, at binary").groupBy("piece").applyInArrow(piece, "piece int, held binary").toArrow().to_pylist():
        held[row["piece"] << (low - 3) : (row["piece"] + 1) << (low - 3)] = np.frombuffer(row["held"], np.uint8)
    return Shared(keys.sparkSession, Sieve(bits, held))


def only(rows: DataFrame, key: str, wanted: DataFrame) -> DataFrame:
    """``rows`` without nearly all of those whose ``key`` isn't among that of ``wanted``, which has been written; nothing is shuffled but the bits of a sieve."""
    sieve = sieve_of(wanted.select(F.xxhash64(key).alias("hash")).distinct())

    def each(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            yield batch.select(names).take(pa.array(sieve.value.passed(batch.column(len(names)).to_numpy().view(np.uint64))))

    small_batches(rows.sparkSession)
    names = rows.columns
    return rows.select("*", F.xxhash64(key).alias("_hash")).mapInArrow(each, rows.schema)


def anchor_hashes(anchors: DataFrame, k: int | None = None) -> DataFrame:
    """hash of each of the ``anchors``, which all have k characters, or as many as their column k says."""

    def each(batches):
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        for batch in batches:
            texts = batch.column(0).cast(pa.large_string())
            sizes = pc.utf8_length(texts)
            for size in pc.unique(sizes).to_pylist() if k is None else [k]:
                mine = texts if k is not None else texts.filter(pc.equal(sizes, size))
                yield pa.RecordBatch.from_arrays([pa.array(hashes_of(mine, size).astype(np.int64))], ["hash"])

    return anchors.select("anchor").mapInArrow(each, "hash long")


def sifted_windows(docs: DataFrame, attr: str, k: int, sieve: Shared) -> DataFrame:
    """doc_id, gram: the different k-character windows of each text that pass the sieve."""
    return sifted_sizes(docs, attr, {k: sieve}).select("doc_id", "gram")


def sifted_sizes(docs: DataFrame, attr: str, sieves: dict[int, Shared], ahead: int = 0) -> DataFrame:
    """doc_id, gram, chars (of the text): the different windows of each text, of k characters for each size k of ``sieves``, that pass the sieve of their size.

    With ``ahead`` also k and seen, so many characters from the window's start on (fewer at the text's end), and rows differ by those."""

    def each(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            base = 0
            for texts in _groups(batch.column(1).to_pylist()):
                whole, ids, grams, seen, lengths = "".join(texts), [], [], [], []
                parts, sizes = doublings(codes_of(whole), max(sieves)), np.array([len(t) for t in texts])
                ends = np.cumsum(sizes)
                for k, sieve in sieves.items():
                    if len(whole) < k:
                        continue
                    at = sieve.value.passed(joined_hashes(parts, k))
                    doc = np.searchsorted(ends, at, side="right")
                    stop = np.minimum(at + max(k, ahead), ends[doc])
                    inside = at + k <= ends[doc]
                    found = {(d, whole[i:j]) for d, i, j in zip(doc[inside].tolist(), at[inside].tolist(), stop[inside].tolist(), strict=True)}
                    ids += [d for d, _ in found]
                    grams += [g[:k] for _, g in found]
                    if ahead:
                        seen += [g[:ahead] for _, g in found]
                        lengths += [k] * len(found)
                ids = np.array(ids, np.int64)
                columns = [batch.column(0).take(pa.array(base + ids)), pa.array(grams, pa.string()), pa.array(sizes[ids], pa.int64())]
                more = [pa.array(lengths, pa.int32()), pa.array(seen, pa.string())] if ahead else []
                yield pa.RecordBatch.from_arrays(columns + more, ["doc_id", "gram", "chars", *(["k", "seen"] if ahead else [])])
                base += len(texts)

    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", attr).where(F.length(attr) >= min(sieves)).mapInArrow(each, f"doc_id {kind}, gram string, chars long" + ", k int, seen string" * bool(ahead))


def _hashed(seen: Column) -> list[Column]:
    """Hashes of the first AHEAD characters of ``seen``; null where it has fewer."""
    return [F.when(F.length(seen) >= n, F.xxhash64(F.substring(seen, 1, n))).alias(f"_{n}") for n in AHEAD]


def _agreeing(found: DataFrame) -> DataFrame:
    """Hits whose text goes on as the literal does, as far as hashes (``_hashed``, those of the literal with a prefix l) tell; none that has the literal is lost."""
    for n in AHEAD:
        found = found.where((F.col(f"l_{n}").isNull()) | (F.col(f"l_{n}") == F.col(f"_{n}")))
    return found.drop(*(f"{side}_{n}" for n in AHEAD for side in ("", "l")))


def _filed(docs: DataFrame, anchors: DataFrame, attr: str, sizes: list[int] | None, ahead: bool) -> DataFrame | None:
    """doc_id, owners (filter_id, not_in if there is one, and hashes of the literal if ``ahead``): different windows of a text that are an anchor, all sizes in one pass.

    Windows that are no anchor's are nearly all held back by a sieve before they become rows; the join decides about the rest.
    The filters of an anchor are one row until it is hit, so shared anchors don't multiply windows."""
    sizes = [k for k in (sizes_of(anchors) if sizes is None else sizes) if k > 0]
    if not sizes:
        return None
    mine = anchors.where(F.col("k").isin(sizes))
    sieve = sieve_of(anchor_hashes(mine))
    sent = sifted_sizes(docs, attr, dict.fromkeys(sizes, sieve), max(AHEAD) if ahead else 0)
    # the whole literal decides later, so a hash may stand for the window
    sent = sent.select("doc_id", F.xxhash64("gram").alias("gram"), *_hashed(F.col("seen"))) if ahead else sent.select("doc_id", "gram")
    own = ["not_in"] if "not_in" in anchors.columns else []
    if ahead:
        # where the anchor stands first in the literal; a text with the literal has it there too
        tail = F.substring(F.col("literal"), F.instr("literal", F.col("anchor")), F.lit(max(AHEAD)))
        goes_on = [c.alias(f"l_{n}") for n, c in zip(AHEAD, _hashed(tail), strict=True)]
        mine = mine.select(F.xxhash64("anchor").alias("gram"), "filter_id", *own, *goes_on)
        return _agreeing(sent.join(mine, "gram")).select("doc_id", F.array(F.struct("filter_id", *own)).alias("owners"))
    mine = mine.groupBy(F.col("anchor").alias("gram")).agg(F.collect_set(F.struct("filter_id", *own)).alias("owners"))
    return sent.join(mine, "gram").select("doc_id", "owners")


def gram_hits(docs: DataFrame, anchors: DataFrame, attr: str = "text", sizes: list[int] | None = None, ahead: bool = False) -> DataFrame:
    """doc_id, filter_id: windows of each anchor size joined with the anchors of that size; each pair once.

    ``ahead``: the whole literal (column literal) will be compared, so hits whose text goes on otherwise are left out.
    """
    own, found = "not_in" in anchors.columns, _filed(docs, anchors, attr, sizes, ahead)
    if found is None:
        return docs.select("doc_id", F.lit(None).cast("long").alias("filter_id")).where("false")
    found = found.select("doc_id", F.explode("owners").alias("o"))
    if own:
        found = found.where("o.not_in is null or o.not_in <> doc_id")
    found = found.select("doc_id", "o.filter_id")
    return found if own and not ahead else found.distinct()


def gram_counts(docs: DataFrame, anchors: DataFrame, attr: str = "text") -> DataFrame:
    """doc_id, n: how many filters hit, one row for each document and anchor, where ``gram_hits`` has one for each filter. A filter has one anchor."""
    found, n = _filed(docs, anchors, attr, None, False), F.size("owners")
    if found is None:
        return docs.select("doc_id", F.lit(0).cast("long").alias("n")).where("false")
    if "not_in" in anchors.columns:
        # few documents are one that a filter of the anchor doesn't count
        own = F.size(F.filter("owners", lambda o: o["not_in"].eqNullSafe(F.col("doc_id"))))
        n = n - F.when(F.array_contains("owners.not_in", F.col("doc_id")), own).otherwise(0)
    return found.select("doc_id", n.cast("long").alias("n")).where("n > 0")


def window_minimum_hashes(codes, k: int, w: int):
    """Distinct hashes that are smallest in some run of ``w`` windows of k codes; of a short text those of its one run."""
    import numpy as np

    return np.unique(_minima(window_hashes(codes, k), w)) if len(codes) >= k else np.zeros(0, np.uint64)


def _minima(hashed, w: int):
    """The smallest hash of each run of ``w``."""
    import numpy as np

    if len(hashed) <= w:
        return hashed.min(keepdims=True)
    low, size = hashed, 1
    while size * 2 <= w:
        low, size = np.minimum(low[:-size], low[size:]), size * 2
    return np.minimum(low[: len(hashed) - w + 1], low[w - size :])


def minimizer_hits(docs: DataFrame, literals: DataFrame, k: int = 16, w: int = 16, attr: str = "text") -> DataFrame:
    """doc_id, filter_id: texts send only the smallest hash of every run of w windows, about 2/(w+1) of them, and hashes of the characters that follow.

    ``literals``: filter_id, literal of at least k + w - 1 characters, and not_in if filters have it; a run of w windows of the literal is one of
    any text that has it, so the smallest hash of the literal's first run is sent by every such text, and what follows it is the same. Hits may repeat.
    """

    def first(batches):
        import pyarrow as pa

        for batch in batches:
            keys, tails = [], []
            for x in batch.column(1).to_pylist():
                hashed = window_hashes(codes_of(x[: k + w - 1]), k)
                at = int(hashed.argmin())
                keys.append(int(hashed[at].astype("int64")))
                tails.append(x[at : at + max(AHEAD)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.int64()), pa.array(tails, pa.string()), *batch.columns[2:]], ["filter_id", "gram_hash", "tail", *own])

    def all_of(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            rows, keys, seen = [], [], []
            for row, x in enumerate(batch.column(1).to_pylist()):
                if len(x) < k:
                    continue
                hashed = window_hashes(codes_of(x), k)
                at = sieve.value.passed(hashed)
                # only what is smallest in a run, at each of its places
                at = at[np.isin(hashed[at], _minima(hashed, w))]
                found = {(h, x[i : i + max(AHEAD)]) for h, i in zip(hashed[at].astype(np.int64).tolist(), at.tolist(), strict=True)}
                rows += [row] * len(found)
                keys += [h for h, _ in found]
                seen += [t for _, t in found]
            ids = batch.column(0).take(pa.array(rows, pa.int64()))
            yield pa.RecordBatch.from_arrays([ids, pa.array(keys, pa.int64()), pa.array(seen, pa.string())], ["doc_id", "gram_hash", "seen"])

    small_batches(docs.sparkSession)
    literals = literals.where(F.length("literal") > 0)
    short = literals.where(F.length("literal") < k + w - 1).limit(1)
    if not short.isEmpty():
        raise ValueError("literals shorter than k + w - 1 need anchors of a smaller size")
    kind = docs.schema["doc_id"].dataType.simpleString()
    own = ["not_in"] if "not_in" in literals.columns else []
    index = literals.select("filter_id", "literal", *own).mapInArrow(first, "filter_id long, gram_hash long, tail string" + ", not_in long" * len(own))
    sieve = sieve_of(index.select("gram_hash"))
    goes_on = [c.alias(f"l_{n}") for n, c in zip(AHEAD, _hashed(F.col("tail")), strict=True)]
    sent = docs.select("doc_id", attr).where(F.col(attr).isNotNull()).mapInArrow(all_of, f"doc_id {kind}, gram_hash long, seen string").select("doc_id", "gram_hash", *_hashed(F.col("seen")))
    found = _agreeing(sent.join(index.select("filter_id", "gram_hash", *own, *goes_on), "gram_hash"))
    return (found.where("not_in is null or not_in <> doc_id") if own else found).select("doc_id", "filter_id")


def _long_form(docs: DataFrame, names, kinds: dict[str, str]) -> DataFrame:
    """doc_id, attr, value: one row for each attribute of ``names`` that isn't null; bytes as hex digits."""
    shown = lambda n: F.hex(n) if kinds[n] == "binary" else F.col(n).cast("string")
    rows = F.explode(F.array(*(F.struct(F.lit(n).alias("attr"), shown(n).alias("value")) for n in names))).alias("a")
    return docs.select("doc_id", rows).select("doc_id", "a.attr", "a.value").where("value is not null")


def equal_hits(docs: DataFrame, picked: DataFrame) -> DataFrame:
    """doc_id, filter_id. ``picked``: filter_id, p with op eq, eq_bytes, in_set, is_true or is_false."""
    p = F.col("p")
    kinds = {a: kind for a, kind in attributes(docs.schema).items() if kind != "number"}
    wanted = F.when(p["op"] == "eq", F.array(p["s"])).when(p["op"] == "in_set", p["set"]).when(p["op"] == "is_true", F.array(F.lit("true"))).when(p["op"] == "is_false", F.array(F.lit("false"))).when(p["op"] == "eq_bytes", F.array(F.hex(p["bin"])))
    keys = picked.select("filter_id", p["attr"].alias("attr"), F.explode(F.array_distinct(wanted)).alias("value"))
    used = sorted(r["attr"] for r in keys.select("attr").distinct().collect() if r["attr"] in kinds)
    if not used:
        return docs.select("doc_id", F.lit(None).cast("long").alias("filter_id")).where("false")
    values = _long_form(docs, used, kinds)
    return values.join(keys, ["attr", "value"]).select("doc_id", "filter_id").distinct()


def _bounds(p: Column) -> tuple[Column, Column]:
    """The closed stretch of numbers outside which a predicate can't hold."""
    inf = F.lit(float("inf"))
    low = F.when(p["op"].isin("gt", "ge", "eq_n"), p["n"]).when(p["op"] == "between", p["lo"]).otherwise(-inf)
    high = F.when(p["op"].isin("lt", "le", "sample", "eq_n"), p["n"]).when(p["op"] == "between", p["hi"]).otherwise(inf)
    return low, high


def number_hits(docs: DataFrame, picked: DataFrame, buckets: int = 64) -> DataFrame:
    """doc_id, filter_id. ``picked``: filter_id, p with a comparison of numbers.

    The bounds of the filters cut each attribute's line into ``buckets``; a filter is filed in every bucket that
    it reaches into, a document looks into its own, and only there is anything compared.
    """
    low, high = _bounds(F.col("p"))
    rows = picked.select("filter_id", F.col("p.attr").alias("attr"), F.col("p.op").alias("op"), low.alias("low"), high.alias("high"), F.col("p.n").alias("n"))
    finite = rows.select("attr", F.explode(F.array("low", "high")).alias("v")).where("abs(v) < double('infinity')")
    cuts = {r["attr"]: sorted(set(r["c"])) for r in finite.groupBy("attr").agg(F.percentile_approx("v", [i / buckets for i in range(1, buckets)], 10_000).alias("c")).collect()}
    kinds, types = attributes(docs.schema), {f.name: f.dataType for f in docs.schema.fields}
    out = None
    for attr in sorted(r["attr"] for r in rows.select("attr").distinct().collect() if kinds.get(r["attr"]) == "number"):
        edges = F.array(*map(F.lit, cuts.get(attr, []))) if cuts.get(attr) else F.array().cast("array<double>")
        place = lambda v: F.size(F.filter(edges, lambda e: e <= v))
        filed = rows.where(F.col("attr") == attr).where("low <= high").select("filter_id", "op", "low", "high", "n", F.explode(F.sequence(place(F.col("low")), place(F.col("high")))).alias("bucket"))
        looked = docs.select("doc_id", as_number(attr, types[attr]).alias("v")).where("v is not null and not isnan(v)").withColumn("bucket", place(F.col("v")))
        strict = F.when(F.col("op").isin("gt", "lt", "sample"), F.col("v") != F.col("n")).when(F.col("op") == "ne", F.col("v") != F.col("n")).otherwise(True)
        found = looked.join(filed, "bucket").where((F.col("v") >= F.col("low")) & (F.col("v") <= F.col("high")) & strict).select("doc_id", "filter_id")
        out = found if out is None else out.unionByName(found)
    return out if out is not None else docs.select("doc_id", F.lit(None).cast("long").alias("filter_id")).where("false")

