"""Byte-level BPE encoding and decoding by a global distinct-word shuffle (operator 3).

Documents are taken in chunks of about CHUNK_BYTES. A chunk lists its distinct
pre-tokens once, and for every position the place of its pre-token in that list, the
commonest first, so positions cost little more than a byte. The listed words are
dealt by word into buckets whose number follows the bytes of the input, every distinct word is encoded once, and the ids go back to the chunks,
which put them at their positions. The texts are split twice, once for the lists and once for the
positions, which is cheaper than moving the positions twice. A word comes at most once from each chunk, so
the commonest word is no hot key. Decoding joins the table of token bytes, which
has one row for each id of the vocabulary and is therefore sent to all tasks.

Every chunk checks that all its words came back; if a lost task were recomputed from
input in another order, the job fails instead of giving wrong ids.

Defined cases: a null text counts as empty and gives no ids, which decode to nothing;
texts of any length are encoded whole; repeated rows give equal results; other columns
are ignored; an empty table gives no rows. Special tokens are ordinary text.
"""

from __future__ import annotations

import base64
import hashlib
from collections import defaultdict
from itertools import chain, count

import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.llm.packing import pack_numbers, pack_ranks, plain_scan, small_batches, spans_to_indices, unpack_numbers, unpack_ranks, worker_cache
from pagesieve.storage import Shared, materialise

CHUNK_BYTES, CHUNKS_A_BUCKET = 5 << 20, 3


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


class _Chunk:
    """Pre-tokens of the documents of a chunk, by their place in the list of distinct ones."""

    def __init__(self):
        self.places: dict[str, int] = defaultdict(count().__next__)
        self.keys, self.counts, self.flat, self.size = [], [], [], 0

    def add(self, key, text: str, find) -> None:
        import numpy as np

        words = find(text)
        self.keys.append(key)
        self.counts.append(len(words))
        self.flat.append(np.fromiter(map(self.places.__getitem__, words), np.int32, len(words)))
        self.size += len(text) + 1


def _chunks(batches, size: int, find):
    """Chunks of about ``size`` characters, whatever the batches."""
    held = _Chunk()
    for batch in batches:
        for key, text in zip(batch.column(0), batch.column(1), strict=True):
            held.add(key.as_py(), text.as_py() or "", find)
            if held.size >= size:
                yield held
                held = _Chunk()
    if held.keys:
        yield held


def _bucket_of(words: list[bytes], buckets: int):
    import numpy as np
    import xxhash

    return np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words)) % np.uint64(buckets)


def _pack_words(words: list[bytes]) -> tuple[bytes, bytes]:
    return pack_numbers(list(map(len, words))), zstandard.compress(b"".join(words), 3)


def encode(docs: DataFrame, ranks: dict[bytes, int], pattern: str, id_col: str = "doc_id", text_col: str = "text", chunk_bytes: int = CHUNK_BYTES, buckets: int | None = None) -> DataFrame:
    """doc_id, ids (array<int>) for each row of ``docs``."""
    small_batches(docs.sparkSession)
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    # as many buckets as keep the words of one within a few chunks' worth, however large the input
    total = docs.agg(F.sum(F.octet_length(F.col(text_col).cast("string")))).first()[0] or 0
    buckets = buckets or max(8, -(-total // (chunk_bytes * CHUNKS_A_BUCKET)))
    table = Shared(spark, ranks)  # as large as the vocabulary
    id_type = "<u2" if max(ranks.values(), default=0) < 1 << 16 else "<u4"
    listed_row, frame_row = "route int, chunk long, places binary, a binary, b binary", f"chunk long, keys array<{kind}>, counts binary, ranks binary, listed long"

    def read_chunks(batches):
        import numpy as np
        import regex
        from pyspark import TaskContext

        find = regex.compile(pattern).findall
        part = TaskContext.get().partitionId()
        for k, held in enumerate(_chunks(batches, chunk_bytes, find)):
            flat = np.concatenate(held.flat)
            held.flat = None
            listed = list(map(str.encode, held.places))
            uses = np.bincount(flat, minlength=len(listed))
            # the commonest first; equally common ones in order of their text, which compresses well
            order = np.array(sorted(range(len(listed)), key=listed.__getitem__), np.int64)
            order = order[np.argsort(-uses[order], kind="stable")]
            rank = np.empty(len(listed), np.int32)
            rank[order] = np.arange(len(listed), dtype=np.int32)
            sign = hashlib.blake2b(repr((part, k)).encode(), digest_size=8)
            for key, n in zip(held.keys, held.counts, strict=True):
                sign.update(repr((key, n)).encode())
            yield int.from_bytes(sign.digest(), "big", signed=True), held, listed, rank, flat

    def list_words(batches):
        import numpy as np
        import pyarrow as pa

        for chunk, _, listed, rank, _ in read_chunks(batches):
            home = _bucket_of(listed, buckets)
            by_home = np.argsort(home, kind="stable")
            found, first = np.unique(home[by_home], return_index=True)
            rows = []
            for bucket, mine in zip(found.tolist(), np.split(by_home, first[1:]), strict=True):
                mine = mine[np.argsort(rank[mine])]
                rows.append((int(bucket), chunk, pack_numbers(np.diff(rank[mine], prepend=0)), *_pack_words([listed[i] for i in mine])))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int64(), *[pa.binary()] * 3), strict=True)], ["route", "chunk", "places", "a", "b"])

    def frame_chunks(batches):
        import pyarrow as pa

        for chunk, held, listed, rank, flat in read_chunks(batches):
            columns = [pa.array([chunk], pa.int64()), pa.array([held.keys], pa.list_(key_type)), pa.array([pack_numbers(held.counts)], pa.binary()), pa.array([pack_ranks(rank[flat])], pa.binary()), pa.array([len(listed)], pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["chunk", "keys", "counts", "ranks", "listed"])

    def name_words(group):
        import numpy as np
        import pyarrow as pa
        import tiktoken

        coder = worker_cache(("bpe", len(table.value), pattern), lambda: tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=table.value, special_tokens={}))
        known: dict[bytes, list[int]] = {}
        a, b = [], []
        for sizes, joined in zip(group.column("a").to_pylist(), group.column("b").to_pylist(), strict=True):
            ends, joined = np.cumsum(unpack_numbers(sizes).astype(np.int64)).tolist(), zstandard.decompress(joined)
            words = [joined[i:j] for i, j in zip([0, *ends], ends, strict=False)]
            new = [w for w in words if w not in known]
            known.update((w, coder.encode_ordinary(w.decode())) for w in new)
            found = [known[w] for w in words]
            a.append(pack_numbers(list(map(len, found))))
            b.append(zstandard.compress(np.fromiter(chain.from_iterable(found), id_type).tobytes(), 3))
        return pa.Table.from_arrays([group.column("route"), group.column("chunk"), group.column("places"), pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["route", "chunk", "places", "a", "b"])

    def put_back(frame, named):
        import numpy as np
        import pyarrow as pa

        if len(frame) != 1:
            raise RuntimeError(f"a chunk has {len(frame)} frames; was its input recomputed in another order?")
        keys, counts = frame.column("keys")[0].values, unpack_numbers(frame.column("counts")[0].as_py()).astype(np.int64)
        flat, listed = unpack_ranks(frame.column("ranks")[0].as_py()), frame.column("listed")[0].as_py()
        starts, sizes, pools, base = np.full(listed, -1, np.int64), np.zeros(listed, np.int64), [], 0
        for places, lengths, ids in zip(*(named.column(c).to_pylist() for c in ("places", "a", "b")), strict=True):
            mine, n = np.cumsum(unpack_numbers(places).astype(np.int64)), unpack_numbers(lengths).astype(np.int64)
            starts[mine], sizes[mine] = base + np.cumsum(n) - n, n
            pools.append(np.frombuffer(zstandard.decompress(ids), id_type))
            base += len(pools[-1])
        if (starts < 0).any():
            raise RuntimeError("words of a chunk did not come back; was its input recomputed in another order?")
        pool = np.concatenate(pools) if pools else np.zeros(0, id_type)
        step = 1 << 19  # gathered piece by piece, as the indices take more room than the ids
        ids = [pool[spans_to_indices(starts[part], sizes[part])].astype(np.int32) for part in (flat[k : k + step] for k in range(0, len(flat), step))]
        word_ends = np.concatenate(([0], np.cumsum(sizes[flat])))
        edges = word_ends[np.concatenate(([0], np.cumsum(counts)))]
        ids = np.concatenate(ids) if ids else np.zeros(0, np.int32)
        lists = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(ids, pa.int32()))
        return pa.Table.from_arrays([keys.cast(key_type), lists], ["doc_id", "ids"])

    from pyspark.sql.pandas.types import to_arrow_type

    key_type = to_arrow_type(docs.schema[id_col].dataType)
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    if not plain_scan(rows):
        rows = materialise(rows)  # both passes over it have to see the same chunks
    named = rows.mapInArrow(list_words, listed_row).groupBy("route").applyInArrow(name_words, listed_row)
    frames = rows.mapInArrow(frame_chunks, frame_row)
    return frames.groupBy("chunk").cogroup(named.groupBy("chunk")).applyInArrow(put_back, f"doc_id {kind}, ids array<int>")


class TokenBytes:
    """The table of token bytes, laid out for gathering."""

    def __init__(self, ranks: dict[bytes, int]):
        import numpy as np

        ordered = sorted(ranks.items(), key=lambda x: x[1])
        self.sizes = np.zeros(max(ranks.values(), default=-1) + 1, np.int64)
        self.sizes[[i for _, i in ordered]] = [len(b) for b, _ in ordered]
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.joined = np.frombuffer(b"".join(b for b, _ in ordered), np.uint8)

    def of(self, column):
        """The bytes of each list of ids of an Arrow column, null for a null list."""
        import numpy as np

        for k in range(0, len(column), 64):
            part = column.slice(k, 64)
            ids = part.flatten().to_numpy(zero_copy_only=False)
            raw = self.joined[spans_to_indices(self.starts[ids], self.sizes[ids])].tobytes()
            counts = np.asarray(part.value_lengths().fill_null(0))
            ends = np.concatenate(([0], np.cumsum(self.sizes[ids])))[np.cumsum(counts)].tolist()
            yield from (raw[i:j] if there else None for i, j, there in zip([0, *ends], ends, part.is_valid().to_pylist(), strict=False))


def decode(rows: DataFrame, ranks: dict[bytes, int], ids_col: str = "ids", out_col: str = "decoded") -> DataFrame:
    """All columns of ``rows`` and ``out_col`` (binary): the bytes of the ids, null for null ids."""
    from pyspark.sql import types as T

    table = Shared(rows.sparkSession, TokenBytes(ranks))  # as large as the vocabulary
    kept = [f for f in rows.schema.fields if f.name != out_col]

    def each(batches):
        import pyarrow as pa

        for batch in batches:
            out = pa.array(table.value.of(batch.column(batch.schema.get_field_index(ids_col))), pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(f.name) for f in kept] + [out], [f.name for f in kept] + [out_col])

    return rows.select(*(f.name for f in kept)).mapInArrow(each, T.StructType([*kept, T.StructField(out_col, T.BinaryType())]))


def decoded_digest(rows: DataFrame, ranks: dict[bytes, int]) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 (of little-endian unsigned 32-bit integers), decoded_sha256 of ``rows`` (doc_id, ids)."""
    kind = rows.schema["doc_id"].dataType.simpleString()
    table = Shared(rows.sparkSession, TokenBytes(ranks))  # as large as the vocabulary

    def each(batches):
        import numpy as np
        import pyarrow as pa

        sign = lambda b: hashlib.sha256(b).hexdigest()
        for batch in batches:
            lists = batch.column(1)
            ids = pa.array((sign(x.values.to_numpy(zero_copy_only=False).astype("<u4").tobytes()) for x in lists), pa.string())
            decoded = pa.array(map(sign, table.value.of(lists)), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.asarray(lists.value_lengths()), pa.int64()), ids, decoded], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return rows.select("doc_id", "ids").mapInArrow(each, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
