"""Scanning with rolling hashes: anchors are sent to all tasks, and each text is read once.

For an anchor size k the hashes of all k-character windows come from log2(k) doubling steps over the
characters of a whole batch; a bitmap of the anchors' hashes sorts out nearly all windows, a
search among the sorted hashes the rest, and the characters themselves decide. Nothing is
exploded or shuffled. Anchors under SHORT characters are sought one by one, as nearly every window would have
their hash. ``size_of`` bounds the bytes of an index from what is cheap to count; ``planner.choose`` keeps
larger ones from being sent.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagesieve.storage import Shared, small_batches

#: Bytes up to which an index is sent to every task; larger ones are joined.
MOST_BYTES = 256 << 20
BASE = 0x9E3779B97F4A7C15
GROUP, SHORT = 1 << 17, 4
#: Hits that a task hands on at once; a text may have one for every filter.
HANDED = 1 << 17
#: In place of the document that a filter doesn't count, where there is none.
NOWHERE = -(1 << 63)


class GramIndex:
    """Anchors of one size: bitmap, sorted hashes, and the filters of each, as arrays and as texts laid end to end.

    Made from Arrow columns, with no Python object for a filter or an anchor, so that the driver holds little more than the index.
    """

    def __init__(self, k: int, anchors, owners, literals=None, not_in=None, bits: int = 20):
        """``anchors``, ``literals``: Arrow strings; ``owners``, ``not_in``: numbers; one row for each filter."""
        import numpy as np
        import pyarrow as pa

        self.k = k
        coded = pa.array(anchors, pa.large_string()).dictionary_encode()
        hashes = hashes_of(coded.dictionary, k)
        order = np.argsort(hashes, kind="stable")
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        placed = place[coded.indices.to_numpy()]
        rows = np.argsort(placed, kind="stable")
        self.hashes = hashes[order]
        self.joined = laid(coded.dictionary.take(pa.array(order)))
        self.edges = np.concatenate(([0], np.cumsum(np.bincount(placed, minlength=len(order)), dtype=np.int64)))
        self.owners = np.asarray(owners, np.int64)[rows]
        self.not_in = None if not_in is None else np.asarray(not_in, np.int64)[rows]
        if literals is not None:
            import pyarrow.compute as pc

            each = pa.array(literals, pa.large_string()).take(pa.array(rows))
            self.literals, self.literal_ends = laid(each), np.cumsum(pc.utf8_length(each).to_numpy(), dtype=np.int64)
        self.shift = np.uint64(64 - max(bits, min(30, len(order).bit_length() + 4)))
        self.bitmap = np.zeros(1 << (64 - int(self.shift)), bool)
        self.bitmap[(self.hashes >> self.shift).astype(np.int64)] = True

    def anchor(self, i: int) -> str:
        return self.joined[i * self.k : (i + 1) * self.k]

    @cached_property
    def signs(self):
        """The anchors' codes, a row for each; made where they are compared, not sent."""
        return codes_of(self.joined, np_type="uint32").reshape(-1, self.k)

    @cached_property
    def clashing(self) -> bool:
        """Do different anchors have the same hash?"""
        return bool((self.hashes[1:] == self.hashes[:-1]).any())

    def found(self, parts, codes, ends):
        """Texts and anchors, each pair once: texts end at ``ends`` of the ``codes``, and a window over the end of one is none."""
        import numpy as np

        at, anchors = self.placed(parts)
        if self.clashing:
            # each window with all anchors of its hash
            n = np.searchsorted(self.hashes, self.hashes[anchors], side="right") - anchors
            at, anchors = np.repeat(at, n), np.repeat(anchors - np.cumsum(n) + n, n) + np.arange(n.sum())
        docs = np.searchsorted(ends, at, side="right")
        inside = at + self.k <= ends[docs]
        at, anchors, docs = at[inside], anchors[inside], docs[inside]
        for j in range(self.k):
            same = codes[at + j] == self.signs[anchors, j]
            if not same.all():
                at, anchors, docs = at[same], anchors[same], docs[same]
        pairs = np.unique(docs * len(self.hashes) + anchors)
        return np.divmod(pairs, max(1, len(self.hashes)))

    def sharing(self, i: int, doc):
        """An array of the filters of anchor ``i`` that count document ``doc``."""
        first, stop = int(self.edges[i]), int(self.edges[i + 1])
        owners = self.owners[first:stop]
        return owners if self.not_in is None else owners[self.not_in[first:stop] != doc]

    def owned(self, i: int, text: str, known: set[int], doc):
        """Filters of anchor ``i`` that count document ``doc``, whose literal ``text`` has and that aren't ``known``."""
        first, stop = int(self.edges[i]), int(self.edges[i + 1])
        counts = None if self.not_in is None else self.not_in[first:stop] != doc
        found = []
        for j in range(first, stop):
            owner, end = int(self.owners[j]), int(self.literal_ends[j])
            if owner not in known and (counts is None or counts[j - first]) and self.literals[int(self.literal_ends[j - 1]) if j else 0 : end] in text:
                found.append(owner)
        return found

    def places(self, parts):
        """Positions whose window has an anchor's hash, and the first such anchor of each; ``parts`` from ``doublings``."""
        return tuple(x.tolist() for x in self.placed(parts))

    def placed(self, parts):
        """The same as arrays."""
        import numpy as np

        if len(parts[0]) < self.k or not len(self.hashes):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        hashed = joined_hashes(parts, self.k)
        at = np.flatnonzero(self.bitmap[(hashed >> self.shift).view(np.int64)])
        found = np.searchsorted(self.hashes, hashed[at])
        found[found == len(self.hashes)] = 0
        sure = self.hashes[found] == hashed[at]
        return at[sure], found[sure]


def codes_of(text: str, np_type: str = "uint64"):
    import numpy as np

    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np_type, copy=False)


def doublings(codes, most: int):
    """Hashes of all windows of 1, 2, 4 ... codes up to ``most``: h(2m) = h(m) * B^m + h(m) shifted by m."""
    import numpy as np

    parts, size, power = [codes + np.uint64(1)], 1, BASE
    while size * 2 <= most and len(parts[-1]) > size:
        parts.append(parts[-1][:-size] * np.uint64(power) + parts[-1][size:])
        size, power = size * 2, power * power % (1 << 64)
    return parts


def joined_hashes(parts, k: int):
    """Hashes of all windows of k codes, put together from those of the powers of two in k."""
    import numpy as np

    n = len(parts[0]) - k + 1
    out, covered = np.zeros(n, np.uint64), 0
    for j in range(k.bit_length()):
        if k >> j & 1:
            out = out * np.uint64(pow(BASE, 1 << j, 1 << 64)) + parts[j][covered : covered + n]
            covered += 1 << j
    return (out ^ (out >> np.uint64(29))) * np.uint64(BASE)


def laid(texts) -> str:
    """Large Arrow strings without nulls, end to end."""
    import numpy as np

    edges = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else [0, 0]
    return "" if edges[-1] == edges[0] else texts.buffers()[2].slice(int(edges[0]), int(edges[-1] - edges[0])).to_pybytes().decode()


def hashes_of(anchors, k: int, at_once: int = 1 << 13):
    """The hash of each of ``anchors``, large Arrow strings of k characters; a few at once, as windows over their borders are hashed too."""
    import numpy as np

    parts = [window_hashes(codes_of(laid(anchors[i : i + at_once])), k)[::k] for i in range(0, len(anchors), at_once)]
    return np.concatenate(parts) if parts else np.zeros(0, np.uint64)


def window_hashes(codes, k: int):
    """Hashes of all windows of k codes."""
    return joined_hashes(doublings(codes, k), k)


def build(anchors: DataFrame, verify: bool = False) -> list[GramIndex]:
    """Indexes by anchor size. ``anchors``: filter_id, anchor, k, literal if ``verify``, and not_in if filters don't count a document of their own.

    Collected: check ``size_of`` first."""
    import pyarrow.compute as pc

    extra = (["literal"] if verify else []) + (["not_in"] if "not_in" in anchors.columns else [])
    rows = anchors.where("k > 0").select("k", "anchor", "filter_id", *extra).toArrow().combine_chunks()
    made = []
    for k in sorted(pc.unique(rows["k"]).to_pylist()):
        mine = rows.filter(pc.equal(rows["k"], k)).combine_chunks()
        column = lambda name: _whole(mine[name]) if name in mine.column_names else None
        own = column("not_in")
        made.append(GramIndex(k, column("anchor"), column("filter_id"), column("literal"), None if own is None else pc.fill_null(own, NOWHERE)))
    return made


def _whole(column):
    import pyarrow as pa

    return pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)


def size_of(anchors: DataFrame, verify: bool = False) -> int:
    """An upper bound of the bytes that the indexes take in a worker: four for a character, 64 for the arrays' share of an anchor."""
    chars = F.length("anchor") + F.length("literal") if verify else F.length("anchor")
    n, signs = anchors.where("k > 0").agg(F.count("*"), F.coalesce(F.sum(chars.cast("long")), F.lit(0))).first()
    return 64 * n + 4 * signs


def packed_size(anchors: DataFrame, stretch: Column) -> int:
    """Bytes that the largest index takes of those for each value of ``stretch``, where an anchor that filters share stands once: 40 for a filter
    (its place in the index and the row that the driver collects), 64 and eight a character for an anchor. Tasks count; one number comes to the driver."""
    held = anchors.groupBy(stretch.alias("s"), "anchor").agg(F.count("*").alias("n"))
    sizes = held.groupBy("s").agg(F.sum(F.col("n") * 40 + 64 + 8 * F.length("anchor")).alias("size"))
    return sizes.agg(F.coalesce(F.max("size"), F.lit(0))).first()[0]


@dataclass(frozen=True)
class Prepared:
    """An index at the tasks, to be used batch after batch until the filters change."""

    table: Shared
    verify: bool
    #: Has every filter one anchor, so that no text meets it twice?
    single: bool = False


def prepare(anchors: DataFrame, verify: bool = False, most_bytes: int | None = MOST_BYTES) -> Prepared:
    """``most_bytes``: None where the caller has sized the index."""
    if most_bytes is not None and (size := size_of(anchors, verify)) > most_bytes:
        raise ValueError(f"an index of up to {size} bytes isn't sent to tasks; let planner.choose pick an engine, or shard the filters")
    import numpy as np

    made = build(anchors, verify)
    owners = np.sort(np.concatenate([np.zeros(0, np.int64), *(index.owners for index in made)]))
    return Prepared(Shared(anchors.sparkSession, made), verify, not (owners[1:] == owners[:-1]).any())


def _groups(texts: list[str]):
    """Lists of texts of about GROUP characters, which stay in a processor's cache."""
    group, size = [], 0
    for text in texts:
        group.append(text)
        size += len(text)
        if size >= GROUP:
            yield group
            group, size = [], 0
    if group:
        yield group


def _hits(ids: list, texts: list[str], indexes: list[GramIndex], verify: bool, most: int) -> list:
    """Filters of each text (a set) if ``verify``, else the anchors it has, as (index, place): their filters may be very many.

    Texts are laid end to end; a window over the end of one fails the comparison with its anchor."""
    import numpy as np

    parts = doublings(codes_of("".join(texts)), most)
    ends = np.cumsum([len(t) for t in texts])
    found: list = [set() if verify else [] for _ in texts]

    def add(doc: int, index: GramIndex, i: int) -> None:
        if verify:
            found[doc].update(index.owned(i, texts[doc], found[doc], ids[doc]))
        else:
            found[doc].append((index, i))

    for index in indexes:
        if index.k < SHORT:
            for i in range(len(index.hashes)):
                anchor = index.anchor(i)
                for doc, text in enumerate(texts):
                    if anchor in text:
                        add(doc, index, i)
            continue
        places, firsts = index.places(parts)
        seen: set[tuple[int, int]] = set()
        for at, first, doc in zip(places, firsts, np.searchsorted(ends, places, side="right").tolist(), strict=True):
            text, i = texts[doc], first
            begin = at - int(ends[doc]) + len(text)
            while i < len(index.hashes) and index.hashes[i] == index.hashes[first]:
                if (doc, i) not in seen and text.startswith(index.anchor(i), begin):
                    seen.add((doc, i))
                    add(doc, index, i)
                i += 1
    return found


def _filters_of_texts(batch, indexes: list[GramIndex], verify: bool):
    """Places of a batch's texts with hits and the sorted array of each one's filters, up to about HANDED filters together."""
    import numpy as np

    most = max((index.k for index in indexes), default=1)
    ids, base, places, arrays, held = batch.column(0).to_pylist(), 0, [], [], 0
    for group in _groups(batch.column(1).to_pylist()):
        mine = ids[base : base + len(group)]
        for k, found in enumerate(_hits(mine, group, indexes, verify, most)):
            if not found:
                continue
            each = np.fromiter(found, np.int64, len(found)) if verify else [index.sharing(i, mine[k]) for index, i in found]
            each = np.unique(each if verify else np.concatenate(each))
            if not len(each):
                continue
            places.append(base + k)
            arrays.append(each)
            held += len(each)
            if held >= HANDED:
                yield places, arrays
                places, arrays, held = [], [], 0
        base += len(group)
    if places:
        yield places, arrays


def _pairs_of_texts(batch, indexes: list[GramIndex]):
    """Places of a batch's texts and filters, as arrays of about HANDED pairs, for filters of one anchor each: no pair comes twice, and none is a Python object."""
    import numpy as np
    import pyarrow.compute as pc

    most, base = max((index.k for index in indexes), default=1), 0
    # a document without an id is none that a filter doesn't count
    ids = pc.fill_null(batch.column(0), NOWHERE + 1).to_numpy() if any(index.not_in is not None for index in indexes) else None
    for group in _groups(batch.column(1).to_pylist()):
        whole = "".join(group)
        codes, ends = codes_of(whole, "uint32"), np.cumsum([len(t) for t in group])
        parts = doublings(codes.astype(np.uint64), most)
        for index in indexes:
            if index.k < SHORT:
                found = [(doc, i) for i in range(len(index.hashes)) if (anchor := index.anchor(i)) in whole for doc, text in enumerate(group) if anchor in text]
                docs, anchors = np.array(found, np.int64).reshape(-1, 2).T
            else:
                docs, anchors = index.found(parts, codes, ends)
            sizes = index.edges[anchors + 1] - index.edges[anchors]
            before = np.cumsum(sizes)
            cuts = np.flatnonzero(np.diff(before // HANDED)) + 1
            for piece in np.split(np.arange(len(anchors)), cuts):
                n = sizes[piece]
                places = np.repeat(index.edges[anchors[piece]] - np.cumsum(n) + n, n) + np.arange(n.sum())
                at, filters = np.repeat(base + docs[piece], n), index.owners[places]
                if index.not_in is not None:
                    counts = index.not_in[places] != ids[at]
                    at, filters = at[counts], filters[counts]
                yield at, filters
        base += len(group)


def _scanned(docs: DataFrame, anchors: DataFrame | Prepared, attr: str, verify: bool, made, schema: str) -> DataFrame:
    prepared = anchors if isinstance(anchors, Prepared) else prepare(anchors, verify)
    table, verify = prepared.table, prepared.verify
    small_batches(docs.sparkSession)

    def each(batches):
        for batch in batches:
            for places, arrays in _filters_of_texts(batch, table.value, verify):
                yield from made(batch.column(0), places, arrays)

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", attr).where(F.col(attr).isNotNull()).mapInArrow(each, f"doc_id {kind}, {schema}")


def scan(docs: DataFrame, anchors: DataFrame | Prepared, attr: str = "text", verify: bool = False) -> DataFrame:
    """doc_id, filter_ids (sorted): one row for each document with a hit."""

    def made(ids, places, arrays):
        import numpy as np
        import pyarrow as pa

        edges = np.concatenate(([0], np.cumsum([len(x) for x in arrays]))).astype(np.int32)
        lists = pa.ListArray.from_arrays(pa.array(edges), pa.array(np.concatenate(arrays)))
        yield pa.RecordBatch.from_arrays([ids.take(pa.array(places, pa.int64())), lists], ["doc_id", "filter_ids"])

    return _scanned(docs, anchors, attr, verify, made, "filter_ids array<long>")


def hits(docs: DataFrame, anchors: DataFrame | Prepared, attr: str = "text", verify: bool = False) -> DataFrame:
    """doc_id, filter_id, each pair once."""
    prepared = anchors if isinstance(anchors, Prepared) else prepare(anchors, verify)
    table = prepared.table

    def each(batches):
        import pyarrow as pa

        for batch in batches:
            for at, filters in _pairs_of_texts(batch, table.value):
                for i in range(0, len(at), HANDED):
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at[i : i + HANDED])), pa.array(filters[i : i + HANDED])], ["doc_id", "filter_id"])

    if prepared.single and not prepared.verify:
        small_batches(docs.sparkSession)
        kind = docs.schema["doc_id"].dataType.simpleString()
        return docs.select("doc_id", attr).where(F.col(attr).isNotNull()).mapInArrow(each, f"doc_id {kind}, filter_id long")

    def made(ids, places, arrays):
        import numpy as np
        import pyarrow as pa

        at, filters = np.repeat(np.array(places, np.int64), [len(x) for x in arrays]), np.concatenate(arrays)
        for i in range(0, len(at), HANDED):
            yield pa.RecordBatch.from_arrays([ids.take(pa.array(at[i : i + HANDED])), pa.array(filters[i : i + HANDED])], ["doc_id", "filter_id"])

    return _scanned(docs, prepared, attr, verify, made, "filter_id long")
