"""Substring dedup by recompression (operator 9).

A text is a string of words. Rounds name its parts by integers that no two different parts share: first every word,
then, ROUNDS times, every run of one symbol and every pair of a "left" and a "right" symbol, where a symbol's side is
a bit drawn by its name. A round is a shuffle: documents are held in chunks, each chunk deals its distinct words or pairs
by content, the tasks that receive them bring equal ones together, sort the different ones and number them, and the numbers go back to
the chunks. So equal substrings get equal symbols everywhere, but near their ends.

Each symbol carries the stretch of words that its parse depends on; where that stretch lies within a window of
``window`` words, every copy of the window has the symbol. A window takes one symbol of the highest level that has any
(single words always qualify), the one whose drawn value is smallest; its anchor is a hash of the names of the words in that
symbol's stretch, so equal windows have equal anchors. Chunks deal their distinct anchors, and only windows whose anchor two
documents have are dealt again, by anchor, as stretches of word names; there windows are compared name by name, which is word by
word. Hashes only decide who meets and in which order; equality is always decided by what was hashed.

A chunk sends each word, pair, anchor and stretch once, so a passage found everywhere is no hot key. The input is read
once: a first pass writes the chunks, with the texts compressed, by chunk, and rounds read those where they lie: only what is sent and
answered is shuffled.

A word is removed if a window of the input that covers it also starts in a document with a smaller id.

Defined cases: a null text has no words; a text shorter than a window keeps all; a null id ranks above all others; ids that
aren't integers are ranked first; rows with one id are one document, so repeated rows don't remove each other; texts are
read whole; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pagesieve.llm.packing import pack_numbers, pack_ranks, small_batches, spans_to_indices, unpack_numbers, unpack_ranks
from pagesieve.storage import discard, materialise, materialise_by

#: ROUNDS must stay under half a window.
WINDOW, ROUNDS, CHUNK_BYTES, CHUNKS_A_BUCKET = 13, 2, 4 << 20, 4
LAST = (1 << 63) - 1
#: Bits that tell a symbol's place in its chunk, the same in every chunk.
PLACES = (1 << 28) - 1
#: Odd multipliers of the mixing steps, fixed values.
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)


def _mix(x):
    import numpy as np

    x = (x ^ (x >> np.uint64(32))) * np.uint64(MIX[3])
    x = (x ^ (x >> np.uint64(29))) * np.uint64(MIX[0])
    return x ^ (x >> np.uint64(32))


def _hash_columns(column, n_columns: int, n: int, bits: int = 64):
    """A hash of each row of a table given by ``column(j)``."""
    import numpy as np

    out = np.full(n, n_columns, np.uint64)
    for j in range(n_columns):
        out = _mix(out * np.uint64(MIX[2]) + column(j))
    return out >> np.uint64(64 - bits)


def same_rows(column, n_columns: int, hashed):
    """An order of the rows in which equal ones stand together, and where in it a different one begins.

    Rows are sorted by ``hashed``; where neighbours of one hash differ, which is rare, by all their columns.
    """
    import numpy as np

    order = np.argsort(hashed, kind="stable")
    new = np.ones(len(order), bool)
    new[1:] = hashed[order][1:] != hashed[order][:-1]
    differ = np.zeros(max(len(order) - 1, 0), bool)
    for j in range(n_columns):
        value = column(j)[order]
        differ |= value[1:] != value[:-1]
    if (differ & ~new[1:]).any():
        order = np.lexsort([*(column(j) for j in range(n_columns)), hashed])
        new[1:] = False
        for j in range(n_columns):
            value = column(j)[order]
            new[1:] |= value[1:] != value[:-1]
    return order, new


def _groups(order, new):
    """The group of each row, groups being numbered in their order."""
    import numpy as np

    out = np.empty(len(order), np.int64)
    out[order] = np.cumsum(new) - 1
    return out


class Level(NamedTuple):
    """Symbols over the words of many documents: names, document, first word and word after of the stretch that decides each."""

    names: object
    docs: object
    low: object
    high: object

    def grown(self):
        """Stretches of the neighbours; outside a document a stretch that no window holds."""
        import numpy as np

        n = len(self.names)
        edge_left, edge_right = np.ones(n, bool), np.ones(n, bool)
        if n > 1:
            edge_left[1:] = self.docs[1:] != self.docs[:-1]
            edge_right[:-1] = edge_left[1:]
        before, after = np.empty(n, np.int64), np.empty(n, np.int64)
        before[1:], after[:-1] = self.low[:-1], self.high[1:]
        if n:
            before[0], after[-1] = 0, 0
        return np.where(edge_left, self.low - 1, before), np.where(edge_right, self.high + 1, after), edge_right


class Round(NamedTuple):
    """One round over a level: the next level, whose names are known only where ``todo`` is false, and the parts to be named there.

    ``parts``: name and length of the first run, name and length of the second (0 where there is none).
    """

    level: Level
    todo: object
    parts: object

    def named(self, names) -> Level:
        out = self.level.names.copy()
        out[self.todo] = names
        return self.level._replace(names=out)


def compress(level: Level) -> Round:
    """Runs of one symbol, then pairs of a left and a right run."""
    import numpy as np

    n = len(level.names)
    if not n:
        return Round(level, np.zeros(0, bool), np.zeros((4, 0), np.uint64))
    starts = np.ones(n, bool)
    starts[1:] = (level.names[1:] != level.names[:-1]) | (level.docs[1:] != level.docs[:-1])
    at = np.flatnonzero(starts)
    last = np.concatenate((at[1:], [n])) - 1
    length = (last - at + 1).astype(np.uint64)
    before, after, _ = level.grown()
    one = level.names[at]
    run = Level(one, level.docs[at], before[at], after[last])
    # sides are drawn by the run
    left = (_mix(_mix(one) + np.uint64(MIX[1]) * length) & np.uint64(1)) == 0
    before, after, edge = run.grown()
    m = len(one)
    joins, second = np.zeros(m, bool), np.zeros(m, bool)
    joins[:-1] = left[:-1] & ~left[1:] & ~edge[:-1]
    second[1:] = joins[:-1]
    at = np.flatnonzero(~second)
    pair, mate = joins[at], np.minimum(at + 1, m - 1)
    low = np.where(pair | left[at], run.low[at], before[at])
    high = np.where(pair, run.high[mate], np.where(left[at], after[at], run.high[at]))
    todo = pair | (length[at] > 1)
    none = np.uint64(0)
    parts = np.stack([one[at], length[at], np.where(pair, one[mate], none), np.where(pair, length[mate], none)])[:, todo]
    return Round(Level(one[at], run.docs[at], low, high), todo, parts)


def anchors(levels: list[Level], window: int):
    """The anchor of the window that starts at each word, and whether that window lies in one document. ``levels`` begin with the words."""
    import numpy as np

    words, docs = levels[0].names, levels[0].docs
    n = len(words)
    if n > PLACES:
        raise ValueError("too many words in one chunk")
    whole = np.zeros(n, bool)
    if n >= window:
        whole[: n - window + 1] = docs[: n - window + 1] == docs[window - 1 :]
    out, todo = np.zeros(n, np.uint64), whole.copy()
    for level in reversed(levels):
        m = len(level.names)
        if not m or not todo.any():
            break
        # symbols first[i] .. stop[i]-1 are decided within words i .. i+window-1
        counted = np.cumsum(np.bincount(np.clip(level.low + 1, 0, n), minlength=n + 2))
        ended = np.cumsum(np.bincount(np.clip(level.high, 0, n + 1), minlength=n + 2))
        i = np.flatnonzero(todo)
        first, stop = counted[i], ended[i + window]
        size = stop - first
        i, first, stop, size = (x[size > 0] for x in (i, first, stop, size))
        # the smallest drawn value, the first of equal ones; the low bits tell which symbol it is
        tables = [(_mix(level.names) & np.uint64(~PLACES & (1 << 64) - 1)) | np.arange(m, dtype=np.uint64)]
        while 2 << (len(tables) - 1) <= int(size.max(initial=0)):
            step = 1 << (len(tables) - 1)
            tables.append(np.minimum(tables[-1][:-step], tables[-1][step:]))
        power = np.zeros(len(size), np.int64)
        for k in range(1, len(tables)):
            power[size >= 1 << k] = k
        chosen = np.zeros(len(size), np.int64)
        for k, table in enumerate(tables):
            mine = power == k
            chosen[mine] = np.minimum(table[first[mine]], table[stop[mine] - (1 << k)]) & np.uint64(PLACES)
        used = np.zeros(m, bool)
        used[chosen] = True
        at = np.flatnonzero(used)
        named = np.zeros(m, np.uint64)
        named[at] = _hash_stretches(words, level.low[at], level.high[at] - level.low[at])
        out[i] = named[chosen]
        todo[i] = False
    return out, whole


def _hash_stretches(words, start, size):
    """Hashes of ``size`` words from ``start`` on, all stretches at once."""
    import numpy as np

    out = size.astype(np.uint64)
    has = np.arange(len(size))
    for j in range(int(size.max(initial=0))):
        has = has[size[has] > j]
        out[has] = _mix(out[has] * np.uint64(MIX[2]) + words[start[has] + j])
    return out


def _home(hashed, buckets: int):
    import numpy as np

    return (_mix(hashed) % np.uint64(buckets)).astype(np.int64)


def _dealt(home):
    """Places in order of their buckets, and each bucket's stretch of them: (bucket, from, to)."""
    import numpy as np

    order = np.argsort(home, kind="stable")
    found, first = np.unique(home[order], return_index=True)
    return order, list(zip(found.tolist(), first.tolist(), [*first.tolist(), len(order)][1:], strict=True))


def _packed(array) -> bytes:
    import zstandard

    return zstandard.compress(array.tobytes(), 1)


def _unpacked(packed: bytes, kind="<u8"):
    import numpy as np
    import zstandard

    return np.frombuffer(zstandard.decompress(packed), kind)


class Chunk:
    """What a frame holds of a chunk's documents, and what has been told to the chunk so far."""

    def __init__(self, frame, told):
        import numpy as np

        self.of = frame
        self.counts = unpack_numbers(frame["counts"][0].as_py()).astype(np.int64)
        self.order_ids = _unpacked(frame["order_ids"][0].as_py(), "<i8")
        answers: dict[int, list] = {}
        for stage, bucket, n, data in zip(*(told.column(c).to_pylist() for c in ("stage", "bucket", "n", "data")), strict=True):
            answers.setdefault(stage, []).append((bucket, n, data))
        self.answers = {stage: [x[1:] for x in sorted(rows, key=lambda r: r[0])] for stage, rows in answers.items()}
        self.doc_of = np.repeat(np.arange(len(self.counts)), self.counts)
        self.ids = self.order_ids[self.doc_of]

    def numbers(self, stage: int, n: int):
        """The names that came back in a round, in order of their buckets."""
        import numpy as np

        out = np.concatenate([_unpacked(data) for _, data in self.answers.get(stage, [])] or [np.zeros(0, np.uint64)])
        if len(out) != n:
            raise RuntimeError(f"{n} parts of a chunk were sent, {len(out)} came back")
        return out

    def bits(self, stage: int, n: int):
        import numpy as np

        out = [np.unpackbits(np.frombuffer(data, np.uint8), count=k).astype(bool) for k, data in self.answers.get(stage, [])]
        out = np.concatenate(out or [np.zeros(0, bool)])
        if len(out) != n:
            raise RuntimeError(f"{n} parts of a chunk were sent, {len(out)} came back")
        return out

    def words(self) -> Level:
        import numpy as np

        ranks = unpack_ranks(self.of["ranks"][0].as_py())
        names, n = np.empty(self.of["listed"][0].as_py(), np.uint64), len(ranks)
        # words were dealt in this order
        names[unpack_numbers(self.of["places"][0].as_py()).astype(np.int64)] = self.numbers(0, len(names))
        starts = np.arange(n, dtype=np.int64)
        return Level(names[ranks], self.doc_of, starts, starts + 1)

    def parts(self, rounded: Round, buckets: int):
        """The distinct parts of a round in order of their buckets, which of them each is, and the buckets' stretches."""
        import numpy as np

        column = lambda j: rounded.parts[j]
        hashed = _hash_columns(column, 4, rounded.parts.shape[1])
        order, new = same_rows(column, 4, hashed)
        first = order[new]
        by_home, dealt = _dealt(_home(hashed[first], buckets))
        place = np.empty(len(first), np.int64)
        place[by_home] = np.arange(len(first))
        return rounded.parts[:, first[by_home]], place[_groups(order, new)], dealt

    def levels(self, rounds: int, buckets: int) -> list[Level]:
        out = [self.words()]
        for k in range(1, rounds + 1):
            rounded = compress(out[-1])
            distinct, which, _ = self.parts(rounded, buckets)
            out.append(rounded.named(self.numbers(k, distinct.shape[1])[which]))
        return out


def _name_words(group, buckets: int):
    """The different words of a bucket in order, numbered; the numbers of each chunk's words."""
    import numpy as np
    import zstandard

    sent = []
    for sizes, joined in zip(group.column("a").to_pylist(), group.column("b").to_pylist(), strict=True):
        ends, joined = np.cumsum(unpack_numbers(sizes).astype(np.int64)).tolist(), zstandard.decompress(joined)
        sent.append([joined[i:j] for i, j in zip([0, *ends], ends, strict=False)])
    bucket = group.column("bucket")[0].as_py()
    names = {w: k * buckets + bucket for k, w in enumerate(sorted({w for ws in sent for w in ws}))}
    return [np.fromiter(map(names.__getitem__, ws), np.uint64, len(ws)) for ws in sent]


def _name_parts(group, buckets: int, base: int):
    """The same for parts of runs and pairs: numbers from ``base`` on."""
    import numpy as np

    sent = [_unpacked(x).reshape(4, -1) for x in group.column("a").to_pylist()]
    table = np.concatenate(sent, axis=1)
    column = lambda j: table[j]
    names = _groups(*same_rows(column, 4, _hash_columns(column, 4, table.shape[1])))
    names = (base + names * buckets + group.column("bucket")[0].as_py()).astype(np.uint64)
    return np.split(names, np.cumsum([x.shape[1] for x in sent])[:-1])


def _join_anchors(group):
    """One bit for each anchor sent: do two documents have it?"""
    import numpy as np

    sent = [_unpacked(x) for x in group.column("a").to_pylist()]
    many = np.concatenate([np.unpackbits(np.frombuffer(x, np.uint8), count=len(n)).astype(bool) for x, n in zip(group.column("b").to_pylist(), sent, strict=True)])
    _, inverse, uses = np.unique(np.concatenate(sent), return_inverse=True, return_counts=True)
    in_many = np.zeros(len(uses), bool)
    in_many[inverse[many]] = True
    return np.split(((uses > 1) | in_many)[inverse], np.cumsum([len(x) for x in sent])[:-1])


def _join_windows(group, window: int):
    """One bit for each window of the stretches sent: does it start in a document with a smaller id than the sender's?"""
    import numpy as np

    sizes = [unpack_numbers(x).astype(np.int64) for x in group.column("a").to_pylist()]
    held = [_unpacked(x) for x in group.column("b").to_pylist()]
    # each text holds the stretches' smallest ids, then their names
    least = np.concatenate([x[: len(n)].view(np.int64) for x, n in zip(held, sizes, strict=True)])
    names = np.concatenate([x[len(n) :] for x, n in zip(held, sizes, strict=True)])
    size = np.concatenate(sizes)
    starts = np.cumsum(size) - size
    at = spans_to_indices(starts, size - window + 1)
    mine = np.repeat(least, size - window + 1)
    column = lambda j: names[at + j]
    order, new = same_rows(column, window, _hash_columns(column, window, len(at)))
    smallest = np.minimum.reduceat(mine[order], np.flatnonzero(new))
    earlier = mine > smallest[_groups(order, new)]
    return np.split(earlier, np.cumsum([int((n - window + 1).sum()) for n in sizes])[:-1])


def _answers(group, values, stage: int):
    """Rows for the chunks: numbers as they are, bits packed."""
    import numpy as np
    import pyarrow as pa

    data = [np.packbits(v).tobytes() if v.dtype == bool else _packed(v) for v in values]
    tops = [int(v.max()) if v.dtype != bool and len(v) else 0 for v in values]
    columns = [group.column("chunk"), pa.array([stage] * len(data), pa.int32()), group.column("bucket"), pa.array(list(map(len, values)), pa.int64()), pa.array(data, pa.binary()), pa.array(tops, pa.int64())]
    return pa.Table.from_arrays(columns, ["chunk", "stage", "bucket", "n", "data", "top"])


ANSWER = "chunk long, stage int, bucket int, n long, data binary, top long"
#: Rows of a pass over the chunks: what is sent to a bucket, or (bucket null) what the chunk keeps for the next pass.
SENT = "chunk long, bucket int, a binary, b binary"


def _sent(rows):
    import pyarrow as pa

    columns = list(zip(*rows, strict=True)) or [[]] * 4
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.binary(), pa.binary()), strict=True)], ["chunk", "bucket", "a", "b"])


def _anchor_rows(chunk: Chunk, key: int, rounds: int, buckets: int, window: int):
    """Distinct anchors by bucket, whether two documents of the chunk have each, and (kept) the stretches of windows that share one."""
    import numpy as np

    found, whole = anchors(chunk.levels(rounds, buckets), window)
    starts = np.flatnonzero(whole)
    found = found[starts]
    # neighbouring windows mostly have one anchor
    first = np.ones(len(starts), bool)
    first[1:] = (found[1:] != found[:-1]) | (starts[1:] != starts[:-1] + 1) | (chunk.doc_of[starts[1:]] != chunk.doc_of[starts[:-1]])
    at = np.flatnonzero(first)
    length = np.diff(np.append(at, len(starts)))
    names, which = np.unique(found[at], return_inverse=True)
    ids = chunk.ids[starts[at]]
    least, most = np.full(len(names), LAST, np.int64), np.full(len(names), -LAST - 1, np.int64)
    np.minimum.at(least, which, ids)
    np.maximum.at(most, which, ids)
    order, dealt = _dealt(_home(names, buckets))
    place = np.empty(len(names), np.int64)
    place[order] = np.arange(len(names))
    names, many = names[order], (least != most)[order]
    yield key, None, pack_numbers(np.diff(starts[at], prepend=0)) if len(at) else b"", _packed(np.concatenate((length, place[which], *([b for b, _, _ in dealt], [i for _, i, _ in dealt]), [len(dealt), len(names)])).astype("<i8"))
    for b, i, j in dealt:
        yield key, b, _packed(names[i:j]), np.packbits(many[i:j]).tobytes()


def _window_rows(chunk: Chunk, key: int, kept, window: int, stage: int):
    """Stretches of windows whose anchor two documents have, each different one once with its smallest id; (kept) where each occurs."""
    import numpy as np

    starts, held = kept
    dealt, sent = int(held[-2]), int(held[-1])
    n = (len(held) - 2 - 2 * dealt) // 2
    homes, edges_of_homes = held[2 * n : 2 * n + dealt], held[2 * n + dealt : 2 * n + 2 * dealt]
    starts = np.cumsum(unpack_numbers(starts).astype(np.int64)) if n else np.zeros(0, np.int64)
    length, anchor = held[:n], held[n : 2 * n]
    shared = chunk.bits(stage, sent)[anchor] if n else np.zeros(0, bool)
    starts, length, anchor = starts[shared], length[shared], anchor[shared]
    size, words, ids = length + window - 1, chunk.words().names, chunk.ids[starts]
    hashed = _mix(_hash_stretches(words, starts, size) + anchor.astype(np.uint64))
    order = np.lexsort((ids, size, hashed))
    new = np.ones(len(order), bool)
    new[1:] = (hashed[order][1:] != hashed[order][:-1]) | (size[order][1:] != size[order][:-1])
    # stretches of one hash and size are compared with the first of them; others stay on their own
    first = order[np.flatnonzero(new)[np.cumsum(new) - 1]] if len(order) else order
    like = words[spans_to_indices(starts[order], size[order])] == words[spans_to_indices(starts[first], size[first])]
    edges = np.cumsum(size[order]) - size[order]
    new |= ~np.logical_and.reduceat(like, edges) if len(order) else new
    where = np.flatnonzero(new)
    group = _groups(order, new)
    if len(order) and (order[where[group[order]]] != first)[~new].any():  # an odd one stood between equal ones
        group, where, order = np.arange(len(order)), np.arange(len(order)), np.arange(len(order))
    head = order[where]
    # to the bucket of the anchor, where all that have it meet
    by_home, dealt = _dealt(homes[np.searchsorted(edges_of_homes, anchor[head], side="right") - 1] if len(head) else head)
    place = np.empty(len(head), np.int64)
    place[by_home] = np.arange(len(head))
    head = head[by_home]
    least = np.full(len(head), LAST, np.int64)
    np.minimum.at(least, place[group], ids)
    later = ids > least[place[group]]
    yield key, None, b"", _packed(np.concatenate((starts, place[group], later, length[head], [len(head)])).astype("<i8"))
    for b, i, j in dealt:
        mine = words[spans_to_indices(starts[head[i:j]], size[head[i:j]])]
        yield key, b, pack_numbers(size[head[i:j]]), _packed(np.concatenate((least[i:j].view(np.uint64), mine)))


def _kept_rows(chunk: Chunk, kept, window: int, stage: int):
    """For each row: id, words, words removed, the kept words joined by a space."""
    from itertools import compress as pick

    import numpy as np
    import zstandard

    heads = int(kept[-1])
    length = kept[len(kept) - 1 - heads : -1]
    starts, group, later = kept[: len(kept) - 1 - heads].reshape(3, -1)
    earlier = chunk.bits(stage, int(length.sum()))
    first = np.cumsum(length) - length
    # the windows of each occurrence, and those of the stretch that was sent for it
    own, sent = spans_to_indices(starts, length[group]), spans_to_indices(first[group], length[group])
    gone = own[earlier[sent] | np.repeat(later.astype(bool), length[group])]
    change = np.zeros(int(chunk.counts.sum()) + 1, np.int64)
    np.add.at(change, gone, 1)
    np.add.at(change, gone + window, -1)
    keep = np.cumsum(change)[:-1] == 0
    sizes, joined, at, cut = unpack_numbers(chunk.of["sizes"][0].as_py()).astype(np.int64).tolist(), zstandard.decompress(chunk.of["text"][0].as_py()), 0, 0
    for row, n, size in zip(chunk.of["ids"][0].values, chunk.counts.tolist(), sizes, strict=True):
        words, mask = joined[cut : cut + size].split(), keep[at : at + n]
        at, cut = at + n, cut + size
        removed = int(n - mask.sum())
        yield row.as_py(), n, removed, b" ".join(pick(words, mask.tolist()) if removed else words)


def _frames(docs: DataFrame, id_col: str, text_col: str, buckets: int, chunk_bytes: int) -> DataFrame:
    """A row for each chunk, with its documents, and rows of its distinct words by bucket."""
    from pyspark.sql.pandas.types import to_arrow_type

    kind = docs.schema[id_col].dataType
    id_type = to_arrow_type(kind)
    docs = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    if not isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        from pagesieve.operators.partition import ranks

        ranked = materialise(ranks(docs.select(F.col("doc_id").alias("_known")).where("_known is not null").distinct(), "_known"))
        docs = docs.join(ranked, F.col("doc_id") == F.col("_known"), "left")
        order = F.col("rank")
    else:
        order = F.col("doc_id").cast("long")
    rows = docs.select("doc_id", F.coalesce(order, F.lit(LAST)).alias("order_id"), F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("body"))

    def each(batches):
        from collections import defaultdict
        from itertools import count

        import numpy as np
        import pyarrow as pa
        import xxhash
        import zstandard
        from pyspark import TaskContext

        part, made = TaskContext.get().partitionId(), 0
        names = ["chunk", "bucket", "a", "b", "counts", "order_ids", "ranks", "places", "listed", "sizes", "text", "ids"]
        types = [pa.int64(), pa.int32(), *[pa.binary()] * 6, pa.int64(), *[pa.binary()] * 2, pa.list_(id_type)]

        def close(ids, order_ids, bodies):
            places: dict[bytes, int] = defaultdict(count().__next__)
            split = [b.split() for b in bodies]
            flat = np.concatenate([np.fromiter(map(places.__getitem__, ws), np.int64, len(ws)) for ws in split])
            listed = list(places)
            # the commonest word first, so that ranks pack well; ranks mean nothing outside the chunk
            by_use = np.argsort(-np.bincount(flat, minlength=len(listed)), kind="stable")
            rank = np.empty(len(listed), np.int64)
            rank[by_use] = np.arange(len(listed))
            hashed = np.fromiter(map(xxhash.xxh64_intdigest, listed), np.uint64, len(listed))
            order, dealt = _dealt(_home(hashed, buckets))
            chunk = part << 32 | made
            frame = [chunk, None, None, None, pack_numbers(list(map(len, split))), _packed(np.array(order_ids, "<i8")), pack_ranks(rank[flat]), pack_numbers(rank[order]), len(listed), pack_numbers(list(map(len, bodies))), zstandard.compress(b"".join(bodies), 3), ids]
            out = [frame]
            for b, i, j in dealt:
                mine = [listed[k] for k in order[i:j]]
                out.append([chunk, b, pack_numbers(list(map(len, mine))), zstandard.compress(b"".join(mine), 3), *[None] * 8])
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names)

        ids, order_ids, bodies, size = [], [], [], 0
        for batch in batches:
            for a, b, body in zip(batch.column(0), batch.column(1), batch.column(2), strict=True):
                ids.append(a.as_py())
                order_ids.append(b.as_py())
                bodies.append(body.as_py())
                size += len(bodies[-1]) + 16
                if size >= chunk_bytes:
                    yield close(ids, order_ids, bodies)
                    made += 1
                    ids, order_ids, bodies, size = [], [], [], 0
        if ids:
            yield close(ids, order_ids, bodies)

    schema = f"{SENT}, counts binary, order_ids binary, ranks binary, places binary, listed long, sizes binary, text binary, ids array<{kind.simpleString()}>"
    # by chunk, so that no round shuffles the frames; as many sets of files as a shuffle has parts, or Spark would shuffle them all the same
    return materialise_by(rows.mapInArrow(each, schema), "chunk", int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, rounds: int = ROUNDS, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, kept (binary, UTF-8): one row for each row of ``docs``."""
    small_batches(docs.sparkSession)
    total = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    buckets = max(1, -(-total // (chunk_bytes * CHUNKS_A_BUCKET)))
    made = _frames(docs, id_col, text_col, buckets, chunk_bytes)
    frames, words = made.where("bucket is null"), made.where("bucket is not null").select("chunk", "bucket", "a", "b")
    own = ["chunk", "counts", "order_ids", "ranks", "places", "listed"]
    anchored, windowed = rounds + 1, rounds + 2

    def answered(sent: DataFrame, stage: int, answer) -> DataFrame:
        """What the buckets answer to rows of ``sent``."""
        return materialise(sent.groupBy("bucket").applyInArrow(lambda group: _answers(group, answer(group), stage), ANSWER))

    def asked(told: list[DataFrame], rows) -> DataFrame:
        """What each chunk sends, once it has been told all answers so far."""
        every = told[0]
        for x in told[1:]:
            every = every.unionByName(x)

        def each(key, frame, answers):
            return _sent(list(rows(Chunk(frame, answers), key[0].as_py())) if len(frame) else [])

        return frames.select(*own).groupBy("chunk").cogroup(every.drop("top").groupBy("chunk")).applyInArrow(each, SENT)

    def top(told: DataFrame) -> int:
        return int(told.agg(F.max("top")).first()[0] or 0)

    def part_rows(level: int):
        def rows(chunk, key):
            distinct, _, dealt = chunk.parts(compress(chunk.levels(level - 1, buckets)[-1]), buckets)
            return [(key, b, _packed(distinct[:, i:j]), b"") for b, i, j in dealt]

        return rows

    told = [answered(words, 0, lambda group: _name_words(group, buckets))]
    base = 0
    for k in range(1, rounds + 1):
        base = max(base, top(told[-1])) + 1
        told.append(answered(asked(told, part_rows(k)), k, lambda group, base=base: _name_parts(group, buckets, base)))

    first = materialise(asked(told, lambda chunk, key: _anchor_rows(chunk, key, rounds, buckets, window)))
    shared = answered(first.where("bucket is not null"), anchored, _join_anchors)
    discard(*told[1:])

    # from here on a chunk's kept rows travel with its answers
    def keeps(sent: DataFrame) -> DataFrame:
        none = F.lit(0).cast("long")
        return sent.where("bucket is null").select("chunk", F.lit(-1).alias("stage"), F.lit(0).alias("bucket"), none.alias("n"), F.col("a").alias("data"), none.alias("top")).unionByName(
            sent.where("bucket is null").select("chunk", F.lit(-2).alias("stage"), F.lit(0).alias("bucket"), none.alias("n"), F.col("b").alias("data"), none.alias("top"))
        )

    def window_rows(chunk, key):
        return _window_rows(chunk, key, (chunk.answers[-1][0][1], _unpacked(chunk.answers[-2][0][1], "<i8")), window, anchored)

    second = materialise(asked([told[0], shared, keeps(first)], window_rows))
    earlier = answered(second.where("bucket is not null"), windowed, lambda group: _join_windows(group, window))
    discard(told[0], first, shared)

    def finish(key, frame, answers):
        import pyarrow as pa

        rows = []
        if len(frame):
            chunk = Chunk(frame, answers)
            rows = _kept_rows(chunk, _unpacked(chunk.answers[-2][0][1], "<i8"), window, windowed)
        columns = list(zip(*rows, strict=True)) or [[]] * 4
        kinds = [frame.schema.field("ids").type.value_type, pa.int64(), pa.int64(), pa.binary()]
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], ["doc_id", "n_words", "n_removed", "kept"])

    kind = docs.schema[id_col].dataType.simpleString()
    last = frames.select("chunk", "counts", "order_ids", "sizes", "text", "ids").groupBy("chunk").cogroup(earlier.unionByName(keeps(second)).drop("top").groupBy("chunk"))
    return last.applyInArrow(finish, f"doc_id {kind}, n_words long, n_removed long, kept binary")
