"""Toxicity by the nearest labelled examples (operator 6).

A text is the TF-IDF vector of all its words in lower case: (1 + ln count) * ln((1 + N) / (1 + df)), words being
told apart by a hash into SPACE dimensions, so that the space has the same size for any corpus. Words that don't stand
out in toxic examples (chi-squared) weigh ORDINARY times as much as those that do; none is left out. Labelled examples
with equal vectors share an entry of an inverted index whose postings come in blocks of entries, each with the largest
weight that a term has in it. What terms that many examples have add to a cosine is computed beforehand for many texts at once, as
their postings would open every block; as all weights are positive, the k-th best of these sums is a lower bound of the k-th
best cosine. Sums of largest weights bound the rest, and all blocks whose bound reaches the k-th best are opened: the neighbours are exact. They
vote with weight 1/(distance + 0.001), and a logistic curve, fitted on the votes that each example gets without itself,
makes the vote a probability. The nearest entries are given as evidence.

Only the examples are a sample: at most ``examples`` labelled rows, by a hash of their id, so the index has a bound
and is sent to all tasks, as is one weight for each dimension. Document frequencies are those of the whole table, every
text is read whole and every row gets a score.

Defined cases: a null text counts as empty; a text that has no word in common with any example gets no evidence and the
share of toxic examples as its vote; labels that are null don't count, and of several labels of an id the larger does;
if an id has several texts, each is an example; ids can be of any type; without any usable label, or with one class only, the
score is the smoothed share of toxic examples; equal texts get equal scores; of equally near entries all vote; other
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.llm.packing import fresh, small_batches, spans_to_indices
from pagesieve.storage import Shared, materialise

EXAMPLES, NEIGHBOURS, THRESHOLD = 3000, 15, 0.7
SPACE, ORDINARY, BLOCK, LEAST_DF, DENSE = 1 << 20, 0.3, 64, 3, 0.05
#: Queries whose common terms are looked up at once.
AT_ONCE = 64
#: chi-squared of one degree of freedom at 0.1 %, a fixed value
STANDS_OUT = 10.83
WORD = re.compile(r"\w+")


def terms_of(text: str, space: int = SPACE):
    """Dimensions of the text's words, in order, and how often each occurs."""
    import numpy as np
    import xxhash

    counts = Counter(WORD.findall(text.lower()))
    at = np.fromiter((xxhash.xxh32_intdigest(w.encode()) % space for w in counts), np.int64, len(counts))
    terms, place = np.unique(at, return_inverse=True)
    return terms, np.bincount(place, np.fromiter(counts.values(), np.float64, len(counts)), len(terms)).astype(np.int64)


def standing_out(terms, toxic, space: int = SPACE):
    """Of every dimension, whether it stands out in toxic examples. ``terms``: one array for each example, ``toxic``: their labels."""
    import numpy as np

    n, n_toxic = len(terms), int(sum(toxic))
    if not 0 < n_toxic < n:
        return np.zeros(space, bool)
    count = lambda chosen: np.bincount(np.concatenate(chosen) if chosen else np.zeros(0, np.int64), minlength=space).astype(np.float64)
    df, toxic_df = count(terms), count([t for t, y in zip(terms, toxic, strict=True) if y])
    odds = toxic_df * n - df * n_toxic
    chi = odds * odds * n / np.maximum(df * (n - df) * float(n_toxic) * float(n - n_toxic), 1e-9)
    return (df >= LEAST_DF) & (odds > 0) & (chi > STANDS_OUT)


class BlockMaxIndex:
    """Unit vectors in blocks. ``rows``: (terms, weights) arrays; ``sizes``: examples that share each vector.

    Terms that over DENSE of the entries have are columns of a matrix, as their postings would name nearly every block; what
    they add to the cosines of a query is exact from the start, and the blocks' bounds hold the rest.
    """

    def __init__(self, rows, sizes, n_terms: int, block: int = BLOCK, dense: float = DENSE):
        import numpy as np

        self.n, self.block, self.blocks = len(rows), block, -(-len(rows) // block)
        self.sizes = np.asarray(sizes, np.int64)
        entry = np.repeat(np.arange(self.n, dtype=np.int32), [len(t) for t, _ in rows])
        term = np.concatenate([t for t, _ in rows]) if rows else np.zeros(0, np.int64)
        weight = np.concatenate([w for _, w in rows]) if rows else np.zeros(0)
        self.common = np.flatnonzero(np.bincount(term, minlength=n_terms) > max(1, dense * self.n))
        at = np.minimum(np.searchsorted(self.common, term), max(len(self.common) - 1, 0))
        often = self.common[at] == term if len(self.common) else np.zeros(len(term), bool)
        self.columns = np.zeros((self.n, len(self.common)))
        self.columns[entry[often], at[often]] = weight[often]
        entry, term, weight = entry[~often], term[~often], weight[~often]
        order = np.lexsort((entry, term))
        self.entry, term, self.weight = entry[order], term[order], weight[order]
        group = term * (self.blocks + 1) + self.entry // block
        self.start = np.flatnonzero(np.diff(group, prepend=-1))
        self.length = np.diff(np.append(self.start, len(group)))
        self.top = np.maximum.reduceat(self.weight, self.start) if len(group) else self.weight
        self.block_of = self.entry[self.start] // block
        # the terms that have postings, and where each one's blocks are
        self.terms, first = np.unique(term[self.start], return_index=True)
        self.of_term = np.append(first, len(self.start))

    def common_parts(self, queries):
        """What the common terms add to the cosine of each query (terms, weights) and each entry."""
        import numpy as np

        asked = np.zeros((len(queries), len(self.common)))
        for row, (terms, weights) in zip(asked, queries, strict=True):
            at = np.searchsorted(terms, self.common)
            held = np.flatnonzero(at < len(terms))
            held = held[terms[at[held]] == self.common[held]]
            row[held] = weights[at[held]]
        return asked @ self.columns.T

    def nearest(self, queries, k: int, without=None):
        """For each query (terms, weights): entries that hold the ``k`` nearest examples, and all as near as the last, their cosines over
        zero; their cosines; blocks opened. ``without``: for each query an entry of which one example doesn't count.
        """
        import numpy as np

        if not self.n or not queries:
            return [(np.zeros(0, np.int64), np.zeros(0), 0) for _ in queries]
        m = len(queries)
        sims = self.common_parts(queries)
        sizes = np.broadcast_to(self.sizes, (m, self.n))
        if without is not None:
            sizes = sizes.copy()
            sizes[np.arange(m), without] -= 1
            sims[sizes == 0] = 0.0
        kth = lambda: np.partition(sims, self.n - k, axis=1)[:, self.n - k] if self.n > k else np.zeros(m)
        # weights are positive, so what common terms add is a lower bound of the cosine, and the k-th best of these one of the k-th best
        least = kth()
        asked = np.repeat(np.arange(m), [len(t) for t, _ in queries])
        terms, weights = np.concatenate([t for t, _ in queries]), np.concatenate([w for _, w in queries])
        at = np.searchsorted(self.terms, terms)
        held = np.flatnonzero(at < len(self.terms))
        held = held[self.terms[at[held]] == terms[held]]
        at = at[held]
        spread = self.of_term[at + 1] - self.of_term[at]
        lists = spans_to_indices(self.of_term[at], spread)
        asked, factor = np.repeat(asked[held], spread), np.repeat(weights[held], spread)
        of = asked * self.blocks + self.block_of[lists]
        bound = np.maximum.reduceat(sims, np.arange(0, self.n, self.block), axis=1) + np.bincount(of, factor * self.top[lists], minlength=m * self.blocks).reshape(m, self.blocks)
        opened = (bound > 0) & (bound >= least[:, None] - 1e-9)
        mine = opened.ravel()[of]
        lists, asked, factor = lists[mine], asked[mine], factor[mine]
        length = self.length[lists]
        places = spans_to_indices(self.start[lists], length)
        sims += np.bincount(np.repeat(asked, length) * self.n + self.entry[places], self.weight[places] * np.repeat(factor, length), minlength=m * self.n).reshape(m, self.n)
        sims[~np.repeat(opened, self.block, axis=1)[:, : self.n] | (sizes == 0)] = 0.0
        out = []
        for row, last, own, count in zip(sims, kth(), sizes, opened.sum(axis=1).tolist(), strict=True):
            there = np.flatnonzero(row >= max(last - 1e-12, 1e-15))
            order = there[np.argsort(-row[there], kind="stable")]
            enough = int(np.searchsorted(np.cumsum(own[order]), k))
            if enough < len(order):
                order = order[row[order] >= row[order[enough]] - 1e-12]
            out.append((order, row[order], count))
        return out


class Model:
    """Weights, examples and calibration; of bounded size, and sent to all tasks."""

    def __init__(self, idf, examples, neighbours: int = NEIGHBOURS):
        """``examples``: (doc_id, label, terms, counts), arrays of dimensions in order and of how often each occurs."""
        import numpy as np

        examples = sorted(examples, key=lambda x: (str(x[0]), x[2].tolist(), x[3].tolist()))
        out = standing_out([t for _, _, t, _ in examples], [y for _, y, _, _ in examples], len(idf))
        self.weights, self.k = (np.asarray(idf) * np.where(out, 1.0, ORDINARY)).astype(np.float32), neighbours
        merged: dict[tuple, list] = {}
        for doc_id, label, terms, counts in examples:
            held = merged.setdefault((terms.tobytes(), counts.tobytes()), [0, 0, doc_id, terms, counts])
            held[0] += 1
            held[1] += label
        # alike vectors stand together: in order of the term with the largest weight
        rows = [(*self.vector(t, c), n, bad, first) for n, bad, first, t, c in merged.values()]
        rows.sort(key=lambda r: (int(r[0][np.argmax(r[1])]), -float(r[1].max())) if len(r[0]) else (-1, 0.0))
        self.sizes, self.toxic = np.array([r[2] for r in rows], np.int64), np.array([r[3] for r in rows], np.float64)
        self.first = [r[4] for r in rows]
        self.index = BlockMaxIndex([r[:2] for r in rows], self.sizes, len(idf))
        n, bad = int(self.sizes.sum()) if rows else 0, float(self.toxic.sum())
        self.prior, self.curve = (bad + 1) / (n + 2), None
        if 0 < bad < n and n > 1:
            entries, labels = (np.concatenate(x) for x in zip((np.flatnonzero(self.toxic), np.ones(int((self.toxic > 0).sum()))), (np.flatnonzero(self.sizes > self.toxic), np.zeros(int((self.sizes > self.toxic).sum()))), strict=True))
            counts = np.where(labels > 0, self.toxic[entries], self.sizes[entries] - self.toxic[entries])
            votes = []
            for at in range(0, len(entries), AT_ONCE):
                some = entries[at : at + AT_ONCE]
                for i, label, near in zip(some, labels[at : at + AT_ONCE], self.index.nearest([rows[i][:2] for i in some], neighbours, some), strict=True):
                    votes.append(self.vote(near, (i, label)))
            self.curve = _logistic(np.array([_logit(v) for v in votes]), labels, counts)

    def vector(self, terms, counts):
        """The terms that weigh anything, and the unit vector's weights."""
        import numpy as np

        weights = (1 + np.log(counts)) * self.weights[terms].astype(np.float64)
        norm = math.sqrt(float((weights * weights).sum()))
        return (terms[weights > 0], weights[weights > 0] / norm) if norm else (terms[:0], weights[:0])

    def vote(self, found, without=None) -> float:
        """The share of toxic examples among the nearest, by distance; ``without``: an entry and the label of one example of it."""
        import numpy as np

        near, sims, _ = found
        sizes, toxic = self.sizes[near].astype(np.float64), self.toxic[near].copy()
        if without is not None:
            mine = near == without[0]
            sizes[mine] -= 1
            toxic[mine] -= without[1]
        weight = 1 / (1e-3 + np.maximum(0.0, 1 - sims))
        total = float((weight * sizes).sum())
        return float((weight * toxic).sum()) / total if total else self.prior

    def scores(self, texts):
        """For each text (terms, counts): its probability, and up to three nearest (doc_id, cosine, share of toxic)."""
        for at in range(0, len(texts), AT_ONCE):
            some = texts[at : at + AT_ONCE]
            if self.curve is None:
                yield from [(self.prior, [])] * len(some)
                continue
            for found in self.index.nearest([self.vector(*x) for x in some], self.k):
                a, b = self.curve
                evidence = [(self.first[i], float(s), float(self.toxic[i] / self.sizes[i])) for i, s in zip(found[0][:3], found[1][:3], strict=True)]
                yield 1 / (1 + math.exp(-(a * _logit(self.vote(found)) + b))), evidence


def _logit(p: float) -> float:
    p = min(max(p, 1e-3), 1 - 1e-3)
    return math.log(p / (1 - p))


def _logistic(x, y, n, rounds: int = 100):
    """Slope (not below 0) and offset of a logistic curve with a weak prior, by Newton's method."""
    import numpy as np

    a, b = 1.0, 0.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
        g = np.array([(n * (p - y) * x).sum() + 0.1 * (a - 1), (n * (p - y)).sum()])
        w = n * p * (1 - p)
        h = np.array([[(w * x * x).sum() + 0.1, (w * x).sum()], [(w * x).sum(), w.sum() + 1e-6]])
        step = np.clip(np.linalg.solve(h, g), -1, 1)
        a, b = a - step[0], b - step[1]
        if abs(step).max() < 1e-10:
            break
    return max(float(a), 0.0), float(b)


def read(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", space: int = SPACE) -> DataFrame:
    """doc_id, key (a hash of the text), terms, counts: the words of every row of ``docs`` as dimensions."""
    small_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def each(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            found = [terms_of(text.as_py(), space) for text in batch.column(2)]
            ends = np.cumsum([0, *(len(t) for t, _ in found)], dtype=np.int32)
            lists = [pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([x[k] for x in found]).astype(np.int32) if found else np.zeros(0, np.int32))) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *lists], ["doc_id", "key", "terms", "counts"])

    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("key"), text.alias("text"))
    return rows.mapInArrow(each, f"doc_id {kind}, key long, terms array<int>, counts array<int>")


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", examples: int = EXAMPLES, neighbours: int = NEIGHBOURS, space: int = SPACE) -> tuple[Model, DataFrame]:
    """The model, and what ``read`` makes of every row of ``docs``, written.

    ``labels`` (doc_id and ``label_col``) must hold only rows to learn from.
    """
    import numpy as np

    rows = materialise(read(docs, id_col, text_col, space))
    # no more rows than there are dimensions
    counted = rows.select(F.explode("terms").alias("t")).groupBy("t").agg(F.count("*").alias("n")).toArrow()
    df = np.zeros(space, np.int64)
    df[counted.column("t").to_numpy()] = counted.column("n").to_numpy()
    idf = np.log((1 + rows.count()) / (1 + df))
    usable = labels.where(F.col(label_col).isNotNull()).groupBy(F.col("doc_id").alias("_id")).agg(F.max(F.when(F.col(label_col) > 0, 1).otherwise(0)).alias("_label"))
    # ``examples`` rows of an id and a number: a proven bound
    sample = usable.where("_id is not null").orderBy(F.xxhash64("_id"), "_id").limit(examples)
    held = rows.join(F.broadcast(sample), F.col("doc_id") == F.col("_id")).select("doc_id", "_label", "terms", "counts").distinct().toArrow()
    lists = ([x.values.to_numpy().astype(np.int64) for x in held.column(c)] for c in ("terms", "counts"))
    known = list(zip(held.column("doc_id").to_pylist(), held.column("_label").to_pylist(), *lists, strict=True))
    del counted, df, held
    return Model(idf, known, neighbours), rows


def score(model: Model, rows: DataFrame) -> DataFrame:
    """doc_id, key, score, evidence (doc_id, cosine, toxic) for each row that ``fit`` has read."""
    from pyspark.sql.pandas.types import to_arrow_type

    table = Shared(rows.sparkSession, model)
    kind, id_type = rows.schema["doc_id"].dataType.simpleString(), to_arrow_type(rows.schema["doc_id"].dataType)

    def each(batches):
        import numpy as np
        import pyarrow as pa

        evidence = pa.list_(pa.struct([("doc_id", id_type), ("cosine", pa.float64()), ("toxic", pa.float64())]))
        model = table.value
        for batch in batches:
            terms, counts = (batch.column(k).flatten().to_numpy(zero_copy_only=False).astype(np.int64) for k in (2, 3))
            ends = np.cumsum([0, *batch.column(2).value_lengths().to_pylist()])
            got = list(model.scores([(terms[i:j], counts[i:j]) for i, j in zip(ends[:-1], ends[1:], strict=True)]))
            near = [[{"doc_id": d, "cosine": s, "toxic": y} for d, s, y in e] for _, e in got]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([s for s, _ in got], pa.float64()), pa.array(near, evidence)], ["doc_id", "key", "score", "evidence"])

    return rows.select("doc_id", "key", "terms", "counts").mapInArrow(each, f"doc_id {kind}, key long, score double, evidence array<struct<doc_id:{kind},cosine:double,toxic:double>>")


def held_out(id_col: str):
    """The rows that no model learns from: a third, by CRC-32 of the id as text."""
    return F.crc32(F.col(id_col).cast("string")) % 3 == 1


def _scored(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, **how) -> DataFrame:
    learn = labels.where(~F.coalesce(held_out("doc_id"), F.lit(True))).select("doc_id", label_col)
    return score(*fit(docs, learn, id_col, text_col, label_col, **how))


def judge(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", threshold: float = THRESHOLD, **how) -> DataFrame:
    """doc_id, held_out, score, predicted, evidence; learns from the labels that aren't held out."""
    rows = _scored(docs, labels, id_col, text_col, label_col, **how)
    return rows.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "evidence")


def keep_clean(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", threshold: float = THRESHOLD, **how) -> DataFrame:
    """The rows of ``docs`` that aren't judged toxic, with all their columns. A score depends on the text alone, so each row is judged by its own text."""
    bad = materialise(_scored(docs, labels, id_col, text_col, label_col, **how).where(F.col("score") >= threshold).select(F.col("key").alias("_key")).distinct())
    key = fresh(docs.columns, "key_of_text")
    keyed = docs.withColumn(key, F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))
    return keyed.join(bad, keyed[key] == bad["_key"], "left_anti").drop(key)
