"""Matching documents against filters: the strategies compared with one another.

All return doc_id, filter_id with each pair once. ``anchors`` come from pagesieve.operators.relax. Where literals or anchors
have a column not_in, hits of a filter in that document are left out, before anything is moved for them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagesieve.model import attributes
from pagesieve.operators import index, relax, rolling, stage, trie
from pagesieve.storage import materialise

#: Anchors up to which windows are sifted by one sieve; of more, long ones meet by minimizers.
SIFTED = 1 << 26
ENGINES = ("auto", "rolling", "gram", "trie", "joined", "passes")
#: Minimizers: windows of so many characters, the smallest of so many in a row.
GRAM, RUN = 16, 16


def naive(docs: DataFrame, filters: DataFrame) -> DataFrame:
    """Every filter on every document; the baseline, and the way for the few filters that no index serves."""
    ok = F.forall("preds", lambda p: stage.holds(p, docs.schema))
    return docs.join(filters.select("filter_id", "preds"), ok).select("doc_id", "filter_id")


def naive_literals(docs: DataFrame, literals: DataFrame, attr: str = "text") -> DataFrame:
    """The same for filters that are one literal each (filter_id, literal)."""
    return counted(docs.select("doc_id", attr).join(literals.select("filter_id", "literal"), F.contains(attr, "literal")).select("doc_id", "filter_id"), literals)


def counted(hits: DataFrame, anchors: DataFrame) -> DataFrame:
    """``hits`` that their filters count, for engines that don't look at not_in."""
    if "not_in" not in anchors.columns:
        return hits
    return hits.join(anchors.select("filter_id", "not_in").distinct(), "filter_id").where("not_in is null or not_in <> doc_id").select("doc_id", "filter_id")


def _engine(anchors: DataFrame, engine: str, verify: bool = False, passes: bool = False) -> str:
    if engine not in ENGINES:
        raise ValueError(engine)
    if engine != "auto":
        return engine
    from pagesieve.plans import planner

    return planner.choose(anchors, verify=verify, passes=passes).engine


def _joined(docs: DataFrame, anchors: DataFrame, attr: str, sought: str, ahead: bool = False) -> DataFrame:
    """Candidates for a column ``sought`` of ``anchors``: by sifted windows of the anchor, or, of very many anchors, by minimizers where it is long enough.

    ``ahead``: as in index.gram_hits."""
    if anchors.count() <= SIFTED:
        return index.gram_hits(docs, anchors, attr, ahead=ahead)
    long = F.length(sought) >= GRAM + RUN - 1
    few = index.minimizer_hits(docs, anchors.where(long).select("filter_id", F.col(sought).alias("literal"), *relax._own(anchors)), GRAM, RUN, attr)
    few = stage.verify_literals(few, docs, anchors.select("filter_id", F.col(sought).alias("literal")), attr)
    return few.unionByName(index.gram_hits(docs, anchors.where(~long), attr, ahead=ahead)).distinct()


def in_passes(docs: DataFrame, anchors: DataFrame, attr: str = "text", most_bytes: int | None = None) -> DataFrame:
    """The rolling scan of anchors whose index is too large to send at once: equal stretches in order of the anchors are sent, and documents read for each.

    Neither windows nor hits are shuffled, of which short anchors have far more than there are documents and filters.
    """
    from pagesieve.operators.partition import ranks
    from pagesieve.plans import planner

    most_bytes = planner.SENT_BYTES if most_bytes is None else most_bytes
    ranked = ranks(anchors.where("k > 0").select("filter_id", "anchor", "k", *relax._own(anchors)), "anchor", "filter_id")
    total, n = ranked.count(), 1
    stretch = lambda n: F.expr(f"rank * {n}L div {max(1, total)}")
    # rows are dealt evenly, bytes not quite
    while (size := rolling.packed_size(ranked, stretch(n))) > most_bytes and n < total:
        n = min(total, max(n + 1, -(-n * size // most_bytes)))
    out = None
    for i in range(n):
        found = rolling.hits(docs, rolling.prepare(ranked.where(stretch(n) == i), most_bytes=None), attr)
        out = found if out is None else out.unionByName(found)
    if n > 1 and not ranked.groupBy("filter_id").count().where("count > 1").isEmpty():
        # a filter may have anchors in several stretches
        return out.distinct()
    return out


def partial(docs: DataFrame, anchors: DataFrame, attr: str = "text", engine: str = "auto", verify: bool = False, ahead: bool = False) -> DataFrame:
    """Documents that contain a filter's anchor. ``ahead``: the column literal will be compared, so joins may leave out hits that it can't have."""
    engine = _engine(anchors, engine, verify, passes=not verify and not ahead)
    if engine == "rolling":
        return rolling.hits(docs, anchors, attr, verify)
    if engine == "passes":
        return in_passes(docs, anchors, attr)
    if engine == "trie":
        return counted(trie.hits(docs, anchors, attr), anchors)
    if engine == "joined":
        return _joined(docs, anchors, attr, "anchor", ahead)
    return index.gram_hits(docs, anchors, attr, ahead=ahead)


def partial_counts(docs: DataFrame, anchors: DataFrame, attr: str = "text", engine: str = "auto") -> DataFrame:
    """doc_id, n: rows whose n add up to a document's rows in ``partial``, far fewer of them if filters share anchors. Ids of documents are different, and filters have one anchor each."""
    engine = _engine(anchors, engine)
    if engine == "gram" or engine == "joined" and anchors.count() <= SIFTED:
        return index.gram_counts(docs, anchors, attr)
    return partial(docs, anchors, attr, engine).select("doc_id", F.lit(1).cast("long").alias("n"))


def indexed(docs: DataFrame, literals: DataFrame, attr: str = "text", engine: str = "trie") -> DataFrame:
    """An index on whole literals. A trie holds them as they are, if it has few enough nodes to be sent; the others file each
    under its first window of the largest size that fits, and compare the whole literal as part of the lookup."""
    whole = relax.identity(literals)
    if engine == "trie" and trie.characters(whole) <= trie.MOST_NODES:
        return counted(trie.hits(docs, whole, attr), whole)
    return staged_literals(docs, relax.prefix(literals, 64, short="tier"), attr, "auto" if engine == "trie" else engine)


def relaxed(docs: DataFrame, anchors: DataFrame, attr: str = "text", engine: str = "auto") -> DataFrame:
    return partial(docs, anchors, attr, engine)


def staged_literals(docs: DataFrame, anchors: DataFrame, attr: str = "text", engine: str = "auto") -> DataFrame:
    """Anchors looked up, then the whole literal (column literal of ``anchors``) compared.

    A scan that has the text at hand compares at once; else the text is joined back for documents with partial hits.
    """
    engine = _engine(anchors, engine, verify=True)
    if engine == "rolling":
        return rolling.hits(docs, anchors, attr, verify=True)
    found = _joined(docs, anchors, attr, "literal", ahead=True) if engine == "joined" else partial(docs, anchors, attr, engine, ahead=True)
    return stage.verify_literals(found, docs, anchors, attr)


def staged(docs: DataFrame, anchors: DataFrame, filters: DataFrame, attr: str = "text", engine: str = "auto", which: Column | None = None) -> DataFrame:
    """Anchors looked up, then whole filters evaluated; where ``which`` is false for a filter its partial hits pass.

    Filters that pass are told apart before the lookup, so their hits meet neither a filter nor a text."""
    engine = _engine(anchors, engine)
    passing = None
    if which is not None:
        # unknown is evaluated
        told = materialise(anchors.join(filters.select("filter_id", F.coalesce(which, F.lit(True)).alias("_staged")), "filter_id"))
        passing, anchors = told.where("not _staged").drop("_staged"), told.where("_staged").drop("_staged")
    found, texts, held = stage.sifted(partial(docs, anchors, attr, engine, ahead=True), docs, filters)
    checked = stage.verify(found, texts, held)
    return checked if passing is None else checked.unionByName(partial(docs, passing, attr, engine))


def staged_patterns(docs: DataFrame, filters: DataFrame, k: int = 32, attr: str = "text") -> DataFrame:
    """Filters whose predicates have required literals, all of ``attr``: each is looked up by the one of them that the fewest documents contain, then evaluated.

    A literal that is everywhere, such as boilerplate, would have every filter evaluated on every document.
    """
    literals = materialise(relax.literals(filters))
    anchors = materialise(relax.rarest_literal(literals, docs, k, attr))
    return stage.verify(partial(docs, anchors, attr), docs, filters)


def minimizer(docs: DataFrame, literals: DataFrame, k: int = 16, w: int = 16, attr: str = "text") -> DataFrame:
    return stage.verify_literals(index.minimizer_hits(docs, literals, k, w, attr), docs, literals, attr)


def run(docs: DataFrame, filters: DataFrame, k: int = 32, selectivity: DataFrame | None = None, verify: bool = True, engine: str = "auto", which: Column | None = None) -> DataFrame:
    """Any filters: the most selective indexable predicate of each is looked up in its index, filters without one are
    evaluated naively, and partial hits are verified (or passed on, if ``verify`` is false)."""
    kinds = attributes(docs.schema)
    picked = relax.pick_predicate(filters, selectivity)
    lone = filters.join(picked.select("filter_id", "pred_no"), "filter_id").select("filter_id", "client_id", F.array(F.expr("preds[pred_no]")).alias("preds"))
    textual = lone.join(picked.where("index = 'gram'").select("filter_id"), "filter_id", "left_semi")
    # three lanes: texts as they are, texts and literals in lower case for patterns that ignore case, and bytes as signs
    lanes = ((relax.literals, F.col), (relax.folded_literals, F.lower), (relax.byte_literals, lambda a: relax.as_signs(a, kinds[a])))
    parts, filed = [], None
    for literals, shown in lanes:
        anchors = materialise(relax.longest(literals(textual), k))
        filed = anchors.select("filter_id") if filed is None else filed.unionByName(anchors.select("filter_id"))
        for attr in sorted(r["attr"] for r in anchors.select("attr").distinct().collect() if r["attr"] in kinds):
            parts.append(partial(docs.select("doc_id", shown(attr).alias(attr)), anchors.where(F.col("attr") == attr), attr, engine))
    parts += [index.equal_hits(docs, picked.where("index = 'equal'")), index.number_hits(docs, picked.where("index = 'number'"))]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    out = stage.verify(out, docs, filters, which) if verify else out
    # filters without an index, or with nothing to file them under; admission turns nearly all of these away
    unserved = picked.where("index is null").select("filter_id").unionByName(textual.select("filter_id").join(filed, "filter_id", "left_anti"))
    return out.unionByName(naive(docs, filters.join(unserved, "filter_id", "left_semi"))).distinct()


def conj_intersect(docs: DataFrame, filters: DataFrame) -> DataFrame:
    """Every predicate looked up on its own, and documents kept that have all: an ablation of ``run``."""
    from pagesieve.operators.partition import ranks

    each = filters.select("filter_id", "client_id", "staging", "version", F.posexplode("preds").alias("pred_no", "p"))
    dealt = materialise(ranks(each, "filter_id", "pred_no"))
    single = dealt.select(F.col("rank").alias("filter_id"), "client_id", F.array("p").alias("preds"), "staging", "version")
    hits = run(docs, single).join(dealt.select(F.col("rank").alias("single"), F.col("filter_id").alias("owner")), F.col("filter_id") == F.col("single"))
    whole = hits.groupBy("doc_id", F.col("owner").alias("filter_id")).agg(F.count("*").alias("seen"))
    return whole.join(filters.select("filter_id", F.size("preds").alias("n")), "filter_id").where("seen = n").select("doc_id", "filter_id")


def alternation_prefilter(docs: DataFrame, patterns: DataFrame, attr: str = "text", most: int = 500) -> DataFrame:
    """Few patterns as one alternation that a document must match before each is tried: an ablation."""
    rows = patterns.select("filter_id", "pattern").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} patterns")
    joined = "|".join(f"(?:{r['pattern']})" for r in rows)
    maybe = docs.select("doc_id", attr).where(F.rlike(attr, F.lit(joined)))
    return maybe.join(patterns.select("filter_id", "pattern"), F.rlike(attr, "pattern")).select("doc_id", "filter_id")


def sharded(docs: DataFrame, anchors: DataFrame, shards: DataFrame, attr: str = "text", engine: str = "rolling", verify: bool = False) -> DataFrame:
    """shard_id, doc_id, filter_id: every document against every shard, shard after shard.

    ``shards``: filter_id, shard_id. One index at a time has to fit; documents aren't copied. As many passes as shards.
    """
    placed = anchors.join(shards.select("filter_id", "shard_id"), "filter_id")
    out = None
    for shard in sorted(r["shard_id"] for r in shards.select("shard_id").distinct().collect()):
        mine = placed.where(F.col("shard_id") == shard).drop("shard_id")
        found = (staged_literals if verify else partial)(docs, mine, attr, engine).select(F.lit(shard).cast("int").alias("shard_id"), "doc_id", "filter_id")
        out = found if out is None else out.unionByName(found)
    return out
