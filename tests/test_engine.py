"""Worked examples and invariants of matching; brute force is plain Python."""

import random
import re
import time

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from pagesieve.functions import grams, rxlit
from pagesieve.operators import admit, blacklist, docindex, index, lifecycle, match, metrics, partition, relax, rolling, stage, trie
from pagesieve import model, storage
from pagesieve.plans import lang, planner
from pagesieve.plans.lang import Filter
from pagesieve.workloads.fixtures import as_literals, filters_of

ALPHABET = "abcé漢 x"


def made_texts(seed=1, n=60):
    rng = random.Random(seed)
    return ["".join(rng.choice(ALPHABET) for _ in range(rng.choice((0, 3, 40, 127, 128, 129, 300)))) for _ in range(n)]


@pytest.fixture(scope="module")
def corpus(spark):
    rng = random.Random(2)
    texts = made_texts()
    literals = []
    for k in (3, 4, 7, 8, 9, 16, 33, 70):
        for _ in range(6):
            t = rng.choice([t for t in texts if len(t) >= k])
            at = rng.randrange(len(t) - k + 1)
            literals.append(t[at : at + k])
    literals += ["absent literal", texts[5][:0] or "zz", literals[0], "a", "é漢", " x", "漢", "ab"]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(1000, None)], "doc_id long, text string")
    held = as_literals(spark.createDataFrame([(i, x, -1) for i, x in enumerate(literals)], "filter_id long, literal string, owner long")).cache()
    want = {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x in t}
    return docs, held, want, texts, literals


def pairs(hits):
    rows = [(r.doc_id, r.filter_id) for r in hits.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.mark.parametrize("engine", ["rolling", "gram", "trie", "joined"])
@pytest.mark.parametrize("k", [4, 8, 32])
def test_staged_is_naive_and_within_relaxed(corpus, engine, k):
    docs, held, want, texts, literals = corpus
    anchors = relax.prefix(held, k)
    relaxed = pairs(match.relaxed(docs, anchors, engine=engine))
    assert relaxed == {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x[:k] in t}
    assert pairs(match.staged_literals(docs, anchors, engine=engine)) == want <= relaxed


def test_naive_and_indexed(corpus):
    docs, held, want, *_ = corpus
    assert pairs(match.naive_literals(docs, held)) == want == pairs(match.naive(docs, filters_of(held)))
    assert pairs(match.indexed(docs, held)) == want
    assert pairs(match.staged_literals(docs, relax.longest(held))) == want


@pytest.mark.parametrize("make", [lambda h, d: relax.random_window(h, 8, seed=3), lambda h, d: relax.rarest(h, d, 8, 2), lambda h, d: relax.longest(h, 8), lambda h, d: relax.prefix(h, 16, short="tier")])
def test_every_policy_loses_nothing(corpus, make):
    docs, held, want, _, literals = corpus
    anchors = make(held, docs).cache()
    assert all(r.anchor in literals[r.filter_id] for r in anchors.collect())
    assert pairs(match.staged_literals(docs, anchors)) == want


def test_no_length_of_literal_is_lost(spark):
    rng = random.Random(12)
    texts = ["".join(rng.choice("ab ") for _ in range(rng.randrange(60))) for _ in range(40)] + ["q" * 45]
    literals = [(t[at : at + n] if (at := rng.randrange(max(1, len(t) - n))) + n <= len(t) else "q" * n) for n in range(1, 41) for t in rng.sample(texts, 2)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    held = as_literals(spark.createDataFrame(list(enumerate(literals)), "filter_id long, literal string")).cache()
    want = {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x in t}
    for engine in ("rolling", "gram", "joined", "trie"):
        assert pairs(match.indexed(docs, held, engine=engine)) == want, engine
        assert pairs(match.staged_literals(docs, relax.prefix(held, 32, short="tier"), engine=engine)) == want, engine
    assert pairs(match.relaxed(docs, relax.prefix(held, 32), engine="joined")) == {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x[:32] in t}
    assert pairs(match.run(docs, filters_of(held))) == want


def test_partial_hits_shrink_with_the_anchor(corpus):
    docs, held, *_ = corpus
    sizes = [match.relaxed(docs, relax.prefix(held, k)).count() for k in (4, 8, 16, 32, 64)]
    assert sizes == sorted(sizes, reverse=True)


def test_minimizers_find_every_copy(corpus):
    docs, held, want, _, literals = corpus
    long = held.where("length(literal) >= 33")
    assert pairs(match.minimizer(docs, long)) == {x for x in want if len(literals[x[1]]) >= 33}
    with pytest.raises(ValueError):
        match.minimizer(docs, held)


def test_partly_staged_filters_pass_their_partial_hits(corpus):
    docs, held, want, texts, literals = corpus
    got = pairs(match.staged(docs, relax.prefix(held, 4), filters_of(held), which=F.col("filter_id") % 2 == 0))
    assert got == {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if (x if j % 2 == 0 else x[:4]) in t}


def test_document_index_is_naive_for_any_batch(spark):
    texts = ["the quick brown fox jumps", "a quick brown dog", "", "brown", "the quick-brown fox"] * 3
    literals = ["quick brown fox", "brown", "he quick brown fo", "x jumps", "quick"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    held = as_literals(spark.createDataFrame(list(enumerate(literals)), "filter_id long, literal string"))
    want = {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x in t}
    for n in (1, 4, 100):
        assert pairs(docindex.run(docs, held, n, keep=n == 4)) == want
    work = {n: docindex.work(docs, held, n).first() for n in (1, 4, 100)}
    assert [work[n].batches for n in work] == [15, 4, 1] and len({w.postings for w in work.values()}) == 1
    assert work[1].terms > work[4].terms > work[100].terms and work[1].lookups > work[4].lookups > work[100].lookups == 2
    assert work[1].candidates <= work[4].candidates <= work[100].candidates and work[1].mean_wait == 0 < work[4].mean_wait
    waits = metrics.docindex_delay(100, 10.0, 1.0, 2.0)
    assert waits["fresh_s"] == 8.0


@given(st.lists(st.text(alphabet="ab", min_size=1, max_size=5), min_size=1, max_size=8), st.text(alphabet="ab", max_size=40))
@settings(max_examples=200, deadline=None)
def test_trie_finds_what_is_there(patterns, text):
    found = trie.Trie(sorted((p, [i]) for i, p in enumerate(patterns))).scan(text)
    assert found == {i for i, p in enumerate(patterns) if p in text}


@given(st.text(max_size=80), st.integers(1, 33))
@settings(max_examples=200, deadline=None)
def test_window_hashes_depend_on_the_window_alone(text, k):
    codes = rolling.codes_of(text)
    if len(codes) >= k:
        hashed = rolling.window_hashes(codes, k)
        for i in range(len(hashed)):
            assert hashed[i] == rolling.window_hashes(codes[i : i + k], k)[0]


def test_trie_nodes_are_distinct_prefixes(spark):
    held = as_literals(spark.createDataFrame([(1, "abcd"), (2, "abxy"), (3, "abcd"), (4, "b")], "filter_id long, literal string"))
    assert trie.node_counts(relax.identity(held)).first().trie_nodes == 7 == len(trie.build(relax.identity(held))) - 1


def test_windows_of_long_texts(spark):
    text = "".join(chr(97 + i % 26) for i in range(1000)) + "ß" * 5
    rows = spark.createDataFrame([(1, text), (2, "ab"), (3, None)], "doc_id long, text string")
    got = sorted(r.gram for r in grams.windows(rows, "text", 7, "doc_id").collect())
    assert got == sorted(text[i : i + 7] for i in range(len(text) - 6))


PATTERNS = {
    "plain text": ["plain text"], "colou?r scheme": ["r scheme", "colo"], "(?:red|green) apple": [" apple"], "(?:redder|red) x": [" x", "red"], "a{3}b": ["aaab"], "first.{1,20}last": ["first", "last"],
    r"\d{16}": [], "[A-Z]{3}": [], "(?i)abc": [], r"token = \"[0-9a-f]{40}\"": ['token = "', '"'], r"track\(7\);": ["track(7);"], "ab+c": ["ab", "c"], "^start$": ["start"], r"\Qa.b\E+": None, "x(?=y)z": ["xz"], "(unclosed": [], "a|b": [], "(?:ab)*cd": ["cd"], "a{2,}b": ["aa", "b"],
}


@pytest.mark.parametrize("pattern", PATTERNS)
def test_required_literals(pattern):
    got, want = rxlit.required_literals(pattern), PATTERNS[pattern]
    if want is None:
        return
    for x in want:
        assert x in got, (got, want)
    if not want:
        assert got == []


PIECES = ["ab", "c", "(?:ab|ac)", "(?:abc|xabcx)", "[xy]", "z?", "q+", ".", "d{2}", "(?:ef)*", "(g|h)", "\\.", "i{1,3}", "(?:jk)+"]
SAMPLES = {"ab": "ab", "c": "c", "(?:ab|ac)": ("ab", "ac"), "(?:abc|xabcx)": ("abc", "xabcx"), "[xy]": "xy", "z?": ("", "z"), "q+": ("q", "qqq"), ".": "%", "d{2}": "dd", "(?:ef)*": ("", "ef", "efef"), "(g|h)": ("g", "h"), "\\.": ".", "i{1,3}": ("i", "iii"), "(?:jk)+": ("jk", "jkjk")}


@given(st.lists(st.sampled_from(PIECES), min_size=1, max_size=7), st.randoms())
@settings(max_examples=400, deadline=None)
def test_every_match_contains_every_literal(pieces, rng):
    text = ""
    for p in pieces:
        s = SAMPLES[p]
        text += rng.choice(s) if p == "[xy]" or isinstance(s, tuple) else s
    pattern = "".join(pieces)
    assert re.fullmatch(pattern, text)
    assert all(x in text for x in rxlit.required_literals(pattern)), (pattern, text, rxlit.required_literals(pattern))


def test_language(spark):
    f = lang.parse("mimetype = 'text/html' AND text CONTAINS 'it''s here' AND content_length BETWEEN 10 AND 20.5 AND lang IN ('de','fr') AND is_textual IS FALSE AND SAMPLE 0.25 AND url MATCHES 'a+'")
    assert [(p.attr, p.op) for p in f.preds] == [("mimetype", "eq"), ("text", "contains"), ("content_length", "between"), ("lang", "in_set"), ("is_textual", "is_false"), ("sample_u", "sample"), ("url", "matches")]
    assert f.preds[1].s == "it's here" and f.preds[2].hi == 20.5
    assert f == lang.attr("mimetype").eq("text/html") & lang.attr("text").contains("it's here") & lang.attr("content_length").between(10, 20.5) & lang.attr("lang").in_set(["de", "fr"]) & lang.attr("is_textual").is_false() & lang.sample(0.25) & lang.attr("url").matches("a+")
    for bad in ("colour = 'red'", "text < 3", "text CONTAINS", "text MATCHES '('", "", "text CONTAINS 'x' OR text CONTAINS 'y'"):
        with pytest.raises(lang.FilterError):
            lang.parse(bad)
    wide = lang.widen(lang.parse("mimetype = 'text/html' AND text CONTAINS 'two words'"))
    assert [p.s for p in wide.preds] == ["text/html", "two", "words"]
    docs = spark.createDataFrame([(1, "two words", "text/html"), (2, "words, two", "text/html"), (3, "two words", "text/plain")], "doc_id long, text string, mimetype string")
    rows = lang.to_rows(spark, {1: lang.parse("mimetype = 'text/html' AND text CONTAINS 'two words'"), 2: wide})
    assert pairs(match.run(docs, rows)) == {(1, 1), (1, 2), (2, 2)} == pairs(match.naive(docs, rows))


def test_thresholds_at_their_value(spark):
    docs = spark.createDataFrame([(1, 9), (2, 10), (3, 11), (4, None)], "doc_id long, content_length long")
    ops = ["lt", "le", "gt", "ge", "ne"]
    made = {i: lang.attr("content_length")._made(op, n=10.0) for i, op in enumerate(ops)} | {5: lang.attr("content_length").eq(10), 6: lang.attr("content_length").between(10, 11)}
    rows = lang.to_rows(spark, made)
    want = {(1, 0), (1, 1), (2, 1), (3, 2), (2, 3), (3, 3), (1, 4), (3, 4), (2, 5), (2, 6), (3, 6)}
    assert pairs(match.naive(docs, rows)) == want == pairs(match.run(docs, rows))
    picked = rows.select("filter_id", F.expr("preds[0]").alias("p")).where("p.op <> 'ne'")
    assert pairs(index.number_hits(docs, picked, buckets=3)) == {x for x in want if x[1] != 4}


def test_bytes_and_nulls(spark):
    docs = spark.createDataFrame([(1, "naïve"), (2, "naive"), (3, None)], "doc_id long, text string")
    rows = lang.to_rows(spark, {1: lang.attr("text").contains_bytes("ï".encode()), 2: lang.attr("text").matches("na.ve")})
    assert pairs(match.naive(docs, rows)) == {(1, 1), (1, 2), (2, 2)} == pairs(match.run(docs, rows))


def test_attributes_of_any_type(spark):
    import datetime

    day = datetime.datetime(2020, 1, 2)
    made = [(1, b"\x00\xff\x80abc", 3, 2.5, True, day), (2, b"abc", None, float("nan"), False, None), (3, None, 9, 0.0, None, day + datetime.timedelta(days=1))]
    docs = spark.createDataFrame(made, "doc_id long, raw_bytes binary, rank int, price double, flag boolean, seen timestamp_ntz")
    rows = lang.to_rows(spark, {
        1: lang.attr("raw_bytes").contains_bytes(b"\xff\x80"), 2: lang.attr("raw_bytes").eq(b"abc"), 3: lang.attr("rank", "number").ne(3), 4: lang.attr("price", "number").gt(1),
        5: lang.attr("flag", "boolean").eq(True), 6: lang.attr("flag", "boolean").eq(False), 7: lang.attr("seen", "number").gt(1577923200) & lang.attr("rank", "number").eq(9), 8: lang.attr("raw_bytes").contains_bytes(b""),
        9: lang.parse("rank BETWEEN 1 AND 4 AND flag IS TRUE", {"rank": "number", "flag": "boolean"}),
    })
    want = {(1, 1), (2, 2), (3, 3), (1, 4), (1, 5), (2, 6), (3, 7), (1, 8), (2, 8), (1, 9)}
    assert pairs(match.naive(docs, rows)) == want == pairs(match.run(docs, rows)) == pairs(match.conj_intersect(docs, rows))
    kinds = model.attributes(docs.schema)
    assert {r.status for r in admit.check(rows.where("filter_id in (2, 3, 5)"), attributes=kinds).collect()} == {"accepted"}
    for bad in (lambda: lang.attr("rank").gt(1), lambda: lang.attr("flag", "boolean").contains("x"), lambda: lang.parse("rank > 1")):
        with pytest.raises(lang.FilterError):
            bad()


def test_conjunctions_with_ids_of_any_size(spark):
    docs = spark.createDataFrame([(1, "alpha beta", 5), (2, "alpha", 50)], "doc_id long, text string, content_length long")
    both = lang.attr("text").contains("alpha") & lang.attr("content_length").lt(9)
    rows = lang.to_rows(spark, {2**63 - 1: both, -(2**63): lang.attr("text").contains("beta"), 7: Filter(both.preds * 600)})
    assert pairs(match.conj_intersect(docs, rows)) == {(1, 2**63 - 1), (1, -(2**63)), (1, 7)}


def test_patterns_that_ignore_case_have_their_lane(spark):
    docs = spark.createDataFrame([(1, "The LICENCE of all"), (2, "licence"), (3, "nothing")], "doc_id long, text string")
    rows = lang.to_rows(spark, {1: lang.attr("text").matches("(?i)licence .f"), 2: lang.attr("text").matches("(?i)[a-z]{3}ence")})
    assert rxlit.folded_literals("(?i)Licence .f") == ["licence ", "f"]
    assert pairs(match.run(docs, rows)) == pairs(match.naive(docs, rows)) == {(1, 1), (1, 2), (2, 2)}


def test_quoted_text_matches_itself():
    for text in ("a.b*c", "x-y [z]", "(1+1)=2?", "back\\slash^$|{}"):
        assert re.fullmatch(rxlit.quote(text), text) and rxlit.required_literals(rxlit.quote(text)) == [text]


def test_blacklisting_spreads_shared_anchors(spark):
    shared = "prefix of thirty-two characters "
    literals = [shared + f"and then number {i} differs" for i in range(6)] + ["something quite different from them"]
    docs = spark.createDataFrame([(i, f"xx {x} yy") for i, x in enumerate(literals)] + [(99, shared)], "doc_id long, text string")
    held = as_literals(spark.createDataFrame(list(enumerate(literals)), "filter_id long, literal string"))
    assert {r.n_filters for r in blacklist.collisions(relax.prefix(held, 32), 5).collect()} == {6}
    chosen, rejected = blacklist.reselect(held, docs, 32, most=2, share=1.0, tries=4, step=4)
    assert max(r.n_filters for r in blacklist.collision_sets(chosen).collect()) <= 2
    got = pairs(match.staged_literals(docs, chosen).unionByName(match.naive_literals(docs, rejected)))
    assert got == pairs(match.naive_literals(docs, held))
    assert match.relaxed(docs, chosen).count() < match.relaxed(docs, relax.prefix(held, 32)).count()


def test_two_anchors_of_one_literal_differ(spark):
    docs = spark.createDataFrame([(i, f'<a href="/{i}">') for i in range(50)] + [(50, '<a href="/zyzzyva">')], "doc_id long, text string")
    held = as_literals(spark.createDataFrame([(1, '<a href="/zyzzyva"')], "filter_id long, literal string"))
    assert match.relaxed(docs, relax.prefix(held, 8)).count() == 51
    assert match.relaxed(docs, relax.rarest(held, docs, 8, 1)).count() == 1
    assert [r.anchor for r in blacklist.hot(docs, relax.prefix(held, 8), 0.5).collect()] == ["<a href="]


@pytest.mark.parametrize("policy", partition.POLICIES)
def test_shards_together_are_the_whole(corpus, policy):
    docs, held, want, *_ = corpus
    anchors = relax.prefix(held, 8)
    shards = partition.shards(anchors, 4, policy).cache()
    assert shards.count() == held.count() and shards.select("filter_id").distinct().count() == held.count()
    hits = match.sharded(docs, anchors, shards, verify=True)
    assert pairs(hits) == want
    sizes = [r["count"] for r in shards.groupBy("shard_id").count().collect()]
    if policy == "alphabetic":
        assert max(sizes) - min(sizes) <= 1
        ordered = [r.shard_id for r in shards.orderBy("anchor", "filter_id").collect()]
        assert ordered == sorted(ordered)


def test_packing_and_pods(spark, corpus):
    docs, held, *_ = corpus
    packed = partition.pack(relax.prefix(held, 8), 50).collect()
    assert sum(r.cost for r in packed) == sum(min(8, len(x)) for x in corpus[4])
    assert {r.pod_id for r in partition.pods(docs, 3).collect()} == {0, 1, 2}
    assert partition.pods(docs, 3).count() == docs.count()
    weights = partition.rebalance_weights([4.0, 1.0, 1.0], [1 / 3] * 3)
    assert abs(sum(weights) - 1) < 1e-9 and weights[0] < weights[1]


def test_moving_groups_narrows_the_gap(spark):
    shards = spark.createDataFrame([(i, f"{i:03}", 0 if i < 40 else 1) for i in range(60)], "filter_id long, anchor string, shard_id int")
    load = spark.createDataFrame([(i, 10 if i < 40 else 1) for i in range(60)], "filter_id long, load long")
    after = partition.rebalance(shards, load, 4, 3)
    sums = {r.shard_id: r.s for r in after.join(load, "filter_id").groupBy("shard_id").agg(F.sum("load").alias("s")).collect()}
    assert max(sums.values()) < 400 and sum(sums.values()) == 420 and after.where("moved").count() > 0


def test_capacity_is_the_published_arithmetic():
    c = metrics.capacity(9_204_600, 100_000, 9_000, 400_000)
    assert (c["pods"], c["nodes_per_pod"], c["machines"]) == (12, 24, 288)
    published = {7244: 13.80, 8535: 11.72, 8534: 11.72, 592: 168.92, 8229: 12.15, 6354: 15.74}
    for rate, machines in published.items():
        assert abs(metrics.capacity(1, 100_000, rate, 1)["fractional"] - machines) < 0.01


def test_measures(spark):
    partial = spark.createDataFrame([(1, 1), (1, 2), (2, 1), (3, 1)], "doc_id long, filter_id long")
    exact = spark.createDataFrame([(1, 1), (1, 2)], "doc_id long, filter_id long")
    a = metrics.accuracy(partial, exact, 10).first()
    assert (a.partial_hits, a.exact_hits, a.docs_partial, a.docs_exact, a.fp_per_doc) == (4, 2, 3, 1, 0.2)
    assert abs(a.false_doc_share - 2 / 3) < 1e-9
    assert {(r.n_hits, r.n_docs) for r in metrics.hits_per_doc(partial).collect()} == {(2, 1), (1, 2)}
    assert [r.filter_id for r in metrics.top_filters(partial, 1).collect()] == [1]
    cost = spark.createDataFrame([(0, 2.0), (1, 1.0)], "shard_id int, cost double")
    assert metrics.imbalance(cost).first().imbalance == 0.5
    assert [(r.place, r.shard_id, r.relative) for r in metrics.node_curve(cost).orderBy("place").collect()] == [(1, 0, 1.0), (2, 1, 2.0)]
    stats = spark.createDataFrame([(1, "auto", 10.0, 1.0), (2, "auto", 10.0, 9.9), (3, "never", 10.0, 0.0), (4, "always", 1.0, 1.0)], "filter_id long, staging string, partial double, exact double")
    assert {r.filter_id: r.staged for r in stage.decide(stats, 1.0, 0.5).collect()} == {1: True, 2: False, 3: False, 4: True}


def test_admission(spark):
    made = {1: lang.attr("text").contains("selective"), 2: lang.attr("text").matches(r"\d+"), 3: lang.attr("text").contains("hot one"), 4: lang.attr("content_length").gt(3), 5: lang.attr("text").contains("broad")}
    hot = spark.createDataFrame([("hot one",)], "literal string")
    share = spark.createDataFrame([(5, 0.5), (1, 0.001)], "filter_id long, share double")
    got = {r.filter_id: (r.status, r.reason) for r in admit.check(lang.to_rows(spark, made), hot, share, 0.1).collect()}
    assert got == {1: ("accepted", ""), 2: ("rejected", "no required literal"), 3: ("rejected", "only hot literals"), 4: ("accepted", ""), 5: ("rejected", "over the budget of matches")}


def test_planner(corpus):
    _, held, *_ = corpus
    assert planner.choose(relax.prefix(held, 8)).engine == "rolling"
    assert planner.choose(relax.prefix(held, 8), budget_bytes=10).engine == "joined"
    with pytest.raises(ValueError):
        rolling.prepare(relax.prefix(held, 8), most_bytes=10)
    with pytest.raises(ValueError):
        trie.build(relax.identity(held), most_nodes=10)
    assert planner.choose(relax.identity(held), most_sizes=2).engine == "trie"
    assert planner.passes(100, 10, 1e6, 1e3) == "shards" and planner.passes(1000, 10, 1e4, 1e3) == "shuffle"


def test_generations(spark, tmp_path):
    store = lifecycle.FilterStore(spark, str(tmp_path / "store"))
    rows = lambda d, v: lang.to_rows(spark, {i: lang.attr("text").contains(x) for i, x in d.items()}).withColumn("version", F.lit(v).cast("long"))
    docs = spark.createDataFrame([(1, "alpha beta"), (2, "gamma"), (3, "delta alpha")], "doc_id long, text string")
    store.upload(rows({1: "alpha", 2: "gamma", 3: "beta"}, 1), 0)
    assert store.base() is None
    store.publish(store.current(), 0, 0)
    store.modify(rows({2: "delta"}, 2), 1)
    store.delete(spark.createDataFrame([(3, 2)], "filter_id long, version long"), 1)
    store.upload(rows({3: "gam"}, 3), 2)
    base, generation, upto = store.base()
    want = {(1, 1), (3, 1), (3, 2), (2, 3)}
    assert pairs(match.naive(docs, store.current())) == want
    assert pairs(lifecycle.match_with_overflow(docs, base, store.log(), upto)) == want
    following, reached = lifecycle.compact(base, store.log(), upto, now=2, least_age=1)
    store.publish(following, generation + 1, reached)
    base, generation, upto = store.base()
    assert (generation, upto) == (1, 1) and {r.filter_id for r in base.collect()} == {1, 2}
    assert pairs(lifecycle.match_with_overflow(docs, base, store.log(), upto)) == want
    at = spark.createDataFrame([(10, "beta gam", 0), (11, "beta gamma delta", 1), (12, "gam delta alpha", 2)], "doc_id long, text string, batch int")
    got = {(r.doc_id, r.filter_id, r.version) for r in lifecycle.match_as_of(at, store.log()).collect()}
    assert got == {(10, 3, 1), (11, 2, 2), (12, 1, 1), (12, 2, 2), (12, 3, 3)}


def test_spans_of_versions_that_come_late(spark):
    rows = [(1, 1, "upload", 0), (1, 3, "modify", 2), (1, 2, "modify", 3), (1, 4, "delete", 5), (2, 1, "upload", 1), (2, 2, "modify", 1)]
    log = spark.createDataFrame(rows, "filter_id long, version long, change string, batch int")
    got = {(r.filter_id, r.version, r.since, r.until) for r in lifecycle.spans(log).collect()}
    assert got == {(1, 1, 0, 2), (1, 3, 2, 5), (1, 4, 5, None), (2, 2, 1, None)}


def test_written_tables_can_be_dropped(spark):
    import os

    made = storage.materialise(spark.range(3))
    path = made._pagesieve_path.removeprefix("file:")
    assert os.path.isdir(path) and made.count() == 3
    storage.discard(made)
    assert not os.path.exists(path)


def test_index_is_built_in_little_memory(spark):
    import tracemalloc

    anchors = spark.range(100_000).select(F.col("id").alias("filter_id"), F.lpad(F.col("id").cast("string"), 32, "x").alias("anchor"), F.lit(32).alias("k"), F.lit("y").alias("literal")).cache()
    rolling.build(anchors.limit(10), verify=True)
    tracemalloc.start()
    made = rolling.build(anchors, verify=True)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(made[0].hashes) == 100_000 and made[0].anchor(7) in "".join(made[0].joined) and peak < 60e6


@pytest.mark.parametrize("engine", ["rolling", "gram", "trie", "joined"])
def test_documents_that_filters_do_not_count(corpus, engine):
    docs, held, want, *_ = corpus
    owned = held.withColumn("not_in", F.when(F.col("filter_id") % 5 > 0, F.col("filter_id")))
    left = {(i, j) for i, j in want if j % 5 == 0 or i != j}
    assert left != want
    for found in (match.staged_literals(docs, relax.prefix(owned, 8), engine=engine), match.naive_literals(docs, owned), match.indexed(docs, owned, engine=engine)):
        assert pairs(found) == left
    long = owned.where("length(literal) >= 33")
    assert pairs(match.minimizer(docs, long)) == {(i, j) for i, j in left if j in {r.filter_id for r in long.collect()}}


def test_windows_of_no_anchor_are_held_back(spark):
    rng = random.Random(5)
    texts = ["".join(rng.choice("abcdefgh") for _ in range(400)) for _ in range(50)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    anchors = relax.prefix(as_literals(spark.createDataFrame([(i, t[50:90]) for i, t in enumerate(texts)], "filter_id long, literal string")), 16)
    sent = index.sifted_windows(docs, "text", 16, index.sieve_of(index.anchor_hashes(anchors, 16))).collect()
    assert {(i, t[50:66]) for i, t in enumerate(texts)} <= {(r.doc_id, r.gram) for r in sent} and len(sent) < 0.1 * 50 * 385


def test_ranks_shuffle_once_and_follow_the_order(spark):
    rows = spark.range(1000).select((F.col("id") % 300).alias("v"))
    made = partition.ranks(rows, "v", within=lambda r: r.groupBy("v").agg(F.count("*").alias("n")))
    assert sorted((r.v, r["rank"], r.n) for r in made.collect()) == [(v, v, 4 if v < 100 else 3) for v in range(300)]
    assert "Exchange" not in made._jdf.queryExecution().executedPlan().toString()
    assert partition.ranks(rows.where("v < 0"), "v").count() == 0


def test_shuffles_of_written_tables_go(spark):
    kept = lambda: set(spark.sparkContext._jsc.sc().env().mapOutputTracker().shuffleStatuses().keySet().toString().strip("Set()").replace(" ", "").split(","))
    before = kept()
    storage.materialise(spark.range(1000).repartition(3, "id"))
    for _ in range(50):
        if not kept() - before - {""}:
            return
        time.sleep(0.1)
    raise AssertionError(kept() - before)


def test_documents_are_counted_once_for_clients_of_the_same_filters(spark):
    hits = spark.createDataFrame([(d, f) for d in range(50) for f in (1, 2, 3) if d % f == 0], "doc_id long, filter_id long")
    clients = spark.range(2000).select(F.col("id").alias("client_id"), F.explode(F.when(F.col("id") % 2 == 0, F.array(F.lit(2), F.lit(3))).otherwise(F.array(F.lit(9))).cast("array<long>")).alias("filter_id"))
    wanted = clients.unionByName(spark.createDataFrame([(5000, None), (5001, 1), (5001, 1), (5001, None)], "client_id long, filter_id long"))
    got = metrics.docs_by_client(hits, wanted).toPandas()
    assert dict(zip(got.client_id, got.docs, strict=True)) == {i: 33 if i % 2 == 0 else 0 for i in range(2000)} | {5000: 0, 5001: 50}
    assert len(got) == 2002


def test_phrases_of_many_clients_stand_in_the_index_once(spark):
    from pagesieve.workloads import apps

    wanted, phrases = apps.alerts(spark, "/root/testdata/sf0.001")
    assert wanted.count() == 5 * spark.read.parquet("/root/testdata/sf0.001/customer.parquet").count()
    assert phrases.count() == phrases.select("literal").distinct().count() < wanted.count()


def test_anchors_are_counted_without_a_row_for_a_hit(spark, corpus):
    docs, held, _, texts, literals = corpus
    anchors = relax.prefix(held, 8)
    cut = {x[:8] for x in literals}
    want = {a: (n, sum(len(t) for t in texts if a in t)) for a in cut if (n := sum(a in t for t in texts))}
    got = relax.anchor_load(docs, anchors)
    assert {r.anchor: (r.hits, r.chars) for r in got.collect()} == want
    assert {r.anchor: r.df for r in relax.document_frequency(docs, anchors).collect()} == {a: n for a, (n, _) in want.items()}
    # rows of one id are one document
    assert {r.anchor: r.df for r in relax.document_frequency(docs.unionByName(docs), anchors).collect()} == {a: n for a, (n, _) in want.items()}
    # tasks count before they send: many copies of a text move as few rows as one
    copies = spark.range(0, 4000, 1, 2).select(F.col("id").alias("doc_id"), F.lit(texts[-1]).alias("text"))
    plan = relax.document_frequency(copies, anchors)._jdf.queryExecution().executedPlan().toString()
    assert "partial_count" in plan and "hashpartitioning(doc_id" not in plan
    shards = partition.shards(anchors, 3, "alphabetic")
    placed = {r.filter_id: (r.shard_id, r.anchor) for r in shards.collect()}
    load = {r.shard_id: (r.n_filters, r.partial_hits, r.stage2_chars) for r in partition.node_load(got, shards).collect()}
    of = lambda s, j: sum(want.get(a, (0, 0))[j] for shard, a in placed.values() if shard == s)
    assert load == {s: (sum(shard == s for shard, _ in placed.values()), of(s, 0), of(s, 1)) for s in range(3)}
    assert relax.document_frequency(docs, anchors.where("false")).count() == 0


def test_a_text_with_a_hit_of_every_filter_is_handed_on_in_parts(spark):
    import numpy as np
    import pyarrow as pa

    n = rolling.HANDED // 4
    made = rolling.GramIndex(8, pa.array(["boilerpl"] * n), np.arange(n))
    batch = pa.RecordBatch.from_arrays([pa.array(range(40)), pa.array(["a boilerplate"] * 40)], ["doc_id", "text"])
    parts = list(rolling._filters_of_texts(batch, [made], False))
    assert sum(len(p) for p, _ in parts) == 40 and all(sum(map(len, a)) <= 2 * rolling.HANDED for _, a in parts)
    docs = spark.createDataFrame([(i, "a boilerplate") for i in range(40)], "doc_id long, text string")
    anchors = spark.range(n).select(F.col("id").alias("filter_id"), F.lit("boilerpl").alias("anchor"), F.lit(8).alias("k"))
    got = rolling.hits(docs, anchors).groupBy("doc_id").agg(F.countDistinct("filter_id").alias("c")).collect()
    assert [r.c for r in got] == [n] * 40


def test_patterns_are_looked_up_by_their_rarest_literal(spark):
    docs = spark.createDataFrame([(i, f"<head of every page> word{i} tail{i % 7}") for i in range(100)], "doc_id long, text string")
    rows = spark.range(100).select(F.col("id").alias("filter_id"), F.lit(0).cast("long").alias("client_id"), F.array(F.struct(F.lit("text").alias("attr"), F.lit("matches").alias("op"), F.concat(F.lit("<head of every page> word"), F.col("id").cast("string"), F.lit("[^0-9]{1,9}tail[0-9]")).alias("s"))).alias("preds"))
    literals = relax.literals(rows).unionByName(rows.select("filter_id", "client_id", F.lit(0).alias("pred_no"), F.lit("text").alias("attr"), F.lit("matches").alias("op"), F.concat(F.lit("word"), F.col("filter_id").cast("string"), F.lit(" ")).alias("literal")))
    chosen = relax.rarest_literal(literals, docs, 32)
    assert chosen.count() == 100 and match.partial(docs, chosen).count() < 300 < match.partial(docs, relax.longest(rows.select("filter_id", "client_id", F.lit(0).alias("pred_no"), F.lit("text").alias("attr"), F.lit("matches").alias("op"), F.lit("<head of every page> word").alias("literal")), 20)).count()


def test_a_sieve_lets_one_hash_in_a_thousand_through(spark):
    rng = random.Random(8)
    held, others = [rng.getrandbits(64) - (1 << 63) for _ in range(5000)], [rng.getrandbits(64) - (1 << 63) for _ in range(200_000)]
    sieve = index.sieve_of(spark.createDataFrame([(x,) for x in held], "hash long")).value
    as_hashes = lambda xs: np.array(xs, np.int64).view(np.uint64)
    assert len(sieve.passed(as_hashes(held))) == 5000 and len(sieve.passed(as_hashes(others))) < 200


def test_anchors_of_many_sizes_take_one_pass(corpus):
    docs, held, _, texts, literals = corpus
    hits = index.gram_hits(docs, relax.prefix(held, 64))
    plan = hits._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("MapInArrow") == 1 and "Union" not in plan
    assert pairs(hits) == {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x[:64] in t}


def test_hits_whose_text_goes_on_otherwise_meet_no_text(spark):
    rng = random.Random(9)
    start, ends = "the same start of", ["".join(rng.choice("abcdefgh") for _ in range(80)) for _ in range(30)]
    docs = spark.createDataFrame([(i, f"x {start}{e} y") for i, e in enumerate(ends)], "doc_id long, text string")
    held = as_literals(spark.createDataFrame([(i, start + e[:n]) for i, (e, n) in enumerate(zip(ends, [15, 20, 47, 60, 80] * 6, strict=True))], "filter_id long, literal string"))
    anchors, same = relax.prefix(held, 16), {(i, i) for i in range(30)}
    assert len(pairs(index.gram_hits(docs, anchors))) == 900 and pairs(index.gram_hits(docs, anchors, ahead=True)) == same
    assert {(r.doc_id, r.filter_id) for r in index.minimizer_hits(docs, held).collect()} == same
    for engine in ("gram", "joined"):
        assert pairs(match.staged_literals(docs, anchors, engine=engine)) == same
        assert pairs(match.staged(docs, anchors, filters_of(held), engine=engine)) == same


def test_only_what_is_named_travels(spark):
    rows = spark.createDataFrame([(i if i % 7 else None, f"text {i}") for i in range(5000)], "doc_id long, text string")
    wanted = spark.createDataFrame([(5,), (8,), (8,), (999_999,)], "doc_id long")
    got = index.only(rows, "doc_id", wanted)
    assert got.schema == rows.schema and {5, 8} <= {r.doc_id for r in got.collect()} and got.count() < 20


@pytest.mark.parametrize("engine", ["rolling", "gram", "joined"])
def test_counts_of_hits_are_those_of_pairs(corpus, engine):
    docs, held, *_ = corpus
    owned = held.withColumn("not_in", F.when(F.col("filter_id") % 5 > 0, F.col("filter_id")))
    for anchors in (relax.prefix(held, 4), relax.prefix(owned, 4), relax.prefix(held, 64)):
        per, want = {}, {}
        for r in match.partial_counts(docs, anchors, engine=engine).collect():
            per[r.doc_id] = per.get(r.doc_id, 0) + r.n
        for i, _ in pairs(match.relaxed(docs, anchors, engine=engine)):
            want[i] = want.get(i, 0) + 1
        assert per == want
    assert index.gram_counts(docs, relax.prefix(held, 4).where("false")).count() == 0


def test_short_anchors_are_scanned_for_in_passes_that_shuffle_no_hit(corpus):
    docs, held, _, texts, literals = corpus
    owned = held.withColumn("not_in", F.when(F.col("filter_id") % 5 > 0, F.col("filter_id")))
    for k, anchors, mine in ((4, relax.prefix(held, 4), False), (4, relax.prefix(owned, 4), True), (2, relax.prefix(held, 2), False)):
        found = match.in_passes(docs, anchors, most_bytes=2000)
        plan = found._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("MapInArrow") > 1 and not any(x in plan for x in ("Join", "Aggregate", "Distinct"))
        want = {(i, j) for i, t in enumerate(texts) for j, x in enumerate(literals) if x[:k] in t and not (mine and j % 5 > 0 and i == j)}
        assert pairs(found) == want == pairs(match.partial(docs, anchors, engine="gram"))
    short = relax.prefix(held, 8)
    assert planner.choose(short, budget_bytes=10, passes=True).engine == "passes" and planner.choose(short, budget_bytes=10).engine == "joined"
    assert planner.choose(relax.prefix(held, 32), budget_bytes=10, passes=True).engine == "joined"
    assert match.in_passes(docs, short.where("false")).count() == 0


def test_a_filter_with_anchors_in_several_passes_hits_a_text_once(spark):
    docs = spark.createDataFrame([(i, "alpha bravo") for i in range(5)] + [(None, "bravo"), (7, None), (8, "")], "doc_id long, text string")
    anchors = spark.createDataFrame([(1, "alpha", 5), (1, "bravo", 5), (2, "bravo", 5)], "filter_id long, anchor string, k int")
    want = sorted([(i, j) for i in range(5) for j in (1, 2)] + [(-1, 1), (-1, 2)])
    for most in (1, 1 << 20):
        got = match.in_passes(docs, anchors, most_bytes=most).select(F.coalesce("doc_id", F.lit(-1)), "filter_id").collect()
        assert sorted(map(tuple, got)) == want


def test_windows_with_the_hash_of_several_anchors_are_those_of_their_characters(monkeypatch):
    import pyarrow as pa

    rng = random.Random(10)
    texts = ["".join(rng.choice("abcé𝄞") for _ in range(rng.randrange(60))) for _ in range(80)]
    anchors = {k: sorted({"".join(rng.choice("abcé𝄞") for _ in range(k)) for _ in range(40)}) for k in (2, 4, 5)}
    owners = {k: [10_000 * k + i for i in range(3 * len(a))] for k, a in anchors.items()}
    want = sorted((d, o) for d, t in enumerate(texts) for k, a in anchors.items() for o, x in zip(owners[k], a * 3, strict=True) if x in t)
    whole, handed = rolling.joined_hashes, rolling.HANDED
    for bits, most in ((64, handed), (3, handed), (64, 7)):
        monkeypatch.setattr(rolling, "joined_hashes", lambda parts, k, bits=bits: whole(parts, k) >> np.uint64(64 - bits))
        monkeypatch.setattr(rolling, "HANDED", most)
        made = [rolling.GramIndex(k, pa.array(a * 3), np.array(owners[k])) for k, a in anchors.items()]
        assert any(x.clashing for x in made) == (bits == 3)
        batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], ["doc_id", "text"])
        got = [x for at, filters in rolling._pairs_of_texts(batch, made) for x in zip(at.tolist(), filters.tolist(), strict=True)]
        assert sorted(got) == want
