import hashlib
import random
from itertools import combinations

import corpus_pipeline
import pytest
from pagesieve.llm import near_copies
from pagesieve.storage import materialise

SF = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_work_on_what_is_left(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    sizes = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        after = materialise(stage(spark, docs, SF))
        if name != corpus_pipeline.STAGES[-1][0]:
            assert after.columns == list(corpus_pipeline.COLUMNS), name
        if name == "exact dedup":
            assert after.select("text").distinct().count() == after.count()
        sizes.append(after.count())
        texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
        docs = after
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] == sizes[-2] > 0
    for r in docs.collect():
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()


def test_run_is_the_stages_in_a_row(spark):
    assert corpus_pipeline.run(spark, SF).count() > 0


def sets_of(text):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def brute_kept(docs):
    """Smallest ids of the groups that pairs of similarity 0.8 connect."""
    sets, label = {i: sets_of(t) for i, t in docs.items()}, {i: i for i in docs}

    def root(x):
        while label[x] != x:
            x = label[x]
        return x

    for a, b in combinations(sorted(docs), 2):
        small, large = sorted((len(sets[a]), len(sets[b])))
        if small >= 0.8 * large and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
            a, b = root(a), root(b)
            label[max(a, b)] = min(a, b)
    return {i for i in docs if root(i) == i}


def edited(rng, text, n):
    words = text.split()
    for at in rng.sample(range(len(words)), n):
        words[at] = f"x{rng.randrange(10**6)}"
    return " ".join(words)


@pytest.mark.parametrize("drawer", [2, 48])
def test_near_copies_against_all_pairs(spark, drawer):
    rng = random.Random(11)
    line = " ".join(f"c{i}" for i in range(40))
    bases = [" ".join(f"w{rng.randrange(10**6)}" for _ in range(n)) for n in (30, 90, 200, 400, 200)]
    texts = [None, "", "  ", "one two", "One two", "one three", *bases]
    texts += [edited(rng, b, rng.randrange(1, 1 + len(b.split()) // 25)) for b in bases for _ in range(12)]
    texts += [line + " " + " ".join(f"w{rng.randrange(10**6)}" for _ in range(rng.randrange(3, 60))) for _ in range(30)]
    docs = dict(enumerate(texts))
    frame = spark.createDataFrame(list(docs.items()), "doc_id long, text string").repartition(3)
    kept = [r.doc_id for r in near_copies.keep_one(frame, drawer=drawer).collect()]
    assert sorted(kept) == sorted(brute_kept(docs)) and len(kept) < len(texts) - 20


def test_sketches_bound_the_shingles_of_one_text_only():
    import numpy as np

    rng = np.random.default_rng(5)
    for n, cut, more in ((1, 0, 0), (40, 3, 5), (400, 60, 90), (3000, 900, 10)):
        hashed = np.unique(rng.integers(0, 2**63, n + more, np.uint64))
        a, b = hashed[:n], hashed[cut:]
        bits = int(np.unpackbits((near_copies.sketch(a) ^ near_copies.sketch(b)).view(np.uint8)).sum())
        assert bits <= cut + more and bits % 2 == (cut + more) % 2


@pytest.mark.parametrize("most_sent", [0, 1 << 20])
def test_texts_with_a_common_passage_are_not_paired_off(spark, monkeypatch, most_sent):
    rng = random.Random(12)
    passage = " ".join(f"c{i}" for i in range(120))
    texts = [f"{passage} " + " ".join(f"w{rng.randrange(10**6)}" for _ in range(50)) for _ in range(44)]
    docs = dict(enumerate([*texts, edited(rng, texts[3], 2), edited(rng, texts[7], 2)]))
    compared, alike = [], near_copies._alike

    def counting(pairs, *others):
        compared.append(pairs.count())
        return alike(pairs, *others)

    monkeypatch.setattr(near_copies, "_alike", counting)
    monkeypatch.setattr(near_copies, "MOST_SENT", most_sent, raising=False)
    frame = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    kept = [r.doc_id for r in near_copies.keep_one(frame).collect()]
    assert sorted(kept) == sorted(brute_kept(docs)) == list(range(44))
    # of 1035 pairs, 2 of them near copies
    assert sum(compared) < 100


def test_near_dedup_stage_against_all_pairs(spark):
    docs = corpus_pipeline.drop_copies(spark, spark.read.parquet(f"{SF}/documents.parquet"), SF)
    texts = {r.doc_id: r.text for r in docs.collect()}
    kept = [r.doc_id for r in corpus_pipeline.drop_near_copies(spark, docs, SF).collect()]
    assert sorted(kept) == sorted(brute_kept(texts))


AWKWARD = "doc_id long, text string, lang string, source string, n_chars long, key string, chance double, _key string, score double"


def test_stages_cope_with_awkward_rows(spark, tmp_path):
    rng = random.Random(21)
    prose = lambda n: " ".join(f"{rng.choice('abcdefgh')}{rng.randrange(400)}" for _ in range(n))
    long, first, other = prose(30_000), prose(120), prose(120)
    made = [(1, None, None, None, None), (2, "", "en", "s", 0), (2, "", "en", "s", 0), (None, first, "en", None, 1), (None, other, None, "s", 2), (None, other, None, "s", 2), (5, prose(90), "en", "s", 3), (5, prose(90), "en", "s", 4), (6, long, "en", "s", 5)]
    made += [(100 + i, prose(60) + (" vile nasty awful" if i % 4 == 0 else ""), "en", "s", 60) for i in range(120)] + [(400, edited(rng, first, 2), "en", "s", 1)]
    docs = spark.createDataFrame([(*r, "k", 0.5, "x", 0.1) for r in made], AWKWARD)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels = spark.createDataFrame([(100 + i, 1, int(i % 4 == 0)) for i in range(120)], "doc_id long, quality int, toxic int")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    sf = str(tmp_path)
    clean = corpus_pipeline.drop_toxic(spark, docs, sf)
    kept = [(r.doc_id, r.text) for r in clean.collect()]
    assert clean.columns == list(corpus_pipeline.COLUMNS) and not any("vile nasty" in (t or "") for _, t in kept) and len(kept) >= len(made) - 34
    once = corpus_pipeline.drop_copies(spark, docs, sf)
    assert sorted((r.text or "") for r in once.collect()) == sorted({r[1] or "" for r in made})
    near = [(r.doc_id, r.text) for r in corpus_pipeline.drop_near_copies(spark, once, sf).collect()]
    assert (None, first) not in near and (None, other) in near and sum(i == 5 for i, _ in near) == 2 and (6, long) in near and len(near) == once.count() - 1
    assert corpus_pipeline.run(spark, sf).count() > 0
    none = docs.where("false")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf).count() == 0
