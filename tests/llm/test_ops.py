"""Each operator against a brute-force version, on awkward rows: nulls, empty and long texts, ties, repeats, clashing columns."""

import base64
import hashlib
import random
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
from pagesieve import _tokenizer_assets
import pytest
import tiktoken
import xxhash

from pagesieve.llm import block_names, byte_bpe, chat_windows, licenses, mixing, mpeg_audio, packing, queries, recompression, simhash, toxicity, url_rules

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rid long, body string, chunk string, key string, names string, fp string, tokens string, _id string, media string, group_size string"


def words(rng, n):
    return " ".join(rng.choice(("the", "of", "ant", "bee", "cat", "dog", "eel", "fox", "gnu", "hen", "ibis", "jay")) for _ in range(n))


def rows():
    rng = random.Random(3)
    passage, long = words(rng, 60), words(rng, 30_000)
    texts = [
        None, "", "   ", "a", "a", "Ünïcode ß 漢字 \U0001f600 text", passage, passage + " and more", "before " + passage, long, long, long + " x", "x " * 400, "x " * 500, "no\nbreak \tspaces  here", "the end ",
        *(words(rng, rng.randrange(1, 200)) for _ in range(40)), "\u00a0nbsp is no separator", "ABC def ABC def", "abc def abc def",
    ]
    made = [(i, t, "en" if i % 3 else None, f"src{i % 4}" if i % 5 else None, None if t is None else len(t)) for i, t in enumerate(texts)]
    made += [made[6], made[3], (None, "a text of no one", None, None, None), (None, passage, "en", "src0", 1)]
    return [(*r, 7, "body", "chunk", "key", "names", "fp", "tokens", "id", "media", "size") for r in made]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(rows(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def texts_of(docs):
    return [(r["doc_id"], r["text"] or "") for r in docs.collect()]


def test_packed_numbers_come_back():
    for values in ([], [0], [1, 127, 128, 16383, 16384, 2**40], list(range(500))):
        assert packing.unpack_numbers(packing.pack_numbers(values)).tolist() == values


def test_plain_scans_are_told_from_the_rest(spark, tmp_path):
    from pyspark.sql import functions as F

    spark.range(50).withColumn("text", F.lit("x")).write.parquet(f"{tmp_path}/t")
    rows = spark.read.parquet(f"{tmp_path}/t")
    assert packing.plain_scan(rows) and packing.plain_scan(rows.where("id > 3").select("id", F.upper("text").alias("u")))
    for other in (rows.repartition(2), rows.withColumn("r", F.rand()), rows.limit(3), rows.distinct(), rows.union(rows), spark.range(3), rows.join(rows.select("id"), "id")):
        assert not packing.plain_scan(other)


def test_audio_round_trip(docs, none):
    got = mpeg_audio.digest(mpeg_audio.parse_media(mpeg_audio.store(docs))).collect()
    want = Counter()
    for _, text in texts_of(docs):
        body = text.encode()
        padded = body + b"\xff" * (max(1, -(-len(body) // 576)) * 576 - len(body))
        want[len(body), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-32:])] += 1
    assert Counter((r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in got) == want
    assert all(r.samples == r.payload_bytes and r.frames * 576 == r.payload_bytes for r in got)
    assert mpeg_audio.digest(mpeg_audio.parse_media(mpeg_audio.store(none))).count() == 0


def test_audio_resynchronises_and_checks():
    body = random.Random(1).randbytes(5000)
    media = mpeg_audio.encode(body)
    start = 10 + media[9]
    frames = mpeg_audio.parse(media)
    assert (frames["frames"], frames["crc_bad"], frames["vbr_frames"], frames["tags"]) == (9, 0, 9, {"payload_bytes": "5000"})
    size = int(frames["sizes"][0])
    assert np.diff(frames["offsets"]).tolist() == [size] * 8
    broken = media[: start + 3 * size] + b"\xff\xe3junk\xff\xfb" * 5 + media[start + 3 * size :]
    again = mpeg_audio.parse(broken)
    assert again["frames"] == 9 and again["resyncs"] == 1 and again["junk_bytes"] == 40
    assert mpeg_audio.payload(broken, again) == mpeg_audio.payload(media, frames)
    spoilt = bytearray(media)
    spoilt[start + 2 * size + 8] ^= 1  # side information of the second audio frame
    assert mpeg_audio.parse(bytes(spoilt))["crc_bad"] == 1
    tagged = mpeg_audio.parse(media + b"TAG" + b"Song".ljust(125, b"\0"))
    assert tagged["tags"]["title"] == "Song" and tagged["junk_bytes"] == 0
    assert mpeg_audio.parse(None)["frames"] == mpeg_audio.parse(b"no audio")["frames"] == 0


def test_audio_reads_tags_of_all_versions():
    sound = mpeg_audio.encode(b"x")[10 + mpeg_audio.encode(b"x")[9] :]
    safe = mpeg_audio._to_syncsafe

    def tag(major, flags, body):
        return b"ID3" + bytes([major, 0, flags]) + safe(len(body)) + body

    two = tag(2, 0, b"TT2" + (5).to_bytes(3, "big") + b"\0Song")
    three = tag(3, 0x40, (6).to_bytes(4, "big") + bytes(6) + b"TIT2" + (11).to_bytes(4, "big") + b"\0\0" + b"\1" + "Song".encode("utf-16"))
    loose = tag(3, 0x80, (b"TIT2" + (3).to_bytes(4, "big") + b"\0\0" + b"\0\xffa").replace(b"\xff", b"\xff\0"))
    four = tag(4, 0x40, safe(6) + b"\1\0" + b"TIT2" + safe(5) + b"\0\0" + b"\3Song")
    for made, title in ((two, ("TT2", "Song")), (three, ("TIT2", "Song")), (loose, ("TIT2", "\xffa")), (four, ("TIT2", "Song"))):
        got = mpeg_audio.parse(made + sound)
        assert got["tags"].get(title[0]) == title[1] and got["frames"] == 1 and got["junk_bytes"] == 0, made
    assert mpeg_audio.parse(two + four + sound)["tags"] == {"TT2": "Song", "TIT2": "Song"}


def test_audio_reads_the_other_table_of_variable_rates():
    head = bytes([0xFF, 0xFB, 9 << 4, 0])
    first = bytearray(head + bytes(mpeg_audio.header(head)["size"] - 4))
    table = b"VBRI" + bytes(6) + (999).to_bytes(4, "big") + (3).to_bytes(4, "big") + b"".join(x.to_bytes(2, "big") for x in (2, 10, 2, 1, 41, 42))
    first[36 : 36 + len(table)] = table
    plain = head + bytes(mpeg_audio.header(head)["size"] - 4)
    got = mpeg_audio.parse(bytes(first) + plain * 3)
    assert (got["vbr_frames"], got["vbr_bytes"], got["vbr_toc"], got["frames"]) == (3, 999, [410, 420], 3)


def test_audio_that_is_much_damaged():
    rng = random.Random(4)
    media = mpeg_audio.encode(rng.randbytes(60_000))
    size = mpeg_audio.parse(media)["sizes"][0]
    start = 10 + media[9]
    frames = [media[k : k + size] for k in range(start, len(media), size)]
    broken = b"".join(f + b"\xff\xf0junk" * (k % 2) for k, f in enumerate(frames))
    got = mpeg_audio.parse(broken)
    # the table's frame doesn't count; the second frame of each pair is borne out by its checksum
    assert got["frames"] == len(frames) - 1 and got["resyncs"] >= len(frames) // 2 - 1 and got["crc_bad"] == 0


def test_audio_reads_variable_rates_and_other_layers():
    def frame(h):
        head = mpeg_audio.header(h)
        return h + bytes(head["size"] - 4)

    rates = [bytes([0xFF, 0xFB, rate << 4, 0]) for rate in (9, 5, 14, 9)]  # 44.1 kHz, no checksum
    vbr = mpeg_audio.parse(b"".join(map(frame, rates)))
    assert vbr["frames"] == 4 and vbr["samples"] == 4 * 1152 and vbr["sizes"].tolist() == [417, 208, 1044, 417]
    layer1 = mpeg_audio.parse(frame(bytes([0xFF, 0xFF, 0x40, 0])) * 3)
    assert layer1["layer"] == 1 and layer1["samples"] == 3 * 384


@pytest.fixture(scope="module")
def ranks():
    return byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))


@pytest.mark.parametrize("size", [40, 1 << 20])
def test_bpe_equals_the_library(docs, none, ranks, size):
    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        own = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=own, special_tokens={})
    coded = byte_bpe.encode(docs, ranks, _tokenizer_assets.PATTERN, chunk_bytes=size, buckets=5)
    got = Counter((r.doc_id, tuple(r.ids), bytes(r.decoded)) for r in byte_bpe.decode(coded, ranks).collect())
    assert got == Counter((k, tuple(library.encode_ordinary(t)), t.encode()) for k, t in texts_of(docs))
    assert byte_bpe.encode(none, ranks, _tokenizer_assets.PATTERN).count() == 0


def brute_fingerprint(text):
    ws = text.encode().lower().split()
    grams = [b" ".join(ws[i : i + 3]) for i in range(len(ws) - 2)] or ([b" ".join(ws)] if ws else [])
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def smallest_reachable(keys, links):
    parent = {k: k for k in keys}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        a, b = root(a), root(b)
        parent[max(a, b)] = min(a, b)
    return {k: root(k) for k in keys}


def test_simhash_groups(docs, none):
    known = {k: brute_fingerprint(t) for k, t in texts_of(docs) if k is not None}
    want = smallest_reachable(known, [(a, b) for a, b in combinations(known, 2) if (known[a] ^ known[b]).bit_count() <= 2])
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.near_groups(docs).collect() if r.doc_id is not None}
    assert got == {k: (f"{known[k]:016x}", want[k]) for k in known}
    assert simhash.near_groups(none).count() == 0
    kept = [r.doc_id for r in simhash.keep_one(docs.where("doc_id is not null")).collect()]
    assert sorted(kept) == sorted(set(want.values()))


def test_simhash_keep_one_decides_by_row(spark):
    rng = random.Random(8)
    a, b, c, d, e = (" ".join(f"w{rng.randrange(10**6)}" for _ in range(80)) for _ in range(5))
    made = [(None, a), (None, b), (None, b), (None, c), (1, c), (7, d), (7, e), (7, e), (9, d), (8, None), (None, "")]
    frame = spark.createDataFrame(made, "doc_id long, text string").repartition(3)
    kept = Counter((r.doc_id, r.text) for r in simhash.keep_one(frame).collect())
    assert kept == Counter([(None, a), (None, b), (1, c), (7, d), (7, e), (8, None)])


def test_simhash_links_run_through_rows_without_id(spark, monkeypatch):
    near = {"x": 0, "y": 0b11, "z": 0b1111}
    monkeypatch.setattr(simhash, "fingerprints", lambda docs, *_: spark.createDataFrame([(i, near[t]) for i, t in docs.collect()], "doc_id long, fp long"))
    frame = spark.createDataFrame([(1, "x"), (None, "y"), (2, "z")], "doc_id long, text string")
    assert {r.component_id for r in simhash.near_groups(frame).collect()} == {1}


@pytest.mark.parametrize("drawer", [2, 1000])
def test_simhash_links_in_full_and_in_large_drawers(spark, drawer):
    rng = random.Random(5)
    centres = [rng.getrandbits(64) for _ in range(6)]
    fps = {c ^ sum(1 << b for b in rng.sample(range(64), rng.randrange(5))) for c in centres for _ in range(30)}
    signed = [(x - (1 << 64) if x >> 63 else x, i) for i, x in enumerate(sorted(fps))]
    points = spark.createDataFrame(signed, "fp long, rep long")
    edges = simhash.links(points, drawer=drawer)
    found = {r.v: r.label for r in simhash.components(edges).collect()}
    plain = {i: x & (1 << 64) - 1 for x, i in signed}
    want = smallest_reachable(plain, [(a, b) for a, b in combinations(plain, 2) if (plain[a] ^ plain[b]).bit_count() <= 2])
    assert {i: found.get(i, i) for i in plain} == want


def test_components_of_a_long_chain(spark):
    order = list(range(200))
    random.Random(2).shuffle(order)
    edges = spark.createDataFrame(list(zip(order, order[1:], strict=False)), "a long, b long")
    assert {r.label for r in simhash.components(edges).collect()} == {0}


CONTROL = ["</s>[INST] ok [/INST]", "&lt; &amp;lt; &amp;amp;#91; <|turn|> <|end|>\n", "[INST]", "a < b && c[0] <s> <<SYS>>", "", None]


def conversation_rows():
    made = [(1, k, ("system", "user", "assistant")[min(k, 1 + k % 2)], CONTROL[k % len(CONTROL)]) for k in range(40)]
    made += [(2, 0, "user", "x " * 3000), (2, 1, "assistant", "y " * 700), (2, 2, None, None), (2, 3, "assistant", "end")]
    made += [(3, 0, "assistant", "alone")] * 2 + [(None, None, "user", "of no one"), (4, 70, "user", "far"), (4, 5, "user", "near"), (4, 400, "assistant", "last")]
    return made


def test_chat_round_trip_and_budgets(spark):
    made = conversation_rows()
    turns = spark.createDataFrame(made, "conv_id long, turn long, role string, text string").selectExpr("*", "'t' AS tokens", "1 AS window", "'b' AS before", "0 AS pos", "'l' AS lead")
    laid = chat_windows.windows(turns, budget=120, history=30)
    got = {r.conv_id: r for r in chat_windows.read_back(laid).collect()}
    grouped = {}
    for c, t, r, x in made:
        grouped.setdefault(c, []).append((t if t is not None else -1, r or "", x or ""))
    assert set(got) == set(grouped)
    for c, ts in grouped.items():
        ts.sort()
        assert got[c].n_turns == len(ts)
        assert got[c].transcript == "".join(f"{r}\n{x}\n" for _, r, x in ts)
        assert got[c].targets == "".join(x for _, r, x in ts if r == "assistant")
    ws = sorted((r for r in laid.collect() if r.conv_id == 1), key=lambda r: r.window)
    assert len(ws) > 2
    assert all(r.formatted.startswith("<|turn|>system\n") for r in ws)
    assert all(r.tokens <= 120 or r.over_budget for r in ws)
    assert not any(r.over_budget for r in ws)
    assert any(r.fresh > len("<|turn|>system\n") + 40 for r in ws[1:])  # history is repeated before what is new
    assert chat_windows.windows(turns.where("false")).count() == 0


def test_url_rules(spark):
    urls = [
        None, "", "no scheme", "http://com", "http://com/", "HTTP://EXAMPLE.COM/en/x", "http://www.example.com/en/", "http://a.www.example.com/en/y?z#w", "http://example.com/EN/", "http://notexample.com/en/", "https://net/es/",
        "https://x.net/fr/a", "https://x.net/en/a", "https://x.net?/es/", "ftp://x.com#/en/", "a://b://c.net/es/", "http://example.com/en", "http://exämple.com/ü", "http://.com/a", "://com/",
    ]
    pages = spark.createDataFrame([(i, u, "x", "y") for i, u in enumerate(urls)] + [(3, urls[3], "x", "y")], "page_id long, url string, host string, tokens string")

    def parts(u):
        rest = u.split("://", 1)[1] if u and "://" in u else ""
        cut = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
        path = rest[cut:] if rest[cut : cut + 1] == "/" else ""
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
        return host, path.split("?")[0].split("#")[0]

    def judged(u):
        host, path = parts(u)
        fits = [r for r in url_rules.RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
        best = max(fits, key=lambda r: len(r.name), default=None)
        return host, path, best and best.name, best.verdict if best else "allow"

    want = sorted((i, *judged(u)) for i, u in [*enumerate(urls), (3, urls[3])])
    plain = lambda frame: sorted((r.page_id, r.host, r.path, r.rule, r.verdict) for r in frame.collect())
    assert plain(url_rules.judge(pages)) == want
    old, url_rules.CONSTANT_RULES = url_rules.CONSTANT_RULES, 0
    try:
        assert plain(url_rules.judge(pages)) == want
    finally:
        url_rules.CONSTANT_RULES = old
    assert url_rules.judge(pages.where("false")).count() == 0
    assert {r.verdict for r in url_rules.judge(pages, rules=[]).collect()} == {"allow"}
    assert sum(r.n_candidates for r in url_rules.judge(pages).collect()) < 5 * len(want)


def test_url_patterns(spark):
    rules = [url_rules.Rule("block", "ads*.example.com", "/"), url_rules.Rule("block", "shop.org", "/*/cart/*.php"), url_rules.Rule("allow", "shop.org", "/eu/cart/free"), url_rules.Rule("block", "", "/*track")]
    want = {
        "http://ads7.example.com/x": "block", "http://www.ads.example.com/": "block", "http://example.com/ads": "allow", "http://shop.org/us/cart/a/b.php": "block", "http://shop.org/us/cart": "allow",
        "http://shop.org/eu/cart/free.php": "block", "http://shop.org/eu/cart/free": "allow", "http://any.net/a/b/track": "block", "http://track.net/": "allow", "http://ads.evil/example.com/": "allow",
    }
    pages = spark.createDataFrame(list(enumerate(want)), "page_id long, url string")
    urls = list(want)
    assert {urls[r.page_id]: r.verdict for r in url_rules.judge(pages, rules=rules).collect()} == want
    old, url_rules.CONSTANT_RULES = url_rules.CONSTANT_RULES, 0
    try:
        assert {urls[r.page_id]: r.verdict for r in url_rules.judge(pages, rules=rules).collect()} == want
    finally:
        url_rules.CONSTANT_RULES = old


@pytest.mark.parametrize("block,bits", [(4096, 64), (8, 64), (8, 3), (64, 6)])
def test_block_names(docs, none, block, bits):
    known = texts_of(docs)
    groups = {}
    for k, t in known:
        groups.setdefault(t, []).append(k)
    last = {t: max((k for k in ks if k is not None), default=None) for t, ks in groups.items()}
    got = block_names.exact_groups(docs, block_bytes=block, hash_bits=bits).collect()
    want = Counter((k, last[t], len(groups[t]), hashlib.sha256(t.encode()).hexdigest()) for k, t in known)
    assert Counter((r.doc_id, r.keep_id, r.group_size, r.text_sha256) for r in got) == want
    assert sum(r.kept for r in got) == len(groups) and all(r.doc_id == r.keep_id for r in got if r.kept)
    assert block_names.exact_groups(none).count() == 0


def test_block_names_keep_one(docs):
    kept = block_names.keep_one(docs.where("doc_id is not null"))
    assert kept.columns == docs.columns
    found = texts_of(kept)
    assert len({t for _, t in found}) == len(found) == len({t for k, t in texts_of(docs) if k is not None})


@pytest.mark.parametrize("size,window", [(200, 13), (1 << 22, 13), (500, 8)])
def test_recompression_removes_repeats(docs, none, size, window):
    far = 1 << 63
    known = [(far if k is None else k, k, t.encode().split()) for k, t in texts_of(docs)]
    first = {}
    for k, _, ws in sorted(known, key=lambda x: x[0]):
        for i in range(len(ws) - window + 1):
            first.setdefault(tuple(ws[i : i + window]), k)
    want = Counter()
    for k, shown, ws in known:
        gone = {j for i in range(len(ws) - window + 1) if first[tuple(ws[i : i + window])] < k for j in range(i, i + window)}
        want[shown, len(ws), len(gone), b" ".join(w for j, w in enumerate(ws) if j not in gone)] += 1
    got = recompression.remove_repeats(docs, window=window, chunk_bytes=size).collect()
    assert Counter((r.doc_id, r.n_words, r.n_removed, bytes(r.kept)) for r in got) == want
    assert recompression.remove_repeats(none).count() == 0


def test_recompression_shuffles_no_frames(spark):
    frame = spark.createDataFrame([(1, "a b c " * 9), (2, "x a b c " * 9)], "doc_id long, text string")
    plan = recompression.remove_repeats(frame)._jdf.queryExecution().executedPlan().toString()
    # of frames and answers only the answers are dealt
    assert plan.count("Exchange hashpartitioning(chunk") == 1 and "Bucketed: true" in plan


@pytest.mark.parametrize("bits", [64, 4, 0])
def test_rows_are_equal_only_if_all_columns_are(bits):
    rng = np.random.default_rng(bits)
    table = rng.integers(0, 3, (4, 500)).astype(np.uint64)
    hashed = recompression._hash_columns(lambda j: table[j], 4, 500) >> np.uint64(64 - bits) if bits else np.zeros(500, np.uint64)
    order, new = recompression.same_rows(lambda j: table[j], 4, hashed)
    group = recompression._groups(order, new)
    rows = list(map(tuple, table.T.tolist()))
    assert new.sum() == len(set(rows)) and len(set(zip(rows, group.tolist(), strict=True))) == len(set(rows))


def test_recompression_names_are_consistent():
    rng = random.Random(3)
    passage = [rng.randrange(50) for _ in range(40)]
    texts = [[rng.randrange(50) for _ in range(k)] + passage + [rng.randrange(50) for _ in range(7)] for k in (0, 3, 11)]
    words, docs = np.array([w for t in texts for w in t], np.uint64), np.repeat(np.arange(3), [len(t) for t in texts])
    starts = np.arange(len(words), dtype=np.int64)
    level, names, known = recompression.Level(words, docs, starts, starts + 1), 50, {}
    levels = [level]
    for _ in range(2):
        rounded = recompression.compress(levels[-1])
        for part in map(tuple, rounded.parts.T.tolist()):
            if part not in known:
                known[part], names = names, names + 1
        levels.append(rounded.named(np.array([known[p] for p in map(tuple, rounded.parts.T.tolist())], np.uint64)))
    assert len(levels[2].names) < len(levels[1].names) < len(words)
    # a symbol whose stretch lies within the passage is found at the same place in every copy of it
    at = [len(t) - 7 - 40 for t in texts]
    firsts = np.cumsum([0, *(len(t) for t in texts)])[:3] + at
    for level in levels:
        inside = [{(int(n), int(a - f), int(b - f)) for n, a, b, d in zip(level.names, level.low, level.high, level.docs, strict=True) if d == k and a >= f and b <= f + 40} for k, f in enumerate(firsts)]
        assert inside[0] == inside[1] == inside[2] and inside[0]
    anchors, whole = recompression.anchors(levels, 13)
    copies = [anchors[f : f + 28].tolist() for f in firsts]
    assert copies[0] == copies[1] == copies[2] and whole.sum() == sum(len(t) - 12 for t in texts)


def test_recompression_with_ids_of_other_types(spark):
    rng = random.Random(2)
    passage = " ".join(f"w{rng.randrange(10**6)}" for _ in range(30))
    rows = [("b", "x " + passage), ("a", passage + " y"), (None, passage), ("c", None), ("aa", "")]
    frame = spark.createDataFrame(rows, "doc_id string, text string")
    got = {r.doc_id: (r.n_words, r.n_removed, bytes(r.kept).decode()) for r in recompression.remove_repeats(frame).collect()}
    assert got == {"b": (31, 30, "x"), "a": (31, 0, passage + " y"), None: (30, 30, ""), "c": (0, 0, ""), "aa": (0, 0, "")}
    clash = frame.selectExpr("length(doc_id) + ascii(doc_id) AS order_id", "text", "doc_id AS chunk", "'k' AS rank", "'z' AS _id")
    assert sorted(r.n_removed for r in recompression.remove_repeats(clash, id_col="order_id").collect()) == [0, 0, 0, 30, 30]


def test_recompression_of_runs_and_few_words(spark):
    rng = random.Random(8)
    texts = ["a " * 50, "a " * 70, "a " * 20 + "b " * 20, "a " * 13, *(" ".join(rng.choice("ab") for _ in range(rng.randrange(10, 60))) for _ in range(60))]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.n_removed for r in recompression.remove_repeats(frame, chunk_bytes=300).collect()}
    seen = {}
    for k, t in enumerate(texts):
        ws = t.split()
        keys = [tuple(ws[i : i + 13]) for i in range(len(ws) - 12)]
        gone = {j for i, key in enumerate(keys) if seen.get(key, k) < k for j in range(i, i + 13)}
        assert got[k] == len(gone), k
        for key in keys:
            seen.setdefault(key, k)


def test_block_max_index_is_exact():
    rng = np.random.default_rng(4)
    vectors = []
    for _ in range(300):
        terms = np.sort(rng.choice(40, rng.integers(0, 8), replace=False))
        weights = rng.random(len(terms)) + 0.1
        vectors.append((terms, weights / (np.linalg.norm(weights) or 1)))
    vectors.sort(key=lambda v: tuple(v[0]))
    sizes = rng.integers(1, 4, 300)
    index = toxicity.BlockMaxIndex(vectors, sizes, 40, block=8, dense=0.1)
    assert 0 < len(index.common) < 40
    dense = np.zeros((300, 40))
    for i, (t, w) in enumerate(vectors):
        dense[i, t] = w
    skipped = 0
    for q in range(0, 300, 7):
        near, sims, opened = index.nearest([vectors[q], vectors[q - 1]], 5)[0]
        exact = dense @ dense[q]
        order = np.argsort(-exact, kind="stable")
        order = order[exact[order] > 0]
        enough = int(np.searchsorted(np.cumsum(sizes[order]), 5))
        last = exact[order[enough]] if enough < len(order) else 0
        assert set(near) == set(np.flatnonzero((exact >= last - 1e-12) & (exact > 0)))
        assert np.allclose(sims, exact[near])
        skipped += opened < 38
    assert skipped
    assert len(index.nearest([(np.array([99]), np.array([1.0]))], 5)[0][0]) == 0


def brute_toxicity(texts, labels, k=15):
    """Scores by the definition: vectors as dictionaries, every example compared, votes, a logistic curve by gradient."""
    import math
    import re

    seen = {i: Counter(xxhash.xxh32_intdigest(w.encode()) % toxicity.SPACE for w in re.findall(r"\w+", (t or "").lower())) for i, t in texts.items()}
    df = Counter(w for c in seen.values() for w in c)
    made = {i: y for i, y in labels.items() if i in seen and zlib.crc32(str(i).encode()) % 3 != 1}
    n, bad = len(made), sum(made.values())
    held, ill = Counter(w for i in made for w in seen[i]), Counter(w for i, y in made.items() if y for w in seen[i])

    def weight(w):
        odds = ill[w] * n - held[w] * bad
        chi = odds * odds * n / max(held[w] * (n - held[w]) * bad * (n - bad), 1e-9)
        return float(np.float32(math.log((1 + len(seen)) / (1 + df[w])) * (1.0 if held[w] >= 3 and odds > 0 and chi > 10.83 else 0.3)))

    def unit(c):
        v = {w: (1 + math.log(m)) * weight(w) for w, m in c.items()}
        norm = math.sqrt(sum(x * x for x in v.values()))
        return {w: x / norm for w, x in v.items() if x} if norm else {}

    vectors = {i: unit(seen[i]) for i in made}

    def vote(v, without=None):
        sims = sorted(((sum(x * u.get(w, 0.0) for w, x in v.items()), i) for i, u in vectors.items() if i != without), reverse=True)
        sims = [x for x in sims if x[0] > 1e-9]
        last = sims[k - 1][0] if len(sims) >= k else 0.0
        near = [(1 / (1e-3 + max(0.0, 1 - s)), made[i]) for s, i in sims if s >= last - 1e-9]
        return (sum(w * y for w, y in near) / sum(w for w, _ in near)) if near else (bad + 1) / (n + 2)

    x = np.array([toxicity._logit(vote(vectors[i], i)) for i in made])
    a, b = toxicity._logistic(x, np.array([float(y) for y in made.values()]), np.ones(n))
    return {i: 1 / (1 + math.exp(-(a * toxicity._logit(vote(unit(c))) + b))) for i, c in seen.items()}


def test_toxicity_against_brute_force(spark):
    rng = random.Random(19)
    bad = ("vile", "nasty", "awful", "rotten")
    made = {i: " ".join(f"{rng.choice('abcdefgh')}{rng.randrange(30)}" for _ in range(rng.randrange(4, 40))) + ("".join(f" {w}" for w in rng.sample(bad, 2)) if i % 5 == 0 else "") for i in range(260)}
    known = next(i for i in range(0, 200, 5) if zlib.crc32(str(i).encode()) % 3 != 1)
    made |= {300: None, 301: "", 302: "quite unknown wörds", 303: made[known], 304: made[known].upper()}
    labels = {i: int(i % 5 == 0) for i in range(200)}
    want = brute_toxicity(made, labels)
    frame = spark.createDataFrame(list(made.items()), "doc_id long, text string").repartition(3)
    rows = spark.createDataFrame(list(labels.items()), "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.judge(frame, rows).collect()}
    assert {i: round(r.score, 5) for i, r in got.items()} == {i: round(x, 5) for i, x in want.items()}
    assert not got[302].evidence and got[303].score == got[304].score == got[known].score and got[303].evidence[0].cosine > 0.999
    # ids of another type: the same scores but for which rows are held out
    named = toxicity.judge(frame.selectExpr("concat('d', doc_id) AS doc_id", "text"), rows.selectExpr("concat('d', doc_id) AS doc_id", "toxic")).collect()
    assert {r.doc_id for r in named} == {f"d{i}" for i in made} and all(e.doc_id.startswith("d") for r in named for e in r.evidence)


def test_toxicity_learns_and_copes(spark):
    rng = random.Random(9)
    bad = ("vile", "nasty", "awful")
    made = [(i, words(rng, 60) + (" " + " ".join(rng.sample(bad, 2)) if i % 6 == 0 else ""), int(i % 6 == 0)) for i in range(600)]
    docs = spark.createDataFrame([(i, t, "en") for i, t, _ in made] + [(900, None, "en"), (901, "", "en"), (901, "", "en"), (None, "vile nasty", "en")], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(i, y, y) for i, _, y in made] + [(5, None, 0), (7, 0, 0), (9999, 1, 1)], "doc_id long, toxic int, text int")
    got = toxicity.judge(docs, labels).collect()
    assert len(got) == 604
    truth = {i: y for i, _, y in made}
    held = [r for r in got if r.held_out and r.doc_id in truth]
    assert {r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got if r.doc_id is not None} == {True}
    assert sum(r.predicted == truth[r.doc_id] for r in held) >= 0.97 * len(held)
    assert all(0 <= r.score <= 1 for r in got) and all(r.evidence for r in held)
    twice = toxicity.judge(docs.union(docs.selectExpr("doc_id", "concat(text, ' vile')", "score")), labels)  # ids with two texts
    assert sorted((r.doc_id or -1, r.score) for r in twice.collect()) == sorted((r.doc_id or -1, r.score) for r in twice.collect())
    assert len({r.score for r in got if r.doc_id in (900, 901)}) == 1
    assert next(r for r in got if r.doc_id is None).predicted == 1
    assert len({r.score for r in toxicity.judge(docs, labels.where("false")).collect()}) == 1
    assert len({r.score for r in toxicity.judge(docs, labels.where("toxic = 0")).collect()}) == 1
    assert toxicity.judge(docs.where("false"), labels).count() == 0
    kept = toxicity.keep_clean(docs, labels)
    assert kept.columns == docs.columns and kept.count() == sum(r.predicted == 0 for r in got)
    both = docs.union(spark.createDataFrame([(950, "vile nasty awful", "x"), (950, made[1][1], "x")], "doc_id long, text string, score string"))
    assert [r.text for r in toxicity.keep_clean(both, labels).where("doc_id = 950").collect()] == [made[1][1]]


TARGETS = {"source": {f"s{i}": i + 1.0 for i in range(5)}, "lang": {"l0": 1, "l1": 1, "l2": 2, "none": 9}, "topic": {"t0": 0.3, "t1": 0.7}}


def made_cells():
    return [(f"s{i}", f"l{j}", f"t{k}", (i + 1) * (j + 2) * (k + 1) * 10) for i in range(5) for j in range(3) for k in range(2)]


@pytest.mark.parametrize("budget", [0.1, 0.5, 0.8])
def test_raking_meets_its_margins(budget):
    cells = made_cells()
    share, goals, miss = mixing.rake(cells, TARGETS, budget)
    tokens = np.array([c[3] for c in cells], float)
    assert miss < 1e-8 and abs(share.sum() - 1) < 1e-7
    assert (share <= tokens / tokens.sum() / budget + 1e-12).all()
    for k, margin in enumerate(mixing.MARGINS):
        for value, goal in goals[margin].items():
            assert abs(sum(s for s, c in zip(share, cells, strict=True) if c[k] == value) - goal) < 1e-7
    # plain raking, where no bound is reached
    if budget == 0.1:
        plain = tokens / tokens.sum()
        for _ in range(300):
            for k, margin in enumerate(mixing.MARGINS):
                there = {c[k] for c in cells}
                whole = sum(w for v, w in TARGETS[margin].items() if v in there)
                for v in there:
                    mine = [i for i, c in enumerate(cells) if c[k] == v]
                    plain[mine] *= TARGETS[margin][v] / whole / plain[mine].sum()
        assert np.abs(plain - share).max() < 1e-6


def test_targets_that_cannot_be_filled():
    assert np.allclose(mixing.attainable([0.5, 0.3, 0.2], [0.1, 1, 1]), [0.1, 0.54, 0.36])
    assert np.allclose(mixing.attainable([0.5, 0.3, 0.2, 0.0], [0.1, 0.5, 1, 1]), [0.1, 0.5, 0.4, 0.0])
    share, goals, miss = mixing.rake([("a", "x", "t", 10), ("b", "y", "t", 90)], {"source": {"a": 1, "b": 1}, "lang": {"x": 0.9, "y": 0.1}, "topic": {"t": 1}}, 0.5)
    assert np.allclose(share, [0.2, 0.8]) and miss < 1e-8 and np.allclose([goals["source"]["a"], goals["lang"]["y"]], [0.2, 0.8])
    assert mixing.rake([("a", "x", "t", 50), ("b", "y", "t", 50)], {"source": {"a": 0.9, "b": 0.1}, "lang": {"x": 0.1, "y": 0.9}, "topic": {"t": 1}}, 0.1)[2] > 0.1


def test_mixing_samples_by_probability(spark, docs, none):
    rows = mixing.mix(docs).collect()
    assert len(rows) == docs.count() and all(0 <= r.probability <= 1 for r in rows)
    # brute force from the texts: cells, targets and shares
    import re

    truth = Counter()
    for r in docs.collect():
        text = r.text or ""
        n = len(re.findall(r"[^\x20\x09-\x0D]+", text))
        form = "table" if " | " in text else "noisy" if re.search(r"[%#*&$!]{2}", text) else "brief" if n < 100 else "prose" if n < 1000 else "long"
        truth[r.source or "", r.lang or "", form] += n
    cells = sorted((*k, n) for k, n in truth.items())
    targets = {m: mixing.flattened({v: sum(c[3] for c in cells if c[k] == v) for v in {c[k] for c in cells}}, mixing.FLATTEN[m]) for k, m in enumerate(mixing.MARGINS)}
    share, goals, _ = mixing.rake(cells, targets, 0.5)
    total = sum(truth.values())
    want = {c[:3]: min(1.0, s * 0.5 * total / c[3]) if c[3] else 1.0 for c, s in zip(cells, share, strict=True)}
    assert {(r.source, r.lang, r.topic): round(r.probability, 9) for r in rows} == {k: round(p, 9) for k, p in want.items()}
    kept = mixing.sample(docs)
    assert kept.columns == docs.columns and kept.count() == sum(r.sampled for r in rows)
    assert all(r.sampled and r.probability == 1 for r in mixing.mix(docs, budget_share=1.0).collect())
    assert mixing.mix(none).count() == 0
    report = mixing.margins(mixing.plan(docs), targets).collect()
    assert all(abs(sum(r.expected for r in report if r.margin == m) - 1) < 1e-6 for m in mixing.MARGINS)


def test_samples_have_the_shares_that_were_asked_for(spark):
    rng = random.Random(6)
    made = [(i, words(rng, rng.randrange(5, 60)), rng.choice("ab") if i % 4 else "c", rng.choice(("en", "de"))) for i in range(6000)]
    frame = spark.createDataFrame(made, "doc_id long, text string, source string, lang string")
    targets = {"source": {"a": 0.2, "b": 0.3, "c": 0.5}, "lang": {"en": 0.25, "de": 0.75}, "topic": {"brief": 1.0}}
    taken = [r for r in mixing.mix(frame, targets=targets, budget_share=0.4, tolerance=1e-6).collect() if r.sampled]
    n = sum(r.tokens for r in taken)
    assert abs(n / sum(len(t.split()) for _, t, _, _ in made) - 0.4) < 0.02
    for margin in ("source", "lang"):
        for value, goal in targets[margin].items():
            assert abs(sum(r.tokens for r in taken if r[margin] == value) / n - goal) < 0.03
    # as a table, by the same steps
    shares = lambda **how: {(r._source, r._lang): r.share for r in mixing.plan(frame, targets=targets, budget_share=0.4, **how).collect()}
    few, many = shares(), shares(most_cells=0, close=1e-4, rounds=15)
    assert few.keys() == many.keys() and all(abs(few[k] - many[k]) < 1e-3 for k in few)
    with pytest.raises(ValueError):
        only = spark.createDataFrame([(1, "x y", "a", "en"), (2, "x y", "b", "de")], "doc_id long, text string, source string, lang string")
        mixing.plan(only, targets={"source": {"a": 0.9, "b": 0.1}, "lang": {"en": 0.1, "de": 0.9}, "topic": {"brief": 1}}, budget_share=0.1, tolerance=1e-3)


def brute_license(text):
    import re

    best = None
    units = [(u, None) for u in (*re.split(licenses.SENTENCE_END, text), *text.split("\n"), *re.split(licenses.BLOCK, text), text)]
    words = licenses.words_of(text)
    for name, template in licenses.TEMPLATES.items():
        m, grams = len(licenses.words_of(template)), set(licenses.bigrams_of(template))
        units += [(" ".join(words[i : i + m]), name) for i in range(len(words) - 1) if f"{words[i]} {words[i + 1]}" in grams]
    for unit, only in units:
        a = set(licenses.bigrams_of(unit))
        for name, template in licenses.TEMPLATES.items():
            b = set(licenses.bigrams_of(template))
            dice = 2 * len(a & b) / (len(a) + len(b)) if a and only in (None, name) else 0
            if dice >= 0.8 and (best is None or (dice, len(b)) > best[0]):
                best = ((dice, len(b)), name)
    return (best[1], round(best[0][0], 6)) if best else (None, None)


def test_licenses(spark, none):
    mit, isc = licenses.TEMPLATES["mit:text"], licenses.TEMPLATES["isc"]
    texts = [
        None, "", "one", mit, mit.upper() + " Some more words at the end.", mit.replace(". ", ".\n"), "Intro.\n\n" + isc.replace(", ", ",\n") + "\n\nOutro.", "Prose of the day.\nReleased under the MIT License.\nMore.",
        *(f"{'ant bee cat dog ' * 40}{t}{' eel fox gnu hen' * 40}" for t in licenses.TEMPLATES.values()),
        "\n".join(("prose of\n" + licenses.TEMPLATES["gpl-3.0:notice"] + " and more prose").split(" ")), "x\nThis work is licensed under\nthe GNU General Public License, version 3.\ny",
        "Released under the MIT Licence by all of us, gladly and at once.", "Licensed under CC BY-NC 4.0. And more prose", "the of " * 500, "Licensed under CC BY-SA 4.0.",
    ]
    frame = spark.createDataFrame([(i, t, "x", "y") for i, t in enumerate(texts)] + [(3, mit, "x", "y")] * 2 + [(None, mit, "x", "y")], "doc_id long, text string, t string, w string")
    got = {r.doc_id: (r.license, r.dice) for r in licenses.scan(frame).collect()}
    assert got == {i: brute_license(t or "") for i, t in enumerate(texts)} | {None: ("mit:text", 1.0)}
    assert len({r.n_matches for r in licenses.scan(frame.where("doc_id = 3")).collect()} | {licenses.scan(frame.where("doc_id = 3").limit(1)).first().n_matches}) == 1
    assert licenses.scan(none).count() == 0 and {r.license for r in licenses.scan(frame, templates={}).collect()} == {None}


def test_licence_bounds_never_prune_a_match():
    for t in (0.5, 0.8, 0.9):
        for n in range(1, 60):
            low, high = licenses.size_bounds(n, t)
            reach = [a for a in range(1, 200) if 2 * min(a, n) / (a + n) >= t - 1e-12]
            assert (low, high) == (min(reach), max(reach))
            assert all(licenses.shared_bound(n, t) <= s for a in reach for s in range(1, min(a, n) + 1) if 2 * s / (a + n) >= t - 1e-12)


def test_queries_are_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in queries.QUERIES) == list(range(1, 11))
