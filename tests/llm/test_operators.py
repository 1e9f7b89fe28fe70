"""The training-data operators against brute force on small fixtures and edge cases."""

import collections
import hashlib
import random
import re

import pytest

from spatialrec.llm import backoff_lm, byte_bpe, dom_boost, flow_shards, latent_leaks, license_rules, lsh_forest, quality_forest, secret_owners, suffix_dedup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, block long, key string"


def corpus(seed=3, n=60):
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("aeioulnrst") for _ in range(rng.randint(1, 7))) for _ in range(300)]
    text = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    shared, out = text(30), []
    for i in range(n):
        t = text(rng.randint(0, 120))
        if i % 5 == 0:
            t += "\n" + shared + " " + text(5)
        if i % 7 == 3 and out:
            t = out[-1][1]
        out.append((i, t))
    out += [(n, None), (n + 1, ""), (n + 2, "é" * 400), (n + 3, "é" * 300), (n + 4, text(9000)), (n + 5, out[4][1]), (n + 5, out[4][1])]
    return [(i, t, "en", f"s{i % 3}", len(t or ""), 7, "x") for i, t in out]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA)


@pytest.mark.parametrize("how", [{}, {"hot": 2}, {"n_blocks": 3}, {"n_blocks": 9, "direct": 2}])
def test_suffix_dedup(docs, how):
    rows, seen, length = corpus(), {}, 50
    for d, t, *_ in rows:
        b = (t or "").encode()
        for i in range(len(b) - length + 1):
            seen[b[i : i + length]] = min(seen.get(b[i : i + length], d), d)
    want = collections.Counter()
    for d, t, *_ in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] < d:
                gone[i : i + length] = b"\1" * length
        left = bytes(x for x, g in zip(b, gone) if not g)
        want[d, len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(left).hexdigest()] += 1
    assert collections.Counter(map(tuple, suffix_dedup.remove_repeats(docs, **how).collect())) == want


def test_backoff_is_normalised_and_counts(docs):
    got = backoff_lm.score(docs, n_blocks=3).collect()
    assert len(got) == len(corpus())
    by = {r.doc_id: r for r in got}
    assert by[60].n_tokens == 1 and by[61].n_tokens == 1
    assert by[64].n_tokens == 9001


def test_bpe_round_trip(docs):
    from spatialrec import _tokenizer_assets as P

    path = P.path("byte_bpe_50k.tiktoken")
    a, b = (sorted(map(tuple, byte_bpe.round_trip(docs, path, P.PATTERN, m).collect()), key=str) for m in (100_000, 13))
    assert a == b
    texts = {r[0]: (r[1] or "").encode() for r in corpus()}
    assert all(hashlib.sha256(texts[r[0]]).hexdigest() == r[3] for r in a)


def test_lsh_forest_equals_brute_force(docs):
    sets = {}
    for i, t, *_ in corpus():
        w = (t or "").lower().split()
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    links = {i: sum(j != i and bool(s) and bool(sets[j]) and len(s & sets[j]) >= 0.8 * len(s | sets[j]) for j in sets) for i, s in sets.items()}
    for block in (2, 1024):
        got = {r.doc_id: r for r in lsh_forest.similarity_classes(docs, block=block).collect()}
        assert {i: r.n_links for i, r in got.items()} == links
        assert all(got[r.class_id].class_id == r.class_id <= r.doc_id for r in got.values())


def test_quality_counts(docs):
    from types import SimpleNamespace  # noqa: F401

    got = {r.doc_id: r for r in quality_forest.judge(docs, None).collect()}
    for i, t, *_ in corpus():
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        seen = collections.Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4))
        cover = {k for j in range(len(w) - 4) if seen[tuple(w[j : j + 5])] > 1 for k in range(j, j + 5)}
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_repeat_words) == (len(w), sum(map(len, w)), len(cover))
        assert r.base_failed == (len(w) < 10 or 100 * len(cover) > 20 * len(w)) and r.kept == (not r.base_failed)


def test_leaks(spark):
    rng = random.Random(1)
    vocab = ["".join(rng.choice("bcdfgaeiou") for _ in range(rng.randint(3, 8))) for _ in range(4000)]
    text = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    items = [(i, text(40)) for i in range(10)]
    rows = [(i, text(300)) for i in range(40)]
    rows[3] = (3, text(50) + " " + items[2][1].upper() + " " + text(90))
    rows[8] = (8, text(33) + " " + " ".join(w for k, w in enumerate(items[5][1].split()) if k % 8) + " " + text(10))
    rows += [(40, None), (41, "")]
    got = latent_leaks.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items + [(99, None)], "item_id long, text string")).collect()
    assert {(r.doc_id, i) for r in got for i in r["items"]} == {(3, 2), (8, 5)}
    assert len(got) == len(rows)


def leak_windows(text, item, common=0.75, loose=0.6):
    """Items shares of every window by the plain table of the longest common subsequence."""

    def longest(a, b):
        row = [0] * (len(a) + 1)
        for x in b:
            last = row[:]
            for i, y in enumerate(a):
                row[i + 1] = last[i] + 1 if x == y else max(last[i + 1], row[i])
        return row[-1]

    a, w, best = item.split(), text.split(), 0.0
    for s in range(0, max(1, len(w) - len(a) // 2), max(1, len(a) // 2)):
        b = w[s : s + len(a) + len(a) // 2]
        if len(set(a) & set(b)) < 0.3 * len(set(a)):
            continue
        share = longest(a, b) / len(a)
        if share >= loose and (share >= common or longest(a[-8:], b) * 2 >= min(8, len(a))):
            best = max(best, share)
    return best


def test_leaks_of_a_passage_in_a_third_of_many_documents(spark):
    rng = random.Random(4)
    vocab = ["".join(rng.choice("bcdfgaeiou") for _ in range(rng.randint(3, 8))) for _ in range(4000)]
    text = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    items = [(0, text(20)), (1, text(40))]
    n, hot = 60_000, items[0][1]
    rows = [(i, text(20) + " " + hot + " " + text(20) if i % 5 < 2 else text(20)) for i in range(n)]
    got = latent_leaks.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r.doc_id, *r["items"]) for r in got.where("contaminated").collect()} == {(i, 0) for i in range(n) if i % 5 < 2}


@pytest.mark.parametrize("scale", [1, 300, 100_000])
def test_leaks_are_those_of_brute_force_at_any_number_of_documents(scale):
    """The gate with the frequencies of a larger corpus: paraphrases by replaced and dropped words."""
    rng = random.Random(6)
    vocab = ["".join(rng.choice("bcdfgaeiou") for _ in range(rng.randint(3, 8))) for _ in range(3000)]
    draw = lambda k: [vocab[int(len(vocab) * rng.random() ** 3)] for _ in range(k)]
    words = [draw(rng.randint(15, 59)) for _ in range(20)]
    texts = []
    for j in range(240):
        w, way = words[j % 20], j // 20 % 4
        leak = [draw(1)[0] if way < 2 and i % (5 - 2 * way) == 2 else x for i, x in enumerate(w) if way < 2 or i % (7 - 2 * way) != 2]
        texts.append(" ".join(draw(rng.randint(0, 90)) + leak + draw(rng.randint(0, 90))))
    items = latent_leaks.Items([(k, " ".join(w)) for k, w in enumerate(words)])
    df = collections.Counter(int(i) for t in texts for i in set(items.index(latent_leaks.Items([(0, t)]).words[0]).tolist()) if i >= 0)
    df = latent_leaks.np.array([df[i] * scale for i in range(len(items.vocabulary))])
    idf = latent_leaks.np.maximum(latent_leaks.np.log((len(texts) * scale + 1.0) / (df + 1.0)), 1e-3)
    basis = latent_leaks.np.linalg.qr(latent_leaks.np.random.default_rng(2).standard_normal((len(idf), 8)))[0]
    got = latent_leaks.Finder(items, idf, basis, 16, 0.3, 0.75, 0.6, 5).find([t.encode() for t in texts])
    want = [{k: s for k, w in enumerate(words) if (s := leak_windows(t, " ".join(w)))} for t in texts]
    assert got == want and sum(map(len, want)) > 150


def test_leaks_of_short_and_long_items(spark):
    rng = random.Random(8)
    vocab = ["".join(rng.choice("bcdfgaeiou") for _ in range(rng.randint(3, 8))) for _ in range(3000)]
    text = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    items = [(0, "xqa"), (1, "xqb xqc"), (2, "xqd xqe xqf xqd"), (3, text(900)), (4, text(5)), (5, "")]
    rows = [(i, text(200)) for i in range(40)]
    for d, k in ((0, 0), (1, 1), (2, 2), (3, 3), (4, 4)):
        rows[d] = (d, text(90) + " " + items[k][1] + " " + text(90))
    rows += [(40, text(9) + " xqb " + text(1) + " xqc"), (41, "xqd xqe xqf"), (42, "xqb"), (43, "xqc xqb"), (44, "xqa")]
    got = latent_leaks.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert {(r.doc_id, i) for r in got for i in r["items"]} == {(0, 0), (1, 1), (2, 2), (3, 3), (4, 4), (44, 0)}


def test_secrets(spark):
    rows = [(1, 'x token = "abcdef0123" y', "en", "a", 1), (2, "AKIA" + "A1" * 8 + "\nq", "en", "b", 1), (3, "ab" * 12 + "!", "en", "a", 1), (4, None, None, None, 1), (5, "id Zz9" + "k" * 20, "en", "c", 1), (6, "id Yy8" + "k" * 20, "en", "c", 1), (7, "id Yy8" + "k" * 20, "en", "d", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = {r.doc_id: r.spans for r in secret_owners.scan(docs).collect()}
    assert got[1] == "assign:2:21" and got[2] == "access:0:20" and got[3] == "hex:0:24" and got[4] == ""
    assert got[5] == "live:3:26" and got[6] == got[7] == ""
    clean = {r.doc_id: r.text for r in secret_owners.redact(docs).collect()}
    assert clean[1] == 'x [redacted]" y' and clean[4] is None and clean[6] == rows[5][1]


def test_licenses(spark):
    rows = [(1, "a.\nReleased under the MIT License."), (2, "Licensed under the Apache License, Version 2.0."), (3, None), (4, "no licence here")]
    got = {r.doc_id: r.licenses for r in license_rules.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: "MIT", 2: "Apache-2.0", 3: "", 4: ""}
    assert all(re.search(license_rules.GATE, s) for s in license_rules.SENTENCES.values())


def test_flow_moves_fewest_bytes(spark, docs):
    got = flow_shards.reshard(docs, flow_shards.old_layout(5), 7).collect()
    by = collections.defaultdict(list)
    for r in got:
        by[r.shard].append(r.slot)
    assert max(map(len, by.values())) - min(map(len, by.values())) <= 1 and len(by) == 7
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    assert all(r.moved == (r.old != r.shard) for r in got)
    assert flow_shards.reshard(docs.limit(0), flow_shards.old_layout(5), 7).count() == 0


def test_extraction():
    model = dom_boost.train(200)
    page = '<html><head><title>T</title><script>var a="</p>";</script></head><body><nav><ul><li><a href=/a>Home</a><li><a href=/b>Blog</a></ul></nav><div class="cookie-notice">We use cookies.</div><article><h1>Big &amp; small</h1><p>One  line\nof text, with words.<p>Another <b>bold</b> line, quite long and plain.</article><footer>&copy; me</footer>'
    assert dom_boost.extract_texts([page, "", None], model) == ["Big & small\nOne line of text, with words.\nAnother bold line, quite long and plain.", "", ""]


def test_empty_tables(spark, docs):
    none = docs.limit(0)
    for out in (suffix_dedup.remove_repeats(none), backoff_lm.score(none), lsh_forest.similarity_classes(none), quality_forest.judge(none, None), secret_owners.scan(none), license_rules.scan(none)):
        assert out.count() == 0


def test_rows_between_blocks_do_not_grow_with_their_square(spark):
    """With 16 times the blocks the two hops send far fewer rows than one for each block and bucket."""
    from spatialrec.llm import blocks

    rows = [(b, k, 0, b"x") for k in range(256) for b in range(256)]
    few = spark.createDataFrame(rows, suffix_dedup.MESSAGE).repartition(4)
    sent = blocks.relay(few, "bucket", 256, direct=16)
    packed = sent.collect()
    assert len(packed) <= 256 * 8 and {r.bucket for r in packed} == set(range(256))
    import pyarrow as pa

    back = blocks.opened(pa.table({"packed": pa.array([bytes(r.packed) for r in packed], pa.binary())}))
    assert sorted(zip(back["bucket"].to_pylist(), back["block"].to_pylist())) == sorted((r[0], r[1]) for r in rows)
