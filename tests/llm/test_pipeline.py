"""The corpus pipeline against a brute-force version, on a fixture with nulls, copies, leaks and secrets."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest

import corpus_pipeline
from spatialrec.llm import backoff_lm, flow_shards, quality_forest, secret_owners

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
VOCAB_SEED, WORDS = 17, 3000


def fixture():
    rng = random.Random(VOCAB_SEED)
    vocab = ["".join(rng.choice("abcdefghijklmnoprstuvw") for _ in range(rng.randint(2, 9))) for _ in range(WORDS)]
    say = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    items = [(i, say(40)) for i in range(8)] + [(8, None), (9, "")]
    texts = [say(rng.randint(40, 200)) for _ in range(40)]
    texts[1] = texts[0]  # an exact copy
    words = texts[2].split()
    texts[3] = " ".join(words[:-2] + say(2).split())  # a near copy
    texts[5] = say(30) + " " + items[3][1] + " " + say(50)  # a leak
    texts[6] = say(5)  # too short
    texts[7] = say(12) + " " + " ".join(["again and again it comes"] * 9)  # repeats itself
    texts[8] += ' api_key = "q7Zk9vXw2Lp4" ' + say(9)
    texts[9] += " AKIA" + "Z9" * 10 + " " + "0f" * 16 + " " + say(9)
    texts[10] += " R2d2" + "Kq" * 12
    for i in (11, 12):
        texts[i] += " Shared1" + "Mn" * 11  # an example that two owners hold
    texts[13] = "é ü " * 3 + say(60) + " token: abcdef"
    rows = [(i, t, "en", f"s{i % 4}", len(t)) for i, t in enumerate(texts)]
    rows += [(40, None, None, None, None), (41, "", "en", "s1", 0), (42, say(8000), None, "s2", None), (None, say(90), "en", None, 1)]
    return rows, items


def passes(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    seen = collections.Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4))
    cover = {k for j in range(len(w) - 4) if seen[tuple(w[j : j + 5])] > 1 for k in range(j, j + 5)}
    return not (len(w) < 10 or 100 * len(cover) > 20 * len(w))


def shingles(text):
    w = text.lower().split()
    return {tuple(w[j : j + 5]) for j in range(len(w) - 4)}


def without_copies(rows):
    root = {r[0]: r[0] for r in rows if r[0] is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    sets = {r[0]: shingles(r[1]) for r in rows if r[0] is not None}
    for a in sets:
        for b in sets:
            if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return [r for r in rows if r[0] is None or find(r[0]) == r[0]]


def leaked(text, item):
    """Longest common subsequence of any window of the text with the item, by the plain table."""
    a, w = item.split(), text.lower().split()
    for s in range(0, max(1, len(w) - len(a) // 2), 10):
        b, row = w[s : s + len(a) * 3 // 2], [0] * (len(a) + 1)
        for x in b:
            last = row[:]
            for i, y in enumerate(a):
                row[i + 1] = last[i] + 1 if x == y else max(last[i + 1], row[i])
        if row[-1] >= 0.75 * len(a):
            return True
    return False


BASE = [(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 6), (r"AKIA[A-Z0-9]+", 0, 20), (r"[0-9a-f]+", 0, 24)]


def secret_spans(text):
    base = [(m.start(), m.end(), m.group(g)) for p, g, least in BASE for m in re.finditer(p, text) if len(m.group(g)) >= least]
    free = [(m.start(), m.end(), m.group()) for m in re.finditer(r"[A-Za-z0-9+_-]{20,}", text) if re.search("[0-9]", m.group()) and re.search("[A-Za-z]", m.group())]
    return base, [f for f in free if not any(b[0] < f[1] and f[0] < b[1] for b in base)]


def redacted(rows):
    owners = collections.defaultdict(set)
    for r in rows:
        for part in secret_spans(r[1]):
            for *_, value in part:
                owners[value].add(r[3] or "")
    out = []
    for r in rows:
        base, free = secret_spans(r[1])
        hide, t, at = sorted([s[:2] for s in base] + [s[:2] for s in free if len(owners[s[2]]) == 1]), "", 0
        for a, b in hide:
            if a >= at:
                t += r[1][at:a] + "[redacted]"
            at = max(at, b)
        out.append((r[0], t + r[1][at:]))
    return out


def test_pipeline_equals_brute_force(spark, tmp_path):
    import base64

    from spatialrec import _tokenizer_assets
    import tiktoken

    rows, items = fixture()
    spark.createDataFrame(rows, SCHEMA).repartition(3).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(items, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    left = without_copies([r for r in rows if passes(r[1])])
    left = [r for r in left if not any(leaked(r[1], t) for _, t in items if t)]
    assert {1, 3, 5, 6, 7, 40, 41} == {r[0] for r in rows} - {r[0] for r in left}
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = collections.Counter()
    for d, t in redacted(left):
        ids = enc.encode_ordinary(t)
        want[d, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest()] += 1
    assert collections.Counter(map(tuple, corpus_pipeline.run(spark, str(tmp_path)).collect())) == want
    assert "[redacted]" in dict(redacted(left))[8] and "Shared1" in dict(redacted(left))[11]


@pytest.mark.parametrize("extra", [[], ["_id", "block", "key", "hash", "root", "id", "n", "_all", "at"]])
def test_stages_on_empty_tables_and_clashing_names(spark, tmp_path, extra):
    rows, items = fixture()
    spark.createDataFrame(items[:2], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    schema = SCHEMA + "".join(f", {c} long" for c in extra)
    docs = spark.createDataFrame([(*r, *[1] * len(extra)) for r in (rows[8:12] if extra else [])], schema)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        assert out.count() == docs.count(), name
        if name != corpus_pipeline.STAGES[-1][0]:
            assert set(out.columns) == set(docs.columns), name


def test_isolation_paths_by_walking(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    forest, edge = quality_forest.fit(docs, labels)
    texts = [r.text for r in docs.where("doc_id % 9 = 0").orderBy("doc_id").collect()]
    c = quality_forest.statistics([(t or "").encode() for t in texts])
    x = quality_forest.features(c)

    def walk(tree, row):
        at = 0
        while tree[at][0] >= 0:
            at = int(tree[at][2] if row[int(tree[at][0])] <= tree[at][1] else tree[at][3])
        return tree[at][4]

    slow = np.array([np.mean([walk(t, row) for t in forest.trees]) for row in x])
    assert np.allclose(slow, forest.paths(x))
    got = {r.doc_id: r.kept for r in quality_forest.judge(docs, (forest, edge)).collect()}
    for d, ok, p in zip([r.doc_id for r in docs.where("doc_id % 9 = 0").orderBy("doc_id").collect()], map(passes, texts), slow):
        assert got[d] == (ok and p >= edge)


def test_quality_verdict_on_held_out_labels(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality_forest.fit(docs, labels.where("doc_id % 2 = 0"))
    seen = quality_forest.judge(docs, model).join(labels.where("doc_id % 2 = 1"), "doc_id").groupBy("quality").agg({"*": "count", "kept": "count_if"}).collect()
    share = {r["quality"]: r["count_if(kept)"] / r["count(1)"] for r in seen}
    assert share[1] > 0.97 and share[0] < 0.6 * share[1], share


@pytest.mark.parametrize("weights,how", [((30.0,), {}), ((20.0, 6.0, 2.0), {"n_blocks": 3}), ((5.0, 4.0, 3.0, 2.0), {"n_blocks": 7, "direct": 2})])
def test_backoff_scores_equal_brute_force(spark, weights, how):
    rows, _ = fixture()
    rows = [r for r in rows if r[0] is not None] + [rows[0]] + [(100 + i, rows[i][1] + " again", None, None, None) for i in range(12)]
    docs = spark.createDataFrame([(*r, 1, "x") for r in rows], SCHEMA + ", block long, kind string")
    cut = lambda t: re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if c.isascii() else c for c in t or "")) + [None]
    out = lambda d: zlib.crc32(str(d).encode()) % 10 == 0
    order, seen = len(weights) + 1, collections.Counter()
    for d, t, *_ in rows:
        if not out(d):
            w = [None, *cut(t)]
            seen.update(tuple(w[i - k : i + 1]) for i in range(1, len(w)) for k in range(min(order, i + 1)))
    n, v = sum(c for g, c in seen.items() if len(g) == 1), sum(len(g) == 1 for g in seen)

    def p(history, word):
        if not history:
            return (seen[word,] + 0.1) / (n + 0.1 * (v + 1))
        k, c = weights[len(history) - 1], seen[history]
        low = p(history[1:], word)
        return (seen[(*history, word)] + k * low) / (c + k) if c else low

    want = {}
    for d, t, *_ in rows:
        w = [None, *cut(t)]
        score = sum(np.log10(p(tuple(w[max(0, i - order + 1) : i]), w[i])) for i in range(1, len(w)))
        want[d] = (out(d), len(w) - 1, sum(seen[x,] > 0 for x in w[1:]), n, sum(np.log10(p((), x)) for x in w[1:]), score)
    for r in backoff_lm.score(docs, weights=weights, **how).collect():
        assert tuple(r[1:5]) == want[r.doc_id][:4] and np.allclose(r[5:], want[r.doc_id][4:]), r


def test_automaton_probabilities_sum_to_one_after_each_state():
    from spatialrec.llm.blocks import put

    texts = [b"a b c a b d", b"a b c a b c", b"", b"d d d a", b"c a b"]
    blob = put(np.arange(len(texts)) + 1, np.array([len(t) for t in texts]), np.frombuffer(b"".join(texts), np.uint8))
    import pyarrow as pa

    grams = backoff_lm.grams_of(pa.table({"block": pa.array([0], pa.int32()), "blob": pa.array([blob])}), 1, 10, 4)
    n, v = int(grams.count[0].sum()), int((grams.count[0] > 0).sum())
    machine = backoff_lm.Automaton(grams, (n, v), (3.0, 2.0, 1.0))
    ends = [set(grams.at[k][grams.at[0] == machine.end].tolist()) for k in range(3)]  # grams that a text ends with
    held = [0, *(int(machine.first[k] + i) for k in range(3) for i in np.flatnonzero(machine.lives[k]).tolist() if k == 0 or i not in ends[k])]
    words = len(grams.codes[0])
    for s in held:
        known = sum(10 ** machine.step(s, w)[1] for w in range(words) if grams.count[0][w])
        lost = 1 - known  # what is left is for words never seen
        rest, at = 0.0, s
        while at:
            k = int(np.searchsorted(machine.first, at, "right")) - 1
            rest, at = rest + machine.fail[k][at - machine.first[k]], machine._down.get(at, 0)
        assert abs(lost - 10**rest * 0.1 / (n + 0.1 * (v + 1))) < 1e-9, s
    walked = machine.walk()
    for d, begin in enumerate(grams.first.tolist()):
        state = int(machine.first[0]) + machine.end
        for i in range(begin, [*grams.first.tolist(), len(walked)][d + 1]):
            state, weight = machine.step(state, int(grams.at[0][i]))
            assert abs(weight - walked[i]) < 1e-9


def test_secret_oracle_on_edge_cases(spark, tmp_path):
    import duckdb
    import pyarrow as pa  # noqa: F401

    rows, _ = fixture()
    rows += [rows[8], (60, "TOKEN='abc' secret=abcdefgh\tpasswd : zzzzzz é token:123456", "en", "a", 1), (61, "ABCDEF0123456789abcdef0123456789abcdef", None, None, 1)]
    spark.createDataFrame(rows, SCHEMA).write.parquet(str(tmp_path / "documents.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{tmp_path}/documents.parquet/*.parquet')")
    cur = con.execute(secret_owners.ORACLE)
    names = [c[0] for c in cur.description]
    got = secret_owners.op2_secret_owners(spark, str(tmp_path)).select(*names).collect()
    assert collections.Counter(map(tuple, got)) == collections.Counter(cur.fetchall())


def test_shards_need_no_more_bytes_than_the_optimum(spark):
    rng = random.Random(5)
    rows = [(i, "x" * rng.choice([0, 3, 3, 3, 40, 900])) for i in range(200)] + [(None, None), (7, "x")]
    got = flow_shards.reshard(spark.createDataFrame(rows, "doc_id long, text string"), flow_shards.old_layout(5), 7).collect()
    held = collections.defaultdict(list)
    for r in got:
        held[r.old].append(r.size)
    base, extra = divmod(len(rows), 7)
    best = None
    import itertools

    for plus in itertools.combinations(range(7), extra):
        cost = sum(sum(sorted(held[o])[: max(0, len(held[o]) - base - (o in plus))]) for o in range(5))
        best = cost if best is None else min(best, cost)
    assert sum(r.size for r in got if r.moved) == best
