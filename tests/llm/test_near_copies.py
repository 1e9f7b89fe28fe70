"""The join against all pairs: recall on the given documents, trie search, repeated ids, and components with hubs."""

import collections
import random

import numpy as np
import pytest

from spatialrec.llm import lsh_forest
from spatialrec.llm.components import components


def exact_links(texts: dict, threshold=0.8):
    """Links of different texts by an inverted index of their shingles: no hashing of sets, no candidates."""
    sets, by = {}, collections.defaultdict(list)
    for i, t in texts.items():
        w = (t or "").lower().split()
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    groups = collections.defaultdict(list)
    for i, s in sets.items():
        groups[frozenset(s)].append(i)
    for s, ids in groups.items():
        for x in s:
            by[x].append(ids[0])
    common = collections.Counter((a, b) for ids in by.values() for k, a in enumerate(ids) for b in ids[k + 1 :])
    return {(a, b) for (a, b), c in common.items() if c >= threshold * (len(sets[a]) + len(sets[b]) - c)}, groups


@pytest.mark.parametrize("sf", ["0.01", "0.1"])
def test_recall_on_the_given_documents(spark, sf):
    docs = spark.read.parquet(f"/root/testdata/sf{sf}/documents.parquet").select("doc_id", "text")
    links, groups = exact_links({r.doc_id: r.text for r in docs.collect()})
    got = {r.doc_id: r for r in lsh_forest.similarity_classes(docs).collect()}
    size = {ids[0]: len(ids) for ids in groups.values()}
    linked = collections.Counter()
    for a, b in links:
        linked[a] += size[b]
        linked[b] += size[a]
    want = {i: len(ids) - 1 + linked[ids[0]] if s else 0 for s, ids in groups.items() for i in ids}
    assert sum(got[i].n_links != n for i, n in want.items()) <= 0.01 * len(links)
    found = sum(got[a].class_id == got[b].class_id for a, b in links)
    print(f"sf{sf}: {found} of {len(links)} links between different texts")
    assert len(links) >= 5 and found >= 0.9 * len(links)


def test_trie_search_links_what_the_flat_node_links():
    rng = np.random.Generator(np.random.PCG64(2))
    for m in (3, 40, 300):
        base = rng.integers(0, 256, (5, 128), dtype=np.uint8)
        sig = base[rng.integers(0, 5, m)].copy()
        noise = rng.random((m, 128)) < rng.choice([0.0, 0.03, 0.15], (m, 1))
        sig[noise] = rng.integers(0, 256, int(noise.sum()), dtype=np.uint8)
        path = np.zeros(m, np.uint64)
        for i in range(8):
            path = (path << np.uint64(8)) | sig[:, i].astype(np.uint64)
        order, ids = np.argsort(path, kind="stable"), np.arange(m)
        parts = []
        for flat in (True, False):
            climb, left, far, pivots = lsh_forest.Climb(128, 0.3, 0.9), np.arange(m), np.zeros(m, np.int64), []
            if not flat:
                left, far = climb.trie(path[order], sig[order], ids[order], far)
            climb.cover(sig[order][left], ids[order][left], far[left], pivots)
            roots = {}
            for a, b in lsh_forest._forest(climb.links):
                roots.setdefault(a, a)
                roots.setdefault(b, b)

            def find(x, roots=roots):
                while roots.get(x, x) != x:
                    x = roots[x]
                return x

            for a, b in climb.links:
                x, y = sorted((find(a), find(b)))
                roots[y] = x
            parts.append([find(i) for i in range(m)])
            assert all(p[2] <= climb.same for p in pivots)
        assert parts[0] == parts[1]


def test_repeated_ids_stand_for_one_text(spark):
    rng = random.Random(3)
    say = lambda k: " ".join(rng.choice("abcdefghijklmnopqrstuvwxyz") + str(rng.randint(0, 99)) for _ in range(k))
    a, b, c = say(80), say(80), say(80)
    rows = [(1, a), (1, b), (2, a + " x"), (3, b + " y"), (4, c), (None, a), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    once = [sorted(map(tuple, lsh_forest.similarity_classes(docs.repartition(k)).collect()), key=str) for k in (1, 5)]
    assert once[0] == once[1]
    got = {r[0]: r for r in once[0]}
    assert (got[2][2], got[3][2]) in ((1, 0), (0, 1)) and got[4][1:] == (4, 0, 1) and got[None][1] is None


def test_components_with_a_hub_and_a_long_path(spark):
    edges = [(0, i) for i in range(1, 3000)] + [(10_000 + i, 10_001 + i) for i in range(500)] + [(5, 20_000), (20_000, 20_001)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got[20_001] == 0 and got[2_999] == 0 and got[10_500] == 10_000 and len(got) == 3000 + 501 + 2


def test_components_of_few_edges_take_one_task_and_agree_with_the_contractions(spark):
    rng = random.Random(5)
    edges = spark.createDataFrame([(rng.randrange(4000), rng.randrange(4000)) for _ in range(2500)] + [(5000 + i, 5001 + i) for i in range(300)], "a long, b long")
    few, many = components(edges), components(edges, few=0)
    assert "Exchange" not in few._jdf.queryExecution().executedPlan().toString()
    assert {(r.node, r.root) for r in few.collect()} == {(r.node, r.root) for r in many.collect()}
    assert components(edges.limit(0)).count() == 0
