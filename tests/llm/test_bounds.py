"""Texts of very many matches, benchmarks of many slices, missing columns, and calibration with both labels."""

import random
import re
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from spatialrec.llm import latent_leaks, quality_forest, secret_owners

BASE = [("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 6), ("access", r"AKIA[A-Z0-9]+", 0, 20), ("hex", r"[0-9a-f]+", 0, 24)]


def test_secrets_of_a_text_with_very_many_matches(spark):
    rng = random.Random(1)
    pieces = ["token=" + "%08x" % rng.randrange(1 << 32), "AKIA" + "A%015d" % 7, "0f" * 13, "é plain words", "Zz9" + "k" * 20, "x9" * 11 + "0a" * 12]
    text = " ".join(rng.choice(pieces) + rng.choice([" ", "\n", "; "]) for _ in range(20_000))
    docs = spark.createDataFrame([(1, text, "en", "a"), (2, None, None, None), (3, "none", "en", "a")], "doc_id long, text string, lang string, source string")
    began = time.time()
    got = {r.doc_id: r for r in secret_owners.scan(docs).collect()}
    assert time.time() - began < 120
    base = [(m.start(), k, m.end(), name) for k, (name, p, g, least) in enumerate(BASE) for m in re.finditer(p, text) if len(m.group(g)) >= least]
    long = [(m.start(), 3, m.end(), "live") for m in re.finditer(r"[A-Za-z0-9+_-]{20,}", text) if re.search("[0-9]", m[0]) and re.search("[A-Za-z]", m[0])]
    mark = np.zeros(len(text) + 1, np.int64)
    for s, _, e, _ in base:
        mark[s:e] = 1
    free = [x for x in long if not mark[x[0] : x[2]].any()]
    assert got[1].spans == ",".join(f"{n}:{s}:{e}" for s, _, e, n in sorted(base + free)) and got[2].spans == got[3].spans == ""


def test_running_sums_in_chunks(spark):
    df = spark.createDataFrame([(list(range(n)),) for n in (0, 1, 5, 1023, 1024, 1025, 5000)], "v array<int>")
    for r in df.select("v", secret_owners.running(F.col("v"), F.lit(0), lambda a, x: a + x).alias("s")).collect():
        assert r.s == [sum(r.v[:i]) for i in range(len(r.v))] if len(r.v) < 1100 else r.s == (np.cumsum(r.v) - r.v).tolist()


def test_secrets_without_owner_columns(spark):
    docs = spark.createDataFrame([(1, "id Zz9" + "k" * 20, 5), (2, "x", 5)], "doc_id long, text string, hash long")
    assert sorted((r.doc_id, r.spans) for r in secret_owners.scan(docs).collect()) == [(1, "live:3:26"), (2, "")]
    assert [r.text for r in secret_owners.redact(docs).orderBy("doc_id").collect()] == ["id [redacted]", "x"]


@pytest.mark.parametrize("together", [1, 3])
def test_leaks_in_several_passes(spark, together):
    """A benchmark of many slices: the same rows as in one pass, with null and repeated ids."""
    rng = random.Random(5)
    vocab = ["".join(rng.choice("bcdfgaeiou") for _ in range(rng.randint(3, 8))) for _ in range(3000)]
    text = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    items = [(i, text(30)) for i in range(20)]
    rows = [(i, text(40) + " " + items[i][1] + " " + items[(i + 7) % 20][1] if i < 9 else text(60), 1) for i in range(30)]
    rows += [(None, items[3][1], 2), (None, text(50), 2), (5, text(50), 3), (5, rows[5][1], 4), (31, None, 5)]
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string, h1 long"), spark.createDataFrame(items, "item_id long, text string")
    key = lambda r: (str(r.doc_id), r.contaminated, tuple(r["items"]), round(r.best_share, 9))
    one = sorted(map(key, latent_leaks.leaks(docs, bench).collect()))
    many = sorted(map(key, latent_leaks.leaks(docs, bench, together=together, item_bytes=900).collect()))
    assert one == many and sum(r[1] for r in one) == 11
    kept = [sorted(map(tuple, latent_leaks.keep_documents(docs, bench, **how).collect()), key=str) for how in ({}, {"together": together, "item_bytes": 900})]
    assert kept[0] == kept[1] and len(kept[0]) == len(rows) - 11


def test_empty_tables_of_the_search(spark):
    docs, bench = spark.createDataFrame([], "doc_id long, text string"), spark.createDataFrame([(1, "a b c d e f")], "item_id long, text string")
    assert latent_leaks.leaks(docs, bench).count() == 0
    some = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    assert latent_leaks.leaks(some, bench.limit(0)).collect()[0].contaminated is False


def test_calibration_uses_both_labels():
    good = np.sort(np.array([5.0, 6, 7, 8, 9] * 400))
    assert quality_forest.calibrate(good, np.array([1.0, 2, 3, 6.5]), 0.001) == 4.0
    assert quality_forest.calibrate(good, np.zeros(0), 0.001) < 5.0
    low = np.sort(np.concatenate([good, [0.5]]))
    edge = quality_forest.calibrate(low, np.array([2.0, 3.0]), 0.001)
    assert edge == 4.0 and (low < edge).mean() <= 0.001


def test_quality_counts_of_symbols_and_lines(spark):
    rng = random.Random(4)
    say = lambda: " ".join(rng.choice(["#a", "b*", "c$%", "d&", "|e", "<f>", "é", "g"]) for _ in range(rng.randint(0, 6)))
    texts = ["\n".join(rng.choice([say(), "same line", " ", "\t", "same line "]) for _ in range(rng.randint(0, 12))) for _ in range(60)] + [None, "", "a\r\na\r\n", "x\n\nx\n"]
    got = {r.doc_id: r for r in quality_forest.judge(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), None).collect()}
    for i, t in enumerate(texts):
        seen, again = set(), 0
        for line in (t or "").split("\n"):
            if re.search(r"[^\x20\x09-\x0D]", line):
                again += line in seen
                seen.add(line)
        assert (got[i].n_symbols, got[i].n_dup_lines) == (len(re.findall(r"[#*$%&|<>]", t or "")), again), t


def test_a_repeated_id_is_one_labelled_row(spark):
    rng = random.Random(7)
    say = lambda k: " ".join(rng.choice("abcdefghij") + str(rng.randint(0, 999)) for _ in range(k))
    rows = [(i % 20, say(40)) for i in range(400)] + [(30 + i, "!!!! " * 3 + " ".join(f"@{rng.randint(0, 9999)}!?" for _ in range(30))) for i in range(10)]
    labels = [(i, 1) for i in range(20)] + [(30 + i, 0) for i in range(10)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = quality_forest.fit(docs, spark.createDataFrame(labels, "doc_id long, quality int"))
    got = quality_forest.judge(docs, model).collect()
    assert sum(r.kept for r in got if r.doc_id < 30) >= 380 and not any(r.kept for r in got if r.doc_id >= 30)


def test_all_labelled_rows_fit_the_forest(spark):
    """More good rows than the trees have places, and than any bound of a sample: the order statistics are those of all."""
    rng = random.Random(11)
    say = lambda k: " ".join(rng.choice("abcdefghij") + str(rng.randint(0, 999)) for _ in range(k))
    rows = [(i, say(12) + " #" * (i % 4)) for i in range(9000)] + [(9000 + i, say(12) + "!" * 40) for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 9000)) for i, _ in rows], "doc_id long, quality int")
    told = quality_forest._labelled(docs, labels)
    assert told.count() == 9300 and told.where("good").count() == 9000
    forest, edge = quality_forest.fit(docs, labels)
    good, bad = (np.sort(forest.paths(np.array([r.x for r in told.where(F.col("good") == want).where("NOT grows").collect()]))) for want in (True, False))
    assert len(good) > 4096 and abs(edge - quality_forest.calibrate(good, bad, 0.001)) < 1e-9


def test_the_latent_basis_decides_no_result(spark):
    """It only adds candidates: hits are those of the rule, whatever documents it was fitted on."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    bench = spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet")
    some, every, blind = (sorted(map(tuple, (r.asDict().values() for r in latent_leaks.leaks(docs, bench, **how).collect())), key=str) for how in ({"sample": 1}, {"sample": 10**9}, {"cosine": 2.0}))
    assert some == every == blind and any(r[1] for r in some)
