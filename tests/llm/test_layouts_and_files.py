"""Resharding with rewritten files, licence texts as they are shipped, and pages of layouts made by hand."""

import collections
import itertools
import random
import time

import numpy as np
import pytest

from spatialrec.llm import dom_boost, flow_shards, license_rules


def test_rewrite_keeps_every_row_and_only_touched_files(spark, tmp_path):
    rng = random.Random(2)
    rows = [(i, "y" * rng.randint(0, 50), 5) for i in range(30)] + [(None, "n", 1), (1, "y", 2), (1, "y", 2), (1, None, 2), (40, "é", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, slot long").repartition(3).write.parquet(str(tmp_path / "in"))
    docs = spark.read.parquet(str(tmp_path / "in"))
    told = flow_shards.rewrite(docs, flow_shards.old_layout(5), str(tmp_path / "out"), 7).collect()
    touched = {s for r in told if r.moved for s in (r.old, r.shard)}
    got = spark.read.parquet(str(tmp_path / "out")).collect()
    want = collections.Counter((r.doc_id, r.shard, r.slot) for r in told if r.shard in touched)
    assert collections.Counter((r.doc_id, r.shard, r.slot) for r in got) == want and len(told) == len(rows)
    texts = collections.Counter((r.doc_id, r.text) for r in got)
    assert all(texts[k] <= n for k, n in collections.Counter((a, b) for a, b, _ in rows).items()) and sum(texts.values()) == sum(want.values())


@pytest.mark.parametrize("seed", range(8))
def test_flow_is_the_optimum_with_mixed_sizes(seed):
    """Sizes that share classes: the plan's marginal arcs against every choice of the larger shards."""
    rng = random.Random(seed)
    n_old, n_new = rng.randint(2, 6), rng.randint(2, 6)
    shards = {i: sorted(rng.randint(8, 60) for _ in range(rng.randint(0, 25))) for i in range(n_old)}
    shards = {i: s for i, s in shards.items() if s}
    klass = lambda x: int(np.floor(np.log2(float(x)) * 4))
    held = {i: [(c, len(g), sum(g)) for c, g in ((c, list(g)) for c, g in itertools.groupby(s, klass))] for i, s in shards.items()}
    total = sum(map(len, shards.values()))
    base, extra = divmod(total, n_new)
    margin = {}
    for i, (c, k) in flow_shards.marginal_classes(held, n_new).items():
        own = [x for x in shards[i] if klass(x) == c]
        margin[i] = (c, k, sum(own[:k]), own[k])
    outs, ins = flow_shards.plan_moves(held, n_new, margin)
    cost = sum(sum([x for x in shards[i] if klass(x) == c][:n]) for (i, c), n in outs.items())
    best = min(sum(sum(s[: max(0, len(s) - (base + (i in plus) if i < n_new else 0))]) for i, s in shards.items()) for plus in itertools.combinations(range(n_new), extra))
    assert cost == best and sum(ins.values()) == sum(outs.values())


APACHE = """/*
 * Licensed under the Apache License, Version 2.0 (the "License");
 * you may not use this file except in compliance with the License.
 * You may obtain a copy of the License at
 *
 *     http://www.apache.org/licenses/LICENSE-2.0
 *
 * Unless required by applicable law or agreed to in writing, software
 * distributed under the License is distributed on an "AS IS" BASIS,
 * WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
 * See the License for the specific language governing permissions and
 * limitations under the License.
 */
"""


def wrapped(words: str, width: int, mark: str) -> str:
    import textwrap

    return "\n".join(mark + line for line in textwrap.wrap(words, width))


@pytest.mark.parametrize("width,mark", [(60, ""), (72, "# "), (80, " * "), (40, "// ")])
def test_licences_in_wrapped_texts(spark, tmp_path, width, mark):
    import duckdb

    rows, want = [(0, APACHE, 1), (1, None, 1), (2, "", 1), (3, "This program is free\tsoftware.", 1)], {0: "Apache-2.0", 1: "", 2: "", 3: ""}
    say = lambda k: ", ".join(license_rules.SENTENCES[k].split(" , ")).capitalize() + "."
    for name, rules in license_rules.RULES.items():
        for rule in rules:
            rows.append((len(rows), "some words\n\n" + wrapped(" ".join(map(say, rule)), width, mark) + "\n\nmore words", 1))
            want[len(rows) - 1] = name
    spark.createDataFrame(rows, "doc_id long, text string, ids long").coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    got = license_rules.op5_license_rules(spark, str(tmp_path)).collect()
    assert all(want[r.doc_id] in ("", *r.licenses.split(",")) for r in got), [r for r in got if want[r.doc_id] not in r.licenses]
    assert {r.doc_id: r.sentences for r in got}[3] == "G2"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{tmp_path}/documents.parquet/*.parquet')")
    assert sorted(map(tuple, got)) == sorted(con.execute(license_rules.ORACLE).fetchall())


def test_every_sentence_has_a_gate_word_and_no_part_is_a_sentence(spark):
    import re

    assert all(re.search(license_rules.GATE, s) for s in license_rules.SENTENCES.values())
    rows = [(1, "it is not licensed under the mit license"), (2, "Copyright A\n\nMIT License\n\nmore")]
    assert [r.n_sentences for r in license_rules.scan(spark.createDataFrame(rows, "doc_id long, text string")).orderBy("doc_id").collect()] == [0, 1]


PAGES = [
    (
        '<html><body><div id="top" class="site-header"><a href="/">Home</a><a href="/n">News</a></div><div class="wrap"><div class="sidebar"><h3>More</h3><ul><li><a href=/1>One</a><li><a href=/2>Two</a></ul></div>'
        '<div class="post-content"><h1>A plain title</h1><p>The first paragraph has a number of words, and a comma or two, so that it reads like prose.</p><p>The second one goes on in the same way; it is not short either, and ends here.</p></div></div>'
        '<div class="comments"><h3>Comments</h3><p>I liked this a lot!</p></div><div class="footer">&copy; 2020 Somebody</div></body></html>',
        "A plain title\nThe first paragraph has a number of words, and a comma or two, so that it reads like prose.\nThe second one goes on in the same way; it is not short either, and ends here.",
    ),
    (
        "<!doctype html><title>x</title><header><nav><a href=a>Start</a> <a href=b>About us</a></nav></header><main><article><h2>On rivers</h2><p>Rivers run down to the sea, most of them slowly, some of them fast.<p>"
        "Where they meet, towns were built; and where towns were built, bridges came &amp; stayed.<aside class='related'><a href=/r>Related: lakes</a></aside></article></main><aside><p>Buy our book today</p></aside><footer><p>All rights reserved.</p></footer>",
        "On rivers\nRivers run down to the sea, most of them slowly, some of them fast.\nWhere they meet, towns were built; and where towns were built, bridges came & stayed.",
    ),
    (
        '<body><div class="cookie-consent"><p>We use cookies to make this site better.</p><button>OK</button></div><section class="story"><h1>Weather</h1><p>It rained for three days, and on the fourth the sun came out at last.</p><ul><li>Monday: rain</li><li>Tuesday: rain</li></ul>'
        '<p>Nobody had expected it, least of all the people who had planned the fair.</p></section><form class="newsletter"><label>Mail</label><input><button>Subscribe</button></form></body>',
        "Weather\nIt rained for three days, and on the fourth the sun came out at last.\nMonday: rain\nTuesday: rain\nNobody had expected it, least of all the people who had planned the fair.",
    ),
]


def test_layouts_made_by_hand():
    assert dom_boost.extract_texts([h for h, _ in PAGES], dom_boost.train()) == [t for _, t in PAGES]


def test_decoding_is_the_best_labelling():
    rng = random.Random(3)
    for _ in range(60):
        n = rng.randint(1, 8)
        page = dom_boost.Page("")
        page.tag, page.parent = ["x"] * n, [-1] + [rng.randrange(i) for i in range(1, n)]
        odds = np.array([rng.uniform(-5, 5) for _ in range(n)])
        odds[0] = 50  # the root stays

        def total(keep):
            return sum(o if k else -o for o, k in zip(np.clip(odds, -6, 6), keep))

        legal = [k for k in itertools.product((True, False), repeat=n) if k[0] and all(not k[i] or k[page.parent[i]] for i in range(1, n))]
        got = dom_boost.decode(page, odds)
        assert tuple(got) in legal and abs(total(got) - max(map(total, legal))) < 1e-9


def test_broken_pages_take_time_in_proportion():
    model = dom_boost.train(20)
    for bad in ("<a ", '<a "', "<a '\"<b \"", "<b>", "<!", "<p><b><i>", "</i><b>", "<li>", '<a x="', "<a y y=", "&lt", "<div></p>"):
        began = time.time()
        dom_boost.extract_texts([bad * (300_000 // len(bad))], model)
        assert time.time() - began < 20, bad
    deep = dom_boost.Page("<p>" + "<b>" * 40 + "x<div>y</div>")
    assert deep.parent[deep.tag.index("div")] == 0  # an open p ends before a block, however deep
    cut = dom_boost.Page("<p>one, two.</p><p>cut <a href='x")
    assert cut.text([True] * len(cut.tag)) == "one, two.\ncut"


def test_all_pages_against_their_template(spark):
    import html
    import re

    sf, clean = "/root/testdata/sf0.01", lambda x: " ".join(html.unescape(re.sub(r"<[^>]+>", "", x)).split())
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in dom_boost.op6_dom_boost(spark, sf).collect():
        story = re.search(r"<article>(.*?)(?:</article>|\Z)", pages[r.page_id], re.S)[1].replace("<br>", " ")
        assert r.text == "\n".join(x for x in map(clean, re.split(r"</?(?:p|h1)>", story)) if x) and r.n_chars == len(r.text)


def test_extraction_of_empty_and_clashing_tables(spark):
    schema = "page_id long, url string, html string, text string, n_chars long"
    model = dom_boost.train(20)
    assert dom_boost.extract(spark.createDataFrame([], schema), model).count() == 0
    rows = [(1, None, None, "x", 3), (None, "u", "", None, None), (1, None, "<p>some text, of words.</p>", "x", 3)]
    assert sorted((r.page_id or 0, r.text) for r in dom_boost.extract(spark.createDataFrame(rows, schema), model).collect()) == [(0, ""), (1, ""), (1, "some text, of words.")]
