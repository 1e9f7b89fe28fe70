"""Findings of the third round: packed forms against SQL and against the joined ones."""

import numpy as np
import pytest

from spatialrec import registry
from spatialrec.operators import cf, packed

from test_findings_r02 import SF, oracle, rows, same
from test_packed import alone  # noqa: F401

TABLES = "customer orders supplier lineitem events"
SMALL = "/root/testdata/sf0.01"


@pytest.mark.parametrize("name", ["adaptive_combined_topk", "udtf_recommend"])
def test_nothing_is_joined(spark, alone, name):  # noqa: F811
    """F1, F2."""
    same(registry.QUERIES[name](spark, SF), oracle(name, TABLES))


@pytest.mark.parametrize("name", ["adaptive_combined_topk", "udtf_recommend"])
def test_packed_and_joined_answers(spark, monkeypatch, name):
    """more users and items, with bounds that leave items out of reach."""
    got = rows(registry.QUERIES[name](spark, SMALL))
    monkeypatch.setattr(packed, "PACKED", 0)
    assert rows(registry.QUERIES[name](spark, SMALL)) == got and len(got) > 5_000


@pytest.mark.parametrize("few", [1, 32])
def test_nearest_users_by_brute_force(few):
    """looking at the first raters of each item first gives the same neighbours."""
    rng = np.random.default_rng(5)
    own = [np.unique(rng.integers(0, 12, rng.integers(1, 9))) for _ in range(45)]
    item, start = np.concatenate(own).astype(np.int32), np.cumsum([0, *map(len, own)])
    p = packed.Pack(np.arange(12), item, rng.integers(1, 6, len(item)).astype(np.int8), np.ones(45, np.int64), np.arange(45), start, 0)
    said = [dict(zip(item[a:b].tolist(), p.rating[a:b].tolist())) for a, b in zip(start, start[1:])]
    want = []
    for u, x in enumerate(said):
        near = []
        for v, y in enumerate(said):
            if v != u and (both := x.keys() & y.keys()):
                norm = sum(x[i] ** 2 for i in both) * sum(y[i] ** 2 for i in both)
                near.append((-int(sum(x[i] * y[i] for i in both) / norm**0.5 * 1_000_000 + 0.5), v))
        want += [(u, v, -s) for s, v in sorted(near)[:20]]
    got = packed.Raters.of(p).nearest(np.arange(45), 20, few)
    assert sorted(zip(*[c.tolist() for c in got])) == sorted(want) and any(s < 1_000_000 for *_, s in want)


def test_many_ratings_are_not_joined_for_user_based_answers(spark, monkeypatch):
    """as many as the pyramid's are packed."""
    monkeypatch.setattr(cf, "user_similarity", None)
    monkeypatch.setattr(cf, "PACKED", 10, raising=False)
    same(registry.QUERIES["cf_user_based"](spark, SMALL), oracle("cf_user_based", TABLES, SMALL))


def test_pair_sums_do_not_sort_the_ratings_again(spark, alone, monkeypatch):  # noqa: F811
    """no task makes a copy of a large cell's ratings by user."""
    sent = []
    monkeypatch.setattr(packed, "cell_pack", None)
    run = packed.run
    monkeypatch.setattr(packed, "run", lambda spark, b, *more: sent.append(b.value) or run(spark, b, *more))
    same(registry.QUERIES["pyramid_pair_rollup"](spark, SF), oracle("pyramid_pair_rollup", TABLES))
    assert len(sent[0].user) == len(set(sent[0].user.tolist()))  # one group for each user
