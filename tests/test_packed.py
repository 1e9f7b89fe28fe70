"""The packed pyramid against SQL, without the joined one: no list entry, prediction or pair is exchanged."""

import numpy as np
import pytest

from spatialrec import registry
from spatialrec.operators import packed, pyramid
from spatialrec.plans import methods
from spatialrec.sources import views

from test_findings_r02 import SF, oracle, rows, same

TABLES = "customer orders supplier lineitem events"


@pytest.fixture
def alone(monkeypatch):
    """The joined forms are out of reach, and most cells count as large."""

    def no(*_, **__):
        raise AssertionError("joined")

    for name in ("build_complete", "roll_up", "predict_local"):
        monkeypatch.setattr(pyramid, name, no)
    monkeypatch.setattr(packed, "LIMIT", 200)
    monkeypatch.setattr(packed, "EVENTS", 500)


CHANGED = [
    "adaptive_locality_loss",
    "adaptive_storage",
    "locality_loss",
    "merge_decisions",
    "merge_pass",
    "storage_growth",
    "quality_hits_natural_partition",
    "quality_by_level_movies",
    "quality_by_level",
    "adaptive_topk",
    "pyramid_pair_rollup",
    "adaptive_storage_multi",
    "cont_updates_adaptive",
    "continuous_work",
    "maintenance_growth",
]


@pytest.mark.parametrize("name", CHANGED)
def test_packed_equals_sql(spark, alone, name):
    """F2 to F5, F7 to F9, F11, F16 to F18, F20 to F22, F24."""
    same(registry.QUERIES[name](spark, SF), oracle(name, TABLES))


@pytest.mark.parametrize("name", ["merge_pass", "quality_by_level"])
def test_more_ratings_than_are_packed(spark, monkeypatch, name):
    monkeypatch.setattr(packed, "PACKED", 10)
    same(registry.QUERIES[name](spark, SF), oracle(name, TABLES))


def test_odd_ratings_are_not_packed(spark):
    r = views.ratings_ss(spark, SF)
    assert packed.pack(r.limit(0)) is None
    assert packed.pack(r.withColumn("rating", r.rating - 1)) is None
    assert packed.pack(r.withColumn("rating", r.rating + 200)) is None


def test_an_item_of_very_many_ratings_is_added_up_in_pieces(monkeypatch):
    rng = np.random.default_rng(3)
    users = [np.unique(np.append(0, rng.integers(1, 9, 4))) for _ in range(400)]
    item, start = np.concatenate(users).astype(np.int32), np.cumsum([0, *map(len, users)])
    p = packed.Pack(np.arange(9), item, rng.integers(1, 6, len(item)).astype(np.int8), np.ones(400, np.int64), np.arange(400), start, 0)
    want = [v.tolist() for v in packed.lists(p, 5)]
    monkeypatch.setattr(packed, "EVENTS", 37)
    assert [v.tolist() for v in packed.lists(p, 5)] == want
    assert packed.Model.of(*packed.lists(p, 5)).nbr.tolist() == sorted(want[1])


SMALL = "/root/testdata/sf0.01"


@pytest.mark.parametrize("limit", [packed.LIMIT, 250])
def test_partial_merges_packed_and_by_joins(spark, monkeypatch, limit):
    """the tests of the parts, with half samples, and limits that make some quads and merged regions large."""
    r, m, q = methods._ssp(spark, SMALL)
    want = rows(pyramid.partial_decisions(r, m, q, views.LEAF, 0.1, threshold=60))
    for name in ("build_complete", "speculative_merge", "predict_local"):
        monkeypatch.setattr(pyramid, name, None)
    p = packed.pack(r)
    assert limit == packed.LIMIT or max(p.size(c) for c in range(64, 128)) > limit
    got = rows(packed.partial_decisions(spark, p, q, 0.1, threshold=60, limit=limit))
    assert got == want and len({c for c, *_ in got}) > 20


def test_answers_after_partial_merges_are_not_joined(spark, monkeypatch, request):
    """F19."""
    run = lambda: rows(registry.QUERIES["partial_merge_topk"](spark, SMALL).select("qid", "item_id", "p_fp", "support", "rank"))
    with monkeypatch.context() as few:
        few.setattr(packed, "PACKED", 0)
        want = run()
    request.getfixturevalue("alone")
    assert run() == want and len(want) > 10_000


def test_large_merged_regions_answer_alike(spark):
    """lists made by ranges of items, and those who ask in several tasks."""
    p = packed.pack(views.ratings_ss(spark, SF, planted=True))
    have = packed.have(p)
    parts = {min(kids): kids for quad in range(64, 128) if len(kids := tuple(c for c in range(4 * quad, 4 * quad + 4) if c in have)) > 1}
    to = {c: low for low, kids in parts.items() for c in kids}
    at = {c: to.get(low, low) for c, low in packed.regions(p, have).items()}
    few, many = (packed.Pyramid.of(spark, p, n=3, only=set(at.values()), limit=limit, parts=parts) for limit in (10**6, 20))
    assert not few.big and set(many.big) & set(parts)
    want, got = (rows(py.ask(py.segments([at]), packed.told(3, True), packed.TOLD + ", support long")) for py in (few, many))
    assert got == want and want
