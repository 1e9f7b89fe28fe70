"""The dispatcher, the whole maintenance step, and the behaviour that the experiments report."""

import pytest
from pyspark.sql import functions as F

from spatialrec import registry
from spatialrec.functions import cells as C
from spatialrec.operators import cf, pyramid, travel
from spatialrec.operators.engine import Config, adaptive_cells, answers_by_tradeoff, classify, maintain, recommend
from spatialrec.plans import methods
from spatialrec.sources import views

SF = "/root/testdata/sf0.001"
CFG = Config(leaf=2)


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def ratings(spark):
    return views.ratings_ss(spark, SF, planted=True).cache()


def queries(spark, leaf):
    u = views.user_loc(spark, SF)
    return u.select(F.col("user_id").alias("qid"), "user_id", F.col("ux").alias("x"), F.col("uy").alias("y"), C.cell_id("ux", "uy", leaf).alias("cid"))


def test_each_class_gets_its_method(spark, ratings):
    q, cols = queries(spark, 2), ["qid", "item_id", "rank"]
    plain, local, far = ratings.drop("ux", "uy", "ix", "iy"), ratings.drop("ix", "iy"), ratings.drop("ux", "uy")
    assert [classify(r) for r in (plain, local, far, ratings)] == [(False, False), (True, False), (False, True), (True, True)]
    p = cf.predict(cf.build_model(cf.item_similarity(ratings)), q.select("qid", "user_id").join(plain, "user_id"))
    assert rows(recommend(q, plain, cfg=CFG).select(cols)) == rows(cf.topk(p).select(cols))
    items = ratings.select("item_id", "ix", "iy").distinct()
    assert rows(recommend(q, far, cfg=CFG).select(cols)) == rows(travel.rank_travel(travel.penalise(p, q, items)).select(cols))
    m = pyramid.build_complete(ratings, leaf=2)
    assert rows(recommend(q, local, m, CFG).select(cols)) == rows(pyramid.recommend_partition(q, m, ratings, leaf=2).select(cols))
    own = pyramid.predict_local(pyramid.locate(q, m.select("cid").distinct(), 2), m, ratings)
    assert rows(recommend(q, ratings, m, CFG).select(cols)) == rows(travel.rank_travel(travel.penalise(own, q, items)).select(cols))
    for r, model in ((far, None), (ratings, m)):  # predictions on demand give the same
        assert rows(recommend(q, r, model, CFG, lazy=True).select(cols)) == rows(recommend(q, r, model, CFG).select(cols))
    with pytest.raises(ValueError):
        classify(ratings.drop("rating"))


def test_maintenance_step(spark, ratings):
    late = F.pmod(F.col("user_id") + F.col("item_id"), F.lit(4)) == 0
    old, new, q = ratings.where(~late), ratings.where(late), queries(spark, 2)
    cols = ["cid", "item_id", "nbr", "sim_fp", "rank"]
    want = rows(pyramid.build_complete(ratings, leaf=2).select(cols))
    before = pyramid.build_complete(old, leaf=2)
    # nothing merges at m = 1, so a step in which every cell is due is a rebuild of the whole
    held = {r[0] for r in before.select("cid").distinct().collect()}
    got = rows(maintain(old, new, before, q, Config(leaf=2, m=1.0, pct=0)).select(cols))
    due = {r[0] for r in pyramid.cells_due(old, new, 0, 2).collect()}
    assert [r for r in got if r[0] in held & due] == [r for r in want if r[0] in held & due]
    # everything tested merges at m = 0: the finest level goes
    left = {r[0] for r in maintain(old, new, before, q, Config(leaf=2, m=0.0, pct=0)).select("cid").distinct().collect()}
    assert left == {c for c in held if c < 16}
    # the root alone splits into its quad, with full models
    root = before.where("cid = 1")
    got = rows(maintain(old, new, root, q, Config(leaf=2, k=2, m=1.0, pct=0, min_items=1)).select(cols))
    assert {r[0] for r in got} == {1, 4, 5, 6, 7} and got == [r for r in want if r[0] < 16]


def test_storage_grows_and_loss_falls_with_the_tradeoff(spark):
    """0 leaves the root, 1 the complete pyramid; between them storage grows and locality loss falls."""
    sf = "/root/testdata/sf0.01"
    size = {r.m: (r.cells, r.bytes) for r in registry.QUERIES["adaptive_storage"](spark, sf).collect()}
    loss = {r.m: r.loss for r in registry.QUERIES["adaptive_locality_loss"](spark, sf).collect()}
    ms = sorted(size)
    assert [size[m] for m in ms] == sorted(size.values()) and [loss[m] for m in ms] == sorted(loss.values(), reverse=True)
    assert size[0.0][0] == 1 and loss[1.0] == 0 and loss[0.0] == max(loss.values()) > 0
    r, m, _ = methods._ssp(spark, sf)
    assert size[1.0] == (m.select("cid").distinct().count(), m.count() * 16)
    assert 1 < size[methods.ADAPTIVE][0] < size[1.0][0]


def test_extremes_answer_as_root_and_complete(spark, ratings):
    q, m = queries(spark, 2), pyramid.build_complete(ratings, leaf=2).cache()
    alive = adaptive_cells(ratings, m, q, (0.0, 1.0), CFG, sample=None)
    got = answers_by_tradeoff(ratings, m, q, alive, CFG).cache()
    cols = ["qid", "item_id", "rank"]
    for t, top in ((0.0, 0), (1.0, 2)):
        assert rows(got.where(F.col("m") == t).select(cols)) == rows(pyramid.recommend_partition(q, m, ratings, leaf=2, max_level=top).select(cols))


def test_diverse_sample_decides_like_its_users(spark, ratings):
    """With a sample as large as a quad's users the decisions are those of all users that have a rating there."""
    q, m = queries(spark, 2), pyramid.build_complete(ratings, leaf=2).cache()
    ms = (0.0, 0.5, 0.55, 0.6, 1.0)
    raters = q.join(ratings.select("user_id").distinct(), "user_id", "left_semi")
    assert rows(adaptive_cells(ratings, m, q, ms, CFG, sample=10_000, pool=10_000)) == rows(adaptive_cells(ratings, m, raters, ms, CFG, sample=None))
    few = adaptive_cells(ratings, m, q, ms, CFG, sample=3)
    assert {r[1] for r in rows(few.where("m = 0"))} == {1} and few.where("m = 1").count() == m.select("cid").distinct().count()


def test_diverse_sample_by_brute_force(spark):
    """Greedy choice of the farthest user, from the least id on, against a plain loop."""
    import math

    r = views.ratings_ss(spark, SF, planted=True)
    pool = pyramid.sample_pool(methods.home_queries(spark, SF), 0, 40)
    vectors: dict = {}
    for x in r.select("user_id", "item_id", "rating").collect():
        vectors.setdefault(x.user_id, {})[x.item_id] = x.rating
    users = sorted(x.user_id for x in pool.collect())

    def dist(u, v):
        a, b = vectors.get(u, {}), vectors.get(v, {})
        both = a.keys() & b.keys()
        if not both:
            return 1_000_000
        return 1_000_000 - math.floor(sum(a[i] * b[i] for i in both) / math.sqrt(sum(a[i] ** 2 for i in both) * sum(b[i] ** 2 for i in both)) * 1e6 + 0.5)

    want = [users[0]]
    while len(want) < 12:
        want.append(max((u for u in users if u not in want), key=lambda u: (min(dist(u, w) for w in want), -u)))
    got = pyramid.diverse_sample(pyramid.user_distances(r, pool), pool, 12).orderBy("place").collect()
    assert [x.user_id for x in got] == want


def test_partial_merges_decide_and_serve(spark, ratings):
    q, m = queries(spark, 1), pyramid.build_complete(ratings, leaf=1).cache()
    decided = pyramid.partial_decisions(ratings, m, q, 1, 0.1, leaf=1).cache()
    rows_ = decided.collect()
    assert {r.cid for r in rows_} == {1} and len({r.way for r in rows_}) == 1
    assert all(0.9 * r.gain > 0.1 * r.loss for r in rows_)
    assert pyramid.partial_decisions(ratings, m, q, 1, 1.0, leaf=1).count() == 0  # no locality may be lost
    regions = pyramid.apply_partial(pyramid.regions_of(m.select("cid").distinct()), decided).cache()
    own = {r.cid: r.region_id for r in regions.collect()}
    for part in {r.part for r in rows_}:
        kids = sorted(r.child for r in rows_ if r.part == part)
        assert {own[c] for c in kids} == {kids[0]}
    served = pyramid.region_models(ratings, m, regions, leaf=1).cache()
    merged = next(sorted(r.child for r in rows_ if r.part == p) for p in {r.part for r in rows_})
    mine = pyramid.by_cell(ratings, 1).where(F.col("cid").isin(merged)).drop("cid")
    want = cf.build_model(cf.item_similarity(mine)).select("item_id", "nbr", "sim_fp", "rank")
    assert rows(served.where(F.col("cid") == merged[0]).select("item_id", "nbr", "sim_fp", "rank")) == rows(want)
    answers = pyramid.recommend_regions(q, served, regions, ratings, leaf=1)
    here = q.where(F.col("cid").isin(merged))
    direct = cf.topk(cf.predict(cf.build_model(cf.item_similarity(mine)), here.select("qid", "user_id").join(ratings.select("user_id", "item_id", "rating"), "user_id")))
    assert rows(answers.join(here, "qid", "left_semi").select("qid", "item_id", "rank")) == rows(direct.select("qid", "item_id", "rank"))


def test_partial_splits_are_tested_child_by_child(spark, ratings):
    q, m = queries(spark, 1), pyramid.build_complete(ratings, leaf=1)
    root = m.where("cid = 1")
    got = pyramid.partial_split_decisions(ratings, root, q, spark.createDataFrame([(1,)], "cid long"), 1, 0.9, min_items=1, k=2, leaf=1).collect()
    assert {r.cid for r in got} == {4, 5, 6, 7} and all(r.split == (0.9 * r.gain > 0.1 * r.loss + 1e-12) or abs(0.9 * r.gain - 0.1 * r.loss) < 1e-9 for r in got)
    hungry = pyramid.partial_split_decisions(ratings, root, q, spark.createDataFrame([(1,)], "cid long"), 1, 0.9, min_items=10_000, leaf=1).collect()
    assert not any(r.split for r in hungry)


def test_growth_of_storage_and_upkeep(spark):
    sf = "/root/testdata/sf0.01"
    sizes = registry.QUERIES["storage_growth"](spark, sf).orderBy("step").collect()
    assert all(r.root_only <= r.adaptive < r.complete for r in sizes) and sizes[-1].root_only < sizes[-1].adaptive
    for name in ("root_only", "adaptive", "complete"):
        assert [r[name] for r in sizes] == sorted(r[name] for r in sizes)
    total: dict = {}
    for r in registry.QUERIES["maintenance_growth"](spark, sf).orderBy("step").collect():
        total[r.method] = total.get(r.method, 0) + r.pairs
    assert total["root_only"] < total["adaptive"] < total["complete"]


def test_continuous_work_by_distance(spark):
    """Plain never answers again; the complete pyramid most often of the local ones; all grow with the distance."""
    got = {(r.method, r.miles): r.answered_again for r in registry.QUERIES["continuous_work"](spark, "/root/testdata/sf0.01").collect()}
    for miles in methods.MILES:
        assert got["plain", miles] == 0 and got["adaptive", miles] <= got["complete", miles]
    assert got["adaptive", 1000] < got["complete", 1000]
    for name in ("complete", "adaptive", "travel"):
        curve = [got[name, miles] for miles in methods.MILES]
        assert curve == sorted(curve)


def test_quality_by_level_rises_to_its_best(spark):
    got = {(r.method, r.level): r.hits for r in registry.QUERIES["quality_by_level"](spark, "/root/testdata/sf0.01").collect() if r.k == 10}
    for name in ("partition", "combined"):
        assert max(got[name, h] for h in range(1, 5)) > got[name, 0]
    assert all(got["combined", h] > got["partition", h] for h in range(5))
    movies = {r.level: r.hits for r in registry.QUERIES["quality_by_level_movies"](spark, "/root/testdata/sf0.01").collect() if r.k == 10}
    best = max(movies, key=movies.get)
    assert 0 < best and movies[best] > movies[0] and movies[7] < movies[best]  # too few ratings in the finest cells


def test_quality_order_of_the_methods(spark):
    """Combined beats plain at each k; travel-only beats plain from k = 3 on; updates grow with the level."""
    sf = "/root/testdata/sf0.01"
    plain, far, both = ({r.k: r.hits for r in registry.QUERIES[f"quality_hits_{n}"](spark, sf).collect()} for n in ("plain_cf", "travel_only", "combined"))
    assert all(both[k] > plain[k] for k in plain) and all(far[k] > plain[k] for k in plain if k >= 3) and both[10] > far[10]
    sent = [r.sent for r in registry.QUERIES["cont_updates_by_level"](spark, sf).orderBy("level").collect()]
    assert sent == sorted(sent)
    few = registry.QUERIES["travel_items_accessed"](spark, sf).agg(F.sum("accessed").alias("a"), F.sum("candidates").alias("c")).first()
    assert few.a < few.c
