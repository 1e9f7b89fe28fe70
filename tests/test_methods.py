"""Invariants and worked examples of the recommendation methods."""

import math

import pytest
from pyspark.sql import functions as F

from spatialrec import registry
from spatialrec.functions import cells
from spatialrec.operators import cf, continuous, pyramid, travel
from spatialrec.plans import methods
from spatialrec.sources import views

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_cosine_by_hand(spark):
    df = spark.createDataFrame([(1, 1, 4), (1, 2, 2), (2, 1, 1), (2, 2, 3), (3, 2, 5), (3, 3, 5), (4, 3, 1)], "user_id long, item_id long, rating int")
    got = {(r.a, r.b): r.sim_fp for r in cf.item_similarity(df).collect()}
    assert got[1, 2] == math.floor(11 / math.sqrt(17 * 13) * 1e6 + 0.5)
    assert got[2, 3] == 1_000_000  # one common rater
    model = cf.build_model(cf.item_similarity(df), 1)
    assert {(r.item_id, r.nbr) for r in model.collect()} == {(1, 2), (2, 3), (3, 2)}


def test_decisions_of_the_worked_example():
    gain, loss, m = 50.0, (25 + 25 + 0 + 50) / 4, 0.7
    assert loss == 25 and not (1 - m) * gain > m * loss and m * loss == 17.5
    assert m * loss > (1 - m) * gain  # so the same cell would be split


def test_list_difference(spark):
    own = spark.createDataFrame([(1, i) for i in (1, 2, 5, 6)], "qid long, item_id long")
    up = spark.createDataFrame([(1, i) for i in (1, 2, 5, 7)], "qid long, item_id long")
    assert pyramid.locality(up, own, 4).first().lost == 1


def test_root_equals_plain(spark):
    r = views.ratings_ss(spark, SF)
    root = pyramid.build_complete(r).where("cid = 1").drop("cid")
    assert rows(root.select("item_id", "nbr", "sim_fp", "rank")) == rows(cf.build_model(cf.item_similarity(r)).select("item_id", "nbr", "sim_fp", "rank"))


def test_cells_nest(spark):
    u = views.user_loc(spark, SF).select(*[cells.cell_id("ux", "uy", h).alias(f"c{h}") for h in range(8)], cells.level_of(cells.cell_id("ux", "uy", 7)).alias("l"))
    for r in u.collect():
        assert r.l == 7 and all(r[f"c{h + 1}"] >> 2 == r[f"c{h}"] for h in range(7))


def test_early_stop_forms_agree(spark):
    cand, q, predictor = methods._global(spark, SF)
    cand = cand.cache()
    cols = ["qid", "item_id", "score", "rank"]
    want = rows(travel.rank_travel(cand, 3).select(*cols))
    for got in (travel.topk_threshold(cand, 3), travel.topk_threshold(cand, 3, "user"), travel.topk_sequential(cand, 3)):
        assert rows(got.select(*cols)) == want
    items = views.item_loc(spark, SF)
    for probe in (3, 10, 30):  # more or fewer nearest items first: the answers are the same
        assert rows(travel.topk_lazy(q, items, predictor, 3, probe).select(*cols)) == want


def test_early_stop_plans_pair_no_query_with_every_item(spark):
    cand, q, predictor = methods._global(spark, SF)
    items = views.item_loc(spark, SF)
    near, known = travel.probe_nearest(q, items, predictor, 30)
    for df in (cand, near, known, travel.survivors(q, items, near, known, 10), travel.topk_lazy(q, items, predictor)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_early_stop_asks_for_fewer_predictions(spark):
    sf = "/root/testdata/sf0.01"
    asked = {r.method: r.predicted for r in registry.QUERIES["snapshot_work"](spark, sf).collect()}
    assert asked["travel"] < 0.95 * asked["plain"] and asked["combined"] < asked["partition"] < asked["plain"]


def test_rings_reach_any_plane(spark):
    """Places far beyond the fixture plane, sparse items, ties, fewer items than asked for, and no items."""
    import random

    rng = random.Random(9)
    items = [(i, rng.randrange(-5000, 90_000), rng.randrange(0, 40_000)) for i in range(60)] + [(100, 7, 7), (101, 7, 7)]
    asks = [(i, rng.randrange(-9000, 99_000), rng.randrange(-9000, 60_000)) for i in range(40)] + [(90, 7, 7)]
    i, q = spark.createDataFrame(items, "item_id long, ix int, iy int"), spark.createDataFrame(asks, "qid long, x int, y int")
    for k in (1, 5, 100):
        got = {}
        for r in travel.ring_nearest(q, i, k, 64).collect():
            got.setdefault(r.qid, []).append((r.pos, r.item_id))
        for qid, x, y in asks:
            want = [n for _, n in sorted((math.sqrt(float((x - ix) ** 2 + (y - iy) ** 2)), n) for n, ix, iy in items)[:k]]
            assert [n for _, n in sorted(got[qid])] == want
    assert travel.ring_nearest(q, i.limit(0), 3).count() == 0
    near = travel.within(q.withColumnsRenamed({"x": "ux", "y": "uy"}), 7, 7, 0.5)
    assert [r.qid for r in near.collect()] == [90]


def test_a_rating_beyond_the_scale_is_refused(spark):
    r = spark.createDataFrame([(1, 1, 9)], "user_id long, item_id long, rating int")
    with pytest.raises(ValueError):
        travel.ceiling(r)
    assert travel.ceiling(r, 10) == 10 and travel.ceiling(r.limit(0)) == 5


def test_paths_of_any_length(spark):
    n = 80
    line = [(i, i + 1, 2) for i in range(n - 1)] + [(0, 50, 1000), (3, 3, 1)]
    edges = spark.createDataFrame(line, "a long, b long, w long")
    src = spark.createDataFrame([(0,), (70,), (0,)], "src long")
    got = rows(travel.relax_distance(edges, src))
    assert got == rows(travel.network_distance(edges, src)) == rows(travel.network_distance(edges, src, most_edges=5))
    assert len(got) == n + 10 and max(r[2] for r in got) == 158
    with pytest.raises(ValueError):
        travel.network_distance(edges.withColumn("w", -F.col("w")), src)


def test_pairs_of_a_hot_user_are_dealt(spark):
    df = spark.createDataFrame([(u, i, 1 + (u * i) % 5) for u in (1, 2) for i in range(60 if u == 1 else 7)], "user_id long, item_id long, rating int")
    want = rows(cf.pair_sums(cf.rating_pairs(df)))
    for most in (1, 7, 16):
        assert rows(cf.pair_sums(cf.rating_pairs(df, most=most))) == want
    tasks = cf.dealt_ratings(df, ["user_id"], 16).groupBy("user_id", "_i", "_j").count().agg(F.max("count")).first()[0]
    assert tasks < 60 and len(want) == 60 * 59 // 2


def test_retracted_and_changed_ratings(spark):
    df = spark.createDataFrame([(u, i, 1 + (u + i) % 5) for u in range(6) for i in range(8) if (u * i) % 3], "user_id long, item_id long, rating int")
    gone = df.where("item_id = 4 OR user_id = 2")
    sums = cf.pair_sums(cf.rating_pairs(df))
    left = df.join(gone, ["user_id", "item_id"], "left_anti").select(*df.columns)
    assert rows(pyramid.incremental_sums(sums, df, df.limit(0), retracted=gone)) == rows(cf.pair_sums(cf.rating_pairs(left)))
    new = gone.withColumn("rating", F.lit(5))
    assert rows(pyramid.incremental_sums(sums, df, new, retracted=gone)) == rows(cf.pair_sums(cf.rating_pairs(left.unionByName(new))))


def test_predictions_on_demand_are_the_predictions(spark):
    r = views.ratings_ss(spark, SF, planted=True).cache()
    q = methods.home_queries(spark, SF)
    m = pyramid.build_complete(r).cache()
    found = pyramid.locate(q, m.select("cid").distinct())
    every = pyramid.predict_local(found, m, r)
    pairs = q.select("qid").crossJoin(views.item_loc(spark, SF).select("item_id"))
    assert rows(cf.predict_pairs(m, pairs, pyramid.profiles(found, r), ("cid",))) == rows(every)
    way = cf.ItemCosine(n=5)
    plain = way.fit(r)
    profiles = r.select(F.col("user_id").alias("qid"), "item_id", "rating")
    assert rows(way.predict(plain, profiles)) == rows(cf.predict(cf.build_model(cf.item_similarity(r), 5), profiles))


def test_merge_extremes():
    gain, loss = 60.0, 90.0
    assert (1 - 0.0) * gain > 0.0 * loss and not (1 - 1.0) * gain > 1.0 * loss


def test_unmerge_is_identity(spark):
    regions = pyramid.regions_of(spark.range(16, 32).withColumnRenamed("id", "cid"))
    merged = pyramid.partial_merge(regions, 5, [[0, 2, 3]])
    assert merged.select("region_id").distinct().count() == 14
    assert rows(pyramid.unmerge(merged, 20)) == rows(regions)
    assert len(pyramid.partial_masks()) == 14


def test_starvation_and_sample_thresholds(spark):
    r = spark.createDataFrame([(u, i, 3, x, y) for n, (x, y) in ((9, (0, 0)), (10, (900, 0)), (10, (0, 900)), (10, (900, 900))) for u in [x + y] for i in range(n)], "user_id long, item_id long, rating int, ux int, uy int")
    assert pyramid.starved(r, 1, leaf=1).first().starved
    many = spark.range(1000).select(F.col("id").alias("user_id"), F.lit(1).cast("long").alias("item_id"), F.lit(1).alias("cid"))
    assert pyramid.half_sample(many).count() == 1000
    assert pyramid.half_sample(many.unionByName(many.limit(1))).count() < 600


def test_roads_agree(spark):
    edges, src = travel.nation_roads(spark), spark.range(3).select(F.col("id").alias("src"))
    assert rows(travel.network_distance(edges, src)) == rows(travel.relax_distance(edges, src))


def test_plain_continuous_never_updates(spark):
    c = continuous.crossings(continuous.moves(spark, SF), continuous.at_level(0))
    assert c.where("before is not null").count() == 0


def test_stream_equals_batch(spark, tmp_path):
    from spatialrec.streaming.windows import crossing_stream

    mv = continuous.moves(spark, SF).withColumn("region", continuous.at_level(4))
    mv.coalesce(1).write.parquet(str(tmp_path / "in"))
    q = crossing_stream(spark.readStream.schema(mv.schema).parquet(str(tmp_path / "in"))).writeStream.format("memory").queryName("crossed").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    want = continuous.crossings(continuous.moves(spark, SF), continuous.at_level(4)).select("user_id", "event_id", "region").collect()
    assert sorted(map(tuple, spark.sql("select user_id, event_id, region from crossed").collect())) == sorted(map(tuple, want))


def test_road_grid_by_hand(spark):
    """Four nodes on a line in a plane of 4 x 4 cells: means over the items of a cell, from the anchor of each cell."""
    nodes = spark.createDataFrame([(0, 10, 10), (1, 300, 10), (2, 600, 10), (3, 900, 900)], "node long, nx int, ny int")
    edges = spark.createDataFrame([(0, 1, 5), (1, 0, 5), (1, 2, 7), (2, 1, 7), (2, 3, 11), (3, 2, 11)], "a long, b long, w long")
    items = spark.createDataFrame([(1, 590, 20), (2, 620, 30), (3, 890, 910)], "item_id long, ix int, iy int")
    anchors = {r.src: r.node for r in travel.grid_anchors(spark, nodes, 4).collect()}
    assert len(anchors) == 16 and (anchors[0], anchors[1], anchors[2], anchors[15]) == (0, 1, 2, 3) and anchors[14] == 3
    got = {(r.src, r.dst): (r.sum_d, r.n) for r in travel.road_grid_sums(items, edges, nodes, 4).collect()}
    assert got[0, 2] == (24_000, 2) and got[0, 15] == (23_000, 1) and got[2, 2] == (0, 2)
    due = travel.grid_due(items, 2, 4)
    assert rows(due) == [(2, 2)]


def test_refresh_touches_due_cells_alone(spark):
    items = views.item_loc(spark, SF)
    new = F.pmod("item_id", F.lit(4)) == 0
    before = travel.grid_sums(items.where(~new)).cache()
    after = travel.refresh_grid(before, items.where(new), least=2)
    due = {r.dst for r in travel.grid_due(items.where(new), 2).collect()}
    whole = {(r.src, r.dst): (r.sum_d, r.n) for r in travel.grid_sums(items).collect()}
    old = {(r.src, r.dst): (r.sum_d, r.n) for r in before.collect()}
    for r in after.collect():
        assert (r.sum_d, r.n) == (whole if r.dst in due else old)[r.src, r.dst]


def test_versions(spark, tmp_path):
    from spatialrec.sources import store

    one = spark.createDataFrame([(1, 2, 3)], "cid long, item_id long, nbr long")
    store.commit(one, str(tmp_path))
    store.commit(one.union(one), str(tmp_path))
    assert store.open_latest(spark, str(tmp_path)).count() == 2


def test_two_writers_get_two_numbers(spark, tmp_path, monkeypatch):
    """Both read the same last number: the second finds its folder taken and goes on to the next."""
    from spatialrec.sources import store

    one = spark.createDataFrame([(1, 2, 3)], "cid long, item_id long, nbr long")
    store.commit(one, str(tmp_path))
    monkeypatch.setattr(store, "latest_number", lambda spark, path: 0)
    store.commit(one.union(one), str(tmp_path))
    monkeypatch.undo()
    assert store.latest_number(spark, str(tmp_path)) == 2 and store.open_latest(spark, str(tmp_path)).count() == 2


def test_a_cluster_must_name_its_folder(spark):
    from types import SimpleNamespace

    from spatialrec.sources import store

    conf = SimpleNamespace(get=lambda *a: None)
    sc = SimpleNamespace(getConf=lambda: conf, getCheckpointDir=lambda: None, master="spark://host:7077")
    with pytest.raises(RuntimeError):
        store.shared_folder(SimpleNamespace(sparkContext=sc, conf=conf))


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES) and registry.FLAGSHIP in registry.QUERIES


def test_scans_read_the_columns_they_need(spark):
    mode = spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")
    told = lambda df: df._jdf.queryExecution().explainString(mode)
    read = [x for x in told(views.ratings_ss(spark, SF)).split("\n") if x.startswith("ReadSchema") and "l_suppkey" in x]
    assert read and all(x.count(":") == 1 + 3 for x in read), read  # the key, the supplier and the quantity
    near = told(views.table(spark, SF, "customer").where("c_custkey < 5").select("c_name"))
    assert "LessThan(c_custkey,5)" in near and "ReadSchema: struct<c_custkey:bigint,c_name:string>" in near


def test_equal_depth_cells_are_even(spark):
    u = views.user_loc(spark, "/root/testdata/sf0.01")
    even = [r["count"] for r in cells.equi_depth(u, 2).groupBy("cx", "cy").count().collect()]
    equal = [r["count"] for r in u.groupBy(cells.cell_id("ux", "uy", 2)).count().collect()]
    assert len(even) == 16 and max(even) - min(even) < max(equal) - min(equal) and max(even) < 1.5 * sum(even) / 16


def test_a_popular_item_is_split_by_the_runtime_plan(spark):
    """A third of all ratings belong to one item: the join of profiles and lists is split at run time."""
    how = {
        "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "-1", "spark.sql.shuffle.partitions": "8", "spark.sql.adaptive.skewJoin.skewedPartitionFactor": "2",
        "spark.sql.adaptive.skewJoin.skewedPartitionThresholdInBytes": "20000", "spark.sql.adaptive.advisoryPartitionSizeInBytes": "20000", "spark.sql.adaptive.coalescePartitions.enabled": "false",
    }
    r = spark.range(0, 60_000, 1, 8).select(F.col("id").alias("qid"), F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id") % 997).cast("long").alias("item_id"), (1 + F.col("id") % 5).cast("int").alias("rating"))
    m = spark.range(2000).select((1000 + F.col("id")).alias("item_id"), F.when(F.col("id") % 2 == 0, 7).otherwise(F.col("id") % 997).cast("long").alias("nbr"), F.lit(500_000).cast("long").alias("sim_fp"))
    m = m.where("nbr <> 7 OR item_id < 1020")
    old = {k: spark.conf.get(k, None) for k in how}
    try:
        for k, v in how.items():
            spark.conf.set(k, v)
        got = cf.predict(m, r)
        n = got.agg(F.count(F.lit(1)), F.sum("p_fp"))
        total = n.collect()[0]
        assert "skew=true" in n._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    assert tuple(cf.predict(m, r).agg(F.count(F.lit(1)), F.sum("p_fp")).collect()[0]) == tuple(total)
