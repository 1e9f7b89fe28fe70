"""Tests of what the second review found."""

import pytest
from pyspark.sql import functions as F

from spatialrec import registry
from spatialrec.functions import cells as C
from spatialrec.operators import cf, engine, pyramid, travel
from spatialrec.plans import methods
from spatialrec.sources import views

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()))


def oracle(name, tables, d=SF):
    import duckdb

    con = duckdb.connect()
    for t in tables.split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    return con.execute(registry.ORACLES[name]).df()


def same(df, want):
    got = df.toPandas()
    assert len(got) == len(want)
    order = list(got.columns)
    assert got.sort_values(order).values.tolist() == want[order].sort_values(order).values.tolist()


def test_distinct_items_without_an_error(spark, tmp_path):
    """more items than a sketch counts exactly, some of them beyond the first bitmaps, and a null."""
    lines = spark.range(60_000).select((F.col("id") * 7 % 20_011).alias("l_suppkey"), F.col("id").alias("l_orderkey"))
    lines = lines.unionByName(spark.createDataFrame([(None, 1), (10**9, 2), (-5, 3)], "l_suppkey long, l_orderkey long"))
    lines.write.parquet(str(tmp_path / "lineitem.parquet"))
    assert registry.QUERIES["approx_items"](spark, str(tmp_path)).first().items == 20_013


def test_nearest_items_packed_and_by_joins(spark):
    """packed items give what the joins give, and no candidate is exchanged; ties, crowds and lone places."""
    q = spark.range(300).select(F.col("id").alias("qid"), (F.col("id") * 37 % 1100 - 40).cast("int").alias("x"), (F.col("id") * 91 % 1200 - 60).cast("int").alias("y"))
    items = spark.range(900).select(F.col("id").alias("item_id"), F.when(F.col("id") < 500, F.col("id") % 12).otherwise(F.col("id") * 13 % 1024).cast("int").alias("ix"), F.when(F.col("id") < 500, F.col("id") % 7).otherwise(F.col("id") * 29 % 1024).cast("int").alias("iy"))
    for k in (1, 7, 1000):
        got = travel.ring_nearest(q, items, k)
        plan = got._jdf.queryExecution().executedPlan().toString()
        assert plan.count("Exchange hashpartitioning") == 1 and "Join" not in plan and "Window" not in plan
        assert rows(got) == rows(travel.ring_nearest(q, items, k, most=0))
    half = q.withColumn("x", F.col("x") + 0.5)
    assert rows(travel.ring_nearest(half, items, 7)) == rows(travel.ring_nearest(half, items, 7, most=0))


@pytest.mark.parametrize("query", ["travel", "combined"])
def test_predictions_on_demand_list_no_item_in_reach(spark, query):
    """the answers and counts of the listed form, without rows for items that have no prediction."""
    r = views.ratings_ss(spark, SF, planted=True).cache()
    q, items = methods.home_queries(spark, SF), views.item_loc(spark, SF)
    m = pyramid.build_complete(r).cache() if query == "combined" else cf.build_model(cf.item_similarity(r)).cache()
    p = engine.predictor(r, m, q, query == "combined")
    listed = lambda pairs: p(pairs)  # noqa: E731  a predictor of pairs alone
    want = rows(travel.pairs_predicted(q, items, listed, 3, 2))
    assert rows(travel.pairs_predicted(q, items, p, 3, 2)) == want
    assert rows(travel.predictions_made(q, items, p, 3, 2)) == [(a, c) for a, _, c in want if c]


@pytest.mark.parametrize("name", ["cte_recursive_levels", "grid_anchors", "road_shortest_path"])
def test_jobs_on_given_tables(spark, name):
    """The job reads a given table and equals its SQL."""
    df = registry.QUERIES[name](spark, SF)
    same(df, oracle(name, "customer orders supplier"))


def test_table_function_by_region(spark, monkeypatch):
    """no bound on the rows of the snapshot."""
    from spatialrec.functions import tables

    monkeypatch.setattr(tables, "MOST_SNAPSHOT_ROWS", 10)
    same(registry.QUERIES["udtf_recommend"](spark, SF), oracle("udtf_recommend", "customer orders supplier lineitem"))


def test_user_based_answers_exchange_no_pairs_of_users(spark):
    r = views.ratings_ss(spark, SF)
    got = cf.recommend_user_based(r, r.select("user_id").distinct())
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString().split("MapInArrow")[0]
    assert "Window" not in got._jdf.queryExecution().executedPlan().toString()
    assert rows(got) == rows(cf.recommend_user_based(r, r.select("user_id").distinct(), packed=0))
