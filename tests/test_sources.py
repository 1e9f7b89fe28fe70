"""File formats, serving tables, the location feed, streams, table functions and sketches."""

import datetime

import pytest
from pyspark.sql import functions as F

from spatialrec import registry
from spatialrec.operators import continuous, pyramid
from spatialrec.plans import methods
from spatialrec.sources import formats, views
from spatialrec.streaming import windows

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.mark.parametrize("kind", ["parquet", "csv", "json", "orc"])
def test_formats_keep_rows_and_types(spark, tmp_path, kind):
    df = views.table(spark, SF, "customer").select("c_custkey", "c_name", "c_acctbal", F.when(F.col("c_custkey") % 3 > 0, F.col("c_nationkey")).alias("n"))
    formats.write(df, str(tmp_path / "x"), kind)
    got = formats.read(spark, str(tmp_path / "x"), kind, df.schema)
    assert got.schema.simpleString() == df.schema.simpleString() and rows(got) == rows(df)
    with pytest.raises(ValueError):
        formats.read(spark, str(tmp_path / "x"), "xls")


def test_models_by_level_are_pruned(spark, tmp_path):
    m = pyramid.build_complete(views.ratings_ss(spark, SF, planted=True), leaf=2).cache()
    formats.save_by_level(m, str(tmp_path / "m"))
    one = spark.read.parquet(str(tmp_path / "m")).where("level = 1")
    assert "PartitionFilters: [isnotnull(level" in one._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    assert {r.cid for r in one.select("cid").distinct().collect()} <= {4, 5, 6, 7} and one.count() == m.where("cid BETWEEN 4 AND 7").count()


def test_bucketed_tables_join_without_an_exchange(spark, tmp_path):
    df = spark.range(1000).select((F.col("id") % 50).alias("cid"), F.col("id").alias("item_id"))
    for name in ("buckets_a", "buckets_b"):
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        formats.save_bucketed(df, name, ("cid", "item_id"), 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        both = spark.table("buckets_a").join(spark.table("buckets_b"), ["cid", "item_id"])
        assert "Exchange hashpartitioning" not in both._jdf.queryExecution().executedPlan().toString() and both.count() == 1000
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        for name in ("buckets_a", "buckets_b"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def stream_of(spark, df, path, parts=1):
    """df as a file stream, one file for each part of the order of ts and event_id."""
    every = df.orderBy("ts", "event_id").toPandas()
    size = -(-len(every) // parts)
    for i in range(parts):
        spark.createDataFrame(every.iloc[i * size : (i + 1) * size], df.schema).coalesce(1).write.parquet(f"{path}/{i:03d}")
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)


def drain(stream, name, checkpoint, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination(240)


def test_location_feed_in_batch_and_stream(spark, tmp_path):
    spark.dataSource.register(formats.LocationFeed)
    (tmp_path / "feed").mkdir()
    for i in range(3):
        (tmp_path / "feed" / f"{i}.tsv").write_text("".join(f"{u}\t{1_600_000_000_000 + 1000 * (10 * i + u)}\t{100 * i + u}\t{u}\t{i}\n" for u in range(5)))
    batch = spark.read.format("location_feed").load(str(tmp_path / "feed"))
    assert batch.count() == 15 and batch.agg(F.max("event_id")).first()[0] == 204
    drain(spark.readStream.format("location_feed").load(str(tmp_path / "feed")), "fed", str(tmp_path / "c"))
    assert rows(spark.table("fed")) == rows(batch)


def test_answer_stream_equals_the_batch_and_restarts(spark, tmp_path):
    """Answers and differences of a climbed directory, streamed in parts and resumed from the checkpoint."""
    r = views.ratings_ss(spark, SF, planted=True)
    m = pyramid.build_complete(r).cache()
    cells = m.select("cid").distinct()
    moves = continuous.climbed(continuous.moves(spark, SF), cells).select("user_id", "ts", "event_id", "region").cache()
    crossed = continuous.crossings(moves, F.col("region"))
    answers = continuous.region_answers(crossed, m, r, 5).cache()
    want = rows(continuous.updates(crossed, answers).select("user_id", "event_id", "op", "item_id"))
    source, seen, first = tmp_path / "in", [], True
    stream = stream_of(spark, moves, str(source), 4)
    for _ in range(2):  # the second run finds all files done and sends nothing again
        q = windows.answer_stream(stream, answers).writeStream.foreachBatch(lambda df, i: seen.extend(map(tuple, df.collect()))).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
        q.awaitTermination(240)
        if first:
            assert sorted(seen, key=str) == want
            late = moves.limit(1).withColumn("event_id", F.lit(999_999).cast("long")).withColumn("ts", F.lit(datetime.datetime(1990, 1, 1)).cast(moves.schema["ts"].dataType)).withColumn("region", F.lit(1).cast("long"))
            late.coalesce(1).write.parquet(str(source / "late"))  # older than what was answered: silence
            first = False
    assert sorted(seen, key=str) == want


def test_late_rows_are_left_out_of_closed_windows(spark, tmp_path):
    e = views.table(spark, SF, "events").select("ts", "event_type", "event_id", "user_id").cache()
    last = e.agg(F.max("ts")).first()[0]
    stream = stream_of(spark, e, str(tmp_path / "in"), 2)
    out = windows.tumbling(stream, "1 hour", "1 hour")
    drain(out, "counted", str(tmp_path / "c"))
    done = spark.table("counted")
    batch = {(r.start, r.event_type): r.n for r in windows.tumbling(e, "1 hour").collect()}
    closed = {(r.start, r.event_type): r.n for r in done.collect()}
    assert closed and all(batch[k] == n for k, n in closed.items()) and max(k[0] for k in closed) < last
    late = e.orderBy("ts").limit(1).withColumn("event_type", F.lit("late"))
    late.coalesce(1).write.parquet(str(tmp_path / "in" / "zz"))
    drain(out, "counted2", str(tmp_path / "c2"))
    assert spark.table("counted2").where("event_type = 'late'").count() == 0


def test_streamed_duplicates_and_joins(spark, tmp_path):
    e = views.table(spark, SF, "events").select("ts", "event_type", "event_id", "user_id").cache()
    twice = e.unionByName(e)
    drain(windows.deduped(stream_of(spark, twice, str(tmp_path / "in"), 3), "400 days").select("event_id"), "once", str(tmp_path / "c"))
    assert rows(spark.table("once")) == rows(e.select("event_id"))
    side = lambda df, kind, name: df.where(F.col("event_type") == kind).select("user_id", "ts", F.col("event_id").alias(name))
    want = rows(windows.joined_within(side(e, "view", "left_id"), side(e, "purchase", "right_id"), "user_id", 86_400))
    a, b = (stream_of(spark, e, str(tmp_path / x), 2) for x in ("a", "b"))
    drain(windows.joined_within(side(a, "view", "left_id"), side(b, "purchase", "right_id"), "user_id", 86_400, "400 days"), "joined", str(tmp_path / "cj"))
    assert rows(spark.table("joined")) == want


def test_batch_sinks(spark, tmp_path):
    e = views.table(spark, SF, "events").select("ts", "event_type", "event_id", "user_id")
    got = []
    q = stream_of(spark, e, str(tmp_path / "in"), 3).writeStream.foreachBatch(lambda df, i: got.append((i, df.count()))).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert sum(n for _, n in got) == e.count() and len(got) == 3
    rate = spark.readStream.format("rate").option("rowsPerSecond", 5).load()
    assert rate.isStreaming and rate.columns == ["timestamp", "value"]


def test_sketches_within_their_error(spark):
    sf = "/root/testdata/sf0.01"
    lines = views.table(spark, sf, "lineitem")
    exact = lines.agg(F.count_distinct("l_orderkey")).first()[0]
    near = lines.agg(F.approx_count_distinct("l_orderkey", 0.02), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey", 14))).first()
    assert all(abs(x - exact) < 0.06 * exact for x in near)
    half = lines.agg(F.percentile_approx("l_quantity", 0.5), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double(F.col("l_quantity").cast("double")), F.lit(0.5))).first()
    assert all(abs(x - 25.5) <= 2 for x in half)


def test_interval_join_finds_rows(spark):
    assert registry.QUERIES["join_interval"](spark, "/root/testdata/sf0.01").count() > 0


def test_a_snapshot_too_large_for_a_table_function(spark, monkeypatch):
    from spatialrec.functions import tables

    monkeypatch.setattr(tables, "MOST_SNAPSHOT_ROWS", 10)
    r = views.ratings_ss(spark, SF)
    with pytest.raises(ValueError):
        tables.register_recommend(spark, pyramid.build_complete(r, leaf=1), r)
    assert methods.ADAPTIVE == 0.55
