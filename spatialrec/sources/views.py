"""Location and rating views over the given tables.

No table has coordinates, so users and suppliers get places from a multiplicative hash of
their key inside the block of their nation; ratings come from ordered quantities.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.cells import BITS, cell_id
from ..functions.distance import euclid

LEAF = 4  # finest level of the correctness workloads


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def place_hash(key: Column, salt: int) -> Column:
    # fixed values: the multiplier and moduli of the fixture definition
    return F.pmod(F.pmod(key + salt, F.lit(2147483648)) * F.lit(2654435761), F.lit(4294967296))


def _place(key: Column, salt: int, nation: Column) -> tuple[Column, Column]:
    h = place_hash(key.cast("long"), salt)
    a, b = F.pmod(F.shiftright(h, 8), F.lit(204)), F.pmod(F.shiftright(h, 18), F.lit(204))
    square = lambda v: F.floor((v * v).cast("double") / 204).cast("int")
    return (F.pmod(nation, F.lit(5)) * 205 + square(a)).cast("int"), (F.floor(nation / 5) * 205 + square(b)).cast("int")


def user_loc(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, y = _place(F.col("c_custkey"), 0, F.col("c_nationkey"))
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), x.alias("ux"), y.alias("uy"), F.col("c_nationkey").alias("nation"), F.pmod(F.col("c_nationkey"), F.lit(5)).alias("region"))


def item_loc(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, y = _place(F.col("s_suppkey"), 1000003, F.col("s_nationkey"))
    return table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("item_id"), x.alias("ix"), y.alias("iy"), F.col("s_nationkey").alias("nation"))


def rating_of(quantity: Column) -> Column:
    return (F.floor((quantity - 1) / 10) + 1).cast("int")


def opinions(spark: SparkSession, sf_dir: str, item: str = "l_suppkey") -> DataFrame:
    """(user_id, item_id, rating, n): one row per line, before it is made one per pair."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col(item).alias("item_id"), rating_of(F.col("l_quantity")).alias("rating"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("user_id"))
    return lines.join(orders, "l_orderkey").select("user_id", "item_id", "rating", (F.col("l_orderkey") + F.col("l_linenumber")).alias("n"), F.col("l_orderkey").alias("ord"))


def one_per_pair(df: DataFrame, how: str = "max") -> DataFrame:
    """how: the highest, the mean, or the latest rating of a pair (by n, then the higher one)."""
    agg = {"max": lambda: F.max("rating"), "mean": lambda: F.avg("rating"), "latest": lambda: F.max_by("rating", F.struct("n", "rating"))}[how]()
    return df.groupBy("user_id", "item_id").agg(agg.alias("rating"))


STEPS = 5  # parts of the orders, by key, in which the growing workloads read them


def order_step(spark: SparkSession, sf_dir: str, order_key: Column) -> Column:
    """The part 1 .. STEPS that an order belongs to."""
    last = table(spark, sf_dir, "orders").agg(F.max("o_orderkey")).first()[0]
    return (F.floor((order_key - 1) * STEPS / F.lit(last)) + 1).cast("int")


def ratings_ss(spark: SparkSession, sf_dir: str, planted: bool = False, multi: bool = False, upto: int | None = None, how: str = "max") -> DataFrame:
    """User, supplier, rating and both places; planted: near ones and one in eight; multi: rated at home or at the item.

    upto: only the first parts of the orders.
    """
    raw = opinions(spark, sf_dir)
    if upto is not None:
        raw = raw.where(order_step(spark, sf_dir, F.col("ord")) <= upto)
    users, items = user_loc(spark, sf_dir).select("user_id", "ux", "uy"), item_loc(spark, sf_dir).select("item_id", "ix", "iy")
    if planted:
        near = raw.join(users, "user_id").join(items, "item_id")
        raw = near.where((euclid(F.col("ux"), F.col("uy"), F.col("ix"), F.col("iy")) <= 250) | (F.pmod("n", F.lit(8)) == 0)).select("user_id", "item_id", "rating", "n")
    out = one_per_pair(raw, how).join(users, "user_id").join(items, "item_id")
    if multi:
        home = F.pmod(F.col("user_id") + F.col("item_id"), F.lit(2)) == 0
        out = out.withColumn("ux", F.when(home, F.col("ux")).otherwise(F.col("ix"))).withColumn("uy", F.when(home, F.col("uy")).otherwise(F.col("iy")))
    return out.select("user_id", "item_id", "rating", "ux", "uy", "ix", "iy")


def ratings_by_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The planted view with the highest rating of a pair in each part of the orders (step) that has one."""
    raw = opinions(spark, sf_dir).withColumn("step", order_step(spark, sf_dir, F.col("ord")))
    users, items = user_loc(spark, sf_dir).select("user_id", "ux", "uy"), item_loc(spark, sf_dir).select("item_id", "ix", "iy")
    near = raw.join(users, "user_id").join(items, "item_id").where((euclid(F.col("ux"), F.col("uy"), F.col("ix"), F.col("iy")) <= 250) | (F.pmod("n", F.lit(8)) == 0))
    return near.groupBy("user_id", "item_id", "step", "ux", "uy").agg(F.max("rating").alias("rating"))


def ratings_snp(spark: SparkSession, sf_dir: str, group: int = 40) -> DataFrame:
    """Users and groups of parts with planted preference locality."""
    raw = opinions(spark, sf_dir, "l_partkey").withColumn("item_id", F.floor(F.col("item_id") / group).cast("long")).join(user_loc(spark, sf_dir), "user_id")
    raw = raw.where((F.pmod("item_id", F.lit(5)) == F.col("region")) | (F.pmod("n", F.lit(8)) == 0))
    return one_per_pair(raw).join(user_loc(spark, sf_dir).select("user_id", "ux", "uy"), "user_id")


def checkins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unary opinions: views and purchases of the events."""
    n = table(spark, sf_dir, "supplier").count()
    k = F.get_json_object("props", "$.k").cast("long")
    rows = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase"))
    return rows.select("user_id", F.pmod(k, F.lit(n)).alias("item_id")).distinct().withColumn("rating", F.lit(1))


def with_leaf(df: DataFrame, leaf: int = LEAF, x: str = "ux", y: str = "uy") -> DataFrame:
    return df.withColumn("cid", cell_id(x, y, leaf))


def random_places(users: DataFrame, salt: int = 77) -> DataFrame:
    """(user_id, x, y): each user asks from a random place of the plane."""
    h = place_hash(F.col("user_id").cast("long"), salt)
    return users.select("user_id", F.pmod(F.shiftright(h, 4), F.lit(1024)).cast("int").alias("x"), F.pmod(F.shiftright(h, 17), F.lit(1024)).cast("int").alias("y"))


def test_row() -> Column:
    """The fifth of the ratings that is withheld."""
    return F.pmod(F.col("user_id") * 7 + F.col("item_id") * 13, F.lit(5)) == 0


# ---- the same views for the oracle (DuckDB)

_PLACE = "((({k} + {s}) % 2147483648) * 2654435761) % 4294967296"


def sql_views(view: str = "ss", upto: int | None = None) -> str:
    """CTEs user_loc, item_loc and r(user_id, item_id, rating, ux, uy, ix, iy)."""
    def place(key, salt, nation):
        h = f"({_PLACE.format(k=key, s=salt)})"
        return f"(({nation} % 5) * 205 + (((({h}) >> 8) % 204) * ((({h}) >> 8) % 204)) // 204)::INTEGER", f"(({nation} // 5) * 205 + (((({h}) >> 18) % 204) * ((({h}) >> 18) % 204)) // 204)::INTEGER"

    ux, uy = place("c_custkey", 0, "c_nationkey")
    ix, iy = place("s_suppkey", 1000003, "s_nationkey")
    head = f"""user_loc AS (SELECT c_custkey AS user_id, {ux} AS ux, {uy} AS uy, c_nationkey AS nation, c_nationkey % 5 AS region FROM customer),
item_loc AS (SELECT s_suppkey AS item_id, {ix} AS ix, {iy} AS iy, s_nationkey AS nation FROM supplier),
"""
    rating = "(floor((l_quantity - 1) / 10) + 1)::INTEGER"
    raw = "raw AS (SELECT o_custkey AS user_id, {item} AS item_id, " + rating + " AS rating, l_orderkey + l_linenumber AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey" + (f" WHERE floor((l_orderkey - 1) * {STEPS} / (SELECT max(o_orderkey) FROM orders)) + 1 <= {upto}" if upto else "") + "),\n"
    near = "sqrt((ux - ix)::DOUBLE * (ux - ix) + (uy - iy)::DOUBLE * (uy - iy)) <= 250 OR n % 8 = 0"
    pair = "p AS (SELECT user_id, item_id, max(rating) AS rating FROM {src} GROUP BY ALL),\n"
    if view in ("ss", "multi"):
        body = raw.format(item="l_suppkey") + pair.format(src="raw")
    elif view in ("ssp", "multip"):
        body = raw.format(item="l_suppkey") + f"kept AS (SELECT user_id, item_id, rating FROM raw JOIN user_loc USING (user_id) JOIN item_loc USING (item_id) WHERE {near}),\n" + pair.format(src="kept")
    elif view == "snp":
        body = raw.format(item="l_partkey // 40") + "kept AS (SELECT user_id, item_id, rating FROM raw JOIN user_loc USING (user_id) WHERE item_id % 5 = region OR n % 8 = 0),\n" + pair.format(src="kept")
        return head + body + "r AS (SELECT user_id, item_id, rating, ux, uy FROM p JOIN user_loc USING (user_id))"
    else:
        raise ValueError(view)
    if view.startswith("multi"):
        home = "(user_id + item_id) % 2 = 0"
        return head + body + f"r AS (SELECT user_id, item_id, rating, CASE WHEN {home} THEN ux ELSE ix END AS ux, CASE WHEN {home} THEN uy ELSE iy END AS uy, ix, iy FROM p JOIN user_loc USING (user_id) JOIN item_loc USING (item_id))"
    return head + body + "r AS (SELECT user_id, item_id, rating, ux, uy, ix, iy FROM p JOIN user_loc USING (user_id) JOIN item_loc USING (item_id))"


def sql_random_place(key: str, salt: int = 77) -> tuple[str, str]:
    h = f"({_PLACE.format(k=key, s=salt)})"
    return f"(({h} >> 4) % 1024)::INTEGER", f"(({h} >> 17) % 1024)::INTEGER"


def sql_cell(x: str, y: str, level: int) -> str:
    """The cell id, bit by bit from the coordinates."""
    bits = " | ".join(f"((({x}::BIGINT >> {BITS - level + i}) & 1) << {2 * i}) | ((({y}::BIGINT >> {BITS - level + i}) & 1) << {2 * i + 1})" for i in range(level))
    return f"({1 << (2 * level)}::BIGINT | {bits})" if level else "1::BIGINT"
