"""Continuous queries: an answer on arrival, silence inside a region, differences on crossing."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cells import ancestors, cell_id
from ..functions.distance import euclid, fixed
from ..sources.views import LEAF, table, user_loc
from .cf import topk
from .pyramid import predict_local


def moves(spark, sf_dir: str) -> DataFrame:
    """(user_id, ts, event_id, x, y): stateless positions around the user's home."""
    k = F.get_json_object("props", "$.k").cast("int")
    rows = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", k.alias("k")).join(user_loc(spark, sf_dir).select("user_id", "ux", "uy"), "user_id")
    clip = lambda c: F.least(F.greatest(c, F.lit(0)), F.lit(1023)).cast("int")
    return rows.select("user_id", "ts", "event_id", clip(F.col("ux") + F.pmod("k", F.lit(10)) * 6 - 27).alias("x"), clip(F.col("uy") + F.floor(F.col("k") / 10) * 6 - 27).alias("y"))


STEP = 8  # units of one step of the walk in x or y


def walk(spark, sf_dir: str, step: int = STEP) -> DataFrame:
    """(user_id, ts, event_id, x, y): a random walk from home, a step of -1, 0 or 1 times `step` each way at every event."""
    k = F.get_json_object("props", "$.k").cast("int")
    rows = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", k.alias("k")).join(user_loc(spark, sf_dir).select("user_id", "ux", "uy"), "user_id")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    clip = lambda c: F.least(F.greatest(c, F.lit(0)), F.lit(1023)).cast("int")
    dx, dy = (F.pmod("k", F.lit(3)) - 1) * step, (F.pmod(F.floor(F.col("k") / 3), F.lit(3)) - 1) * step
    return rows.select("user_id", "ts", "event_id", clip(F.col("ux") + F.sum(dx).over(w)).alias("x"), clip(F.col("uy") + F.sum(dy).over(w)).alias("y"))


def crossings(moves_: DataFrame, region) -> DataFrame:
    """Moves whose region differs from the user's last one; the first counts as a crossing."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    out = moves_.withColumn("region", region).withColumn("before", F.lag("region").over(w))
    return out.where(F.col("before").isNull() | (F.col("before") != F.col("region")))


def at_level(level: int):
    return cell_id("x", "y", level)


def climbed(moves_: DataFrame, cells: DataFrame, leaf: int = LEAF) -> DataFrame:
    """Moves with their region: the lowest maintained cell at or above the place, so merged cells are crossed less often.

    Distinct finest cells are looked up, not moves.
    """
    placed = moves_.withColumn("cid", cell_id("x", "y", leaf))
    seen = placed.select("cid").distinct()
    found = seen.select("cid", F.explode(ancestors("cid", leaf)).alias("anc")).join(cells.select(F.col("cid").alias("anc")), "anc").groupBy("cid").agg(F.max("anc").alias("region"))
    return placed.join(found, "cid").drop("cid")


def region_answers(crossed: DataFrame, model: DataFrame, ratings: DataFrame, k: int = 10) -> DataFrame:
    """(user_id, region, items): the answer of each user in each region crossed into, computed once."""
    asked = crossed.select("user_id", "region").distinct().withColumn("qid", F.struct("user_id", "region"))
    best = topk(predict_local(asked, model, ratings), k)
    return best.groupBy("qid").agg(F.collect_list("item_id").alias("items")).select("qid.user_id", "qid.region", "items")


def walked(moves_: DataFrame) -> DataFrame:
    """Moves with `far`, the distance in thousandths that the user has come since the first one."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    step = fixed(euclid(F.col("x"), F.col("y"), F.lag("x").over(w), F.lag("y").over(w)), 1000)
    out = moves_.withColumn("step", F.coalesce(step, F.lit(0).cast("long")))
    return out.withColumn("far", F.sum("step").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("step")


def grid_region(side: int = 8, size: int = 1024):
    step = size // side
    return F.floor(F.col("y") / step) * side + F.floor(F.col("x") / step)


def answered_again(walked_: DataFrame, cells: dict[str, set[int]], miles: tuple[int, ...], leaf: int = LEAF) -> DataFrame:
    """(method, miles, answered_again): crossings after the first place, within so many miles, of each method's maintained cells (and of grid cells: travel).

    All methods are counted in one pass over the moves. cells: few sets of cells; they are looked up by the finest cell.
    """
    from .packed import lowest

    session, names = walked_.sparkSession, list(cells)
    look = session.createDataFrame([(c, *[lowest(c, cells[n], leaf) for n in names]) for c in range(4**leaf, 2 * 4**leaf)], "cid long, " + ", ".join(f"_{n} long" for n in names))
    moves_ = walked_.withColumn("cid", cell_id("x", "y", leaf)).join(F.broadcast(look), "cid").withColumn("_travel", grid_region())  # one row for each finest cell
    names, w = [*names, "travel"], Window.partitionBy("user_id").orderBy("ts", "event_id")
    moves_ = moves_.select("far", *[F.col(f"_{n}").isNotNull().alias(f"in_{n}") for n in names], *[(F.lag(f"_{n}").over(w) != F.col(f"_{n}")).alias(n) for n in names])
    total = moves_.agg(
        *[F.max(f"in_{n}").alias(f"in_{n}") for n in names], *[F.coalesce(F.sum(F.when(F.col(n) & (F.col("far") <= x * 1000), 1)), F.lit(0)).cast("long").alias(f"{n}_{x}") for n in names for x in miles]
    )
    rows = F.array(*[F.struct(F.lit(n).alias("method"), F.lit(x).cast("int").alias("miles"), F.col(f"{n}_{x}").alias("answered_again"), F.col(f"in_{n}").alias("there")) for n in names for x in miles])
    return total.select(F.explode(rows).alias("r")).select("r.*").where("there").drop("there")


def updates(crossed: DataFrame, answers: DataFrame) -> DataFrame:
    """(user_id, ts, op, item_id): what is added and removed at each crossing.

    answers: (user_id, region, items) with the item ids of the answer in each region.
    """
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    none = F.array().cast("array<bigint>")
    told = crossed.join(answers, ["user_id", "region"], "left").withColumn("items", F.coalesce("items", none))
    told = told.withColumn("old", F.coalesce(F.lag("items").over(w), none))
    ops = F.concat(
        F.transform(F.array_except("items", "old"), lambda i: F.struct(F.lit("add").alias("op"), i.alias("item_id"))),
        F.transform(F.array_except("old", "items"), lambda i: F.struct(F.lit("remove").alias("op"), i.alias("item_id"))),
    )
    return told.select("user_id", "ts", "event_id", F.explode(ops).alias("u")).select("user_id", "ts", "event_id", "u.op", "u.item_id")
