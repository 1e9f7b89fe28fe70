"""Item-based and user-based collaborative filtering on long-format ratings.

All sums are exact integers and similarities are fixed point, so answers do not depend
on the order in which partitions are summed. `keys` carries a cell or region id: a model
per key comes from the same plan.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import euclid, fixed
from ..sources.store import materialize


HOT = 4096  # ratings of one user (and key) that one task pairs; more are dealt to pairs of blocks


def dealt_ratings(df: DataFrame, by: list[str], most: int = HOT) -> DataFrame:
    """Ratings with the tasks (i, j) in which they meet the others of their user.

    A user of at most `most` ratings has one task. The ratings of others are dealt into blocks, and
    each pair of blocks is a task, so no task pairs more than 2 * most ratings of a user.
    """
    count = df.groupBy(*by).agg(F.ceil(F.count(F.lit(1)) / F.lit(most)).cast("int").alias("_g"))
    out = df.join(count, by).withColumn("_part", F.pmod(F.xxhash64("item_id"), F.col("_g")).cast("int"))
    tasks = F.transform(F.sequence(F.lit(0), F.col("_g") - 1), lambda j: F.struct(F.least(F.col("_part"), j).alias("i"), F.greatest(F.col("_part"), j).alias("j")))
    return out.withColumn("_t", F.explode(tasks)).withColumn("_i", F.col("_t.i")).withColumn("_j", F.col("_t.j")).drop("_t", "_g")


def rating_pairs(df: DataFrame, keys: tuple[str, ...] = (), most: int = HOT, extra: tuple[str, ...] = ()) -> DataFrame:
    """Co-rated pairs a < b of each user (and key), with both ratings; extra: columns that come from either side as <name>a, <name>b."""
    by = [*keys, "user_id"]
    rows = dealt_ratings(df.select(*by, "item_id", F.col("rating").cast("long").alias("rating"), *extra), by, most)

    def side(x):
        return rows.select(*by, "_i", "_j", F.col("_part").alias(f"_p{x}"), F.col("item_id").alias(x), F.col("rating").alias(f"r{x}"), *[F.col(c).alias(f"{c}{x}") for c in extra])

    return side("a").join(side("b"), [*by, "_i", "_j"]).where("a < b AND (_i = _j OR _pa <> _pb)").drop("_i", "_j", "_pa", "_pb")


def pair_sums(pairs: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Additive statistics of each item pair."""
    return pairs.groupBy(*keys, "a", "b").agg(
        F.sum(F.col("ra") * F.col("rb")).alias("dot"), F.sum(F.col("ra") * F.col("ra")).alias("n2a"), F.sum(F.col("rb") * F.col("rb")).alias("n2b"),
        F.sum("ra").alias("sa"), F.sum("rb").alias("sb"), F.count(F.lit(1)).alias("overlap"),
    )


def similarity(metric: str = "cosine") -> Column:
    """Similarity in fixed point from pair sums (null where undefined)."""
    if metric == "cosine":
        return fixed(F.col("dot") / F.sqrt((F.col("n2a") * F.col("n2b")).cast("double")))
    if metric == "pearson":
        n = F.col("overlap")
        va, vb = n * F.col("n2a") - F.col("sa") * F.col("sa"), n * F.col("n2b") - F.col("sb") * F.col("sb")
        return F.when((va > 0) & (vb > 0), fixed((n * F.col("dot") - F.col("sa") * F.col("sb")) / F.sqrt((va * vb).cast("double"))))
    if metric == "cooccur":
        return F.col("overlap")
    raise ValueError(metric)


def item_similarity(df: DataFrame, metric: str = "cosine", keys: tuple[str, ...] = (), min_overlap: int = 1) -> DataFrame:
    """(keys, a, b, sim_fp, overlap) with a < b."""
    if metric in ("jaccard", "binary_cosine"):
        count = df.groupBy(*keys, "item_id").agg(F.count(F.lit(1)).alias("n"))
        sums = pair_sums(rating_pairs(df, keys), keys).where(F.col("overlap") >= min_overlap)
        sums = sums.join(count.select(*keys, F.col("item_id").alias("a"), F.col("n").alias("na")), [*keys, "a"]).join(count.select(*keys, F.col("item_id").alias("b"), F.col("n").alias("nb")), [*keys, "b"])
        over = (F.col("na") + F.col("nb") - F.col("overlap")).cast("double") if metric == "jaccard" else F.sqrt((F.col("na") * F.col("nb")).cast("double"))
        return sums.select(*keys, "a", "b", fixed(F.col("overlap") / over).alias("sim_fp"), "overlap")
    return from_sums(pair_sums(rating_pairs(df, keys), keys), metric, keys, min_overlap)


def from_sums(sums: DataFrame, metric: str = "cosine", keys: tuple[str, ...] = (), min_overlap: int = 1) -> DataFrame:
    out = sums.where(F.col("overlap") >= min_overlap).select(*keys, "a", "b", similarity(metric).alias("sim_fp"), "overlap")
    return out.where("sim_fp is not null")


def build_model(sims: DataFrame, n: int | None = 20, keys: tuple[str, ...] = ()) -> DataFrame:
    """Per item the n most similar others: (keys, item_id, nbr, sim_fp, rank)."""
    both = sims.select(*keys, F.col("a").alias("item_id"), F.col("b").alias("nbr"), "sim_fp").unionByName(sims.select(*keys, F.col("b").alias("item_id"), F.col("a").alias("nbr"), "sim_fp"))
    if n is None:
        return both
    w = Window.partitionBy(*keys, "item_id").orderBy(F.desc("sim_fp"), "nbr")
    return both.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)


def predict(model: DataFrame, profiles: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Predicted rating of every item the user has not rated.

    profiles: (qid, keys, item_id, rating) of each query's user. Returns
    (qid, item_id, p_fp, support): weighted mean of the user's ratings of the neighbours.
    """
    rated = profiles.select("qid", *keys, F.col("item_id").alias("nbr"), F.col("rating").cast("long").alias("r"))
    parts = model.select(*keys, "item_id", "nbr", "sim_fp").join(rated, [*keys, "nbr"])
    sums = parts.groupBy("qid", "item_id").agg(F.sum(F.col("sim_fp") * F.col("r")).alias("num"), F.sum(F.abs("sim_fp")).alias("den"), F.count(F.lit(1)).alias("support"))
    unrated = sums.join(profiles.select("qid", "item_id"), ["qid", "item_id"], "left_anti")
    return unrated.where("den > 0").select("qid", "item_id", fixed(F.col("num") / F.col("den")).alias("p_fp"), "support")


def predict_pairs(model: DataFrame, pairs: DataFrame, profiles: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Predictions of the given (qid, item_id) alone. profiles: (qid, keys, item_id, rating) as for predict.

    Few pairs read a list of n neighbours each. When there are more pairs than ratings in the profiles it is cheaper to
    go from the ratings to the lists that they are in, and to keep what was asked for before anything is added up.
    """
    rated = profiles.select("qid", *keys, F.col("item_id").alias("nbr"), F.col("rating").cast("long").alias("r"))
    entries = model.select(*keys, "item_id", "nbr", "sim_fp")
    if pairs.count() > profiles.count():
        parts = entries.join(rated, [*keys, "nbr"]).join(pairs.select("qid", "item_id"), ["qid", "item_id"], "left_semi")
    else:
        wanted = pairs.select("qid", "item_id")
        if keys:
            wanted = wanted.join(profiles.select("qid", *keys).distinct(), "qid")
        parts = wanted.join(entries, [*keys, "item_id"]).join(rated.drop(*keys), ["qid", "nbr"])
    sums = parts.groupBy("qid", "item_id").agg(F.sum(F.col("sim_fp") * F.col("r")).alias("num"), F.sum(F.abs("sim_fp")).alias("den"), F.count(F.lit(1)).alias("support"))
    unrated = sums.where("den > 0").join(profiles.select("qid", "item_id"), ["qid", "item_id"], "left_anti")
    return unrated.select("qid", "item_id", fixed(F.col("num") / F.col("den")).alias("p_fp"), "support")


def predict_where(model: DataFrame, profiles: DataFrame, keys: tuple[str, ...], places: DataFrame, items: DataFrame, keep: Column) -> DataFrame:
    """Predictions (qid, item_id, p_fp, support, d) of the items that `keep` lets through, tested before anything is added up.

    places: (qid, x, y, ...), items: (item_id, ix, iy); keep: a condition on their columns, item_id and the distance d.
    """
    rated = profiles.select("qid", *keys, F.col("item_id").alias("nbr"), F.col("rating").cast("long").alias("r")).join(places, "qid")
    entries = model.select(*keys, "item_id", "nbr", "sim_fp").join(items.select("item_id", "ix", "iy"), "item_id")
    parts = entries.join(rated, [*keys, "nbr"]).withColumn("d", euclid(F.col("x"), F.col("y"), F.col("ix"), F.col("iy"))).where(keep)
    sums = parts.groupBy("qid", "item_id").agg(F.sum(F.col("sim_fp") * F.col("r")).alias("num"), F.sum(F.abs("sim_fp")).alias("den"), F.count(F.lit(1)).alias("support"), F.max("d").alias("d"))
    unrated = sums.where("den > 0").join(profiles.select("qid", "item_id"), ["qid", "item_id"], "left_anti")
    return unrated.select("qid", "item_id", fixed(F.col("num") / F.col("den")).alias("p_fp"), "support", "d")


def topk(scored: DataFrame, k: int = 10, score: str = "p_fp", ties: tuple[str, ...] = ("item_id",), by: str = "qid") -> DataFrame:
    w = Window.partitionBy(by).orderBy(F.desc(score), *ties)
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def user_similarity(df: DataFrame) -> DataFrame:
    """Cosine of user vectors over items both rated: (u, v, sim_fp), u < v."""
    turned = df.select(F.col("item_id").alias("user_id"), F.col("user_id").alias("item_id"), "rating")
    return item_similarity(turned).select(F.col("a").alias("u"), F.col("b").alias("v"), "sim_fp", "overlap")


def ragged(start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """start, start + 1, ... of each row, size numbers a row, one row after another; and the sizes."""
    return np.repeat(start - (np.cumsum(size) - size), size) + np.arange(int(size.sum())), size


def recommend_user_based(df: DataFrame, users: DataFrame | None = None, k: int = 10, neighbors: int = 20, packed: int | None = None) -> DataFrame:
    """Weighted mean of the nearest users' ratings, for the given users or all who rate. Up to `packed` ratings (default: packed.PACKED) go to the tasks whole, more are joined in pairs."""
    from .packed import pack, user_based

    p = pack(df.select("user_id", "item_id", "rating", F.lit(1).alias("cid")), 0, packed)
    if p is not None:
        return user_based(df.sparkSession, users, p, k, neighbors)
    df = materialize(df)
    users = df.select("user_id").distinct() if users is None else users
    sims = user_similarity(df)
    both = sims.select(F.col("u").alias("user_id"), F.col("v").alias("nbr"), "sim_fp").unionByName(sims.select(F.col("v").alias("user_id"), F.col("u").alias("nbr"), "sim_fp"))
    both = both.join(users.select("user_id"), "user_id")
    w = Window.partitionBy("user_id").orderBy(F.desc("sim_fp"), "nbr")
    near = both.withColumn("k", F.row_number().over(w)).where(F.col("k") <= neighbors)
    theirs = df.select(F.col("user_id").alias("nbr"), "item_id", F.col("rating").cast("long").alias("r"))
    sums = near.join(theirs, "nbr").groupBy("user_id", "item_id").agg(F.sum(F.col("sim_fp") * F.col("r")).alias("num"), F.sum("sim_fp").alias("den"))
    sums = sums.where("den > 0").join(df.select("user_id", "item_id"), ["user_id", "item_id"], "left_anti")
    return topk(sums.select(F.col("user_id").alias("qid"), "item_id", fixed(F.col("num") / F.col("den")).alias("p_fp")), k)


def popularity(df: DataFrame, k: int = 10) -> DataFrame:
    """The k items with the most ratings, for users without a profile."""
    return df.groupBy("item_id").agg(F.count(F.lit(1)).alias("n"), F.sum("rating").cast("long").alias("total")).orderBy(F.desc("n"), F.desc("total"), "item_id").limit(k)


@dataclass(frozen=True)
class ItemCosine:
    """A pluggable method: fit gives a model per key, predict scores profiles."""

    n: int | None = 20
    metric: str = "cosine"
    min_overlap: int = 1
    keys: tuple[str, ...] = field(default=())

    def fit(self, df: DataFrame) -> DataFrame:
        return build_model(item_similarity(df, self.metric, self.keys, self.min_overlap), self.n, self.keys)

    def predict(self, model: DataFrame, profiles: DataFrame) -> DataFrame:
        return predict(model, profiles, self.keys)
