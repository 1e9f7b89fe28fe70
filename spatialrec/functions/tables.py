"""SQL surface: temporary views and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="cid bigint")
class CellAncestors:
    """The cell and its ancestors, `depth` of them at most."""

    def eval(self, cid: int, depth: int):
        while cid and depth > 0:
            yield (cid,)
            cid, depth = cid >> 2, depth - 1


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    spark.udtf.register("cell_ancestors", CellAncestors)
    if sf_dir:
        from ..sources import views

        views.user_loc(spark, sf_dir).createOrReplaceTempView("users")
        views.item_loc(spark, sf_dir).createOrReplaceTempView("items")
        views.ratings_ss(spark, sf_dir).createOrReplaceTempView("ratings")


def register_pyramid(spark: SparkSession, model, ratings, leaf: int = 4) -> None:
    """Views pyramid_model and pyramid_directory."""
    from ..operators.pyramid import directory

    model.createOrReplaceTempView("pyramid_model")
    directory(ratings, model, leaf).createOrReplaceTempView("pyramid_directory")


#: A packed snapshot lives in each Python worker: larger ones are answered by the batch operators.
MOST_SNAPSHOT_ROWS = 5_000_000


def register_recommend(spark: SparkSession, model, ratings, leaf: int = 4) -> None:
    """The table function recommend(user_id, k, x, y, level): (rank, item_id, p_fp), from a snapshot of checked size."""
    import numpy as np

    from .cells import BITS

    if model.count() + ratings.count() > MOST_SNAPSHOT_ROWS:
        raise ValueError("the snapshot is too large for a table function; use the batch operators")
    m = model.select("cid", "item_id", "nbr", "sim_fp").toPandas().sort_values(["cid", "nbr"], kind="stable")
    r = ratings.select("user_id", "item_id", "rating").toPandas().sort_values("user_id", kind="stable")
    sent = spark.sparkContext.broadcast(tuple(c.to_numpy() for c in (m["cid"], m["nbr"], m["item_id"], m["sim_fp"], r["user_id"], r["item_id"], r["rating"])))

    @udtf(returnType="rank int, item_id bigint, p_fp bigint")
    class Recommend:
        """Climbs from the cell of the place to the lowest one that has a model, and ranks its predictions."""

        def eval(self, user_id: int, k: int, x: int, y: int, level: int):
            cid, nbr, item, sim, users, rated, rating = sent.value
            lo, hi = np.searchsorted(users, [user_id, user_id + 1])
            own = dict(zip(rated[lo:hi].tolist(), rating[lo:hi].tolist()))
            cell = 1 << (2 * level)
            for i in range(level):
                cell |= (x >> (BITS - level + i) & 1) << (2 * i) | (y >> (BITS - level + i) & 1) << (2 * i + 1)
            while cell:
                a, b = np.searchsorted(cid, [cell, cell + 1])
                if b > a:
                    break
                cell >>= 2
            else:
                return
            num: dict = {}
            den: dict = {}
            for n, rate in own.items():
                i, j = a + np.searchsorted(nbr[a:b], [n, n + 1])
                for t, s in zip(item[i:j].tolist(), sim[i:j].tolist()):
                    if t not in own:
                        num[t] = num.get(t, 0) + s * rate
                        den[t] = den.get(t, 0) + abs(s)
            best = sorted(((-int(np.floor(num[t] / den[t] * 1_000_000 + 0.5)), t) for t in num if den[t] > 0))[:k]
            for rank, (score, t) in enumerate(best):
                yield rank + 1, t, -score

    spark.udtf.register("recommend", Recommend)


def register_recommend_in(spark: SparkSession) -> None:
    """The table function recommend_in(TABLE(rows) PARTITION BY (region), k): (user_id, rank, item_id, p_fp), at any size.

    rows: those of operators.packed.region_rows, which hold a region's lists and the ratings of users who ask there in arrays, and
    need no PARTITION BY. Or (region, user_id, item_id, nbr, v). Entries of the region's model have no user and v is the similarity; ratings of
    the users who ask there have no nbr and v is the rating. A task holds the rows of one region, never the whole snapshot.
    """

    @udtf(returnType="user_id bigint, rank int, item_id bigint, p_fp bigint")
    class RecommendIn:
        """Keeps a region's model and profiles, and ranks the predictions of each of its users at the end."""

        def __init__(self):
            self.lists, self.own, self.k = {}, {}, 0

        def eval(self, row, k: int):
            self.k = k
            if "sim" in row:
                from ..operators.packed import region_answers

                for answer in region_answers(row, k):
                    yield from zip(*[c.tolist() for c in answer])
            elif row["user_id"] is None:
                self.lists.setdefault(row["nbr"], []).append((row["item_id"], row["v"]))
            else:
                self.own.setdefault(row["user_id"], {})[row["item_id"]] = row["v"]

        def terminate(self):
            import math

            for user, own in self.own.items():
                num: dict = {}
                den: dict = {}
                for n, rate in own.items():
                    for t, s in self.lists.get(n, ()):
                        if t not in own:
                            num[t] = num.get(t, 0) + s * rate
                            den[t] = den.get(t, 0) + abs(s)
                best = sorted(((-math.floor(num[t] / den[t] * 1_000_000 + 0.5), t) for t in num if den[t] > 0))[: self.k]
                for rank, (score, t) in enumerate(best):
                    yield user, rank + 1, t, -score

    spark.udtf.register("recommend_in", RecommendIn)
