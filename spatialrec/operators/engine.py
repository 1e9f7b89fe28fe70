"""One entry for every class of ratings, and the whole maintenance step of a pyramid."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.cells import ancestors, level_of
from ..sources.store import materialize
from ..sources.views import LEAF
from . import cf, packed, pyramid, travel


@dataclass(frozen=True)
class Config:
    """k answers, n neighbours an item, tradeoff m, share of new ratings (percent) that makes a cell due."""

    k: int = 10
    n: int = 20
    m: float = 0.3
    pct: int = 10
    leaf: int = LEAF
    min_items: int = 10
    entry_bytes: int = 16
    max_rating: float = travel.MAX_RATING


def classify(ratings: DataFrame) -> tuple[bool, bool]:
    """(users are located, items are located), by the columns of the ratings."""
    names = set(ratings.columns)
    if missing := {"user_id", "item_id", "rating"} - names:
        raise ValueError(f"ratings lack {sorted(missing)}")
    return {"ux", "uy"} <= names, {"ix", "iy"} <= names


@dataclass(frozen=True)
class Lists:
    """A predictor from the lists of neighbours: of given pairs, or of the items that a condition on their distance lets through."""

    model: DataFrame
    profiles: DataFrame
    keys: tuple[str, ...]

    def __call__(self, pairs: DataFrame) -> DataFrame:
        return cf.predict_pairs(self.model, pairs, self.profiles, self.keys)

    def within(self, asks: DataFrame, items: DataFrame, keep: Column) -> DataFrame:
        found = cf.predict_where(self.model, self.profiles, self.keys, asks, items, keep)
        return found.select("qid", "item_id", "p_fp", "support", travel.travel_penalty(F.col("d")).alias("pen_fp"))


def predictor(ratings: DataFrame, model: DataFrame, queries: DataFrame, local: bool, leaf: int = LEAF, cells: DataFrame | None = None, max_level: int | None = None) -> travel.Predictor:
    """Predictions on demand: from the model of each query's cell (or the global one) and its user's ratings.

    cells: the maintained cells, if not all that have a model.
    """
    if local:
        found = pyramid.locate(queries, model.select("cid").distinct() if cells is None else cells.select("cid"), leaf, max_level)
        profiles, keys = materialize(pyramid.profiles(found, ratings)), ("cid",)
    else:
        profiles, keys = materialize(queries.select("qid", "user_id").join(ratings.select("user_id", "item_id", "rating"), "user_id")), ()
    return Lists(model, profiles, keys)


def recommend(queries: DataFrame, ratings: DataFrame, model: DataFrame | packed.Pyramid | None = None, cfg: Config = Config(), items: DataFrame | None = None, cells: DataFrame | None = None, lazy: bool = False) -> DataFrame:
    """Answers by the method that the class calls for: plain, partition-only, travel-only or combined.

    queries: (qid, user_id, x, y, cid), cid the finest cell. model: a pyramid with cid, or a
    global model without it; built from the ratings when it is not given. items: (item_id, ix, iy) if known
    apart from the ratings. cells: the maintained cells of an adaptive pyramid.

    With a penalty a batch of queries goes through the items that their ratings' lists hold, which are as many at any number
    of items, and each task keeps the k best of a query before they are exchanged. lazy: early termination with predictions
    on demand for the items within reach, nearest first, for few queries among few items, or with a packed pyramid as the model.
    """
    at_user, at_item = classify(ratings)
    if isinstance(model, packed.Pyramid):
        if not (at_user and at_item and lazy and items is not None and cells is not None):
            raise ValueError("a packed pyramid answers by early termination, for given items and cells")
        return packed.topk_lazy(model, queries, items, cells, cfg.k, max_rating=cfg.max_rating)
    if model is None:
        model = pyramid.build_complete(ratings, cfg.n, cfg.leaf) if at_user else cf.build_model(cf.item_similarity(ratings), cfg.n)
    if at_item:
        items = ratings.select("item_id", "ix", "iy").distinct() if items is None else items
        if lazy:
            most = travel.ceiling(ratings, cfg.max_rating)
            return travel.topk_lazy(queries, items, predictor(ratings, model, queries, at_user, cfg.leaf, cells), cfg.k, max_rating=most)
    if at_user:
        found = pyramid.locate(queries, model.select("cid").distinct() if cells is None else cells.select("cid"), cfg.leaf)
        scored = pyramid.predict_local(found, model, ratings)
    else:
        scored = cf.predict(model, queries.select("qid", "user_id").join(ratings.select("user_id", "item_id", "rating"), "user_id"))
    return travel.rank_travel(travel.penalise(scored, queries, items), cfg.k) if at_item else cf.topk(scored, cfg.k)


def _merges(ratings: DataFrame, model: DataFrame, queries: DataFrame, plan: DataFrame, cfg: Config) -> DataFrame:
    """Parents whose quads go, of those that the plan sends to the merge test: no other quad is asked."""
    tested = plan.where("action = 'merge'").select("cid")
    return pyramid.merge_decisions(ratings, model, queries, tested, (cfg.m,), cfg.k, cfg.leaf).where("merge").select("cid")


def _splits(ratings: DataFrame, model: DataFrame, queries: DataFrame, plan: DataFrame, cells: DataFrame, cfg: Config) -> DataFrame:
    """Cells to be split, of those that the plan sends to the split test, by half-sample models of their children."""
    tested = materialize(plan.where("action = 'split'").select("cid").where(level_of("cid") < cfg.leaf))
    levels = sorted(r["l"] + 1 for r in tested.select(level_of("cid").alias("l")).distinct().collect())  # one number for each level
    out = tested.limit(0)
    for level in levels:
        parents = tested.where(level_of("cid") == level - 1)
        spec = pyramid.speculative_split(ratings, parents, level, cfg.n, leaf=cfg.leaf)
        both = materialize(model.join(parents, "cid", "left_semi").select("cid", "item_id", "nbr", "sim_fp").unionByName(spec.select("cid", "item_id", "nbr", "sim_fp")))
        gain = pyramid.locality_loss(ratings, both, queries, parents, cfg.k, cfg.leaf)
        loss = pyramid.scalability_loss(cells, ratings, level, cfg.n, cfg.entry_bytes, cfg.leaf)
        hungry = pyramid.starved(ratings, level, cfg.min_items, cfg.leaf)
        out = out.unionByName(pyramid.split_decisions(gain, loss, hungry, (cfg.m,)).where("split").select("cid"))
    return out


def maintain(old: DataFrame, new: DataFrame, model: DataFrame, queries: DataFrame, cfg: Config = Config()) -> DataFrame:
    """The pyramid after new ratings: due cells are rebuilt, then tested once for merging or splitting.

    old, new: located ratings with one row for each pair of user and item in both together.
    queries: the sampled users that stand for their cells. The given model stays as it is and
    may serve until the caller commits the one returned (see sources.store).
    """
    ratings = materialize(old.unionByName(new))
    alive = model.select("cid").distinct()
    due = materialize(pyramid.cells_due(old, new, cfg.pct, cfg.leaf).select("cid").join(alive, "cid", "left_semi"))
    fresh = materialize(model.join(due, "cid", "left_anti").unionByName(pyramid.rebuild(ratings, due, cfg.n, cfg.leaf)))
    cells = materialize(pyramid.directory(ratings, fresh, cfg.leaf).where("entries > 0"))
    plan = materialize(pyramid.plan_maintenance(cells.select("cid"), due))
    gone = materialize(_merges(ratings, fresh, queries, plan, cfg))
    grown = materialize(_splits(ratings, fresh, queries, plan, cells, cfg))
    kids = grown.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: F.col("cid") * 4 + i)).alias("cid"))
    return pyramid.apply_merge(fresh, gone).unionByName(pyramid.rebuild(ratings, kids, cfg.n, cfg.leaf))


def adaptive_cells(ratings: DataFrame, model: DataFrame, queries: DataFrame, ms: tuple[float, ...], cfg: Config = Config(), sample: int | None = 32, pool: int = 512) -> DataFrame:
    """(m, cid): the maintained cells of the adaptive pyramid for each tradeoff.

    queries: users with their finest cell. `sample` diverse ones stand for each quad, chosen from at most `pool`
    by a hash, so a test costs the same at any number of users; None: all users of a quad stand for it.
    """
    if sample is None:
        return pyramid.merge_pass(ratings, model, queries, ms, cfg.leaf, cfg.k)
    cells = materialize(model.select("cid").distinct())
    quads = materialize(pyramid.quads_of(cells))
    chosen = materialize(pyramid.sample_quads(ratings, queries, quads, sample, pool, cfg.leaf))
    loss = pyramid.locality_loss(ratings, model, queries, quads, cfg.k, cfg.leaf, chosen)
    gain = pyramid.scalability_gain(pyramid.directory(ratings, model, cfg.leaf)).select("cid", "gain")
    both = loss.join(gain, "cid").withColumn("m", F.explode(F.array(*[F.lit(float(m)) for m in ms])))
    decided = materialize(both.where(pyramid.should_merge(F.col("gain"), F.col("loss"), F.col("m"))).select("m", "cid"))
    return pyramid.merged_directory(cells, decided, ms, cfg.leaf)


def storage_by_tradeoff(ratings: DataFrame, model: DataFrame, queries: DataFrame, ms: tuple[float, ...], cfg: Config = Config(), sample: int | None = 32) -> DataFrame:
    """(m, cells, bytes) after the bottom-up merge pass with each tradeoff."""
    alive = adaptive_cells(ratings, model, queries, ms, cfg, sample)
    sizes = model.groupBy("cid").agg((F.count(F.lit(1)) * cfg.entry_bytes).alias("bytes"))
    return alive.join(sizes, "cid").groupBy("m").agg(F.count(F.lit(1)).alias("cells"), F.sum("bytes").alias("bytes"))


def answers_by_tradeoff(ratings: DataFrame, model: DataFrame, queries: DataFrame, alive: DataFrame, cfg: Config = Config()) -> DataFrame:
    """(m, qid, region, item_id, p_fp, rank): snapshot answers of the adaptive pyramid of each tradeoff.

    Where several tradeoffs keep the same cell for a query it is asked once.
    """
    found = queries.select("qid", "user_id", F.explode(ancestors("cid", cfg.leaf)).alias("cid")).join(alive, "cid")
    found = materialize(found.groupBy("m", "qid", "user_id").agg(F.max("cid").alias("region")))
    asked = found.select(F.struct("qid", "region").alias("qid"), "user_id", "region").distinct()
    told = cf.topk(pyramid.predict_local(asked, model, ratings), cfg.k).select("qid.qid", "qid.region", "item_id", "p_fp", "rank")
    return found.select("m", "qid", "region").join(told, ["qid", "region"])


def loss_by_tradeoff(ratings: DataFrame, model: DataFrame, queries: DataFrame, alive: DataFrame, cfg: Config = Config()) -> DataFrame:
    """(m, users, lost, loss): answers of the complete pyramid that the adaptive one of each tradeoff lacks (percent of k)."""
    whole = model.select(F.lit(-1.0).alias("m"), "cid").distinct()
    told = materialize(answers_by_tradeoff(ratings, model, queries, alive.unionByName(whole), cfg).select("m", "qid", "item_id"))
    ms = alive.select("m").distinct()
    full = told.where("m < 0").drop("m").join(F.broadcast(ms))  # one row for each tradeoff
    lost = full.join(told, ["m", "qid", "item_id"], "left_anti").groupBy("m").agg(F.count(F.lit(1)).alias("lost"))
    users = F.lit(queries.count())
    lost = ms.join(lost, "m", "left").withColumn("lost", F.coalesce("lost", F.lit(0)).cast("long"))
    return lost.select("m", users.cast("long").alias("users"), "lost", (100.0 * F.col("lost") / (users * cfg.k)).alias("loss"))


def growth_step(old: DataFrame | None, new: DataFrame, cells: DataFrame, cfg: Config = Config()) -> DataFrame:
    """(cells, pairs): maintained cells that are due after new ratings, and the co-rated pairs that rebuilding them reads."""
    if old is None:
        old = new.limit(0)
    due = pyramid.cells_due(old, new, cfg.pct, cfg.leaf).select("cid").join(cells.select("cid"), "cid", "left_semi")
    mine = pyramid.by_cell(old.unionByName(new), cfg.leaf).join(due, "cid", "left_semi")
    each = mine.groupBy("cid", "user_id").agg(F.count(F.lit(1)).alias("n")).groupBy("cid").agg(F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("pairs"))
    return each.agg(F.count(F.lit(1)).alias("cells"), F.coalesce(F.sum("pairs"), F.lit(0)).cast("long").alias("pairs"))
