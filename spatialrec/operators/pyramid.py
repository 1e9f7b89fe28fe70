"""The adaptive pyramid: a local model in each maintained cell, merged or split by quads.

Statistics of item pairs are additive, so one self-join at the users feeds all levels:
a pair enters at the lowest cell that its two ratings share and rolls up from there.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cells import ancestors, common_cell, level_of, parent
from ..sources.store import materialize
from ..sources.views import LEAF, with_leaf
from .cf import HOT, build_model, from_sums, item_similarity, pair_sums, predict, rating_pairs, topk

SUMS = ("dot", "n2a", "n2b", "sa", "sb", "overlap")


def leaf_pairs(df: DataFrame, leaf: int = LEAF, most: int = HOT) -> DataFrame:
    """Pairs of one user with the lowest cell common to both ratings; users of very many ratings are dealt."""
    return rating_pairs(df, (), most, ("cid",)).withColumn("cid", common_cell("cida", "cidb", leaf))


def roll_up(pairs: DataFrame, leaf: int = LEAF) -> DataFrame:
    """Pair sums of every cell of every level, from the pairs at their lowest cell.

    Sums are taken once at the lowest cells; their few rows then go to each ancestor and are
    added up with map-side combination, so all levels cost two exchanges.
    """
    own = pair_sums(pairs, ("cid",))
    up = F.expr("transform(sequence(0, cast(floor(log2(cast(cid as double)) / 2) as int)), s -> shiftright(cid, 2 * s))")
    return own.withColumn("cid", F.explode(up)).groupBy("cid", "a", "b").agg(*[F.sum(c).alias(c) for c in SUMS])


def build_complete(ratings: DataFrame, n: int | None = 20, leaf: int = LEAF) -> DataFrame:
    """Models of the complete pyramid: (cid, item_id, nbr, sim_fp, rank)."""
    return build_model(from_sums(roll_up(leaf_pairs(with_leaf(ratings, leaf), leaf), leaf), keys=("cid",)), n, ("cid",))


def by_cell(ratings: DataFrame, leaf: int = LEAF) -> DataFrame:
    """Each rating in its cell of every level."""
    return with_leaf(ratings, leaf).withColumn("cid", F.explode(ancestors("cid", leaf)))


def directory(ratings: DataFrame, model: DataFrame, leaf: int = LEAF) -> DataFrame:
    """(cid, level, n_ratings, n_items, entries) of the cells with ratings."""
    cells = by_cell(ratings, leaf).groupBy("cid").agg(F.count(F.lit(1)).alias("n_ratings"), F.count_distinct("item_id").alias("n_items"))
    sizes = model.groupBy("cid").agg(F.count(F.lit(1)).alias("entries"))
    return cells.join(sizes, "cid", "left").select("cid", level_of("cid").alias("level"), "n_ratings", "n_items", F.coalesce("entries", F.lit(0)).cast("long").alias("entries"))


def locate(queries: DataFrame, cells: DataFrame, leaf: int = LEAF, max_level: int | None = None) -> DataFrame:
    """queries (with cid) and the lowest maintained cell at or above theirs, from max_level up.

    Deeper cells have larger ids, so the lowest is the largest; cells: a directory of cid.
    """
    top = leaf if max_level is None else max_level
    path = queries.withColumn("anc", F.explode(ancestors(F.shiftright("cid", 2 * (leaf - top)), top)))
    found = path.join(cells.select(F.col("cid").alias("anc")), "anc").groupBy("qid").agg(F.max("anc").alias("region"))
    return queries.join(found, "qid")


def profiles(queries: DataFrame, ratings: DataFrame, scope: str = "global", leaf: int = LEAF) -> DataFrame:
    """(qid, cid = region, item_id, rating): the user's ratings beside the query's cell.

    scope='cell': only ratings given inside the region count, for users who rate at several places.
    """
    asked = queries.select("qid", "user_id", F.col("region").alias("cid"))
    if scope == "global":
        return asked.join(ratings.select("user_id", "item_id", "rating"), "user_id")
    if scope != "cell":
        raise ValueError(scope)
    mine = with_leaf(ratings, leaf).select("user_id", "item_id", "rating", F.explode(ancestors("cid", leaf)).alias("cid"))
    return asked.join(mine, ["user_id", "cid"]).select("user_id", "qid", "cid", "item_id", "rating")


def predict_local(queries: DataFrame, model: DataFrame, ratings: DataFrame, scope: str = "global", leaf: int = LEAF) -> DataFrame:
    return predict(model, profiles(queries, ratings, scope, leaf), ("cid",))


def recommend_partition(queries: DataFrame, model: DataFrame, ratings: DataFrame, k: int = 10, leaf: int = LEAF, max_level: int | None = None) -> DataFrame:
    """Snapshot answers from local models; max_level is the influence level (0: plain)."""
    cells = model.select("cid").distinct()
    return topk(predict_local(locate(queries, cells, leaf, max_level), model, ratings), k)


# ---- maintenance


def cells_due(old: DataFrame, new: DataFrame, pct: int = 10, leaf: int = LEAF) -> DataFrame:
    """Cells that received at least pct percent of new ratings (all of them if they had none)."""
    count = lambda df, name: by_cell(df, leaf).groupBy("cid").agg(F.count(F.lit(1)).alias(name))
    both = count(new, "n_new").join(count(old, "n_old"), "cid", "left").withColumn("n_old", F.coalesce("n_old", F.lit(0)).cast("long"))
    return both.where(100 * F.col("n_new") >= pct * F.col("n_old"))


def rebuild(ratings: DataFrame, cells: DataFrame, n: int = 20, leaf: int = LEAF) -> DataFrame:
    """Models of the given cells from their ratings alone."""
    mine = by_cell(ratings, leaf).join(cells.select("cid"), "cid", "left_semi")
    return build_model(item_similarity(mine, keys=("cid",)), n, ("cid",))


def incremental_sums(sums: DataFrame, old: DataFrame, delta: DataFrame, keys: tuple[str, ...] = (), retracted: DataFrame | None = None) -> DataFrame:
    """Pair sums after new ratings: old x new and new x new pairs are added to the sums.

    retracted: ratings of `old` that no longer hold; their pairs are taken away. A changed rating is in
    retracted with its old and in delta with its new value.
    """
    def against(rest: DataFrame, some: DataFrame, sign: int) -> DataFrame:
        marked = rest.select(*keys, "user_id", "item_id", "rating", F.lit(0).alias("t")).unionByName(some.select(*keys, "user_id", "item_id", "rating", F.lit(1).alias("t")))
        found = pair_sums(rating_pairs(marked, keys, extra=("t",)).where("ta + tb > 0"), keys)
        return found.select(*keys, "a", "b", *[(F.col(c) * sign).alias(c) for c in SUMS])

    out, rest = sums, old
    if retracted is not None:
        on = [*keys, "user_id", "item_id"]
        rest = old.join(retracted.select(*on), on, "left_anti")
        out = out.unionByName(against(rest, retracted, -1))
    out = out.unionByName(against(rest, delta, 1))
    return out.groupBy(*keys, "a", "b").agg(*[F.sum(c).alias(c) for c in SUMS]).where("overlap > 0")


def plan_maintenance(cells: DataFrame, due: DataFrame) -> DataFrame:
    """(cid, action): merge test where a quad hangs below and none of it has children, split test at leaves."""
    kids = cells.where("cid > 1").select(parent("cid").alias("p"), F.col("cid").alias("kid"))
    grand = cells.where("cid > 15").select(F.shiftright("cid", 4).alias("p")).distinct().withColumn("deep", F.lit(True))
    info = kids.groupBy("p").agg(F.count(F.lit(1)).alias("kids")).join(grand, "p", "left")
    out = due.select("cid").join(info, F.col("cid") == F.col("p"), "left")
    action = F.when(F.col("kids").isNull(), "split").when(F.col("deep").isNull(), "merge").otherwise("none")
    return out.select("cid", action.alias("action"))


def locality(parents_answers: DataFrame, own_answers: DataFrame, k: int) -> DataFrame:
    """Per query: how many of the k own answers the parent's list lacks, out of k."""
    theirs = parents_answers.select("qid", "item_id", F.lit(1).alias("hit"))
    return own_answers.select("qid", "item_id").join(theirs, ["qid", "item_id"], "left").groupBy("qid").agg(F.sum(F.when(F.col("hit").isNull(), 1).otherwise(0)).alias("lost"), F.lit(k).alias("k"))


def scalability_gain(cells: DataFrame, entry_bytes: int = 16) -> DataFrame:
    """Per quad: bytes of the children over bytes of the children and the parent (percent)."""
    kids = cells.where("cid > 1").groupBy(parent("cid").alias("p")).agg(F.sum("entries").alias("kids"))
    both = kids.join(cells.select(F.col("cid").alias("p"), F.col("entries").alias("own")), "p")
    return both.select(F.col("p").alias("cid"), (F.col("kids") * entry_bytes).alias("kid_bytes"), (F.col("own") * entry_bytes).alias("own_bytes"), F.when(F.col("kids") + F.col("own") > 0, 100.0 * F.col("kids") / (F.col("kids") + F.col("own"))).otherwise(0.0).alias("gain"))


def should_merge(gain: Column, loss: Column, m: float) -> Column:
    return (1 - m) * gain > m * loss


def should_split(gain: Column, loss: Column, m: float) -> Column:
    return m * gain > (1 - m) * loss


def quads_of(cells: DataFrame, level: int | None = None) -> DataFrame:
    """Maintained cells with a maintained child, or those whose children are of one level."""
    kids = cells.where("cid > 1" if level is None else level_of("cid") == level).select(parent("cid").alias("cid")).distinct()
    return kids.join(cells.select("cid"), "cid", "left_semi")


def locality_loss(ratings: DataFrame, model: DataFrame, queries: DataFrame, quads: DataFrame, k: int = 10, leaf: int = LEAF, chosen: DataFrame | None = None) -> DataFrame:
    """(cid, users, lost, loss) of each quad: mean share of answers lost by answering at its parent (percent).

    chosen: (quad, user_id), the users that stand for each quad; all of its queries without it.

    Each query is asked at the child and at the parent of every given quad that holds it, in one pass
    over all levels; quads that are not given cost nothing.
    """
    at = F.floor(F.log2(F.col("quad").cast("double")) / 2).cast("int")
    near = queries.select("qid", "user_id", "cid", F.explode(ancestors("cid", leaf, 0)).alias("quad")).where(at < leaf)
    if chosen is not None:
        near = near.join(chosen, ["quad", "user_id"], "left_semi")
    near = near.join(quads.select(F.col("cid").alias("quad")), "quad").withColumn("child", F.expr(f"shiftright(cid, 2 * ({leaf} - 1 - cast(floor(log2(cast(quad as double)) / 2) as int)))"))
    cells = model.select(F.col("cid").alias("child"), F.lit(True).alias("there")).distinct()
    near = near.join(cells, "child", "left").withColumn("own", F.when(F.col("there"), F.col("child")).otherwise(F.col("quad")))
    near = materialize(near.select("qid", "user_id", "quad", "own"))
    asked = near.select("qid", "user_id", F.explode(F.array("quad", "own")).alias("region")).distinct()
    asked = asked.select(F.struct("qid", "region").alias("qid"), "user_id", "region")
    told = materialize(topk(predict_local(asked, model, ratings), k).select("qid.qid", "qid.region", "item_id"))
    own = near.join(told.withColumnRenamed("region", "own"), ["qid", "own"])
    above = told.select("qid", F.col("region").alias("quad"), "item_id")
    lost = own.join(above, ["qid", "quad", "item_id"], "left_anti").groupBy("quad").agg(F.count(F.lit(1)).alias("lost"))
    users = near.groupBy("quad").agg(F.count(F.lit(1)).alias("users")).join(lost, "quad", "left")
    lost = F.coalesce("lost", F.lit(0)).cast("long")
    return users.select(F.col("quad").alias("cid"), "users", lost.alias("lost"), (100.0 * lost / (F.col("users") * k)).alias("loss"))


def merge_decisions(ratings, model, queries, quads: DataFrame, ms: tuple[float, ...], k: int = 10, leaf: int = LEAF) -> DataFrame:
    """(m, cid, gain, loss, merge) of each given quad, by the cell above it."""
    loss = locality_loss(ratings, model, queries, quads, k, leaf)
    gain = scalability_gain(directory(ratings, model, leaf)).select("cid", "gain")
    both = loss.join(gain, "cid").withColumn("m", F.explode(F.array(*[F.lit(float(m)) for m in ms])))
    return both.select("m", "cid", "gain", "loss", should_merge(F.col("gain"), F.col("loss"), F.col("m")).alias("merge"))


def merged_directory(cells: DataFrame, decided: DataFrame, ms: tuple[float, ...], leaf: int = LEAF) -> DataFrame:
    """(m, cid): the maintained cells after the bottom-up pass, for each tradeoff.

    decided: (m, cid) of the quads whose test says merge. A quad can go only when none of its cells still
    has children. The loop is over levels and touches the directory alone, never a model.
    """
    alive = cells.select(F.explode(F.array(*[F.lit(float(m)) for m in ms])).alias("m"), "cid")
    for level in range(leaf, 0, -1):
        alive = materialize(alive)
        busy = alive.where(level_of("cid") == level + 1).select("m", F.shiftright("cid", 4).alias("cid")).distinct()
        gone = decided.where(level_of("cid") == level - 1).select("m", "cid").join(busy, ["m", "cid"], "left_anti").withColumnRenamed("cid", "p")
        here = level_of("cid") == level
        alive = alive.where(~here).unionByName(alive.where(here).withColumn("p", parent("cid")).join(gone, ["m", "p"], "left_anti").select("m", "cid"))
    return alive


def merge_pass(ratings: DataFrame, model: DataFrame, queries: DataFrame, ms: tuple[float, ...], leaf: int = LEAF, k: int = 10) -> DataFrame:
    """(m, cid) after every quad was tested once: its test depends on no other quad, so all are tested together."""
    cells = materialize(model.select("cid").distinct())
    decided = materialize(merge_decisions(ratings, model, queries, quads_of(cells), ms, k, leaf).where("merge").select("m", "cid"))
    return merged_directory(cells, decided, ms, leaf)


def apply_merge(model: DataFrame, quads: DataFrame) -> DataFrame:
    """The model without the children of the given cells."""
    return model.withColumn("p", parent("cid")).join(quads.select(F.col("cid").alias("p")), "p", "left_anti").drop("p")


def half_sample(ratings: DataFrame, threshold: int = 1000, key: str = "cid", percent: int = 50) -> DataFrame:
    """Half of the ratings (by a hash of the pair) of each cell with more than threshold, else all."""
    count = ratings.groupBy(key).agg(F.count(F.lit(1)).alias("_n"))
    pick = F.pmod(F.col("user_id") * 31 + F.col("item_id") * 17, F.lit(100)) < percent
    return ratings.join(count, key).where((F.col("_n") <= threshold) | pick).drop("_n")


def speculative_split(ratings: DataFrame, parents: DataFrame, level: int, n: int = 20, threshold: int = 1000, leaf: int = LEAF) -> DataFrame:
    """Candidate child models (cells of `level`) of the given parents, from half samples."""
    mine = with_leaf(ratings, leaf).withColumn("cid", F.shiftright("cid", 2 * (leaf - level)))
    mine = mine.withColumn("p", parent("cid")).join(parents.select(F.col("cid").alias("p")), "p", "left_semi").drop("p")
    return build_model(item_similarity(half_sample(mine, threshold), keys=("cid",)), n, ("cid",))


def starved(ratings: DataFrame, level: int, min_items: int = 10, leaf: int = LEAF) -> DataFrame:
    """(cid = parent, fewest_items, starved): a quad with a child of too few items gains nothing."""
    kids = with_leaf(ratings, leaf).withColumn("cid", F.shiftright("cid", 2 * (leaf - level))).groupBy("cid").agg(F.count_distinct("item_id").alias("items"))
    quads = kids.groupBy(parent("cid").alias("p")).agg(F.min("items").alias("least"), F.count(F.lit(1)).alias("kids"))
    few = F.when(F.col("kids") < 4, 0).otherwise(F.col("least"))
    return quads.select(F.col("p").alias("cid"), few.cast("long").alias("fewest_items"), (few < min_items).alias("starved"))


def scalability_loss(cells: DataFrame, ratings: DataFrame, level: int, n: int = 20, entry_bytes: int = 16, leaf: int = LEAF) -> DataFrame:
    """Split: n entries for each item of the children, over that and the parent's size (percent)."""
    kids = with_leaf(ratings, leaf).withColumn("cid", F.shiftright("cid", 2 * (leaf - level))).groupBy("cid").agg(F.count_distinct("item_id").alias("items"))
    sums = kids.groupBy(parent("cid").alias("p")).agg((F.sum("items") * n * entry_bytes).alias("kid_bytes"))
    both = sums.join(cells.select(F.col("cid").alias("p"), (F.col("entries") * entry_bytes).alias("own_bytes")), "p")
    return both.select(F.col("p").alias("cid"), "kid_bytes", "own_bytes", (100.0 * F.col("kid_bytes") / (F.col("kid_bytes") + F.col("own_bytes"))).alias("loss"))


def split_decisions(gain: DataFrame, loss: DataFrame, hungry: DataFrame, ms: tuple[float, ...]) -> DataFrame:
    both = gain.select("cid", F.col("loss").alias("raw")).join(loss.select("cid", "loss"), "cid").join(hungry.select("cid", "starved"), "cid")
    both = both.withColumn("gain", F.when(F.col("starved"), 0.0).otherwise(F.col("raw"))).withColumn("m", F.explode(F.array(*[F.lit(float(m)) for m in ms])))
    return both.select("m", "cid", "gain", "loss", should_split(F.col("gain"), F.col("loss"), F.col("m")).alias("split"))


def partial_masks() -> list[list[list[int]]]:
    """Ways to merge part of a quad: 6 pairs, 4 triples, 3 pairs of pairs and the whole."""
    from itertools import combinations

    pairs = [list(c) for c in combinations(range(4), 2)]
    return [[p] for p in pairs] + [[list(c)] for c in combinations(range(4), 3)] + [[p, [i for i in range(4) if i not in p]] for p in pairs if 0 in p] + [[[0, 1, 2, 3]]]


def partial_merge_candidates(cells: DataFrame, level: int) -> DataFrame:
    """(cid = parent, way, part, child): the merged parts of each way for each quad."""
    quads = cells.where(level_of("cid") == level).select(parent("cid").alias("cid")).distinct()
    ways = [F.struct(F.lit(w).alias("way"), F.lit(g).alias("part"), F.lit(c).alias("kid")) for w, parts in enumerate(partial_masks()) for g, part in enumerate(parts) for c in part]
    return quads.withColumn("x", F.explode(F.array(*ways))).select("cid", F.col("x.way").alias("way"), F.col("x.part").alias("part"), (F.col("cid") * 4 + F.col("x.kid")).alias("child"))


def speculative_merge(ratings: DataFrame, candidates: DataFrame, level: int, n: int = 20, threshold: int = 1000, leaf: int = LEAF) -> DataFrame:
    """Models of merged parts: region_id = cid * 64 + way * 2 + part, from half samples of the union."""
    region = (F.col("p") * 64 + F.col("way") * 2 + F.col("part")).alias("region")
    mine = with_leaf(ratings, leaf).withColumn("child", F.shiftright("cid", 2 * (leaf - level))).drop("cid")
    joined = mine.join(candidates.withColumnRenamed("cid", "p"), "child").select("user_id", "item_id", "rating", region)
    return build_model(item_similarity(half_sample(joined, threshold, "region"), keys=("region",)), n, ("region",))


def partial_gain(candidates: DataFrame, cells: DataFrame, merged: DataFrame, entry_bytes: int = 16) -> DataFrame:
    """(cid, way, part, gain): what the merged part saves, over its children and the result."""
    kids = candidates.join(cells.select(F.col("cid").alias("child"), "entries"), "child").groupBy("cid", "way", "part").agg(F.sum("entries").alias("kids"))
    size = merged.groupBy("region").agg(F.count(F.lit(1)).alias("own"))
    both = kids.withColumn("region", F.col("cid") * 64 + F.col("way") * 2 + F.col("part")).join(size, "region")
    return both.select("cid", "way", "part", F.col("kids").alias("kid_entries"), F.col("own").alias("own_entries"), saved(F.col("kids"), F.col("own")).alias("gain"))


def saved(kids: Column, own: Column) -> Column:
    return 100.0 * F.greatest(F.lit(0), kids - own) / (kids + own)


def partial_decisions(ratings: DataFrame, model: DataFrame, queries: DataFrame, level: int, m: float, k: int = 10, n: int = 20, threshold: int = 1000, leaf: int = LEAF) -> DataFrame:
    """(cid, way, part, child, gain, loss): the best partial merge of each quad whose cells are of `level`, if any passes.

    The merged part plays the parent: users of its cells compare the answers of their own cell with those of the
    speculative model of the part. Of the ways all of whose parts pass the merge rule, the one that gains most goes.
    """
    cells = materialize(directory(ratings, model, leaf).where("entries > 0"))
    cand = materialize(partial_merge_candidates(cells, level).join(cells.select(F.col("cid").alias("child")), "child", "left_semi"))
    spec = materialize(speculative_merge(ratings, cand, level, n, threshold, leaf))
    gain = partial_gain(cand, cells, spec)
    region = (F.col("cid") * 64 + F.col("way") * 2 + F.col("part")).alias("region")
    users = materialize(queries.select("qid", "user_id", F.shiftright("cid", 2 * (leaf - level)).alias("child")).join(cand, "child").select("qid", "user_id", "child", "cid", "way", "part", region))
    own = users.select(F.struct("qid", F.col("child").alias("region")).alias("qid"), "user_id", F.col("child").alias("region")).distinct()
    theirs = users.select(F.struct("qid", "region").alias("qid"), "user_id", "region")
    mine = topk(predict_local(own, model, ratings), k).select("qid.qid", F.col("qid.region").alias("child"), "item_id")
    other = topk(predict_local(theirs, spec.withColumnRenamed("region", "cid"), ratings), k).select("qid.qid", "qid.region", "item_id")
    lost = users.join(materialize(mine), ["qid", "child"]).join(materialize(other), ["qid", "region", "item_id"], "left_anti").groupBy("cid", "way", "part").agg(F.count(F.lit(1)).alias("lost"))
    loss = users.groupBy("cid", "way", "part").agg(F.count(F.lit(1)).alias("users")).join(lost, ["cid", "way", "part"], "left")
    loss = loss.select("cid", "way", "part", (100.0 * F.coalesce("lost", F.lit(0)) / (F.col("users") * k)).alias("loss"))
    return best_partial(cand, gain.select("cid", "way", "part", "gain").join(loss, ["cid", "way", "part"]), m)


def best_partial(cand: DataFrame, tested: DataFrame, m: float) -> DataFrame:
    """(cid, way, part, child, gain, loss) of the way that gains most in each quad, of those all of whose parts pass; tested: (cid, way, part, gain, loss)."""
    tested = tested.withColumn("worth", (1 - m) * F.col("gain") - m * F.col("loss"))
    parts = F.create_map(*[F.lit(x) for w, p in enumerate(partial_masks()) for x in (w, len(p))])
    ways = tested.where("worth > 0").groupBy("cid", "way").agg(F.sum("worth").alias("worth"), F.count(F.lit(1)).alias("passed")).where(F.col("passed") == parts[F.col("way")])
    best = ways.groupBy("cid").agg(F.max_by("way", F.struct("worth", -F.col("way"))).alias("way"))
    return cand.join(best, ["cid", "way"]).join(tested.select("cid", "way", "part", "gain", "loss"), ["cid", "way", "part"]).select("cid", "way", "part", "child", "gain", "loss")


def apply_partial(regions: DataFrame, decided: DataFrame) -> DataFrame:
    """(cid, region_id) after the decided merges: cells of one part share the region of their least cell."""
    to = decided.groupBy("cid", "part").agg(F.collect_list("child").alias("kids")).select(F.explode("kids").alias("cid"), F.array_min("kids").alias("to"))
    return regions.join(to, "cid", "left").select("cid", F.coalesce("to", "region_id").alias("region_id"))


def region_models(ratings: DataFrame, model: DataFrame, regions: DataFrame, n: int = 20, leaf: int = LEAF) -> DataFrame:
    """Models by region: those of merged regions are built from all their ratings, the others stay."""
    size = regions.groupBy("region_id").agg(F.count(F.lit(1)).alias("cells"))
    joined = regions.join(size.where("cells > 1"), "region_id").select("cid", "region_id")
    mine = by_cell(ratings, leaf).join(joined, "cid").drop("cid").withColumnRenamed("region_id", "cid")
    kept = model.join(joined, "cid", "left_anti")
    return kept.unionByName(build_model(item_similarity(mine, keys=("cid",)), n, ("cid",)).select(*kept.columns))


def recommend_regions(queries: DataFrame, model: DataFrame, regions: DataFrame, ratings: DataFrame, k: int = 10, leaf: int = LEAF) -> DataFrame:
    """Snapshot answers when cells may share a region: the lowest maintained cell, then its region's model."""
    found = locate(queries, regions, leaf).withColumnRenamed("region", "_cell")
    found = found.join(regions.select(F.col("cid").alias("_cell"), F.col("region_id").alias("region")), "_cell").drop("_cell")
    return topk(predict_local(found, model, ratings), k)


def regions_of(cells: DataFrame) -> DataFrame:
    """(cid, region_id): before any partial merge a cell is its own region."""
    return cells.select("cid", F.col("cid").alias("region_id"))


def partial_merge(regions: DataFrame, quad_cid: int, parts: list[list[int]]) -> DataFrame:
    """Children of quad_cid in one part share the region of the part's first child."""
    to = F.col("region_id")
    for part in parts:
        kids = [quad_cid * 4 + c for c in part]
        to = F.when(F.col("cid").isin(kids), F.lit(kids[0])).otherwise(to)
    return regions.select("cid", to.cast("long").alias("region_id"))


def unmerge(regions: DataFrame, region_id: int) -> DataFrame:
    """Same-level split: every cell of the region is its own region again."""
    return regions.select("cid", F.when(F.col("region_id") == region_id, F.col("cid")).otherwise(F.col("region_id")).alias("region_id"))


def partial_split(cells: DataFrame, parent_cid: int, kids: list[int]) -> DataFrame:
    """Fewer than four children get cells; the rest stays with the parent through the climb."""
    session = cells.sparkSession
    return cells.select("cid").unionByName(session.createDataFrame([(parent_cid * 4 + c,) for c in kids], "cid long")).distinct()


def partial_split_decisions(ratings: DataFrame, model: DataFrame, queries: DataFrame, parents: DataFrame, level: int, m: float, min_items: int = 10, k: int = 10, n: int = 20, entry_bytes: int = 16, leaf: int = LEAF) -> DataFrame:
    """(p, cid, gain, loss, split): for each child that the parents could get on its own, by its half-sample model.

    A child is tested alone: its users' answers against the parent's, and n entries for each of its items against the parent's size.
    """
    spec = materialize(speculative_split(ratings, parents, level, n, leaf=leaf))
    both = model.join(parents, "cid", "left_semi").select("cid", "item_id", "nbr", "sim_fp").unionByName(spec.select("cid", "item_id", "nbr", "sim_fp"))
    near = queries.select("qid", "user_id", F.shiftright("cid", 2 * (leaf - level)).alias("child")).join(spec.select(F.col("cid").alias("child")).distinct(), "child", "left_semi").withColumn("p", parent("child"))
    near = materialize(near)
    asked = near.select("qid", "user_id", F.explode(F.array("child", "p")).alias("region")).select(F.struct("qid", "region").alias("qid"), "user_id", "region")
    told = materialize(topk(predict_local(asked, both, ratings), k).select("qid.qid", "qid.region", "item_id"))
    own = near.join(told.withColumnRenamed("region", "child"), ["qid", "child"])
    lost = own.join(told.withColumnRenamed("region", "p"), ["qid", "p", "item_id"], "left_anti").groupBy("child").agg(F.count(F.lit(1)).alias("lost"))
    items = with_leaf(ratings, leaf).withColumn("child", F.shiftright("cid", 2 * (leaf - level))).groupBy("child").agg(F.count_distinct("item_id").alias("items"))
    own_bytes = model.groupBy(F.col("cid").alias("p")).agg((F.count(F.lit(1)) * entry_bytes).alias("own_bytes"))
    out = near.groupBy("p", "child").agg(F.count(F.lit(1)).alias("users")).join(lost, "child", "left").join(items, "child").join(own_bytes, "p")
    gain = F.when(F.col("items") < min_items, 0.0).otherwise(100.0 * F.coalesce("lost", F.lit(0)) / (F.col("users") * k))
    size = F.col("items") * n * entry_bytes
    out = out.select("p", F.col("child").alias("cid"), gain.alias("gain"), (100.0 * size / (size + F.col("own_bytes"))).alias("loss"))
    return out.withColumn("split", should_split(F.col("gain"), F.col("loss"), m))


def maintenance_cost(cells: DataFrame, ratings: int, users: int, n: int = 20, k: int = 10, sample: int = 32) -> DataFrame:
    """Modelled counts per cell: rebuild, merge check and split check at its level."""
    four = F.pow(F.lit(4.0), F.col("level"))
    build = float(ratings) * ratings / users / four
    per_user = 2.0 * n * F.col("n_items") / four + k
    half = 4 * (0.5 * ratings) * (0.5 * ratings) / (four * 4 * users)
    return cells.select("cid", "level", build.alias("rebuild"), (sample * per_user).alias("merge_check"), (half + sample * per_user).alias("split_check"))


def user_distances(ratings: DataFrame, pool: DataFrame) -> DataFrame:
    """Cosine distance (fixed point) of user vectors inside each parent's bounded pool: (cid, u, v, dist)."""
    mine = ratings.join(pool, "user_id").select(F.col("p").alias("cid"), F.col("item_id").alias("user_id"), F.col("user_id").alias("item_id"), "rating")
    sims = item_similarity(mine, keys=("cid",))
    return sims.select("cid", F.col("a").alias("u"), F.col("b").alias("v"), (1_000_000 - F.col("sim_fp")).alias("dist"))


def sample_pool(queries: DataFrame, level: int, most: int = 512, leaf: int = LEAF) -> DataFrame:
    """(p, user_id): per parent cell at most `most` users, by a hash of the id."""
    return _pooled(queries.select(F.shiftright("cid", 2 * (leaf - level)).alias("p"), "user_id"), most)


def _pooled(users: DataFrame, most: int) -> DataFrame:
    w = Window.partitionBy("p").orderBy(F.pmod(F.col("user_id") * F.lit(2654435761), F.lit(4294967296)), "user_id")
    return users.withColumn("k", F.row_number().over(w)).where(F.col("k") <= most).drop("k")


def sample_quads(ratings: DataFrame, queries: DataFrame, quads: DataFrame, size: int = 32, most: int = 512, leaf: int = LEAF) -> DataFrame:
    """(quad, user_id): `size` diverse users of each given quad, of those that have a rating in it."""
    there = by_cell(ratings, leaf).select(F.col("cid").alias("p"), "user_id").distinct()
    there = there.join(quads.select(F.col("cid").alias("p")), "p", "left_semi")
    asked = queries.select("user_id", F.explode(ancestors("cid", leaf)).alias("p")).join(there, ["p", "user_id"], "left_semi").distinct()
    pool = materialize(_pooled(asked, most))
    return diverse_sample(user_distances(ratings, pool), pool, size).select(F.col("cid").alias("quad"), "user_id")


def diverse_sample(distances: DataFrame, pool: DataFrame, size: int = 32) -> DataFrame:
    """Greedy max-min choice of users per parent, from the least user id on; the pool bounds a group."""
    import pandas as pd

    def choose(key, pdf: pd.DataFrame) -> pd.DataFrame:
        users = sorted(set(pdf["u"]) | set(pdf["v"].dropna().astype(int)))
        index = {u: i for i, u in enumerate(users)}
        import numpy as np

        d = np.full((len(users), len(users)), 1_000_000.0)  # without a common item: farthest
        pairs = pdf[pdf["v"].notna()]
        i, j = pairs["u"].map(index).to_numpy(), pairs["v"].astype(int).map(index).to_numpy()
        d[i, j] = d[j, i] = pairs["dist"].to_numpy()
        chosen, near = [0], d[0].copy()
        while len(chosen) < min(size, len(users)):
            near[chosen] = -1
            nxt = int(near.argmax())
            chosen.append(nxt)
            near = np.minimum(near, d[nxt])
        return pd.DataFrame({"cid": key[0], "place": range(1, len(chosen) + 1), "user_id": [users[c] for c in chosen]})

    lone = pool.select(F.col("p").alias("cid"), F.col("user_id").alias("u"), F.lit(None).cast("long").alias("v"), F.lit(None).cast("long").alias("dist"))
    return distances.unionByName(lone).groupBy("cid").applyInPandas(choose, "cid long, place int, user_id long")
