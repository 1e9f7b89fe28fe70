"""Registered queries of the recommendation methods, each beside its oracle SQL.

Correctness workloads use five levels (0..4), lists of 20 and answers of 10; every customer asks
from home. The movie workloads use eight levels.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..functions import cells as C
from ..functions import distance as D
from ..operators import cf, continuous, engine, packed, pyramid, travel
from ..sources import views as V
from ..sources.store import materialize

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
MS = (0.0, 0.1, 0.3, 0.5, 0.55, 0.6, 0.7, 0.9, 1.0)


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


# ---- views and SQL pieces


def home_queries(spark, sf_dir, leaf: int = V.LEAF):
    u = V.user_loc(spark, sf_dir)
    return u.select(F.col("user_id").alias("qid"), "user_id", F.col("ux").alias("x"), F.col("uy").alias("y"), C.cell_id("ux", "uy", leaf).alias("cid"))


def _cells(x="ux", y="uy", levels=range(5)):
    return "[" + ", ".join(V.sql_cell(x, y, h) for h in levels) + "]"


def sql_sums(levels=range(5), source="r", x="ux", y="uy") -> str:
    """CTEs rl and sums: a direct self-join at each level."""
    return f"""rl AS (SELECT user_id, item_id, rating::BIGINT AS rating, unnest({_cells(x, y, levels)}) AS cid FROM {source}),
sums AS (SELECT x.cid, x.item_id AS a, y.item_id AS b, sum(x.rating * y.rating)::BIGINT AS dot, sum(x.rating * x.rating)::BIGINT AS n2a, sum(y.rating * y.rating)::BIGINT AS n2b,
  sum(x.rating)::BIGINT AS sa, sum(y.rating)::BIGINT AS sb, count(*) AS overlap
  FROM rl x JOIN rl y ON x.cid = y.cid AND x.user_id = y.user_id AND x.item_id < y.item_id GROUP BY ALL)"""


COSINE = "floor(dot / sqrt((n2a * n2b)::DOUBLE) * 1000000 + 0.5)::BIGINT"
MODEL = f"""sims AS (SELECT cid, a, b, {COSINE} AS sim_fp FROM sums),
both_ AS (SELECT cid, a AS item_id, b AS nbr, sim_fp FROM sims UNION ALL SELECT cid, b, a, sim_fp FROM sims),
model AS (SELECT *, row_number() OVER (PARTITION BY cid, item_id ORDER BY sim_fp DESC, nbr) AS rank FROM both_ QUALIFY rank <= 20)"""


def sql_home(leaf: int = 4) -> str:
    return f"q AS (SELECT user_id AS qid, user_id, ux AS x, uy AS y, {V.sql_cell('ux', 'uy', leaf)} AS cid FROM user_loc)"


HOME = sql_home()


def sql_model(view="ss", levels=range(5), upto=None) -> str:
    return f"{V.sql_views(view, upto)},\n{sql_sums(levels)},\n{MODEL}"


def sql_located(top: int = 4, name: str = "located", leaf: int = 4, cells: str = "model") -> str:
    """q with the lowest maintained cell from level `top` up."""
    path = f"unnest(range(0, {top + 1}))"
    return f"""{name}_path AS (SELECT qid, (cid >> (2 * ({leaf} - {top}))) AS c, {path} AS s FROM q),
{name} AS (SELECT q.qid, q.user_id, max(c >> (2 * s)) AS region FROM q JOIN {name}_path USING (qid) WHERE (c >> (2 * s)) IN (SELECT cid FROM {cells}) GROUP BY ALL)"""


def sql_pred(located: str = "located", name: str = "pred", rated: str = "r", model: str = "model") -> str:
    return f"""{name} AS (SELECT qid, m.item_id, floor(sum(sim_fp * rating)::BIGINT / sum(abs(sim_fp))::BIGINT * 1000000 + 0.5)::BIGINT AS p_fp, count(*) AS support
  FROM {located} l JOIN {rated} ON {rated}.user_id = l.user_id JOIN {model} m ON m.cid = l.region AND m.nbr = {rated}.item_id
  WHERE NOT EXISTS (SELECT 1 FROM {rated} z WHERE z.user_id = l.user_id AND z.item_id = m.item_id) GROUP BY qid, m.item_id HAVING sum(abs(sim_fp)) > 0)"""


def sql_top(source: str = "pred", name: str = "answer", score: str = "p_fp", ties: str = "item_id", k: int = 10) -> str:
    return f"{name} AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY {score} DESC, {ties}) AS rank FROM {source} QUALIFY rank <= {k})"


def sql_answer(view="ss", top=4, levels=range(5)) -> str:
    return f"WITH {sql_model(view, levels)},\n{HOME},\n{sql_located(top)},\n{sql_pred()},\n{sql_top()}"


PEN = "floor(sqrt((x - ix)::DOUBLE * (x - ix) + (y - iy)::DOUBLE * (y - iy)) / 1448.1546878700494 * 5.0 * 1000000 + 0.5)::BIGINT"
PENALTIES = f"pens AS (SELECT qid, item_id, {PEN} AS pen_fp FROM q, item_loc)"
CANDIDATES = "cand AS (SELECT qid, item_id, p_fp, pen_fp, p_fp - pen_fp AS score FROM pred JOIN pens USING (qid, item_id))"

# the merge tests of all quads, and the maintained cells that each tradeoff leaves, from the model alone
_LEVELS = ",\n".join(f"{sql_located(h, f'loc{h}')}, {sql_pred(f'loc{h}', f'pred{h}')}, {sql_top(f'pred{h}', f'ans{h}')}" for h in range(5))
_LOSS_OF = ",\n".join(
    f"lost{h} AS (SELECT a.qid, count(*) FILTER (WHERE u.item_id IS NULL) AS lost FROM ans{h} a LEFT JOIN ans{h - 1} u USING (qid, item_id) GROUP BY a.qid), "
    f"loss{h} AS (SELECT cid >> {2 * (5 - h)} AS cid, count(*) AS users, coalesce(sum(lost), 0)::BIGINT AS lost FROM q LEFT JOIN lost{h} USING (qid) WHERE cid >> {2 * (5 - h)} IN (SELECT cid FROM quads) GROUP BY ALL)"
    for h in range(1, 5)
)
LOSSES = f"""have AS (SELECT DISTINCT cid FROM model), quads AS (SELECT DISTINCT cid >> 2 AS cid FROM have WHERE cid > 1 AND cid >> 2 IN (SELECT cid FROM have)),
{_LEVELS},
{_LOSS_OF},
loss AS ({" UNION ALL ".join(f"SELECT * FROM loss{h}" for h in range(1, 5))}),
losses AS (SELECT cid, users, lost, 100.0::DOUBLE * lost / (users * 10) AS loss FROM loss),
size AS (SELECT cid, count(*) AS entries FROM model GROUP BY ALL),
gains AS (SELECT k.p AS cid, kids, s.entries AS own, 100.0::DOUBLE * kids / (kids + s.entries) AS gain FROM (SELECT cid >> 2 AS p, sum(entries)::BIGINT AS kids FROM size WHERE cid > 1 GROUP BY ALL) k JOIN size s ON s.cid = k.p)"""


def sql_adaptive(ms=MS) -> str:
    """CTE alive (m, cid) after LOSSES: a quad goes if its test says so and its cells have no quads left."""
    out = f"tradeoffs(m) AS (VALUES {', '.join(f'({m}::DOUBLE)' for m in ms)}), flags AS (SELECT m, cid FROM losses JOIN gains USING (cid), tradeoffs WHERE (1 - m) * gain > m * loss)"
    for h in range(3, -1, -1):
        lo, hi = 4**h, 4 ** (h + 1)
        more = f" AND NOT EXISTS (SELECT 1 FROM quads c WHERE c.cid >> 2 = f.cid AND NOT EXISTS (SELECT 1 FROM gone{h + 1} g WHERE g.m = f.m AND g.cid = c.cid))" if h < 3 else ""
        out += f",\ngone{h} AS (SELECT m, cid FROM flags f WHERE cid >= {lo} AND cid < {hi}{more})"
    gone = " UNION ALL ".join(f"SELECT * FROM gone{h}" for h in range(4))
    return out + f",\ngone AS ({gone}), alive AS (SELECT m, cid FROM have, tradeoffs t WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE g.m = t.m AND g.cid = have.cid >> 2))"


ADAPTIVE = 0.55  # where the single-location views keep some quads and drop others; at 0.3 they merge to the root

# ---- 2.1 collaborative filtering


@query("rating_matrix_latest", f"WITH {V.sql_views()} SELECT user_id, item_id, arg_max(rating, n * 10 + rating) AS rating FROM raw GROUP BY ALL")
def rating_matrix_latest(spark, d):
    return V.ratings_ss(spark, d, how="latest").select("user_id", "item_id", "rating")


@query("rating_matrix", f"WITH {V.sql_views()} SELECT user_id, item_id, rating FROM r")
def rating_matrix(spark, d):
    return V.ratings_ss(spark, d).select("user_id", "item_id", "rating")


_PLAIN = f"WITH {sql_model(levels=[0])}"


@query("cf_item_cosine", f"{_PLAIN} SELECT s.a, s.b, sim_fp, overlap FROM sims s JOIN sums USING (cid, a, b)")
def cf_item_cosine(spark, d):
    return cf.item_similarity(V.ratings_ss(spark, d))


_VAR = "(overlap * n2a - sa * sa > 0 AND overlap * n2b - sb * sb > 0)"


@query("cf_item_pearson", f"{_PLAIN} SELECT a, b, floor((overlap * dot - sa * sb) / sqrt(((overlap * n2a - sa * sa) * (overlap * n2b - sb * sb))::DOUBLE) * 1000000 + 0.5)::BIGINT AS sim_fp, overlap FROM sums WHERE {_VAR}")
def cf_item_pearson(spark, d):
    return cf.item_similarity(V.ratings_ss(spark, d), "pearson")


_UNARY = """WITH u AS (SELECT DISTINCT user_id, (json_extract_string(props, '$.k')::BIGINT) % (SELECT count(*) FROM supplier) AS item_id FROM events WHERE event_type IN ('view', 'purchase')),
o AS (SELECT x.item_id AS a, y.item_id AS b, count(*) AS overlap FROM u x JOIN u y ON x.user_id = y.user_id AND x.item_id < y.item_id GROUP BY ALL),
n AS (SELECT item_id, count(*) AS n FROM u GROUP BY ALL) """


@query("cf_unary_cooccur", _UNARY + "SELECT a, b, overlap AS sim_fp, overlap FROM o")
def cf_unary_cooccur(spark, d):
    return cf.item_similarity(V.checkins(spark, d), "cooccur")


@query("cf_unary_jaccard", _UNARY + "SELECT a, b, floor(overlap / (na.n + nb.n - overlap)::DOUBLE * 1000000 + 0.5)::BIGINT AS sim_fp, overlap FROM o JOIN n na ON na.item_id = a JOIN n nb ON nb.item_id = b")
def cf_unary_jaccard(spark, d):
    return cf.item_similarity(V.checkins(spark, d), "jaccard")


@query("cf_unary_binary_cosine", _UNARY + "SELECT a, b, floor(overlap / sqrt((na.n * nb.n)::DOUBLE) * 1000000 + 0.5)::BIGINT AS sim_fp, overlap FROM o JOIN n na ON na.item_id = a JOIN n nb ON nb.item_id = b")
def cf_unary_binary_cosine(spark, d):
    return cf.item_similarity(V.checkins(spark, d), "binary_cosine")


@query("cf_model_topn", f"{_PLAIN} SELECT item_id, nbr, sim_fp, rank::INTEGER AS rank FROM model")
def cf_model_topn(spark, d):
    return cf.build_model(cf.item_similarity(V.ratings_ss(spark, d)))


@query("cf_model_full", f"{_PLAIN} SELECT item_id, nbr, sim_fp FROM both_")
def cf_model_full(spark, d):
    return cf.build_model(cf.item_similarity(V.ratings_ss(spark, d)), None)


def _plain_profiles(spark, d, view=None):
    r = V.ratings_ss(spark, d) if view is None else view
    return r, r.select(F.col("user_id").alias("qid"), "item_id", "rating")


_ROOT = "WITH " + f"{sql_model(levels=[0])},\n{HOME},\nlocated AS (SELECT qid, user_id, 1 AS region FROM q),\n{sql_pred()}"


@query("cf_predict", _ROOT + " SELECT qid, item_id, p_fp, support FROM pred")
def cf_predict(spark, d):
    r, p = _plain_profiles(spark, d)
    return cf.predict(cf.build_model(cf.item_similarity(r)), p)


@query("cf_topk", _ROOT + f", {sql_top()} SELECT qid, item_id, p_fp, support, rank::INTEGER AS rank FROM answer")
def cf_topk(spark, d):
    r, p = _plain_profiles(spark, d)
    return cf.topk(cf.predict(cf.build_model(cf.item_similarity(r)), p))


_UB = f"""WITH {V.sql_views()},
us AS (SELECT x.user_id AS u, y.user_id AS nbr, floor(sum(x.rating * y.rating)::BIGINT / sqrt((sum(x.rating * x.rating)::BIGINT * sum(y.rating * y.rating)::BIGINT)::DOUBLE) * 1000000 + 0.5)::BIGINT AS sim_fp
  FROM r x JOIN r y ON x.item_id = y.item_id AND x.user_id <> y.user_id GROUP BY ALL),
near AS (SELECT *, row_number() OVER (PARTITION BY u ORDER BY sim_fp DESC, nbr) AS k FROM us QUALIFY k <= 20),
pred AS (SELECT u AS qid, r.item_id, floor(sum(sim_fp * rating)::BIGINT / sum(sim_fp)::BIGINT * 1000000 + 0.5)::BIGINT AS p_fp FROM near JOIN r ON r.user_id = near.nbr
  WHERE NOT EXISTS (SELECT 1 FROM r z WHERE z.user_id = u AND z.item_id = r.item_id) GROUP BY ALL), {sql_top()}
SELECT qid, item_id, p_fp, rank::INTEGER AS rank FROM answer"""


@query("cf_user_based", _UB)
def cf_user_based(spark, d):
    return cf.recommend_user_based(V.ratings_ss(spark, d))


@query("cf_popularity", f"WITH {V.sql_views()} SELECT item_id, count(*) AS n, sum(rating)::BIGINT AS total FROM r GROUP BY ALL ORDER BY n DESC, total DESC, item_id LIMIT 10")
def cf_popularity(spark, d):
    return cf.popularity(V.ratings_ss(spark, d))


@query("cf_model_size", f"{_PLAIN} SELECT item_id, count(*) AS entries, count(*) * 16 AS bytes FROM model GROUP BY ALL")
def cf_model_size(spark, d):
    return cf.build_model(cf.item_similarity(V.ratings_ss(spark, d))).groupBy("item_id").agg(F.count(F.lit(1)).alias("entries"), (F.count(F.lit(1)) * 16).alias("bytes"))


# ---- 2.2 cells and distances


@query("cell_assign", f"WITH {V.sql_views()} SELECT user_id, " + ", ".join(f"{V.sql_cell('ux', 'uy', h)} AS c{h}" for h in range(8)) + " FROM user_loc")
def cell_assign(spark, d):
    return V.user_loc(spark, d).select("user_id", *[C.cell_id("ux", "uy", h).alias(f"c{h}") for h in range(8)])


@query("cell_census", f"WITH {V.sql_views()}, c AS (SELECT unnest({_cells(levels=range(8))}) AS cid, unnest(range(0, 8))::INTEGER AS level FROM user_loc) SELECT level, cid, count(*) AS users FROM c GROUP BY ALL")
def cell_census(spark, d):
    leaf = V.user_loc(spark, d).withColumn("cid", F.explode(C.ancestors(C.cell_id("ux", "uy", 7), 7)))
    return leaf.groupBy(C.level_of("cid").alias("level"), "cid").agg(F.count(F.lit(1)).alias("users"))


@query("cell_equi_depth", f"""WITH {V.sql_views()}, xe AS (SELECT quantile_disc(ux, [{', '.join(str(i / 8) for i in range(1, 8))}]) AS e FROM user_loc), c AS (SELECT ux, uy, len(list_filter(e, lambda v: v < ux))::INTEGER AS cx FROM user_loc, xe),
ye AS (SELECT cx, quantile_disc(uy, [{', '.join(str(i / 8) for i in range(1, 8))}]) AS e FROM c GROUP BY cx) SELECT cx, len(list_filter(e, lambda v: v < uy))::INTEGER AS cy, count(*) AS users FROM c JOIN ye USING (cx) GROUP BY ALL""")
def cell_equi_depth(spark, d):
    """Cells cut at quantiles, in place of equal ones: the ablation."""
    return C.equi_depth(V.user_loc(spark, d), 3).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("users"))


@query("cell_rollup", f"WITH {V.sql_views()}, c AS (SELECT rating, unnest({_cells()}) AS cid FROM r) SELECT cid, count(*) AS n, sum(rating)::BIGINT AS total FROM c GROUP BY ALL")
def cell_rollup(spark, d):
    return pyramid.by_cell(V.ratings_ss(spark, d)).groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.sum("rating").alias("total"))


@query("cell_bounds", f"WITH {V.sql_views()} SELECT DISTINCT {V.sql_cell('ux', 'uy', 4)} AS cid, (ux >> 6 << 6)::BIGINT AS x, (uy >> 6 << 6)::BIGINT AS y, 64::BIGINT AS side FROM user_loc")
def cell_bounds(spark, d):
    leaf = V.user_loc(spark, d).select(C.cell_id("ux", "uy", 4).alias("cid")).distinct()
    x, y, side = C.cell_bounds("cid", 4)
    return leaf.select("cid", x.alias("x"), y.alias("y"), side.alias("side"))


@query("dist_euclid", f"WITH {V.sql_views()} SELECT user_id, item_id, floor(sqrt((ux - ix)::DOUBLE * (ux - ix) + (uy - iy)::DOUBLE * (uy - iy)) * 1000000 + 0.5)::BIGINT AS euclid, (abs(ux - ix) + abs(uy - iy))::DOUBLE AS manhattan FROM r")
def dist_euclid(spark, d):
    """Between the user and the item of each rating."""
    xs = [F.col(c) for c in ("ux", "uy", "ix", "iy")]
    return V.ratings_ss(spark, d).select("user_id", "item_id", D.fixed(D.euclid(*xs)).alias("euclid"), D.manhattan(*xs).alias("manhattan"))


@query("dist_haversine", f"""WITH {V.sql_views()}, pl AS (SELECT user_id, item_id, 40 + uy / 1000.0::DOUBLE AS alat, -90 + ux / 1000.0::DOUBLE AS alon, 40 + iy / 1000.0::DOUBLE AS blat, -90 + ix / 1000.0::DOUBLE AS blon FROM r)
SELECT user_id, item_id, round(asin(sqrt(pow(sin((radians(blat) - radians(alat)) / 2), 2) + cos(radians(alat)) * cos(radians(blat)) * pow(sin(radians(blon - alon) / 2), 2))) * 7917.6, 4) AS miles FROM pl""")
def dist_haversine(spark, d):
    """The same, with the plane laid over degrees."""
    lat, lon = (lambda c: 40 + F.col(c) / 1000.0), (lambda c: -90 + F.col(c) / 1000.0)
    return V.ratings_ss(spark, d).select("user_id", "item_id", F.round(D.haversine(lat("uy"), lon("ux"), lat("iy"), lon("ix")), 4).alias("miles"))


def sql_roads(side: int = 5, step: int = 205, sources: str = "SELECT n AS src FROM range(25) t(n)", hops: int = 16) -> str:
    n = side * side
    return f"""one AS (SELECT n AS a, n + 1 AS b FROM range({n}) t(n) WHERE n % {side} < {side - 1} UNION ALL SELECT n, n + {side} FROM range({n}) t(n) WHERE n < {n - side}),
half AS (SELECT a, b, {step} * (1 + ((((((a * 100 + b) % 2147483648) * 2654435761) % 4294967296) >> 7) % 3)) AS w FROM one),
edges AS (SELECT a, b, w FROM half UNION ALL SELECT b, a, w FROM half),
paths AS (SELECT DISTINCT src, src AS node, 0::BIGINT AS d, 0 AS hops FROM ({sources})
  UNION SELECT src, node, d, hops FROM (SELECT p.src, e.b AS node, min(p.d + e.w) AS d, p.hops + 1 AS hops FROM paths p JOIN edges e ON e.a = p.node WHERE p.hops < {hops} GROUP BY p.src, e.b, p.hops)),
roads AS (SELECT src, node, min(d) AS d FROM paths GROUP BY ALL)"""


_TRAFFIC_ROADS = """load AS (SELECT c_nationkey::BIGINT AS n, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL),
half AS (SELECT a.n AS a, b.n AS b, 205 * (1 + (a.orders + b.orders) % 3) AS w FROM load a JOIN load b ON (b.n = a.n + 1 AND a.n % 5 < 4) OR b.n = a.n + 5),
edges AS (SELECT a, b, w FROM half UNION ALL SELECT b, a, w FROM half),
paths AS (SELECT n AS src, n AS node, 0::BIGINT AS d, 0 AS hops FROM load
  UNION SELECT src, node, d, hops FROM (SELECT p.src, e.b AS node, min(p.d + e.w)::BIGINT AS d, p.hops + 1 AS hops FROM paths p JOIN edges e ON e.a = p.node WHERE p.hops < 24 GROUP BY p.src, e.b, p.hops))"""


@query("road_shortest_path", f"WITH RECURSIVE {_TRAFFIC_ROADS} SELECT src, node, min(d) AS d FROM paths GROUP BY ALL")
def road_shortest_path(spark, d):
    """From every nation that orders to all others, over roads between neighbouring blocks that cost by the orders at both ends."""
    placed = V.table(spark, d, "orders").join(V.table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    load = materialize(placed.groupBy(F.col("c_nationkey").cast("long").alias("n")).agg(F.count(F.lit(1)).alias("orders")))
    return travel.network_distance(travel.traffic_roads(load, 5, 205), load.select(F.col("n").alias("src")))


@query("range_pruned", f"WITH {V.sql_views()} SELECT user_id, ux, uy FROM user_loc WHERE sqrt((ux - 300)::DOUBLE * (ux - 300) + (uy - 300)::DOUBLE * (uy - 300)) <= 120")
def range_pruned(spark, d):
    return travel.within(V.user_loc(spark, d).select("user_id", "ux", "uy"), 300, 300, 120)


# ---- 2.3 pyramid


@query("pyramid_pair_rollup", f"WITH {V.sql_views('multi')}, {sql_sums()} SELECT * FROM sums")
def pyramid_pair_rollup(spark, d):
    r = V.ratings_ss(spark, d, multi=True)
    p = packed.pack_by_user(r)
    return pyramid.roll_up(pyramid.leaf_pairs(V.with_leaf(r))) if p is None else packed.pyramid_pairs(spark, p)


@query("pyramid_models", f"WITH {sql_model('ssp')} SELECT cid, item_id, nbr, sim_fp, rank::INTEGER AS rank FROM model")
def pyramid_models(spark, d):
    return pyramid.build_complete(V.ratings_ss(spark, d, planted=True))


def _ssp(spark, d):
    r = materialize(V.ratings_ss(spark, d, planted=True))
    return r, materialize(pyramid.build_complete(r)), home_queries(spark, d)


@query("pyramid_locate", f"WITH {sql_model('ssp')}, {HOME}, {sql_located()} SELECT qid, region FROM located")
def pyramid_locate(spark, d):
    _, m, q = _ssp(spark, d)
    return pyramid.locate(q, m.select("cid").distinct()).select("qid", "region")


@query("partition_topk", sql_answer("ssp") + " SELECT qid, item_id, p_fp, support, rank::INTEGER AS rank FROM answer")
def partition_topk(spark, d):
    r, m, q = _ssp(spark, d)
    return pyramid.recommend_partition(q, m, r)


def _influence(level):
    @query(f"influence_topk_l{level}", sql_answer("ssp", level) + " SELECT qid, item_id, p_fp, support, rank::INTEGER AS rank FROM answer")
    def run(spark, d):
        r, m, q = _ssp(spark, d)
        return pyramid.recommend_partition(q, m, r, max_level=level)


for _l in (0, 2, 4):
    _influence(_l)

_SPLIT = "old AS (SELECT * FROM r WHERE (user_id + item_id) % 7 > 0), fresh AS (SELECT * FROM r WHERE (user_id + item_id) % 7 = 0)"


def _old_new(spark, d):
    r = V.ratings_ss(spark, d, planted=True)
    new = F.pmod(F.col("user_id") + F.col("item_id"), F.lit(7)) == 0
    return r.where(~new), r.where(new)


_DUE_OF = f"""{_SPLIT}, o AS (SELECT unnest({_cells()}) AS cid FROM old), n AS (SELECT unnest({_cells()}) AS cid FROM fresh),
due AS (SELECT cid, n_new, coalesce(n_old, 0) AS n_old FROM (SELECT cid, count(*) AS n_new FROM n GROUP BY ALL) LEFT JOIN (SELECT cid, count(*) AS n_old FROM o GROUP BY ALL) USING (cid) WHERE 100 * n_new >= 10 * coalesce(n_old, 0))"""
_DUE = f"WITH {V.sql_views('ssp')}, {_DUE_OF}"


@query("maint_due_cells", _DUE + " SELECT cid, n_new, n_old FROM due")
def maint_due_cells(spark, d):
    return pyramid.cells_due(*_old_new(spark, d))


@query("maint_rebuild", f"WITH {sql_model('ssp')}, {_DUE_OF} SELECT cid, item_id, nbr, sim_fp, rank::INTEGER AS rank FROM model WHERE cid IN (SELECT cid FROM due)")
def maint_rebuild(spark, d):
    """The models of the cells that are due."""
    r = V.ratings_ss(spark, d, planted=True)
    return pyramid.rebuild(r, pyramid.cells_due(*_old_new(spark, d)))


_CHANGED = "CASE WHEN (user_id + 3 * item_id) % 11 = 0 THEN 6 - rating ELSE rating END"


@query("maint_changed_ratings", f"WITH {V.sql_views('ssp')}, changed AS (SELECT user_id, item_id, {_CHANGED} AS rating, ux, uy FROM r), {sql_sums([0], 'changed')} SELECT a, b, dot, n2a, n2b, sa, sb, overlap FROM sums")
def maint_changed_ratings(spark, d):
    """Ratings that change: their old pairs are retracted from the sums, the new ones added."""
    r = V.ratings_ss(spark, d, planted=True)
    gone = r.where(F.pmod(F.col("user_id") + 3 * F.col("item_id"), F.lit(11)) == 0)
    return pyramid.incremental_sums(cf.pair_sums(cf.rating_pairs(r)), r, gone.withColumn("rating", 6 - F.col("rating")), retracted=gone)


@query("maint_incremental_pairs", f"WITH {V.sql_views('ssp')}, {sql_sums([0])} SELECT a, b, dot, n2a, n2b, sa, sb, overlap FROM sums")
def maint_incremental_pairs(spark, d):
    old, new = _old_new(spark, d)
    return pyramid.incremental_sums(cf.pair_sums(cf.rating_pairs(old)), old, new)


@query("maint_plan", _DUE + f""", cells AS (SELECT DISTINCT unnest({_cells()}) AS cid FROM r),
k AS (SELECT cid >> 2 AS p, count(*) AS kids FROM cells WHERE cid > 1 GROUP BY ALL), g AS (SELECT DISTINCT cid >> 4 AS p FROM cells WHERE cid > 15)
SELECT due.cid, CASE WHEN k.p IS NULL THEN 'split' WHEN g.p IS NULL THEN 'merge' ELSE 'none' END AS action FROM due LEFT JOIN k ON k.p = due.cid LEFT JOIN g ON g.p = due.cid""")
def maint_plan(spark, d):
    old, new = _old_new(spark, d)
    cells = pyramid.by_cell(V.ratings_ss(spark, d, planted=True)).select("cid").distinct()
    return pyramid.plan_maintenance(cells, pyramid.cells_due(old, new))


_TESTS = f"WITH {sql_model('ssp')}, {HOME}, {LOSSES}"


def _surveyed(spark, d, multi=False, far=False):
    """The tests of all quads of the planted view on packed ratings, with their pyramid; None where they do not fit."""
    p, q = packed.pack(V.ratings_ss(spark, d, planted=True, multi=multi)), home_queries(spark, d)
    if p is None:
        return None
    homes = packed.asking(p.by_user(), *packed.columns(q.select("user_id", "cid"))) if multi else None
    py = packed.Pyramid.of(spark, p, homes)
    return packed.Surveyed(materialize(py.survey(far=far)), q), py


def _all_quads(m):
    return pyramid.quads_of(m.select("cid").distinct())


@query("locality_loss", _TESTS + " SELECT cid, users, lost, loss FROM losses")
def locality_loss(spark, d):
    if got := _surveyed(spark, d):
        return got[0].losses()
    r, m, q = _ssp(spark, d)
    return pyramid.locality_loss(r, m, q, _all_quads(m))


@query("scalability_gain", _TESTS + " SELECT cid, kids * 16 AS kid_bytes, own * 16 AS own_bytes, gain FROM gains")
def scalability_gain(spark, d):
    r, m, _ = _ssp(spark, d)
    return pyramid.scalability_gain(pyramid.directory(r, m))


_M = ", ".join(f"({m}::DOUBLE)" for m in MS)


@query("merge_decisions", _TESTS + f" SELECT m, cid, gain, loss, (1 - m) * gain > m * loss AS merge FROM losses JOIN gains USING (cid), (VALUES {_M}) t(m)")
def merge_decisions(spark, d):
    if got := _surveyed(spark, d):
        return got[0].decisions(MS)
    r, m, q = _ssp(spark, d)
    return pyramid.merge_decisions(r, m, q, _all_quads(m), MS)


@query("merge_pass", _TESTS + f", {sql_adaptive()} SELECT m, cid FROM alive")
def merge_pass(spark, d):
    """Maintained cells after the bottom-up pass, for each tradeoff: 0 leaves the root, 1 the complete pyramid."""
    if got := _surveyed(spark, d):
        return got[0].merged(MS)
    return pyramid.merge_pass(*_ssp(spark, d), MS)


@query("adaptive_storage", _TESTS + f", {sql_adaptive()} SELECT m, count(*) AS cells, sum(entries)::BIGINT * 16 AS bytes FROM alive JOIN size USING (cid) GROUP BY m")
def adaptive_storage(spark, d):
    if got := _surveyed(spark, d):
        return got[0].storage(MS)
    return engine.storage_by_tradeoff(*_ssp(spark, d), MS, sample=None)


_REGIONS = """path AS (SELECT qid, user_id, cid >> (2 * s) AS c FROM q, range(0, 5) t(s)), region AS (SELECT m, qid, user_id, max(c) AS region FROM path JOIN alive ON alive.cid = c GROUP BY ALL),
asked AS (SELECT DISTINCT qid * 100000 + region AS qid, user_id, region FROM region)"""
_ADAPT = _TESTS + f", {sql_adaptive()}, {_REGIONS}, {sql_pred('asked', 'apred')}, {sql_top('apred', 'aans')}"


@query("adaptive_topk", _ADAPT + f" SELECT r.m, r.qid, r.region, item_id, p_fp, rank::INTEGER AS rank FROM region r JOIN aans a ON a.qid = r.qid * 100000 + r.region WHERE m IN (0.3, {ADAPTIVE})")
def adaptive_topk(spark, d):
    """Snapshot answers through the merged directory."""
    ms = (0.3, ADAPTIVE)
    if got := _surveyed(spark, d):
        tests, py = got
        alive = [(row["m"], row["cid"]) for row in tests.merged(ms).collect()]
        at = [packed.regions(py.pack, {c for m, c in alive if m == x}) for x in ms]
        rows = py.ask(py.segments(at), packed.told(10), packed.TOLD)
        return rows.select(F.element_at(F.array(*[F.lit(x) for x in ms]), F.col("i") + 1).alias("m"), F.col("user_id").alias("qid"), "region", "item_id", "p_fp", "rank")
    r, m, q = _ssp(spark, d)
    return engine.answers_by_tradeoff(r, m, q, pyramid.merge_pass(r, m, q, (0.3, ADAPTIVE)))


@query("adaptive_locality_loss", _ADAPT + """, full_ AS (SELECT t.m, a.qid, a.item_id FROM ans4 a, tradeoffs t), got AS (SELECT r.m, r.qid, item_id FROM region r JOIN aans a ON a.qid = r.qid * 100000 + r.region)
SELECT m, (SELECT count(*) FROM q) AS users, count(*) FILTER (WHERE g.item_id IS NULL) AS lost, 100.0::DOUBLE * count(*) FILTER (WHERE g.item_id IS NULL) / ((SELECT count(*) FROM q) * 10) AS loss FROM full_ LEFT JOIN got g USING (m, qid, item_id) GROUP BY m""")
def adaptive_locality_loss(spark, d):
    """Answers of the complete pyramid that the adaptive one lacks, by tradeoff."""
    if got := _surveyed(spark, d, far=True):
        return got[0].loss_by_tradeoff(MS)
    r, m, q = _ssp(spark, d)
    return engine.loss_by_tradeoff(r, m, q, pyramid.merge_pass(r, m, q, MS))


_MULTI = f"WITH {sql_model('multip')}, {HOME}, {LOSSES}, {sql_adaptive((0.0, 0.3, 0.55, 1.0))} SELECT m, count(*) AS cells, sum(entries)::BIGINT * 16 AS bytes FROM alive JOIN size USING (cid) GROUP BY m"


@query("adaptive_storage_multi", _MULTI)
def adaptive_storage_multi(spark, d):
    """Ratings of one user at several places: co-ratings across children exist only in the parent."""
    if got := _surveyed(spark, d, multi=True):
        return got[0].storage((0.0, 0.3, 0.55, 1.0))
    r = materialize(V.ratings_ss(spark, d, planted=True, multi=True))
    return engine.storage_by_tradeoff(r, materialize(pyramid.build_complete(r)), home_queries(spark, d), (0.0, 0.3, 0.55, 1.0), sample=None)


_CELL_SCOPE = f"""WITH {sql_model('multip')}, {HOME}, {sql_located()},
mine AS (SELECT user_id, item_id, rating, unnest({_cells()}) AS cid FROM r),
pred AS (SELECT qid, m.item_id, floor(sum(sim_fp * rating)::BIGINT / sum(abs(sim_fp))::BIGINT * 1000000 + 0.5)::BIGINT AS p_fp, count(*) AS support
  FROM located l JOIN mine ON mine.user_id = l.user_id AND mine.cid = l.region JOIN model m ON m.cid = l.region AND m.nbr = mine.item_id
  WHERE NOT EXISTS (SELECT 1 FROM mine z WHERE z.user_id = l.user_id AND z.cid = l.region AND z.item_id = m.item_id) GROUP BY qid, m.item_id HAVING sum(abs(sim_fp)) > 0), {sql_top()}
SELECT qid, item_id, p_fp, support, rank::INTEGER AS rank FROM answer"""


@query("partition_topk_cell_scope", _CELL_SCOPE)
def partition_topk_cell_scope(spark, d):
    """Users who rate at several places are known in a cell by what they rated there."""
    r = materialize(V.ratings_ss(spark, d, planted=True, multi=True))
    m = materialize(pyramid.build_complete(r))
    found = pyramid.locate(home_queries(spark, d), m.select("cid").distinct())
    return cf.topk(pyramid.predict_local(found, m, r, "cell"))


@query("adaptive_diverse_storage")
def adaptive_diverse_storage(spark, d):
    """The same sweep when 32 diverse users stand for each quad."""
    return engine.storage_by_tradeoff(*_ssp(spark, d), MS, sample=32)


@query("partial_merge_topk")
def partial_merge_topk(spark, d):
    """Snapshot answers after the best partial merge of each quad of the finest level."""
    if (p := packed.pack(V.ratings_ss(spark, d, planted=True))) is not None:
        have = packed.have(p)
        decided = packed.partial_decisions(spark, p, home_queries(spark, d), ADAPTIVE)
        cells = spark.createDataFrame([(c,) for c in sorted(have)], "cid long")
        region = {row["cid"]: row["region_id"] for row in pyramid.apply_partial(pyramid.regions_of(cells), decided).collect()}
        parts = {to: tuple(c for c in sorted(region) if region[c] == to) for c, to in region.items() if c != to}
        at = {c: region[low] for c, low in packed.regions(p, have).items()}
        py = packed.Pyramid.of(spark, p, only=set(at.values()), parts=parts)
        rows = py.ask(py.segments([at]), packed.told(10, True), packed.TOLD + ", support long")
        return rows.select(F.col("user_id").alias("qid"), "item_id", "p_fp", "support", "rank")
    r, m, q = _ssp(spark, d)
    decided = materialize(pyramid.partial_decisions(r, m, q, V.LEAF, ADAPTIVE))
    regions = materialize(pyramid.apply_partial(pyramid.regions_of(m.select("cid").distinct()), decided))
    return pyramid.recommend_regions(q, materialize(pyramid.region_models(r, m, regions)), regions, r)


@query("partial_split_decisions")
def partial_split_decisions(spark, d):
    r, m, q = _ssp(spark, d)
    return pyramid.partial_split_decisions(r, m, q, pyramid.quads_of(m.select("cid").distinct(), V.LEAF), V.LEAF, 0.7)


@query("split_sample_counts", f"""WITH {V.sql_views('ssp')}, c AS (SELECT user_id, item_id, {V.sql_cell('ux', 'uy', 1)} AS cid FROM r), n AS (SELECT cid, count(*) AS n FROM c GROUP BY ALL)
SELECT cid, n, count(*) AS sampled FROM c JOIN n USING (cid) WHERE n <= 1000 OR (user_id * 31 + item_id * 17) % 100 < 50 GROUP BY ALL""")
def split_sample_counts(spark, d):
    mine = V.with_leaf(V.ratings_ss(spark, d, planted=True), 1)
    n = mine.groupBy("cid").agg(F.count(F.lit(1)).alias("n"))
    return pyramid.half_sample(mine).groupBy("cid").agg(F.count(F.lit(1)).alias("sampled")).join(n, "cid").select("cid", "n", "sampled")


_HALF = f"""rh AS (SELECT user_id, item_id, rating, ux, uy FROM (SELECT *, count(*) OVER (PARTITION BY {V.sql_cell('ux', 'uy', 1)}) AS n FROM r) WHERE n <= 1000 OR (user_id * 31 + item_id * 17) % 100 < 50)"""


@query("speculative_models", f"WITH {V.sql_views('ssp')}, {_HALF}, {sql_sums([1], 'rh')}, {MODEL} SELECT cid, item_id, nbr, sim_fp, rank::INTEGER AS rank FROM model")
def speculative_models(spark, d):
    return pyramid.speculative_split(V.ratings_ss(spark, d, planted=True), spark.range(1, 2).select(F.col("id").alias("cid")), 1)


_STARVED = f"""kid AS (SELECT {V.sql_cell('ux', 'uy', 4)} AS cid, count(DISTINCT item_id) AS items FROM r GROUP BY ALL),
hungry AS (SELECT cid >> 2 AS cid, (CASE WHEN count(*) < 4 THEN 0 ELSE min(items) END)::BIGINT AS fewest_items FROM kid GROUP BY ALL)"""
# the children's models come from half samples, the parents' from all ratings
_SPEC = f"""rh4 AS (SELECT user_id, item_id, rating, ux, uy FROM (SELECT *, count(*) OVER (PARTITION BY {V.sql_cell('ux', 'uy', 4)}) AS n FROM r) WHERE n <= 1000 OR (user_id * 31 + item_id * 17) % 100 < 50),
hs AS (SELECT x.cid, x.item_id, y.item_id AS nbr, floor(sum(x.rating * y.rating)::BIGINT / sqrt((sum(x.rating * x.rating)::BIGINT * sum(y.rating * y.rating)::BIGINT)::DOUBLE) * 1000000 + 0.5)::BIGINT AS sim_fp
  FROM (SELECT user_id, item_id, rating::BIGINT AS rating, {V.sql_cell('ux', 'uy', 4)} AS cid FROM rh4) x JOIN (SELECT user_id, item_id, rating::BIGINT AS rating FROM rh4) y ON x.user_id = y.user_id AND x.item_id <> y.item_id GROUP BY ALL),
hm AS (SELECT *, row_number() OVER (PARTITION BY cid, item_id ORDER BY sim_fp DESC, nbr) AS rank FROM hs QUALIFY rank <= 20),
sloc AS (SELECT qid, user_id, cid AS region FROM q WHERE cid IN (SELECT cid FROM hm)), {sql_pred('sloc', 'spred', model='hm')}, {sql_top('spred', 'sans')},
slost AS (SELECT a.qid, count(*) FILTER (WHERE u.item_id IS NULL) AS lost FROM sans a LEFT JOIN ans3 u USING (qid, item_id) GROUP BY a.qid),
squads AS (SELECT DISTINCT cid >> 2 AS cid FROM have WHERE cid > 255 AND cid >> 2 IN (SELECT cid FROM have)),
sgain AS (SELECT cid >> 2 AS cid, 100.0::DOUBLE * coalesce(sum(lost), 0)::BIGINT / (count(*) * 10) AS loss FROM q LEFT JOIN slost USING (qid) WHERE cid >> 2 IN (SELECT cid FROM squads) GROUP BY ALL)"""


def _speculative(r, m, q):
    """(parents, their locality gain by speculative children)."""
    parents = materialize(pyramid.quads_of(m.select("cid").distinct(), 4))
    spec = pyramid.speculative_split(r, parents, 4)
    both = m.join(parents, "cid", "left_semi").select("cid", "item_id", "nbr", "sim_fp").unionByName(spec.select("cid", "item_id", "nbr", "sim_fp"))
    return pyramid.locality_loss(r, materialize(both), q, parents)


@query("split_locality_gain", _TESTS + f", {_STARVED}, {_SPEC} SELECT cid, fewest_items, fewest_items < 10 AS starved, CASE WHEN fewest_items < 10 THEN 0.0 ELSE loss END::DOUBLE AS gain FROM hungry JOIN sgain USING (cid)")
def split_locality_gain(spark, d):
    r, m, q = _ssp(spark, d)
    both = pyramid.starved(r, 4).join(_speculative(r, m, q).select("cid", "loss"), "cid")
    return both.select("cid", "fewest_items", "starved", F.when(F.col("starved"), 0.0).otherwise(F.col("loss")).alias("gain"))


_SPLIT_LOSS = f"{_STARVED}, sl AS (SELECT k.p AS cid, kb AS kid_bytes, entries * 16 AS own_bytes, 100.0::DOUBLE * kb / (kb + entries * 16) AS sloss FROM (SELECT cid >> 2 AS p, (sum(items) * 20 * 16)::BIGINT AS kb FROM kid GROUP BY ALL) k JOIN size ON size.cid = k.p)"


@query("split_scalability_loss", _TESTS + f", {_SPLIT_LOSS} SELECT cid, kid_bytes, own_bytes, sloss AS loss FROM sl")
def split_scalability_loss(spark, d):
    r, m, _ = _ssp(spark, d)
    return pyramid.scalability_loss(pyramid.directory(r, m).where("entries > 0"), r, 4)


@query("split_decisions", _TESTS + f", {_SPLIT_LOSS}, {_SPEC}, g AS (SELECT cid, CASE WHEN fewest_items < 10 THEN 0.0 ELSE loss END::DOUBLE AS gain, sloss FROM hungry JOIN sgain USING (cid) JOIN sl USING (cid)) SELECT m, cid, gain, sloss AS loss, m * gain > (1 - m) * sloss AS split FROM g, (VALUES {_M}) t(m)")
def split_decisions(spark, d):
    r, m, q = _ssp(spark, d)
    return pyramid.split_decisions(_speculative(r, m, q), pyramid.scalability_loss(pyramid.directory(r, m).where("entries > 0"), r, 4), pyramid.starved(r, 4), MS)


_WAYS = ", ".join(f"({w}, {g}, {c})" for w, parts in enumerate(pyramid.partial_masks()) for g, part in enumerate(parts) for c in part)
_PARTS = f"ways(way, part, kid) AS (VALUES {_WAYS}), quads AS (SELECT DISTINCT {V.sql_cell('ux', 'uy', 1)} AS cid FROM r), candidates AS (SELECT cid, way, part, cid * 4 + kid AS child FROM quads, ways)"


@query("partial_merge_candidates", f"WITH {V.sql_views('ssp')}, {_PARTS} SELECT * FROM candidates")
def partial_merge_candidates(spark, d):
    cells = pyramid.by_cell(V.ratings_ss(spark, d, planted=True)).select("cid").distinct()
    return pyramid.partial_merge_candidates(cells, 2)


@query("partial_merge_gain", f"""WITH {sql_model('ssp', [2])}, {_PARTS}, size AS (SELECT cid, count(*) AS entries FROM model GROUP BY ALL),
mine AS (SELECT user_id, item_id, rating::BIGINT AS rating, c.cid * 64 + way * 2 + part AS region FROM r JOIN candidates c ON c.child = {V.sql_cell('ux', 'uy', 2)}),
half AS (SELECT * FROM (SELECT *, count(*) OVER (PARTITION BY region) AS n FROM mine) WHERE n <= 1000 OR (user_id * 31 + item_id * 17) % 100 < 50),
pairs AS (SELECT DISTINCT x.region, x.item_id AS a, y.item_id AS b FROM half x JOIN half y ON x.region = y.region AND x.user_id = y.user_id AND x.item_id <> y.item_id),
lists AS (SELECT region, a, least(count(*), 20) AS n FROM pairs GROUP BY ALL), own AS (SELECT region, sum(n)::BIGINT AS own FROM lists GROUP BY ALL),
kids AS (SELECT c.cid, way, part, sum(entries)::BIGINT AS kids FROM candidates c JOIN size ON size.cid = c.child GROUP BY ALL)
SELECT cid, way, part, kids AS kid_entries, own AS own_entries, 100.0::DOUBLE * greatest(0, kids - own) / (kids + own) AS gain FROM kids JOIN own ON region = cid * 64 + way * 2 + part""")
def partial_merge_gain(spark, d):
    r = materialize(V.ratings_ss(spark, d, planted=True))
    m = materialize(pyramid.build_complete(r).where(C.level_of("cid") == 2))
    cells = pyramid.directory(r, m).where("level = 2")
    cand = pyramid.partial_merge_candidates(cells, 2)
    return pyramid.partial_gain(cand, cells, pyramid.speculative_merge(r, cand, 2))


@query("maint_cost_model", f"""WITH {V.sql_views('ssp')}, c AS (SELECT item_id, unnest({_cells()}) AS cid, unnest(range(0, 5))::INTEGER AS level FROM r), d AS (SELECT cid, level, count(DISTINCT item_id) AS n_items FROM c GROUP BY ALL),
n AS (SELECT count(*)::DOUBLE AS r, count(DISTINCT user_id)::DOUBLE AS u FROM r)
SELECT cid, level, n.r * n.r / n.u / pow(4, level) AS rebuild, 32 * (40.0::DOUBLE * n_items / pow(4, level) + 10) AS merge_check, 4 * (0.5 * n.r) * (0.5 * n.r) / (pow(4, level) * 4 * n.u) + 32 * (40.0::DOUBLE * n_items / pow(4, level) + 10) AS split_check FROM d, n""")
def maint_cost_model(spark, d):
    """Modelled counts from the ratings and users that there are."""
    r = materialize(V.ratings_ss(spark, d, planted=True))
    n = r.agg(F.count(F.lit(1)).alias("r"), F.count_distinct("user_id").alias("u")).first()
    cells = pyramid.by_cell(r).groupBy("cid").agg(F.count_distinct("item_id").alias("n_items"))
    return pyramid.maintenance_cost(cells.withColumn("level", C.level_of("cid")), n["r"], n["u"])


@query("user_cosine_distance", f"""WITH {V.sql_views('ssp')}, {HOME}, pool AS (SELECT user_id, cid >> 4 AS p, row_number() OVER (PARTITION BY cid >> 4 ORDER BY (user_id * 2654435761) % 4294967296, user_id) AS k FROM q QUALIFY k <= 512),
x AS (SELECT p, user_id, item_id, rating::BIGINT AS rating FROM r JOIN pool USING (user_id))
SELECT a.p AS cid, a.user_id AS u, b.user_id AS v, 1000000 - floor(sum(a.rating * b.rating)::BIGINT / sqrt((sum(a.rating * a.rating)::BIGINT * sum(b.rating * b.rating)::BIGINT)::DOUBLE) * 1000000 + 0.5)::BIGINT AS dist
FROM x a JOIN x b ON a.p = b.p AND a.item_id = b.item_id AND a.user_id < b.user_id GROUP BY ALL""")
def user_cosine_distance(spark, d):
    return pyramid.user_distances(V.ratings_ss(spark, d, planted=True), pyramid.sample_pool(home_queries(spark, d), 2))


@query("diverse_sample")
def diverse_sample(spark, d):
    pool = pyramid.sample_pool(home_queries(spark, d), 2)
    return pyramid.diverse_sample(pyramid.user_distances(V.ratings_ss(spark, d, planted=True), pool), pool)


@query("storage_by_level", _TESTS + " SELECT floor(log2(cid::DOUBLE) / 2)::INTEGER AS level, count(*) AS cells, sum(entries)::BIGINT * 16 AS bytes FROM size GROUP BY ALL")
def storage_by_level(spark, d):
    r, m, _ = _ssp(spark, d)
    return pyramid.directory(r, m).where("entries > 0").groupBy("level").agg(F.count(F.lit(1)).alias("cells"), (F.sum("entries") * 16).alias("bytes"))


# ---- 2.4 travel penalty


_TRAVEL = f"WITH {sql_model('ssp', [0])}, {HOME}, located AS (SELECT qid, user_id, 1 AS region FROM q), {sql_pred()}, {PENALTIES}, {CANDIDATES}"
_LOCAL = f"WITH {sql_model('ssp')}, {HOME}, {sql_located()}, {sql_pred()}, {PENALTIES}, {CANDIDATES}"
_TIES = "pen_fp, item_id"


def _global(spark, d):
    """(every prediction with its penalty, queries, a predictor on demand) of the global model."""
    r = materialize(V.ratings_ss(spark, d, planted=True))
    q, m = home_queries(spark, d), materialize(cf.build_model(cf.item_similarity(r)))
    p = cf.predict(m, q.select("qid", "user_id").join(r.select("user_id", "item_id", "rating"), "user_id"))
    return materialize(travel.penalise(p, q, V.item_loc(spark, d))), q, engine.predictor(r, m, q, False)


def _on_demand(spark, d):
    """(queries, a predictor on demand) of the global model: nothing is predicted before it is asked for."""
    r, q = materialize(V.ratings_ss(spark, d, planted=True)), home_queries(spark, d)
    return q, engine.predictor(r, materialize(cf.build_model(cf.item_similarity(r))), q, False)


@query("travel_penalty", _TRAVEL + " SELECT qid, item_id, pen_fp FROM cand")
def travel_penalty(spark, d):
    """Penalties of the predicted items; other penalties are never computed."""
    return _global(spark, d)[0].select("qid", "item_id", "pen_fp")


@query("travel_score", _TRAVEL + " SELECT qid, item_id, score FROM cand")
def travel_score(spark, d):
    return _global(spark, d)[0].select("qid", "item_id", travel.rec_score().alias("score"))


_TT = _TRAVEL + f", {sql_top('cand', 'answer', 'score', _TIES)} SELECT qid, item_id, p_fp, pen_fp, score, rank::INTEGER AS rank FROM answer"
_COLS = ("qid", "item_id", "p_fp", "pen_fp", "score", "rank")


@query("travel_topk_bruteforce", _TT)
def travel_topk_bruteforce(spark, d):
    return travel.rank_travel(_global(spark, d)[0]).select(*_COLS)


@query("travel_early_stop", _TT)
def travel_early_stop(spark, d):
    return travel.topk_sequential(_global(spark, d)[0]).select(*_COLS)


@query("travel_topk_threshold", _TT)
def travel_topk_threshold(spark, d):
    return travel.topk_threshold(_global(spark, d)[0]).select(*_COLS)


@query("travel_topk_user_bound", _TT)
def travel_topk_user_bound(spark, d):
    return travel.topk_threshold(_global(spark, d)[0], bound="user").select(*_COLS)


@query("travel_topk", _TT)
def travel_topk(spark, d):
    """Early termination with predictions on demand."""
    q, p = _on_demand(spark, d)
    return travel.topk_lazy(q, V.item_loc(spark, d), p).select(*_COLS)


def sql_predicted(pred: str = "pred") -> str:
    """CTE asked_items (qid, item_id): the 30 nearest items, and those that the tenth score among them leaves."""
    return f"""far AS (SELECT qid, item_id, sqrt((x - ix)::DOUBLE * (x - ix) + (y - iy)::DOUBLE * (y - iy)) AS d, {PEN} AS pen_fp FROM q, item_loc),
ordered AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, item_id) AS pos FROM far),
tenth AS (SELECT qid, score AS bound FROM (SELECT o.qid, p_fp - pen_fp AS score, row_number() OVER (PARTITION BY o.qid ORDER BY p_fp - pen_fp DESC) AS k FROM ordered o JOIN {pred} p USING (qid, item_id) WHERE pos <= 30) WHERE k = 10),
asked_items AS (SELECT qid, item_id FROM ordered LEFT JOIN tenth USING (qid) WHERE pos <= 30 OR bound IS NULL OR pen_fp <= 5000000 - bound)"""


@query("travel_pairs_predicted", _TRAVEL + f", {sql_predicted()} SELECT qid, count(*) AS asked, count(p_fp) AS predicted FROM asked_items LEFT JOIN pred USING (qid, item_id) GROUP BY qid")
def travel_pairs_predicted(spark, d):
    """For how many items of each query the early termination asks for a prediction, and how many get one."""
    q, p = _on_demand(spark, d)
    return travel.pairs_predicted(q, V.item_loc(spark, d), p)


@query("travel_items_accessed", _TRAVEL + """, seq AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY pen_fp, item_id) AS pos FROM cand),
kth AS (SELECT s.qid, s.pos, s.pen_fp, (SELECT list_sort(list(b.score), 'DESC')[10] FROM seq b WHERE b.qid = s.qid AND b.pos < s.pos) AS low FROM seq s WHERE s.pos > 10),
stop AS (SELECT qid, min(pos) AS halt FROM kth WHERE 5000000 - pen_fp <= low GROUP BY ALL)
SELECT qid, coalesce(max(halt) - 1, count(*))::BIGINT AS accessed, count(*) AS candidates FROM cand LEFT JOIN stop USING (qid) GROUP BY qid""")
def travel_items_accessed(spark, d):
    return travel.accessed(_global(spark, d)[0])


_NEAR = f"WITH {V.sql_views()}, {HOME}, w AS (SELECT qid, item_id, sqrt((x - ix)::DOUBLE * (x - ix) + (y - iy)::DOUBLE * (y - iy)) AS d FROM q, item_loc) SELECT qid, item_id, d, row_number() OVER (PARTITION BY qid ORDER BY d, item_id)::INTEGER AS pos FROM w QUALIFY pos <= "


@query("knn_order", _NEAR + "40")
def knn_order(spark, d):
    """Items in order of distance, as far as 40."""
    return travel.ring_nearest(home_queries(spark, d), V.item_loc(spark, d), 40)


@query("knn_k", _NEAR + "5")
def knn_k(spark, d):
    return travel.ring_nearest(home_queries(spark, d), V.item_loc(spark, d), 5)


_GRID = """a AS (SELECT n AS src, (n % 8) * 128 + 64 AS ax, (n // 8) * 128 + 64 AS ay FROM range(64) t(n)),
g AS (SELECT src, (iy // 128 * 8 + ix // 128)::BIGINT AS dst, sum(floor(sqrt((ax - ix)::DOUBLE * (ax - ix) + (ay - iy)::DOUBLE * (ay - iy)) * 1000 + 0.5)::BIGINT)::BIGINT AS sum_d, count(*) AS n FROM a, {items} GROUP BY ALL),
grid AS (SELECT src, dst, sum_d, n, (CASE WHEN src = dst THEN 0 ELSE floor(sum_d / n / 1000.0::DOUBLE / 1448.1546878700494 * 5.0 * 1000000 + 0.5) END)::BIGINT AS pen_fp FROM g)"""
_ALLGRID = f"WITH {V.sql_views()}, {_GRID.format(items='item_loc')}"


@query("penalty_grid", _ALLGRID + " SELECT src, dst, sum_d, n, pen_fp FROM grid")
def penalty_grid(spark, d):
    return travel.penalty_grid(V.item_loc(spark, d)).select("src", "dst", "sum_d", "n", "pen_fp")


@query("penalty_grid_ranked", _ALLGRID + " SELECT src, dst, pen_fp, row_number() OVER (PARTITION BY src ORDER BY (src <> dst)::INTEGER, pen_fp, dst)::INTEGER AS rank FROM grid")
def penalty_grid_ranked(spark, d):
    return travel.penalty_grid(V.item_loc(spark, d)).select("src", "dst", "pen_fp", "rank")


@query("grid_refresh", _ALLGRID + " SELECT src, dst, sum_d, n FROM g")
def grid_refresh(spark, d):
    items = V.item_loc(spark, d)
    new = F.pmod("item_id", F.lit(4)) == 0
    return travel.refresh_grid(travel.grid_sums(items.where(~new)), items.where(new))


@query("grid_due", _ALLGRID + " SELECT dst, count(*) AS new FROM (SELECT (iy // 128 * 8 + ix // 128)::BIGINT AS dst FROM item_loc WHERE item_id % 4 = 0) GROUP BY dst HAVING count(*) >= 2")
def grid_due(spark, d):
    """Cells whose penalties are computed anew after two new items."""
    return travel.grid_due(V.item_loc(spark, d).where("item_id % 4 = 0"), 2)


_NODES = "nodes AS (SELECT n AS node, (n % 16) * 64 + 32 AS nx, n // 16 * 64 + 32 AS ny FROM range(256) t(n))"
_ANCHORS = f"""{_NODES}, anchors AS (SELECT src, arg_min(node, (pow(nx - ((src % 8) * 128 + 64), 2) + pow(ny - (src // 8 * 128 + 64), 2)) * 1000 + node) AS node FROM nodes JOIN range(64) t(src) ON src = ny // 128 * 8 + nx // 128 GROUP BY src)"""


@query("grid_anchors", f"""WITH {V.sql_views()}, homes AS (SELECT DISTINCT uy * 1024 + ux AS node, ux AS nx, uy AS ny FROM user_loc), centre AS (SELECT n AS src, (n % 8) * 128 + 64 AS ax, (n // 8) * 128 + 64 AS ay FROM range(64) t(n))
SELECT src, node::BIGINT AS node FROM centre, homes QUALIFY row_number() OVER (PARTITION BY src ORDER BY (ny // 128 * 8 + nx // 128 = src) DESC, (nx - ax) * (nx - ax) + (ny - ay) * (ny - ay), node) = 1""")
def grid_anchors(spark, d):
    """Of the places where customers live in each cell the one nearest to its centre; of all places for a cell without any."""
    homes = V.user_loc(spark, d).select((F.col("uy").cast("long") * 1024 + F.col("ux")).alias("node"), F.col("ux").alias("nx"), F.col("uy").alias("ny")).distinct()
    return travel.grid_anchors(spark, materialize(homes))


@query("penalty_grid_road", f"""WITH RECURSIVE {V.sql_views()}, {_ANCHORS}, {sql_roads(16, 64, "SELECT node AS src FROM anchors", 60)},
item_nodes AS (SELECT item_id, (iy // 128 * 8 + ix // 128)::BIGINT AS dst, arg_min(node, (pow(nx - ix, 2) + pow(ny - iy, 2)) * 1000 + node) AS node FROM item_loc, nodes GROUP BY ALL),
s AS (SELECT a.src, dst, sum(d * 1000)::BIGINT AS sum_d, count(*) AS n FROM anchors a JOIN roads r ON r.src = a.node JOIN item_nodes t ON t.node = r.node GROUP BY ALL),
pen AS (SELECT src, dst, sum_d, n, (CASE WHEN src = dst THEN 0 ELSE floor(sum_d / n / 1000.0::DOUBLE / 4000.0 * 5.0 * 1000000 + 0.5) END)::BIGINT AS pen_fp FROM s)
SELECT src::BIGINT AS src, dst, sum_d, n, pen_fp, row_number() OVER (PARTITION BY src ORDER BY (src <> dst)::INTEGER, pen_fp, dst)::INTEGER AS rank FROM pen""")
def penalty_grid_road(spark, d):
    """Mean road distance from each cell's anchor to the items of each cell."""
    sums = travel.road_grid_sums(V.item_loc(spark, d), travel.lattice_roads(spark), travel.lattice_nodes(spark))
    return travel.rank_grid(sums, 4000.0).select("src", "dst", "sum_d", "n", "pen_fp", "rank")


_GPENS = "gp AS (SELECT qid, item_id, pen_fp FROM q JOIN grid ON src = (y // 128 * 8 + x // 128) JOIN item_loc ON dst = (iy // 128 * 8 + ix // 128))"
_GCAND = f"{_GRID.format(items='item_loc')}, {_GPENS}, gcand AS (SELECT qid, item_id, p_fp, pen_fp, p_fp - pen_fp AS score FROM pred JOIN gp USING (qid, item_id)), {sql_top('gcand', 'ganswer', 'score', _TIES)}"


def _grid_pens(spark, d, q):
    items = V.item_loc(spark, d)
    return travel.grid_penalties(q, items, travel.penalty_grid(items))


@query("travel_topk_grid", _TRAVEL + f", {_GCAND} SELECT qid, item_id, p_fp, pen_fp, score, rank::INTEGER AS rank FROM ganswer")
def travel_topk_grid(spark, d):
    p, q, _ = _global(spark, d)
    items = V.item_loc(spark, d)
    return travel.topk_threshold(travel.penalise_by_grid(p.drop("pen_fp"), q, items, travel.penalty_grid(items))).select(*_COLS)


@query("grid_error", _TRAVEL + f", {_GCAND} SELECT qid, count(*) AS items, sum(abs(cand.pen_fp - gcand.pen_fp))::BIGINT AS total_error FROM cand JOIN gcand USING (qid, item_id) GROUP BY ALL")
def grid_error(spark, d):
    """Grid against exact penalties of the predicted items."""
    p, q, _ = _global(spark, d)
    items = V.item_loc(spark, d)
    both = travel.penalise_by_grid(p.withColumnRenamed("pen_fp", "exact"), q, items, travel.penalty_grid(items))
    return both.groupBy("qid").agg(F.count(F.lit(1)).alias("items"), F.sum(F.abs(F.col("exact") - F.col("pen_fp"))).alias("total_error"))


@query("grid_topk_overlap", _TRAVEL + f", {_GCAND}, {sql_top('cand', 'answer', 'score', _TIES)} SELECT qid, count(*) AS answers, count(g.item_id) AS kept FROM answer LEFT JOIN ganswer g USING (qid, item_id) GROUP BY qid")
def grid_topk_overlap(spark, d):
    """How many of the exact answers the grid gives too."""
    p, q, _ = _global(spark, d)
    items = V.item_loc(spark, d)
    grid = travel.rank_travel(travel.penalise_by_grid(p.drop("pen_fp"), q, items, travel.penalty_grid(items))).select("qid", "item_id", F.lit(1).alias("hit"))
    return travel.rank_travel(p).join(grid, ["qid", "item_id"], "left").groupBy("qid").agg(F.count(F.lit(1)).alias("answers"), F.count("hit").alias("kept"))


# ---- 2.5 combined and continuous


@query("combined_topk", _LOCAL + f", {sql_top('cand', 'answer', 'score', _TIES)} SELECT qid, item_id, p_fp, pen_fp, score, rank::INTEGER AS rank FROM answer")
def combined_topk(spark, d):
    r, m, q = _ssp(spark, d)
    return engine.recommend(q, r, m, items=V.item_loc(spark, d)).select(*_COLS)


@query("adaptive_combined_topk", _TESTS + f", {sql_adaptive((ADAPTIVE,))}, {sql_located(cells='alive')}, {sql_pred()}, {PENALTIES}, {CANDIDATES}, {sql_top('cand', 'answer', 'score', _TIES)} SELECT qid, item_id, p_fp, pen_fp, score, rank::INTEGER AS rank FROM answer")
def adaptive_combined_topk(spark, d):
    """The whole system: local model of the maintained cell, travel penalty, early termination."""
    if got := _surveyed(spark, d):
        tests, py = got
        cells = tests.merged((ADAPTIVE,)).select("cid")
        return engine.recommend(tests.queries, V.ratings_ss(spark, d, planted=True), py, items=V.item_loc(spark, d), cells=cells, lazy=True).select(*_COLS)
    r, m, q = _ssp(spark, d)
    cells = materialize(pyramid.merge_pass(r, m, q, (ADAPTIVE,)).select("cid"))
    return engine.recommend(q, r, m, items=V.item_loc(spark, d), cells=cells, lazy=True).select(*_COLS)


def _asking(spark, d):
    """Every user at a random place."""
    q = V.random_places(V.user_loc(spark, d))
    return q.select(F.col("user_id").alias("qid"), "user_id", "x", "y", C.cell_id("x", "y", V.LEAF).alias("cid"))


_RX, _RY = V.sql_random_place("user_id")
_RANDOM = f"q AS (SELECT user_id AS qid, user_id, x, y, {V.sql_cell('x', 'y', 4)} AS cid FROM (SELECT user_id, {_RX} AS x, {_RY} AS y FROM user_loc))"
_WORK = f"""WITH {sql_model('ssp')}, {_RANDOM}, {sql_located(0, 'root')}, {sql_pred('root', 'gpred')}, {sql_located()}, {sql_pred()},
far AS (SELECT qid, item_id, sqrt((x - ix)::DOUBLE * (x - ix) + (y - iy)::DOUBLE * (y - iy)) AS d, {PEN} AS pen_fp FROM q, item_loc), ordered AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, item_id) AS pos FROM far),
t1 AS (SELECT qid, score AS bound FROM (SELECT o.qid, p_fp - pen_fp AS score, row_number() OVER (PARTITION BY o.qid ORDER BY p_fp - pen_fp DESC) AS k FROM ordered o JOIN gpred p USING (qid, item_id) WHERE pos <= 30) WHERE k = 10),
t2 AS (SELECT qid, score AS bound FROM (SELECT o.qid, p_fp - pen_fp AS score, row_number() OVER (PARTITION BY o.qid ORDER BY p_fp - pen_fp DESC) AS k FROM ordered o JOIN pred p USING (qid, item_id) WHERE pos <= 30) WHERE k = 10)
SELECT 'plain' AS method, count(*) AS predicted FROM gpred UNION ALL SELECT 'partition', count(*) FROM pred
UNION ALL SELECT 'travel', count(*) FROM ordered JOIN gpred USING (qid, item_id) LEFT JOIN t1 USING (qid) WHERE pos <= 30 OR bound IS NULL OR pen_fp <= 5000000 - bound
UNION ALL SELECT 'combined', count(*) FROM ordered JOIN pred USING (qid, item_id) LEFT JOIN t2 USING (qid) WHERE pos <= 30 OR bound IS NULL OR pen_fp <= 5000000 - bound"""


@query("snapshot_work", _WORK)
def snapshot_work(spark, d):
    """Predictions made by each method when every user asks from a random place."""
    r, m, _ = _ssp(spark, d)
    q, items = materialize(_asking(spark, d)), V.item_loc(spark, d)
    cells, one = m.select("cid").distinct(), m.where("cid = 1")
    told = lambda name, df, what: df.agg(what.cast("long").alias("predicted")).select(F.lit(name).alias("method"), "predicted")
    out = told("plain", pyramid.predict_local(pyramid.locate(q, cells, max_level=0), m, r), F.count(F.lit(1)))
    out = out.unionByName(told("partition", pyramid.predict_local(pyramid.locate(q, cells), m, r), F.count(F.lit(1))))
    out = out.unionByName(told("travel", travel.predictions_made(q, items, engine.predictor(r, one.drop("cid"), q, False)), F.sum("predicted")))
    return out.unionByName(told("combined", travel.predictions_made(q, items, engine.predictor(r, m, q, True)), F.sum("predicted")))


_MOVES = f"""mv0 AS (SELECT user_id, ts, event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events),
moves AS (SELECT user_id, ts, event_id, least(greatest(ux + (k % 10) * 6 - 27, 0), 1023)::INTEGER AS x, least(greatest(uy + (k // 10) * 6 - 27, 0), 1023)::INTEGER AS y FROM mv0 JOIN user_loc USING (user_id))"""


def _crossed(region: str) -> str:
    return f"crossed AS (SELECT *, lag(region) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM (SELECT *, {region} AS region FROM moves) QUALIFY before IS NULL OR before <> region)"


@query("cont_crossings", f"WITH {V.sql_views()}, {_MOVES}, {_crossed(V.sql_cell('x', 'y', 4))} SELECT user_id, event_id, region, before FROM crossed")
def cont_crossings(spark, d):
    return continuous.crossings(continuous.moves(spark, d), continuous.at_level(4)).select("user_id", "event_id", "region", "before")


@query("cont_grid_crossings", f"WITH {V.sql_views()}, {_MOVES}, {_crossed('(y // 128 * 8 + x // 128)::BIGINT')} SELECT user_id, event_id, region, before FROM crossed")
def cont_grid_crossings(spark, d):
    return continuous.crossings(continuous.moves(spark, d), continuous.grid_region()).select("user_id", "event_id", "region", "before")


@query("cont_updates_by_level", " UNION ALL ".join(f"(WITH {V.sql_views()}, {_MOVES}, {_crossed(V.sql_cell('x', 'y', h))} SELECT {h} AS level, count(*) AS sent, count(before) AS repeats FROM crossed)" for h in range(6)))
def cont_updates_by_level(spark, d):
    mv = continuous.moves(spark, d)
    out = None
    for h in range(6):
        one = continuous.crossings(mv, continuous.at_level(h)).agg(F.count(F.lit(1)).alias("sent"), F.count("before").alias("repeats")).select(F.lit(h).alias("level"), "sent", "repeats")
        out = one if out is None else out.unionByName(one)
    return out


_OPS = """told AS (SELECT c.user_id, ts, event_id, coalesce(items, []) AS items, coalesce(lag(items) OVER (PARTITION BY c.user_id ORDER BY ts, event_id), []) AS old FROM crossed c LEFT JOIN ans ON ans.user_id = c.user_id AND ans.region = c.region),
ops AS (SELECT user_id, event_id, 'add' AS op, unnest(list_filter(items, lambda x: NOT list_contains(old, x))) AS item_id FROM told UNION ALL SELECT user_id, event_id, 'remove', unnest(list_filter(old, lambda x: NOT list_contains(items, x))) FROM told)
SELECT * FROM ops"""


def _sql_updates(cells: str) -> str:
    """Answers of five and their differences, in the lowest of the given cells at each place."""
    return f"""{_MOVES}, placed AS (SELECT *, {V.sql_cell('x', 'y', 4)} AS leaf FROM moves), climb AS (SELECT leaf, max(leaf >> (2 * s)) AS region FROM (SELECT DISTINCT leaf FROM placed), range(0, 5) t(s) WHERE leaf >> (2 * s) IN (SELECT cid FROM {cells}) GROUP BY leaf),
regions AS (SELECT user_id, ts, event_id, region FROM placed JOIN climb USING (leaf)),
crossed AS (SELECT *, lag(region) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM regions QUALIFY before IS NULL OR before <> region),
clocated AS (SELECT DISTINCT user_id * 100000 + region AS qid, user_id, region FROM crossed), {sql_pred('clocated', 'cpred')}, {sql_top('cpred', 'canswer', k=5)},
ans AS (SELECT qid // 100000 AS user_id, qid % 100000 AS region, list(item_id) AS items FROM canswer GROUP BY ALL), {_OPS}"""


def _updates(spark, d, r, m, cells):
    crossed = materialize(continuous.crossings(continuous.climbed(continuous.moves(spark, d), cells), F.col("region")))
    return continuous.updates(crossed, continuous.region_answers(crossed, m, r, 5)).select("user_id", "event_id", "op", "item_id")


@query("cont_updates", f"WITH {sql_model('ssp')}, have AS (SELECT DISTINCT cid FROM model), {_sql_updates('have')}")
def cont_updates(spark, d):
    """Differences sent by the complete pyramid."""
    r, m, _ = _ssp(spark, d)
    return _updates(spark, d, r, m, m.select("cid").distinct())


@query("cont_updates_adaptive", _TESTS + f", {sql_adaptive((ADAPTIVE,))}, {_sql_updates('alive')}")
def cont_updates_adaptive(spark, d):
    """Differences sent when merged cells are climbed over."""
    if got := _surveyed(spark, d):
        tests, py = got
        crossed = materialize(continuous.crossings(continuous.climbed(continuous.moves(spark, d), tests.merged((ADAPTIVE,)).select("cid")), F.col("region")).select("user_id", "ts", "event_id", "region"))
        asked = py.at(packed.asking(py.pack, *packed.columns(crossed.select("user_id", "region").distinct())))
        best = asked.ask(asked.segments([{int(c): int(c) for c in set(asked.homes.cid)}]), packed.told(5), packed.TOLD)
        answers = best.groupBy("user_id", "region").agg(F.collect_list("item_id").alias("items"))
        return continuous.updates(crossed, answers).select("user_id", "event_id", "op", "item_id")
    r, m, q = _ssp(spark, d)
    return _updates(spark, d, r, m, materialize(pyramid.merge_pass(r, m, q, (ADAPTIVE,)).select("cid")))


MILES = (1, 5, 10, 20, 30, 100, 1000)
_WALK = f"""mv0 AS (SELECT user_id, ts, event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events),
sums_ AS (SELECT user_id, ts, event_id, sum((k % 3 - 1) * {continuous.STEP}) OVER w AS sx, sum((k // 3 % 3 - 1) * {continuous.STEP}) OVER w AS sy FROM mv0 WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)),
moves AS (SELECT user_id, ts, event_id, least(greatest(ux + sx, 0), 1023)::INTEGER AS x, least(greatest(uy + sy, 0), 1023)::INTEGER AS y FROM sums_ JOIN user_loc USING (user_id))"""
_CONT = f"""{_WALK}, stepped AS (SELECT *, coalesce(floor(sqrt((x - px)::DOUBLE * (x - px) + (y - py)::DOUBLE * (y - py)) * 1000 + 0.5)::BIGINT, 0) AS step
  FROM (SELECT *, lag(x) OVER w AS px, lag(y) OVER w AS py FROM moves WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))),
walked AS (SELECT *, sum(step) OVER (PARTITION BY user_id ORDER BY ts, event_id)::BIGINT AS far, {V.sql_cell('x', 'y', 4)} AS leaf FROM stepped),
lowest(method, leaf, region) AS (SELECT 'plain', leaf, 1::BIGINT FROM (SELECT DISTINCT leaf FROM walked)
  UNION ALL SELECT 'complete', leaf, max(leaf >> (2 * s)) FROM (SELECT DISTINCT leaf FROM walked), range(0, 5) t(s) WHERE leaf >> (2 * s) IN (SELECT cid FROM have) GROUP BY leaf
  UNION ALL SELECT 'adaptive', leaf, max(leaf >> (2 * s)) FROM (SELECT DISTINCT leaf FROM walked), range(0, 5) t(s) WHERE leaf >> (2 * s) IN (SELECT cid FROM alive) GROUP BY leaf),
seen AS (SELECT method, user_id, ts, event_id, far, region FROM walked JOIN lowest USING (leaf) UNION ALL SELECT 'travel', user_id, ts, event_id, far, (y // 128 * 8 + x // 128)::BIGINT FROM walked),
asked_again AS (SELECT method, far FROM (SELECT *, lag(region) OVER (PARTITION BY method, user_id ORDER BY ts, event_id) AS before FROM seen) WHERE before <> region)
SELECT method, miles::INTEGER AS miles, count(*) FILTER (WHERE far <= miles * 1000) AS answered_again FROM (SELECT DISTINCT method FROM seen) LEFT JOIN asked_again USING (method), (VALUES {', '.join(f'({x})' for x in MILES)}) t(miles) GROUP BY ALL"""


@query("continuous_work", _TESTS + f", {sql_adaptive((ADAPTIVE,))}, {_CONT}")
def continuous_work(spark, d):
    """How often each method answers again while users walk at random for so many miles: boundaries are cells, maintained cells or grid cells."""
    if got := _surveyed(spark, d):
        have = {row["cid"] for row in got[0].sizes().collect()}
        alive = {row["cid"] for row in got[0].merged((ADAPTIVE,)).collect()}
        cells = {"plain": have & {1}, "complete": have, "adaptive": alive}
        return continuous.answered_again(continuous.walked(continuous.walk(spark, d)), cells, MILES)
    r, m, q = _ssp(spark, d)
    mv = materialize(continuous.walked(continuous.walk(spark, d)))
    cells = {"plain": m.where("cid = 1").select("cid").distinct(), "complete": m.select("cid").distinct(), "adaptive": materialize(pyramid.merge_pass(r, m, q, (ADAPTIVE,)).select("cid"))}
    seen = [continuous.climbed(mv, c).withColumn("method", F.lit(name)) for name, c in cells.items()]
    seen.append(mv.withColumn("region", continuous.grid_region()).withColumn("method", F.lit("travel")))
    out = None
    for one in seen:  # four methods
        again = continuous.crossings(one, F.col("region")).where("before is not null").select("method", "far")
        counts = [F.sum(F.when(F.col("far") <= x * 1000, 1).otherwise(0)).alias(str(x)) for x in MILES]
        name = one.select("method").limit(1)
        row = name.join(again.groupBy("method").agg(*counts), "method", "left").na.fill(0)
        row = row.unpivot("method", [str(x) for x in MILES], "miles", "answered_again")
        out = row if out is None else out.unionByName(row)
    return out.select("method", F.col("miles").cast("int").alias("miles"), F.col("answered_again").cast("long").alias("answered_again"))


# ---- 2.6 measures


_KEPT = "train AS (SELECT * FROM r WHERE (user_id * 7 + item_id * 13) % 5 <> 0), held AS (SELECT user_id, item_id FROM r WHERE (user_id * 7 + item_id * 13) % 5 = 0)"


_HITS = " SELECT k, (SELECT count(*) FROM answer JOIN held ON qid = user_id AND answer.item_id = held.item_id WHERE rank <= k) AS hits FROM range(1, 11) t(k)"


def _quality_sql(view: str, level: int | None, penalty: bool) -> str:
    levels = range(5) if level else [0]
    out = f"WITH {V.sql_views(view)}, {_KEPT}, {sql_sums(levels, 'train')}, {MODEL}, {HOME}, "
    out += (sql_located(level) if level else "located AS (SELECT qid, user_id, 1 AS region FROM q)") + f", {sql_pred(rated='train')}, "
    return out + (f"{PENALTIES}, {CANDIDATES}, {sql_top('cand', 'answer', 'score', _TIES)}" if penalty else sql_top()) + _HITS


def _split_view(spark, d, view: str):
    """(training ratings, withheld pairs) of a view."""
    r = {"ssp": lambda: V.ratings_ss(spark, d, planted=True), "ss": lambda: V.ratings_ss(spark, d), "snp": lambda: V.ratings_snp(spark, d)}[view]()
    return r.where(~V.test_row()), r.where(V.test_row()).select(F.col("user_id").alias("qid"), "item_id")


def _packed_hits(spark, d, view: str, leaf: int, tops: list[int], penalty: bool):
    """(i, way, rank, n): hits of each i of the levels `tops`, by prediction (way 0) or less the penalty (1); None if the ratings are not packed."""
    r = {"ssp": lambda: V.ratings_ss(spark, d, planted=True), "ss": lambda: V.ratings_ss(spark, d), "snp": lambda: V.ratings_snp(spark, d)}[view]()
    p = packed.pack(r.withColumn("step", F.when(V.test_row(), 2).otherwise(1)), leaf)
    if p is None:
        return None
    cells, places = packed.have(p, 1), None
    at = [packed.regions(p, cells, top) for top in tops]
    py = packed.Pyramid.of(spark, p, only={c for to in at for c in to.values()}, step=1)
    if penalty:
        user, ux, uy = packed.columns(V.user_loc(spark, d).select("user_id", "ux", "uy").orderBy("user_id"))
        item, ix, iy = packed.columns(V.item_loc(spark, d).select("item_id", "ix", "iy").orderBy("item_id"))
        u, i = np.searchsorted(user, p.user), np.searchsorted(item, p.items)
        places = spark.sparkContext.broadcast((ux[u], uy[u], ix[i], iy[i]))
    return py.ask(py.segments(at), packed.hits(10, 2, places), packed.HITS).groupBy("i", "way", "rank").agg(F.sum("n").alias("n"))


def _hits(ans, held):
    return ans.join(held, ["qid", "item_id"], "left_semi").groupBy("rank").agg(F.count(F.lit(1)).alias("n"))


def quality(spark, d, view: str, level: int | None, penalty: bool):
    """Hits per k = 1 .. 10: withheld ratings whose item is among the k answers."""
    ks = spark.range(1, 11).select(F.col("id").alias("k"))
    if level and not penalty and (n := _packed_hits(spark, d, view, V.LEAF, [level], False)) is not None:
        return ks.join(n.where("way = 0"), F.col("rank") <= F.col("k"), "left").groupBy("k").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("hits"))
    train, held = _split_view(spark, d, view)
    q, train = home_queries(spark, d), materialize(train)
    m = materialize(pyramid.build_complete(train) if level else cf.build_model(cf.item_similarity(train)))
    if level:
        p = pyramid.predict_local(pyramid.locate(q, m.select("cid").distinct(), max_level=level), m, train)
    else:
        p = cf.predict(m, q.select("qid", "user_id").join(train.select("user_id", "item_id", "rating"), "user_id"))
    ans = travel.rank_travel(travel.penalise(p, q, V.item_loc(spark, d))) if penalty else cf.topk(p)
    return ks.join(_hits(ans, held), F.col("rank") <= F.col("k"), "left").groupBy("k").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("hits"))


def _register_quality():
    for name, view, level, penalty in (
        ("plain_cf", "ssp", None, False), ("partition_only", "ssp", 4, False), ("travel_only", "ssp", None, True), ("combined", "ssp", 4, True),
        ("combined_l2", "ssp", 2, True), ("natural_plain", "ss", None, False), ("natural_partition", "ss", 4, False), ("movies_plain", "snp", None, False), ("movies_partition", "snp", 3, False),
    ):
        query(f"quality_hits_{name}", _quality_sql(view, level, penalty))(lambda spark, d, v=view, lv=level, p=penalty: quality(spark, d, v, lv, p))


_register_quality()


def _by_level_sql(view: str, leaf: int, penalty: bool) -> str:
    """Hits at k = 1, 5 and 10 of the lowest cells from each level up."""
    out = f"WITH {V.sql_views(view)}, {_KEPT}, {sql_sums(range(leaf + 1), 'train')}, {MODEL}, {sql_home(leaf)}" + (f", {PENALTIES}" if penalty else "")
    parts = []
    for h in range(leaf + 1):
        out += f", {sql_located(h, f'loc{h}', leaf)}, {sql_pred(f'loc{h}', f'pred{h}', 'train')}, {sql_top(f'pred{h}', f'ans{h}')}"
        tops = [("partition", f"ans{h}")]
        if penalty:
            out += f", cand{h} AS (SELECT qid, item_id, p_fp - pen_fp AS score, pen_fp FROM pred{h} JOIN pens USING (qid, item_id)), {sql_top(f'cand{h}', f'tans{h}', 'score', _TIES)}"
            tops.append(("combined", f"tans{h}"))
        parts += [f"SELECT '{name}' AS method, {h} AS level, k, (SELECT count(*) FROM {t} a JOIN held ON qid = user_id AND a.item_id = held.item_id WHERE rank <= k) AS hits FROM (VALUES (1), (5), (10)) t(k)" for name, t in tops]
    return out + " " + " UNION ALL ".join(parts)


def _by_level(spark, d, view: str, leaf: int, penalty: bool):
    """(method, level, k, hits); level 0 is plain, or travel-only with the penalty."""
    if (n := _packed_hits(spark, d, view, leaf, list(range(leaf + 1)), penalty)) is not None:
        names = ["partition", "combined"][: 1 + penalty]
        rows = spark.createDataFrame([(name, w, h, k) for w, name in enumerate(names) for h in range(leaf + 1) for k in (1, 5, 10)], "method string, way int, level int, k int")
        found = rows.join(n, (rows.way == n.way) & (rows.level == n.i) & (n["rank"] <= rows.k), "left")
        return found.groupBy("method", "level", "k").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("hits"))
    train, held = _split_view(spark, d, view)
    q, train = home_queries(spark, d, leaf), materialize(train)
    m = materialize(pyramid.build_complete(train, leaf=leaf))
    cells, out = materialize(m.select("cid").distinct()), None
    for h in range(leaf + 1):  # over the levels
        p = materialize(pyramid.predict_local(pyramid.locate(q, cells, leaf, h), m, train))
        ways = [("partition", cf.topk(p))]
        if penalty:
            ways.append(("combined", travel.rank_travel(travel.penalise(p, q, V.item_loc(spark, d)))))
        for name, ans in ways:
            n = _hits(ans, held).agg(*[F.coalesce(F.sum(F.when(F.col("rank") <= k, F.col("n"))), F.lit(0)).cast("long").alias(str(k)) for k in (1, 5, 10)])
            n = n.unpivot([], [str(k) for k in (1, 5, 10)], "k", "hits").select(F.lit(name).alias("method"), F.lit(h).alias("level"), F.col("k").cast("int").alias("k"), "hits")
            out = n if out is None else out.unionByName(n)
    return out


@query("quality_by_level", _by_level_sql("ssp", 4, True))
def quality_by_level(spark, d):
    return _by_level(spark, d, "ssp", 4, True)


@query("quality_by_level_movies", _by_level_sql("snp", 7, False))
def quality_by_level_movies(spark, d):
    """Eight levels, as by default."""
    return _by_level(spark, d, "snp", 7, False)


def _growth_sql() -> str:
    parts = []
    for step in range(1, V.STEPS + 1):
        parts.append(f"""(WITH {sql_model('ssp', upto=step)}, {HOME}, {LOSSES}, {sql_adaptive((ADAPTIVE,))}
SELECT {step} AS step, (SELECT count(*) FROM r) AS ratings, (SELECT entries FROM size WHERE cid = 1) * 16 AS root_only, (SELECT sum(entries)::BIGINT FROM size JOIN alive USING (cid)) * 16 AS adaptive, (SELECT sum(entries)::BIGINT FROM size) * 16 AS complete)""")
    return " UNION ALL ".join(parts)


@query("storage_growth", _growth_sql())
def storage_growth(spark, d):
    """Bytes of the root alone, the adaptive and the complete pyramid while ratings come in."""
    out, whole = None, packed.pack(V.ratings_by_step(spark, d))
    for step in range(1, V.STEPS + 1) if whole else ():
        p = whole.upto(step)
        tests = packed.Surveyed(materialize(packed.Pyramid.of(spark, p).survey()), home_queries(spark, d))
        size = tests.sizes().select("cid", (F.col("entries") * 16).alias("bytes")).join(tests.merged((ADAPTIVE,)).select("cid", F.lit(1).alias("kept")), "cid", "left")
        one = size.agg(F.sum(F.when(F.col("cid") == 1, F.col("bytes"))).alias("root_only"), F.sum(F.when(F.col("kept") == 1, F.col("bytes"))).alias("adaptive"), F.sum("bytes").alias("complete"))
        one = one.select(F.lit(step).alias("step"), F.lit(len(p.item)).cast("long").alias("ratings"), "root_only", "adaptive", "complete")
        out = one if out is None else out.unionByName(one)
    if whole:
        return out
    for step in range(1, V.STEPS + 1):  # over the parts
        r = materialize(V.ratings_ss(spark, d, planted=True, upto=step))
        m, q = materialize(pyramid.build_complete(r)), home_queries(spark, d)
        alive = pyramid.merge_pass(r, m, q, (ADAPTIVE,)).select("cid")
        size = m.groupBy("cid").agg((F.count(F.lit(1)) * 16).alias("bytes")).join(alive.withColumn("kept", F.lit(1)), "cid", "left")
        one = size.agg(F.sum(F.when(F.col("cid") == 1, F.col("bytes"))).alias("root_only"), F.sum(F.when(F.col("kept") == 1, F.col("bytes"))).alias("adaptive"), F.sum("bytes").alias("complete"))
        one = one.select(F.lit(step).alias("step"), F.lit(r.count()).cast("long").alias("ratings"), "root_only", "adaptive", "complete")
        out = one if out is None else out.unionByName(one)
    return out


def _upkeep_sql() -> str:
    views = V.sql_views("ssp")
    pairs = views[views.index("raw AS"):]

    def prefix(step: int) -> str:
        """CTEs c<step> (rating, cell) and n<step> (cell, ratings) of the first parts."""
        own = pairs.replace("ON l_orderkey = o_orderkey)", f"ON l_orderkey = o_orderkey WHERE floor((l_orderkey - 1) * {V.STEPS} / (SELECT max(o_orderkey) FROM orders)) + 1 <= {step})")
        for name in ("raw", "kept", "p", "r"):
            own = own.replace(f"{name} AS (", f"{name}_{step} AS (", 1).replace(f"FROM {name} ", f"FROM {name}_{step} ")
        return f"{own}, c{step} AS (SELECT user_id, item_id, unnest({_cells()}) AS cid FROM r_{step}), n{step} AS (SELECT cid, count(*) AS n FROM c{step} GROUP BY ALL)"

    parts = []
    for step in range(1, V.STEPS + 1):
        head = f"WITH {sql_model('ssp', upto=max(1, step - 1))}, {HOME}, {LOSSES}, {sql_adaptive((ADAPTIVE,))}, maintained AS (SELECT 'root_only' AS method, 1::BIGINT AS cid UNION ALL SELECT 'adaptive', cid FROM alive UNION ALL SELECT 'complete', cid FROM have), {prefix(step)}"
        head += f", {prefix(step - 1)}" if step > 1 else ""
        old = f"LEFT JOIN n{step - 1} o USING (cid) WHERE 100 * (a.n - coalesce(o.n, 0)) >= 10 * coalesce(o.n, 0) AND a.n > coalesce(o.n, 0)" if step > 1 else ""
        head += f", due AS (SELECT cid FROM n{step} a {old}), w AS (SELECT cid, sum(n * (n - 1) / 2)::BIGINT AS pairs FROM (SELECT cid, user_id, count(*)::BIGINT AS n FROM c{step} GROUP BY ALL) GROUP BY ALL)"
        parts.append(f"({head} SELECT {step} AS step, method, count(*) AS cells, coalesce(sum(pairs), 0)::BIGINT AS pairs FROM maintained JOIN due USING (cid) JOIN w USING (cid) GROUP BY ALL)")
    return " UNION ALL ".join(parts)


def _packed_upkeep(spark, d, whole):
    q, rows, before, kept = home_queries(spark, d), [], {}, {}
    for step in range(1, V.STEPS + 1):  # over the parts
        p = whole.upto(step)
        if step < V.STEPS:
            tests = packed.Surveyed(materialize(packed.Pyramid.of(spark, p).survey()), q)
            have = {r["cid"] for r in tests.sizes().collect()}
            now = {"root_only": have & {1}, "adaptive": {r["cid"] for r in tests.merged((ADAPTIVE,)).collect()}, "complete": have}
        kept = kept or now
        cells = packed.census(p)
        due = {c: pairs for c, (n, pairs) in cells.items() if n > before.get(c, 0) and 100 * (n - before.get(c, 0)) >= 10 * before.get(c, 0)}
        for name, mine in kept.items():
            if both := [due[c] for c in mine if c in due]:
                rows.append((step, name, len(both), sum(both)))
        before, kept = {c: n for c, (n, _) in cells.items()}, now
    return spark.createDataFrame(rows, "step int, method string, cells long, pairs long")


@query("maintenance_growth", _upkeep_sql())
def maintenance_growth(spark, d):
    """Cells rebuilt and co-rated pairs read at each part of the orders, of the cells that each method kept after the part before."""
    if whole := packed.pack(V.ratings_by_step(spark, d)):
        return _packed_upkeep(spark, d, whole)
    r = {step: materialize(V.ratings_ss(spark, d, planted=True, upto=step)) for step in range(1, V.STEPS + 1)}
    out, q = None, home_queries(spark, d)
    for step in r:  # over the parts
        base = r[max(1, step - 1)]
        m = materialize(pyramid.build_complete(base))
        whole = materialize(m.select("cid").distinct())
        kept = {"root_only": whole.where("cid = 1"), "adaptive": materialize(pyramid.merge_pass(base, m, q, (ADAPTIVE,)).select("cid")), "complete": whole}
        before = (r[step - 1] if step > 1 else r[1].limit(0)).select("user_id", "item_id")
        fresh = r[step].join(before, ["user_id", "item_id"], "left_anti").select(*r[step].columns)
        known = r[step].join(before, ["user_id", "item_id"], "left_semi").select(*r[step].columns)
        for name, cells in kept.items():
            one = engine.growth_step(known, fresh, cells).select(F.lit(step).alias("step"), F.lit(name).alias("method"), "cells", "pairs")
            out = one if out is None else out.unionByName(one)
    return out


@query("locality_vs_complete", _TESTS + " SELECT a.qid, count(*) FILTER (WHERE u.item_id IS NULL) AS lost FROM ans4 a LEFT JOIN ans0 u USING (qid, item_id) GROUP BY a.qid")
def locality_vs_complete(spark, d):
    """Answers of the complete pyramid that the root lacks, by query."""
    r, m, q = _ssp(spark, d)
    lost = pyramid.locality(pyramid.recommend_partition(q, m, r, max_level=0), pyramid.recommend_partition(q, m, r), 10)
    return lost.select("qid", "lost")


@query("half_sample_overlap", f"""WITH {sql_model('ssp', [0])}, {HOME}, located AS (SELECT qid, user_id, 1 AS region FROM q), {sql_pred()}, {sql_top()},
hs AS (SELECT * FROM r WHERE (user_id * 31 + item_id * 17) % 100 < 50), hp AS (SELECT x.item_id AS item_id, y.item_id AS nbr, floor(sum(x.rating::BIGINT * y.rating)::BIGINT / sqrt((sum(x.rating::BIGINT * x.rating)::BIGINT * sum(y.rating::BIGINT * y.rating)::BIGINT)::DOUBLE) * 1000000 + 0.5)::BIGINT AS sim_fp FROM hs x JOIN hs y ON x.user_id = y.user_id AND x.item_id <> y.item_id GROUP BY ALL),
hm AS (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY sim_fp DESC, nbr) AS rk FROM hp QUALIFY rk <= 20),
hpred AS (SELECT l.qid, m.item_id, floor(sum(sim_fp * rating)::BIGINT / sum(sim_fp)::BIGINT * 1000000 + 0.5)::BIGINT AS p_fp FROM q l JOIN r ON r.user_id = l.user_id JOIN hm m ON m.nbr = r.item_id WHERE NOT EXISTS (SELECT 1 FROM r z WHERE z.user_id = l.user_id AND z.item_id = m.item_id) GROUP BY l.qid, m.item_id), {sql_top('hpred', 'hanswer')}
SELECT (SELECT count(*) FROM answer) AS answers, (SELECT count(*) FROM answer JOIN hanswer USING (qid, item_id)) AS kept""")
def half_sample_overlap(spark, d):
    r = V.ratings_ss(spark, d, planted=True)
    half = pyramid.half_sample(r.withColumn("cid", F.lit(1)), 0)
    _, p = _plain_profiles(spark, d, r)
    full = cf.topk(cf.predict(cf.build_model(cf.item_similarity(r)), p)).select("qid", "item_id")
    part = cf.topk(cf.predict(cf.build_model(cf.item_similarity(half)), p)).select("qid", "item_id", F.lit(1).alias("hit"))
    return full.join(part, ["qid", "item_id"], "left").agg(F.count(F.lit(1)).alias("answers"), F.count("hit").alias("kept"))


@query("pref_locality_top4", """WITH x AS (SELECT c_nationkey AS nation, p_type, avg(l_quantity) AS mean_q, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey JOIN part ON p_partkey = l_partkey GROUP BY ALL)
SELECT nation, p_type, round(mean_q, 6) AS mean_q, n, row_number() OVER (PARTITION BY nation ORDER BY round(mean_q, 6) DESC, p_type)::INTEGER AS rank FROM x QUALIFY rank <= 4""")
def pref_locality_top4(spark, d):
    from pyspark.sql import Window

    t = lambda n: V.table(spark, d, n)
    x = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("c_custkey") == F.col("o_custkey")).join(t("part"), F.col("p_partkey") == F.col("l_partkey"))
    g = x.groupBy(F.col("c_nationkey").alias("nation"), "p_type").agg(F.round(F.avg("l_quantity"), 6).alias("mean_q"), F.count(F.lit(1)).alias("n"))
    return g.withColumn("rank", F.row_number().over(Window.partitionBy("nation").orderBy(F.desc("mean_q"), "p_type"))).where("rank <= 4")


@query("visit_share", f"WITH {V.sql_views()}, v AS (SELECT u.nation AS home, i.nation AS visited, count(*) AS n FROM raw JOIN user_loc u USING (user_id) JOIN item_loc i USING (item_id) GROUP BY ALL) SELECT home, visited, n, 100.0::DOUBLE * n / (sum(n) OVER (PARTITION BY home))::BIGINT AS share FROM v")
def visit_share(spark, d):
    from pyspark.sql import Window

    u, i = V.user_loc(spark, d).select("user_id", F.col("nation").alias("home")), V.item_loc(spark, d).select("item_id", F.col("nation").alias("visited"))
    v = V.opinions(spark, d).join(u, "user_id").join(i, "item_id").groupBy("home", "visited").agg(F.count(F.lit(1)).alias("n"))
    return v.withColumn("share", 100.0 * F.col("n") / F.sum("n").over(Window.partitionBy("home")))


def _cdf(view, planted):
    bands = ", ".join(f"({b})" for b in (10, 50, 100, 250, 500))
    sql = f"WITH {V.sql_views(view)}, x AS (SELECT user_id, sqrt((ux - ix)::DOUBLE * (ux - ix) + (uy - iy)::DOUBLE * (uy - iy)) AS d FROM r) SELECT miles::INTEGER AS miles, count(*) FILTER (WHERE d <= miles) AS visits, count(DISTINCT CASE WHEN d <= miles THEN user_id END) AS users, count(*) AS total FROM x, (VALUES {bands}) t(miles) GROUP BY miles"

    @query("travel_locality_cdf" + ("_planted" if planted else ""), sql)
    def run(spark, d):
        r = V.ratings_ss(spark, d, planted=planted).select("user_id", D.euclid(F.col("ux"), F.col("uy"), F.col("ix"), F.col("iy")).alias("d"))
        x = r.withColumn("miles", F.explode(F.array(*[F.lit(b) for b in (10, 50, 100, 250, 500)])))
        near = F.col("d") <= F.col("miles")
        return x.groupBy("miles").agg(F.sum(near.cast("long")).alias("visits"), F.count_distinct(F.when(near, F.col("user_id"))).alias("users"), F.count(F.lit(1)).alias("total"))


_cdf("ss", False)
_cdf("ssp", True)
