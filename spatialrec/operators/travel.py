"""Travel-penalised ranking: exact and grid penalties, early stop as plan shape and in sequence.

No plan here pairs every query with every item: penalties are joined to pairs that exist, items are
found by rings of grid cells or by the cells that a radius touches.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import DIAGONAL, distance, euclid, fixed, travel_penalty
from ..sources.store import materialize
from .cf import topk

ONE = 1_000_000  # fixed-point unit
MAX_RATING = 5  # fixed value: end of the rating scale
ORDER = ("pen_fp", "item_id")


def ceiling(ratings: DataFrame, scale: float = MAX_RATING) -> float:
    """The highest rating possible; raises where the data go beyond the scale."""
    most = ratings.agg(F.max("rating")).first()[0]
    if most is not None and most > scale:
        raise ValueError(f"a rating of {most} on a scale that ends at {scale}")
    return scale


def penalise(pairs: DataFrame, queries: DataFrame, items: DataFrame, mode: str = "linear", kind: str = "euclid") -> DataFrame:
    """pairs (qid, item_id, ...) with pen_fp, from the places of both."""
    both = pairs.join(queries.select("qid", "x", "y"), "qid").join(items.select("item_id", "ix", "iy"), "item_id")
    pen = travel_penalty(distance(F.col("x"), F.col("y"), F.col("ix"), F.col("iy"), kind), mode=mode).alias("pen_fp")
    return both.select(*pairs.columns, pen)


def rec_score() -> Column:
    return F.col("p_fp") - F.col("pen_fp")


def rank_travel(candidates: DataFrame, k: int = 10) -> DataFrame:
    """Without early stop: every predicted item (qid, item_id, p_fp, pen_fp) is scored."""
    return topk(candidates.withColumn("score", rec_score()), k, "score", ORDER)


def nearest(penalties: DataFrame, k: int | None = None) -> DataFrame:
    """Items of each query in order of penalty."""
    w = Window.partitionBy("qid").orderBy("pen_fp", "item_id")
    out = penalties.withColumn("pos", F.row_number().over(w))
    return out if k is None else out.where(F.col("pos") <= k)


def lower_bound(candidates: DataFrame, k: int) -> DataFrame:
    """Per query the k-th best score of the given candidates (no row when there are fewer)."""
    w = Window.partitionBy("qid").orderBy(F.desc("score"))
    return candidates.withColumn("score", rec_score()).withColumn("_n", F.row_number().over(w)).where(F.col("_n") == k).select("qid", F.col("score").alias("bound"))


def topk_threshold(candidates: DataFrame, k: int = 10, bound: str = "global", max_rating: float = MAX_RATING) -> DataFrame:
    """Candidates that were predicted already: bound from the k nearest, then only items that can still beat it are ranked.

    candidates: (qid, item_id, p_fp, pen_fp). bound='user' uses the query's own best prediction.
    """
    low = lower_bound(nearest(candidates, k).drop("pos"), k)
    best = F.lit(int(max_rating * ONE))
    if bound == "user":
        candidates = candidates.join(candidates.groupBy("qid").agg(F.max("p_fp").alias("best")), "qid")
        best = F.col("best")
    alive = candidates.join(low, "qid", "left").where(F.col("bound").isNull() | (F.col("pen_fp") <= best - F.col("bound")))
    return topk(alive.withColumn("score", rec_score()).drop("bound", "best"), k, "score", ORDER)


Predictor = Callable[[DataFrame], DataFrame]


def probe_nearest(queries: DataFrame, items: DataFrame, predictor: Predictor, probe: int) -> tuple[DataFrame, DataFrame]:
    """(the `probe` nearest items of each query, those of them that have a prediction), with penalties."""
    near = materialize(ring_nearest(queries, items, probe).withColumn("pen_fp", travel_penalty(F.col("d"))))
    known = materialize(predictor(near.select("qid", "item_id")).join(near.select("qid", "item_id", "pen_fp"), ["qid", "item_id"]))
    return near, known


def survivors(queries: DataFrame, items: DataFrame, near: DataFrame, known: DataFrame, k: int, max_rating: float = MAX_RATING, side: int = 128) -> DataFrame:
    """(qid, item_id, pen_fp): items beyond the nearest that can still be among the k best.

    With k scores known, the k-th of them bounds the penalty, and so the radius, of all others; the cells that
    the radius touches are joined with the items' cells. Queries with fewer have no bound: all cells.
    """
    low = lower_bound(known, k)
    room = F.lit(int(max_rating * ONE)) - F.col("bound")
    last = near.groupBy("qid").agg(F.max(F.struct("d", "item_id")).alias("last"))
    q = queries.select("qid", "x", "y").join(last, "qid").join(low, "qid", "left").withColumn("room", room)
    q = q.where(F.col("room").isNull() | (F.col("room") >= 0)).withColumn("reach", F.coalesce((F.col("room") + 1) / (max_rating * ONE) * DIAGONAL, F.lit(DIAGONAL)))
    q = q.where(F.col("last.d") <= F.col("reach"))  # else the nearest were all that can be
    box = cell_box(items, side)
    if box is None:
        return near.select("qid", "item_id", "pen_fp").limit(0)
    cells = cells_between(q, [F.floor((F.col(c) + s * F.col("reach")) / side) for c in ("x", "y") for s in (-1, 1)], box)
    found = cells.join(grid_items(items, side), ["gx", "gy"]).withColumn("d", euclid(F.col("x"), F.col("y"), F.col("ix"), F.col("iy")))
    found = found.where(F.struct("d", "item_id") > F.col("last")).withColumn("pen_fp", travel_penalty(F.col("d")))
    return found.where(F.col("room").isNull() | (F.col("pen_fp") <= F.col("room"))).select("qid", "item_id", "pen_fp")


def topk_lazy(queries: DataFrame, items: DataFrame, predictor: Predictor, k: int = 10, probe: int = 30, max_rating: float = MAX_RATING) -> DataFrame:
    """Early termination in two phases, with predictions for none but the items that either phase needs.

    predictor: (qid, item_id) pairs to (qid, item_id, p_fp, support). The `probe` nearest items give a bound;
    the items within the radius that it leaves are the only others that are predicted. A predictor with
    `within` (see engine.Lists) goes from the ratings to the items in reach, so those without a prediction cost nothing.
    """
    if hasattr(predictor, "within"):
        known, late, _ = reached(queries, items, predictor, k, probe, max_rating)
    else:
        near, known = probe_nearest(queries, items, predictor, probe)
        more = materialize(survivors(queries, items, near, known, k, max_rating))
        late = predictor(more.select("qid", "item_id")).join(more, ["qid", "item_id"])
    return topk(known.unionByName(late).withColumn("score", rec_score()), k, "score", ORDER)


def reached(queries: DataFrame, items: DataFrame, predictor, k: int = 10, probe: int = 30, max_rating: float = MAX_RATING) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(predictions of the `probe` nearest items, those of further items in reach, asks): both with p_fp, support and pen_fp.

    asks: (qid, x, y, last, room), the last of the nearest items and the penalty that the bound leaves (null: no bound).
    An item is one of the nearest, or in reach, by its own distance: neither set is ever listed.
    """
    last = ring_nearest(queries, items, probe).groupBy("qid").agg(F.max(F.struct("d", "item_id")).alias("last"))
    asks = materialize(queries.select("qid", "x", "y").join(last, "qid"))
    spot = F.struct("d", "item_id")
    known = materialize(predictor.within(asks, items, spot <= F.col("last")))
    room = F.lit(int(max_rating * ONE)) - F.col("bound")
    asks = materialize(asks.join(lower_bound(known, k), "qid", "left").withColumn("room", room).drop("bound"))
    open_ = asks.where(F.col("room").isNull() | (travel_penalty(F.col("last.d")) <= F.col("room")))  # else the nearest were all that can be
    late = predictor.within(open_, items, (spot > F.col("last")) & (F.col("room").isNull() | (travel_penalty(F.col("d")) <= F.col("room"))))
    return known, late, asks


def predictions_made(queries: DataFrame, items: DataFrame, predictor, k: int = 10, probe: int = 30, max_rating: float = MAX_RATING) -> DataFrame:
    """(qid, predicted): how many predictions topk_lazy makes for each query that gets any."""
    known, late, _ = reached(queries, items, predictor, k, probe, max_rating)
    return known.select("qid").unionByName(late.select("qid")).groupBy("qid").agg(F.count(F.lit(1)).alias("predicted"))


def pairs_predicted(queries: DataFrame, items: DataFrame, predictor: Predictor, k: int = 10, probe: int = 30, max_rating: float = MAX_RATING) -> DataFrame:
    """(qid, asked, predicted): for how many items topk_lazy asks the predictor, and how many of them get a score."""
    if hasattr(predictor, "within"):
        known, late, asks = reached(queries, items, predictor, k, probe, max_rating)
        asked = count_in_reach(asks, items, probe)
        if asked is not None:
            got = known.select("qid").unionByName(late.select("qid")).groupBy("qid").agg(F.count(F.lit(1)).alias("predicted"))
            return asked.join(got, "qid", "left").select("qid", "asked", F.coalesce("predicted", F.lit(0)).cast("long").alias("predicted"))
    near, known = probe_nearest(queries, items, predictor, probe)
    more = materialize(survivors(queries, items, near, known, k, max_rating).select("qid", "item_id"))
    got = known.select("qid").unionByName(predictor(more).select("qid")).groupBy("qid").agg(F.count(F.lit(1)).alias("predicted"))
    asked = near.select("qid").unionByName(more.select("qid")).groupBy("qid").agg(F.count(F.lit(1)).alias("asked"))
    return asked.join(got, "qid", "left").select("qid", "asked", F.coalesce("predicted", F.lit(0)).cast("long").alias("predicted"))


MOST_SQUARES = 4_000_000  # places of a plane on which items are counted by running sums


def count_in_reach(asks: DataFrame, items: DataFrame, probe: int) -> DataFrame | None:
    """(qid, asked): the `probe` nearest items and those with a penalty of at most `room`, counted and not listed.

    Penalties grow with distance, so either set is the beginning of one order, and the larger one holds both. A disc is counted
    row by row from running sums of the items on each row. None where places are not whole or the plane is too large.
    """
    import numpy as np
    import pyarrow as pa

    packed = packed_items(items)
    whole = all(asks.schema[c].dataType.typeName() in ("byte", "short", "integer", "long") for c in "xy")
    if packed is None or not whole or not len(packed[0]):
        return None
    _, px, py = packed
    box = asks.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if box[0] is None or (px != np.floor(px)).any() or (py != np.floor(py)).any():
        return None
    x0, y0, wide, high = int(px.min()), int(py.min()), int(np.ptp(px)) + 1, int(np.ptp(py)) + 1
    most = max(abs(box[0] - px.max()), abs(box[1] - px.min())) ** 2 + max(abs(box[2] - py.max()), abs(box[3] - py.min())) ** 2
    if wide * high > MOST_SQUARES or most > MOST_SQUARES:
        return None
    plane = np.zeros((high, wide + 1), np.int32)
    np.add.at(plane, ((py - y0).astype(np.int64), (px - x0).astype(np.int64) + 1), 1)
    sent = asks.sparkSession.sparkContext.broadcast(np.cumsum(plane, axis=1, dtype=np.int32))
    total, probe = len(px), min(probe, len(px))

    def work(batches):
        sums = sent.value
        pens = np.floor(np.sqrt(np.arange(int(most) + 1, dtype=float)) / DIAGONAL * 5.0 * 1_000_000 + 0.5)  # as travel_penalty has them
        line = np.arange(high)
        for batch in batches:
            x, y = (batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in (1, 2))
            bound = np.array([r is not None for r in batch.column(3).to_pylist()], bool)
            room = batch.column(3).fill_null(0).to_numpy(zero_copy_only=False)
            out = np.full(len(x), total, np.int64)
            d2 = np.searchsorted(pens, room, "right") - 1  # the largest squared distance within the room; -1: none
            todo = np.flatnonzero(bound)
            for t in (todo[i : i + 512] for i in range(0, len(todo), 512)):
                left = d2[t, None] - (y[t, None] - y0 - line) ** 2
                half = np.floor(np.sqrt(np.maximum(left, 0))).astype(np.int64)
                a, b = np.clip(x[t, None] - x0 - half, 0, wide), np.clip(x[t, None] - x0 + half + 1, 0, wide)
                n = np.where(left >= 0, sums[line, b] - sums[line, a], 0).sum(axis=1)
                out[t] = np.maximum(n, probe)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out)], ["qid", "asked"])

    rows = asks.select("qid", "x", "y", F.col("room").cast("long").alias("room"))
    return rows.mapInArrow(work, f"qid {asks.schema['qid'].dataType.simpleString()}, asked long")


_WALK = "qid long, item_id long, p_fp long, pen_fp long, score long, rank int, accessed long, candidates long"


def topk_sequential(candidates: DataFrame, k: int = 10, max_rating: float = MAX_RATING) -> DataFrame:
    """Item by item in penalty order with a heap, stopping early; `accessed` counts scored items.

    Queries are dealt to tasks and streamed in order: a task holds one heap of k entries at a time.
    """
    import heapq

    import pandas as pd

    names = [x.split()[0] for x in _WALK.split(", ")]

    def walk(batches):
        now, heap, accessed, seen, stopped, out = None, [], 0, 0, False, []

        def close():
            best = sorted(heap, key=lambda e: (-e[0], -e[1]))
            out.extend((now, e[2], e[3], e[4], e[0], r + 1, accessed, seen) for r, e in enumerate(best))

        for batch in batches:
            for qid, item, p, pen in batch[["qid", "item_id", "p_fp", "pen_fp"]].itertuples(index=False):
                if qid != now:
                    if now is not None:
                        close()
                    now, heap, accessed, seen, stopped = qid, [], 0, 0, False
                seen += 1
                stopped = stopped or len(heap) == k and max_rating * ONE - pen <= heap[0][0]
                if stopped:
                    continue
                accessed += 1
                entry = (p - pen, -seen, item, p, pen)  # least valuable first: low score, then late in penalty order
                if len(heap) < k:
                    heapq.heappush(heap, entry)
                elif p - pen > heap[0][0]:
                    heapq.heapreplace(heap, entry)
            yield pd.DataFrame(out, columns=names)
            out = []
        if now is not None:
            close()
        yield pd.DataFrame(out, columns=names)

    rows = candidates.select("qid", "item_id", "p_fp", "pen_fp").repartition("qid").sortWithinPartitions("qid", "pen_fp", "item_id")
    return rows.mapInPandas(walk, _WALK)


def accessed(candidates: DataFrame, k: int = 10) -> DataFrame:
    """How many items the sequential search scores, of how many candidates."""
    return topk_sequential(candidates, k).where("rank = 1").select("qid", "accessed", "candidates")


# ---- items near a place


def grid_items(items: DataFrame, side: int) -> DataFrame:
    return items.select("item_id", "ix", "iy", F.floor(F.col("ix") / side).alias("gx"), F.floor(F.col("iy") / side).alias("gy"))


def cell_box(items: DataFrame, side: int) -> tuple[int, int, int, int] | None:
    """First and last column and row of cells that hold items."""
    box = grid_items(items, side).agg(F.min("gx"), F.max("gx"), F.min("gy"), F.max("gy")).first()
    return None if box[0] is None else tuple(map(int, box))


def cells_between(rows: DataFrame, edge: list[Column], box: tuple[int, int, int, int]) -> DataFrame:
    """rows x the cells (gx, gy) from edge (x from, x to, y from, y to), within the box."""
    x0, x1, y0, y1 = (f(e, F.lit(b)) for f, e, b in zip((F.greatest, F.least) * 2, edge, box))
    span = lambda a, b: F.when(a <= b, F.sequence(a, b)).otherwise(F.array().cast("array<bigint>"))
    return rows.withColumn("gx", F.explode(span(x0, x1))).withColumn("gy", F.explode(span(y0, y1)))


def within(places: DataFrame, x: int, y: int, radius: float, xs: str = "ux", ys: str = "uy") -> DataFrame:
    """Places at most radius away: the square around the circle first, which a scan can push down, then the exact test."""
    near = places.where(F.col(xs).between(int(x - radius) - 1, int(x + radius) + 1) & F.col(ys).between(int(y - radius) - 1, int(y + radius) + 1))
    return near.where(euclid(F.col(xs), F.col(ys), F.lit(x), F.lit(y)) <= radius)


MOST_PACKED = 2_000_000  # bound of the broadcast places of items; more of them are met by joins of rings


def packed_items(items: DataFrame, most: int = MOST_PACKED):
    """(item_id, ix, iy) of the items with a place as arrays, or None when there are more than `most`."""
    rows = items.select(F.col("item_id").cast("long"), F.col("ix").cast("double"), F.col("iy").cast("double")).where("ix IS NOT NULL AND iy IS NOT NULL").limit(most + 1).toPandas()
    return None if len(rows) > most else tuple(rows[c].to_numpy() for c in ("item_id", "ix", "iy"))


def packed_nearest(queries: DataFrame, packed, k: int) -> DataFrame:
    """ring_nearest over packed items: rings of cells that hold about k / 2 items, inside each task; no candidate is exchanged."""
    import numpy as np
    import pyarrow as pa

    item, px, py = packed
    x0, y0 = px.min(), py.min()
    wide, high = px.max() - x0 + 1, py.max() - y0 + 1
    step = max((wide * high / len(item) * max(k, 2) / 2) ** 0.5, wide / 4096, high / 4096)
    nx, ny = int(wide // step) + 1, int(high // step) + 1
    cell = ((py - y0) // step).astype(np.int64) * nx + ((px - x0) // step).astype(np.int64)
    order = np.lexsort((item, cell))
    start = np.searchsorted(cell[order], np.arange(nx * ny + 1))
    place = np.empty(len(item), np.int64)
    place[np.argsort(item, kind="stable")] = np.arange(len(item))  # of each item by its id
    whole_units = bool((px == np.floor(px)).all() and (py == np.floor(py)).all())
    bits = max(len(item) - 1, 1).bit_length()
    sc = queries.sparkSession.sparkContext
    sent = sc.broadcast((item[order], px[order], py[order], start, place[order], np.sort(item)))

    def expand(first, count):
        """first[i] .. first[i] + count[i] - 1 one after the other, and the i of each."""
        of = np.repeat(np.arange(len(count)), count)
        return np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count) + first[of], of

    def search(x, y):
        """Rows (query, item_id, d, pos), as arrays."""
        ids, ax, ay, start, place, by_id = sent.value
        whole_places = whole_units and bool((x == np.floor(x)).all() and (y == np.floor(y)).all())
        gx, gy = np.floor((x - x0) / step).astype(np.int64), np.floor((y - y0) / step).astype(np.int64)
        todo, r = np.arange(len(x)), 1
        while len(todo):
            tx, ty = gx[todo], gy[todo]
            left, right = np.maximum(tx - r, 0), np.minimum(tx + r, nx - 1)
            low, up = np.maximum(ty - r, 0), np.minimum(ty + r, ny - 1)
            line, of = expand(low, np.where(left <= right, np.maximum(up - low + 1, 0), 0))
            a, b = start[line * nx + left[of]], start[line * nx + right[of] + 1]
            many = np.bincount(of, b - a, len(todo)).astype(np.int64)
            part = np.cumsum(many) // 2_000_000  # so many candidates at a time
            rest = []
            ends = np.append(np.flatnonzero(part[1:] > part[:-1]) + 1, len(todo))
            for i, j in zip(np.append(0, ends[:-1]), ends):
                own = slice(*np.searchsorted(of, [i, j]))
                at, run = expand(a[own], (b - a)[own])
                q = of[own][run]
                d2 = (x[todo[q]] - ax[at]) ** 2 + (y[todo[q]] - ay[at]) ** 2
                far = int(d2.max(initial=0)).bit_length()
                if whole_places and far + bits <= 48:  # query, squared distance and item in one number
                    key = np.sort(((q - i) << (far + bits)) | (d2.astype(np.int64) << bits) | place[at])
                    q, d = (key >> (far + bits)) + i, np.sqrt(((key >> bits) & ((1 << far) - 1)).astype(float))
                    found = by_id[key & ((1 << bits) - 1)]
                else:
                    d = np.sqrt(d2)
                    by = np.lexsort((ids[at], d, q))
                    found, q, d = ids[at[by]], q[by], d[by]
                pos = np.arange(len(q)) - np.searchsorted(q, q) + 1
                kth = np.full(j - i, np.inf)
                kth[q[pos == k] - i] = d[pos == k]
                t = todo[i:j]
                inner = np.minimum.reduce([x[t] - (x0 + (gx[t] - r) * step), x0 + (gx[t] + r + 1) * step - x[t], y[t] - (y0 + (gy[t] - r) * step), y0 + (gy[t] + r + 1) * step - y[t]])
                whole = (gx[t] - r <= 0) & (gx[t] + r >= nx - 1) & (gy[t] - r <= 0) & (gy[t] + r >= ny - 1)
                sure = whole | (kth < inner - 1e-6 * step)
                keep = sure[q - i] & (pos <= k)
                yield todo[q[keep]], found[keep], d[keep], pos[keep]
                rest.append(t[~sure])
            todo, r = np.concatenate(rest), 2 * r + 1

    def work(batches):
        for batch in batches:
            qid = batch.column(0)
            for lo in range(0, batch.num_rows, 4096):
                x, y = (batch.column(c)[lo : lo + 4096].to_numpy(zero_copy_only=False) for c in (1, 2))
                for q, i, d, pos in search(x, y):
                    yield pa.RecordBatch.from_arrays([qid.take(pa.array(lo + q)), pa.array(i), pa.array(d), pa.array(pos.astype(np.int32))], ["qid", "item_id", "d", "pos"])

    asked = queries.select("qid", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")).where("x IS NOT NULL AND y IS NOT NULL")
    return asked.repartition(4 * sc.defaultParallelism, "qid").mapInArrow(work, f"qid {queries.schema['qid'].dataType.simpleString()}, item_id long, d double, pos int")


def ring_nearest(queries: DataFrame, items: DataFrame, k: int, side: int = 128, most: int = MOST_PACKED) -> DataFrame:
    """Exact k nearest (qid, item_id, d, pos) by growing rings of grid cells.

    Each round meets a ring wider than what there was, and keeps k items of a query. A query is
    settled once its k-th distance is within what its rings must contain, or when they hold all cells with
    items; so the rounds end by themselves, after the logarithm of the extent. Up to `most` items are packed and
    searched in the tasks that hold the queries; more of them go through joins. Both are exact.
    """
    packed = packed_items(items, most)
    if packed is not None and len(packed[0]):
        return packed_nearest(queries, packed, k)
    box = cell_box(items, side)
    empty = queries.select("qid", F.lit(None).cast("long").alias("item_id"), F.lit(0.0).alias("d"), F.lit(0).alias("pos")).limit(0)
    if box is None:
        return empty
    place = ("qid", "x", "y", "qx", "qy")
    todo = queries.select("qid", "x", "y", F.floor(F.col("x") / side).alias("qx"), F.floor(F.col("y") / side).alias("qy"))
    grid, held, done, before, r = grid_items(items, side), None, None, -1, 1
    best = Window.partitionBy("qid").orderBy("d", "item_id")
    while True:
        edge = [F.col(c) + s * r for c in ("qx", "qy") for s in (-1, 1)]
        ring = cells_between(todo, edge, box).where(F.greatest(F.abs(F.col("gx") - F.col("qx")), F.abs(F.col("gy") - F.col("qy"))) > before)
        near = ring.join(grid, ["gx", "gy"]).select(*place, "item_id", euclid(F.col("x"), F.col("y"), F.col("ix"), F.col("iy")).alias("d"))
        near = (near if held is None else near.unionByName(held)).withColumn("pos", F.row_number().over(best)).where(F.col("pos") <= k)
        inner = F.least(*[s * (F.col(c) - (F.col(q) + (r + 1 if s < 0 else -r)) * side) for c, q in (("x", "qx"), ("y", "qy")) for s in (-1, 1)])
        whole = (edge[0] <= box[0]) & (edge[1] >= box[1]) & (edge[2] <= box[2]) & (edge[3] >= box[3])
        kth = F.max(F.when(F.col("pos") == k, F.col("d"))).over(Window.partitionBy("qid"))
        near = materialize(near.withColumn("sure", whole | F.coalesce(kth < inner, F.lit(False))))
        settled = near.where("sure").select("qid", "item_id", "d", "pos")
        done = settled if done is None else done.unionByName(settled)
        held = near.where("not sure").select(*place, "item_id", "d")
        todo = materialize(todo.join(settled.select("qid").distinct(), "qid", "left_anti"))
        if todo.isEmpty():
            return done
        before, r = r, 2 * r + 1


# ---- penalty grid


def penalty_grid(items: DataFrame, side: int = 8, size: int = 1024) -> DataFrame:
    """(src, dst, mean_fp, pen_fp, rank): mean distance from each anchor to the items of each cell.

    Distances are averaged as whole thousandths; the source cell itself has penalty 0 and comes
    first; cells without items have no row. `sum_d` and `n` stay, so that new items can be added.
    """
    return rank_grid(grid_sums(items, side, size))


def grid_cell(x: str, y: str, side: int, size: int) -> Column:
    step = size // side
    return F.floor(F.col(y) / step) * side + F.floor(F.col(x) / step)


def grid_sums(items: DataFrame, side: int = 8, size: int = 1024) -> DataFrame:
    """(src, dst, sum_d, n): each item meets the side * side anchors, and is summed up before any exchange."""
    step = size // side
    placed = items.select("ix", "iy", grid_cell("ix", "iy", side, size).alias("dst")).withColumn("src", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(side * side - 1).cast("long"))))
    ax, ay = F.pmod("src", F.lit(side)) * step + step // 2, F.floor(F.col("src") / side) * step + step // 2
    d = fixed(euclid(ax, ay, F.col("ix"), F.col("iy")), 1000)
    return placed.groupBy("src", "dst").agg(F.sum(d).alias("sum_d"), F.count(F.lit(1)).alias("n"))


def rank_grid(sums: DataFrame, d_max: float = DIAGONAL) -> DataFrame:
    pen = F.when(F.col("src") == F.col("dst"), F.lit(0)).otherwise(travel_penalty(F.col("sum_d") / F.col("n") / 1000.0, d_max)).cast("long")
    w = Window.partitionBy("src").orderBy((F.col("src") != F.col("dst")).cast("int"), "pen_fp", "dst")
    return sums.withColumn("pen_fp", pen).withColumn("rank", F.row_number().over(w))


def grid_due(new_items: DataFrame, least: int = 1, side: int = 8, size: int = 1024) -> DataFrame:
    """(dst, new): cells that got at least `least` new items since their penalties were computed."""
    return new_items.groupBy(grid_cell("ix", "iy", side, size).alias("dst")).agg(F.count(F.lit(1)).alias("new")).where(F.col("new") >= least)


def refresh_grid(sums: DataFrame, new_items: DataFrame, side: int = 8, least: int = 1, size: int = 1024) -> DataFrame:
    """Sums after new items: only destination cells that are due change, all other rows stay as they are."""
    due = materialize(grid_due(new_items, least, side, size).select("dst"))
    mine = new_items.withColumn("dst", grid_cell("ix", "iy", side, size)).join(due, "dst", "left_semi")
    changed = sums.join(due, "dst", "left_semi").select("src", "dst", "sum_d", "n").unionByName(grid_sums(mine, side, size))
    changed = changed.groupBy("src", "dst").agg(F.sum("sum_d").alias("sum_d"), F.sum("n").alias("n"))
    return sums.select("src", "dst", "sum_d", "n").join(due, "dst", "left_anti").unionByName(changed)


def grid_penalties(queries: DataFrame, items: DataFrame, grid: DataFrame, side: int = 8, size: int = 1024) -> DataFrame:
    """(qid, item_id, pen_fp) of every item through the grid: no distances at query time."""
    q = queries.select("qid", grid_cell("x", "y", side, size).alias("src"))
    i = items.select("item_id", grid_cell("ix", "iy", side, size).alias("dst"))
    return q.join(grid.select("src", "dst", "pen_fp"), "src").join(i, "dst").select("qid", "item_id", "pen_fp")


def penalise_by_grid(pairs: DataFrame, queries: DataFrame, items: DataFrame, grid: DataFrame, side: int = 8, size: int = 1024) -> DataFrame:
    """pairs (qid, item_id, ...) with the penalty of their cells."""
    both = pairs.join(queries.select("qid", grid_cell("x", "y", side, size).alias("src")), "qid").join(items.select("item_id", grid_cell("ix", "iy", side, size).alias("dst")), "item_id")
    return both.join(grid.select("src", "dst", "pen_fp"), ["src", "dst"]).select(*pairs.columns, "pen_fp")


# ---- roads


def nation_roads(spark) -> DataFrame:
    """25 block centres with edges to the right and upper neighbour, both ways, integer weights."""
    return lattice_roads(spark, 5, 205)


def lattice_roads(spark, side: int = 16, step: int = 64) -> DataFrame:
    """(a, b, w): side * side nodes with edges to the right and upper neighbour, both ways, integer weights."""
    n = spark.range(side * side).select(F.col("id").alias("a"))
    right = n.where(F.pmod("a", F.lit(side)) < side - 1).select("a", (F.col("a") + 1).alias("b"))
    up = n.where(F.col("a") < side * (side - 1)).select("a", (F.col("a") + side).alias("b"))
    # fixed values: the hash of the fixture definition
    one = right.unionByName(up).withColumn("w", step * (1 + F.pmod(F.shiftright(F.pmod(F.pmod(F.col("a") * 100 + F.col("b"), F.lit(2147483648)) * F.lit(2654435761), F.lit(4294967296)), 7), F.lit(3))))
    return one.unionByName(one.select(F.col("b").alias("a"), F.col("a").alias("b"), "w"))


def traffic_roads(load: DataFrame, side: int, step: int) -> DataFrame:
    """(a, b, w): both ways between neighbouring squares of a plane of side * side that have a row (n, orders); the weight follows the orders at both ends."""
    a, b = load.toDF("a", "na"), load.toDF("b", "nb")
    to = F.explode(F.when(F.pmod("a", F.lit(side)) < side - 1, F.array(F.col("a") + 1, F.col("a") + side)).otherwise(F.array(F.col("a") + side)))
    one = a.withColumn("b", to).join(b, "b").select("a", "b", (step * (1 + (F.col("na") + F.col("nb")) % 3)).alias("w"))
    return one.unionByName(one.select(F.col("b").alias("a"), F.col("a").alias("b"), "w"))


def lattice_nodes(spark, side: int = 16, step: int = 64) -> DataFrame:
    """(node, nx, ny) of the lattice: the middle of each of its squares."""
    return spark.range(side * side).select(F.col("id").alias("node"), (F.pmod("id", F.lit(side)) * step + step // 2).cast("int").alias("nx"), (F.floor(F.col("id") / side) * step + step // 2).cast("int").alias("ny"))


MOST_EDGES = 1_000_000  # bound of the broadcast edge list; larger graphs are relaxed by joins


def network_distance(edges: DataFrame, sources: DataFrame, most_edges: int = MOST_EDGES) -> DataFrame:
    """(src, node, d): shortest paths from each source over edges of weight 0 or more.

    Up to most_edges edges are broadcast as arrays and each source is a Dijkstra search of its own; a larger graph
    goes through relax_distance. Both are exact.
    """
    import numpy as np
    import pandas as pd

    rows = edges.select(F.col("a").cast("long"), F.col("b").cast("long"), F.col("w").cast("long")).limit(most_edges + 1).toPandas()
    if len(rows) > most_edges:
        return relax_distance(edges, sources)
    if len(rows) and rows["w"].min() < 0:
        raise ValueError("edges of negative weight")
    rows = rows.sort_values("a", kind="stable")
    sent = edges.sparkSession.sparkContext.broadcast((rows["a"].to_numpy(), rows["b"].to_numpy(), rows["w"].to_numpy()))

    def walk(batches):
        import heapq

        a, b, w = sent.value
        for batch in batches:
            for src in batch["src"].tolist():
                best, heap = {}, [(0, src)]
                while heap:
                    d, at = heapq.heappop(heap)
                    if at not in best:
                        best[at] = d
                        lo, hi = np.searchsorted(a, [at, at + 1])
                        for nxt, far in zip(b[lo:hi].tolist(), w[lo:hi].tolist()):
                            if nxt not in best:
                                heapq.heappush(heap, (d + far, nxt))
                yield pd.DataFrame({"src": src, "node": list(best), "d": list(best.values())})

    return sources.select(F.col("src").cast("long").alias("src")).distinct().repartition("src").mapInPandas(walk, "src long, node long, d long")


def relax_distance(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """The same for road graphs of any size: what got nearer in a round is relaxed in the next, until nothing does.

    With weights of 0 or more the rounds end by themselves, after as many as the longest shortest path has edges.
    """
    edges = materialize(edges.groupBy("a", "b").agg(F.min("w").cast("long").alias("w")))
    if not edges.where("w < 0").isEmpty():
        raise ValueError("edges of negative weight")
    known = front = materialize(sources.select(F.col("src").cast("long").alias("src"), F.col("src").cast("long").alias("node"), F.lit(0).cast("long").alias("d")).distinct())
    while not front.isEmpty():
        step = front.join(edges, front["node"] == edges["a"]).select("src", F.col("b").alias("node"), (F.col("d") + F.col("w")).alias("d"))
        step = step.groupBy("src", "node").agg(F.min("d").alias("new"))
        both = materialize(known.join(step, ["src", "node"], "full").withColumn("nearer", F.col("new").isNotNull() & (F.col("d").isNull() | (F.col("new") < F.col("d")))))
        known = both.select("src", "node", F.when(F.col("nearer"), F.col("new")).otherwise(F.col("d")).alias("d"))
        front = both.where("nearer").select("src", "node", F.col("new").alias("d"))
    return known


def nearest_node(places: DataFrame, nodes: DataFrame, key: str, x: str, y: str, side: int = 128) -> DataFrame:
    """(key, node): the road node nearest to each place."""
    q = places.select(F.col(key).alias("qid"), F.col(x).alias("x"), F.col(y).alias("y"))
    i = nodes.select(F.col("node").alias("item_id"), F.col("nx").alias("ix"), F.col("ny").alias("iy"))
    return ring_nearest(q, i, 1, side).select(F.col("qid").alias(key), F.col("item_id").alias("node"))


def grid_anchors(spark, nodes: DataFrame, side: int = 8, size: int = 1024) -> DataFrame:
    """(src, node): of the road nodes inside a cell the one nearest to its centre; of a cell without any, the nearest of all."""
    step = size // side
    centre = spark.range(side * side).select(F.col("id").alias("src"), (F.pmod("id", F.lit(side)) * step + step // 2).alias("ax"), (F.floor(F.col("id") / side) * step + step // 2).alias("ay"))
    inside = nodes.withColumn("src", grid_cell("nx", "ny", side, size)).join(centre, "src")
    inside = inside.groupBy("src").agg(F.min_by("node", F.struct(euclid(F.col("nx"), F.col("ny"), F.col("ax"), F.col("ay")), F.col("node"))).alias("own"))
    bare = centre.join(inside, "src", "left_anti")
    return inside.select("src", F.col("own").alias("node")).unionByName(nearest_node(bare, nodes, "src", "ax", "ay", step))


def road_grid_sums(items: DataFrame, edges: DataFrame, nodes: DataFrame, side: int = 8, size: int = 1024) -> DataFrame:
    """(src, dst, sum_d, n): road distances from the anchor of each cell to the items of each cell, in thousandths.

    Items count at the node nearest to them, first added up by (node, cell): paths meet those few rows, not the items.
    """
    spark = items.sparkSession
    anchors = materialize(grid_anchors(spark, nodes, side, size))
    paths = network_distance(edges, anchors.select(F.col("node").alias("src")))
    at = items.select("item_id", grid_cell("ix", "iy", side, size).alias("dst")).join(nearest_node(items, nodes, "item_id", "ix", "iy"), "item_id")
    held = at.groupBy("node", "dst").agg(F.count(F.lit(1)).alias("n"))
    far = paths.select(F.col("src").alias("from"), "node", "d").join(held, "node").groupBy("from", "dst").agg(F.sum(F.col("d") * F.col("n") * 1000).alias("sum_d"), F.sum("n").alias("n"))
    return far.join(anchors.withColumnRenamed("node", "from"), "from").select("src", "dst", "sum_d", "n")
