"""The pyramid on packed ratings: models and answers of a cell are found inside one task, and only counts or answers leave it.

Ratings lie in arrays in order of their finest cell, so every cell of every level is one range of them. They go to the
tasks by broadcast up to a checked number (PACKED); more are joined and exchanged as in `pyramid`. A cell of at
most `LIMIT` ratings is solved with all cells below it in one task. The lists of larger cells, few and near the root, are
made by ranges of items and sent to the tasks. Sums are the exact whole numbers of `cf`, so results are the same.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cells import ancestors, parent
from ..functions.distance import DIAGONAL
from ..sources.store import materialize
from ..sources.views import LEAF, with_leaf
from . import pyramid, travel
from .cf import ragged
from .travel import MAX_RATING

PACKED = 40_000_000  # ratings that are sent to the tasks, some 5 bytes each
LIMIT = 500_000  # ratings of a cell that is solved with all cells below it in one task
EVENTS = 1 << 20  # co-ratings that are sorted at once
SIM = 20  # bits of a similarity in fixed point
FP = 1_000_000


@dataclass
class Pack:
    """Ratings by group: one user in one finest cell. Entries of a group are in order of the item (and step)."""

    items: np.ndarray  # ids; an entry holds the place of its id
    item: np.ndarray
    rating: np.ndarray
    cid: np.ndarray  # of each group, in order
    user: np.ndarray
    start: np.ndarray
    leaf: int
    step: np.ndarray | None = None

    def groups(self, cid: int) -> tuple[int, int]:
        """The range of groups of a cell of any level."""
        s = 2 * self.leaf - (int(cid).bit_length() - 1)
        return tuple(int(g) for g in np.searchsorted(self.cid, [cid << s, (cid + 1) << s]))

    def size(self, cid: int) -> int:
        a, b = self.groups(cid)
        return int(self.start[b] - self.start[a])

    def upto(self, step: int) -> Pack:
        """The highest rating of each pair in the first steps."""
        keep = np.flatnonzero(self.step <= step)
        group = np.searchsorted(self.start, keep, "right") - 1
        first = _firsts(group * np.int64(len(self.items)) + self.item[keep])
        rating = np.maximum.reduceat(self.rating[keep], first) if len(first) else self.rating[:0]
        size = np.bincount(group[first], minlength=len(self.user))
        there = size > 0
        return Pack(self.items, self.item[keep][first], rating, self.cid[there], self.user[there], _starts(size[there]), self.leaf)

    def by_user(self) -> Pack:
        """The groups in order of their users, where one has several."""
        order = np.argsort(self.user, kind="stable")
        at, size = ragged(self.start[order], np.diff(self.start)[order])
        users, n = np.unique(self.user, return_inverse=True)
        user = np.repeat(n[order], size)
        at = at[np.lexsort((self.item[at], user))]
        return Pack(self.items, self.item[at], self.rating[at], np.zeros(len(users), np.int64), users, _starts(np.bincount(user, minlength=len(users))), self.leaf)

    def part(self, a: int, b: int, step: int | None = None) -> Pack:
        """The groups a to b; step: only entries of that step, and all groups."""
        x, y = int(self.start[a]), int(self.start[b])
        item, rating, start = self.item[x:y], self.rating[x:y], self.start[a : b + 1] - x
        if step is not None:
            keep = self.step[x:y] == step
            item, rating, start = item[keep], rating[keep], _starts(keep)[start]
        return Pack(self.items, item, rating, self.cid[a:b], self.user[a:b], start, self.leaf)

    def joined(self, cells: tuple[int, ...]) -> Pack:
        """The ratings of several cells, in the order given."""
        parts = [self.part(*self.groups(c)) for c in cells]
        if len(parts) == 1:
            return parts[0]
        item, rating, cid, user = (np.concatenate([getattr(x, c) for x in parts]) for c in ("item", "rating", "cid", "user"))
        return Pack(self.items, item, rating, cid, user, _starts(np.concatenate([np.diff(x.start) for x in parts])), self.leaf)

    def half(self, threshold: int, percent: int = 50) -> Pack:
        """Half of more than `threshold` ratings, by the rule of pyramid.half_sample; all groups stay."""
        if len(self.item) <= threshold:
            return self
        keep = (np.repeat(self.user, np.diff(self.start)) * 31 + self.items[self.item] * 17) % 100 < percent
        return Pack(self.items, self.item[keep], self.rating[keep], self.cid, self.user, _starts(keep)[self.start], self.leaf)


def _starts(size: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(size)]).astype(np.int64)


def _firsts(key: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin."""
    return np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)


def _bits(most: int) -> int:
    return max(1, int(most).bit_length())


# ---- packing


def _blocks(step: bool):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)) if (batches := [b for b in batches if b.num_rows]) else None
        if table is None:
            return
        col = {n: table.column(n).to_numpy() for n in table.column_names}
        keys = [col["step"]] if step else []
        order = np.lexsort((*keys, col["item_id"], col["user_id"], col["cid"]))
        cid, user, item = col["cid"][order], col["user_id"][order], col["item_id"][order]
        first = np.flatnonzero(np.concatenate([[True], (cid[1:] != cid[:-1]) | (user[1:] != user[:-1])]))
        size = np.diff(np.append(first, len(cid)))
        rating = col["rating"][order]
        few = np.clip(rating, -128, 127).astype(np.int8)
        parts = [cid[first], user[first], size.astype(np.int64), item, few, col["step"][order].astype(np.int16) if step else np.zeros(0, np.int16)]
        yield pa.RecordBatch.from_arrays(
            [pa.array([len(item)]), pa.array([int(rating.min())]), pa.array([int(rating.max())]), pa.array([np.unique(item).tobytes()], pa.binary()), *[pa.array([p.tobytes()], pa.binary()) for p in parts[:3]], pa.array([_narrow(item).tobytes()], pa.binary()), *[pa.array([p.tobytes()], pa.binary()) for p in parts[4:]]],
            ["n", "least", "most", "ids", "cid", "user", "size", "item", "rating", "step"],
        )

    return work


def _narrow(item: np.ndarray) -> np.ndarray:
    return item.astype(np.int32) if -(2**31) <= item.min() and item.max() < 2**31 else item


def pack(ratings: DataFrame, leaf: int = LEAF, most: int | None = None) -> Pack | None:
    """Located ratings (user_id, item_id, rating, cid or ux and uy, perhaps step) in arrays; None if they are more than `most` or not small whole numbers from 1 up."""
    most = PACKED if most is None else most
    df, step = ratings if "cid" in ratings.columns else with_leaf(ratings, leaf), "step" in ratings.columns
    df = df.select(*[F.col(c).cast("long").alias(c) for c in ("cid", "user_id", "item_id")], F.col("rating").cast("int").alias("rating"), *[F.col(c).cast("int") for c in ("step",) if step])
    df = df.repartition(F.pmod(F.xxhash64("user_id"), F.lit(256)), F.col("cid"))
    kept = materialize(df.mapInArrow(_blocks(step), "n long, least long, most long, ids binary, cid binary, user binary, size binary, item binary, rating binary, step binary"))
    total = kept.agg(F.sum("n").alias("n"), F.min("least").alias("least"), F.max("most").alias("most")).first()
    if total["n"] is None or total["n"] > most or total["least"] < 1 or total["most"] > 127:
        return None
    blocks = list(kept.drop("least", "most", "ids").toLocalIterator())
    item_of = lambda b: np.frombuffer(b["item"], np.int32 if len(b["item"]) == 4 * b["n"] else np.int64)
    items = np.zeros(0, np.int64)
    for b in kept.select("ids").toLocalIterator():
        items = np.union1d(items, np.frombuffer(b["ids"], np.int64))
    if 2 * (_bits(len(items)) + _bits(total["most"])) > 62 or _bits(len(items)) + SIM + _bits(total["most"] * FP) > 60:
        return None
    whole = {c: np.concatenate([np.frombuffer(b[c], np.int64) for b in blocks]) for c in ("cid", "user", "size")}
    order = np.lexsort((whole["user"], whole["cid"]))
    start = _starts(whole["size"][order])
    to = np.empty(len(order), np.int64)
    to[order] = start[:-1]
    item, rating, steps, g = np.empty(total["n"], np.int32), np.empty(total["n"], np.int8), np.empty(total["n"] if step else 0, np.int16), 0
    blocks.reverse()
    while blocks:
        b = blocks.pop()
        n = len(b["size"]) // 8
        at, _ = ragged(to[g : g + n], whole["size"][g : g + n])
        item[at], rating[at] = np.searchsorted(items, item_of(b)), np.frombuffer(b["rating"], np.int8)
        if step:
            steps[at] = np.frombuffer(b["step"], np.int16)
        g += n
    return Pack(items, item, rating, whole["cid"][order], whole["user"][order], start, leaf, steps if step else None)


# ---- the lists of a cell


@dataclass
class Model:
    """Lists by neighbour: entry i says that nbr[i] stands in the list of item[i]."""

    nbr: np.ndarray
    item: np.ndarray
    sim: np.ndarray

    @staticmethod
    def of(item: np.ndarray, nbr: np.ndarray, sim: np.ndarray) -> Model:
        order = np.argsort(nbr, kind="stable")
        return Model(nbr[order].astype(np.int32), item[order].astype(np.int32), sim[order].astype(np.int32))


def _pairs(p: Pack, es: np.ndarray, group: np.ndarray, low: int, ib: int, w: int, up: bool):
    """(key, dot, n2a, n2b, overlap) of the given entries with all others of their users; key: item less `low`, then the other item.
    up: only with items of a larger id, and the plain sums of both ratings too."""
    if up:  # the rest of the group
        other, size = ragged(es + 1, p.start[group + 1] - es - 1)
        left = np.repeat(es, size)
    else:
        other, size = ragged(p.start[group], p.start[group + 1] - p.start[group])
        left = np.repeat(es, size)
        left, other = left[other != left], other[other != left]
    key = ((p.item[left].astype(np.int64) - low) << ib | p.item[other]) << (2 * w) | p.rating[left].astype(np.int64) << w | p.rating[other]
    key.sort()
    a, b = key >> w & (1 << w) - 1, key & (1 << w) - 1
    key >>= 2 * w
    first = _firsts(key)
    if not len(first):
        return (key,) * (7 if up else 5)
    total = lambda v: np.add.reduceat(v, first)
    return key[first], total(a * b), total(a * a), total(b * b), *((total(a), total(b)) if up else ()), np.diff(np.append(first, len(key)))


def _where(n: int, test) -> np.ndarray:
    """Indexes below n that pass test(slice), a part at a time."""
    return np.concatenate([np.flatnonzero(test(slice(x, x + EVENTS))) + x for x in range(0, max(1, n), EVENTS)])


def pair_rows(p: Pack, low: int = 0, high: int | None = None, up: bool = False, events: int | None = None) -> Iterator[tuple[np.ndarray, ...]]:
    """(a, b, dot, n2a, n2b, overlap) of all a <> b, in parts that hold whole items a, of the items from low to high (places).
    up: (a, b, dot, n2a, n2b, sa, sb, overlap) of a < b."""
    high, ib, events = len(p.items) if high is None else high, _bits(len(p.items)), EVENTS if events is None else events
    w = _bits(int(p.rating.max())) if len(p.rating) else 1
    es = _where(len(p.item), lambda part: (p.item[part] >= low) & (p.item[part] < high)) if low > 0 or high < len(p.items) else np.arange(len(p.item))
    es = es[np.argsort(p.item[es], kind="stable")]
    group = np.searchsorted(p.start, es, "right") - 1
    n = np.cumsum(p.start[group + 1] - (es if up else p.start[group]))
    ends = np.append(_firsts(p.item[es])[1:], len(es))  # where items end
    c = 0
    while c < len(es):
        base = n[c - 1] if c else 0
        last = int(np.searchsorted(n, base + events, "right"))
        i = int(np.searchsorted(ends, last, "right"))
        d = int(ends[i - 1]) if i and ends[i - 1] > c else int(ends[i])
        least = int(p.item[es[c]])
        cuts = [c]
        while cuts[-1] < d:  # an item of very many ratings is added up piece by piece
            base = n[cuts[-1] - 1] if cuts[-1] else 0
            cuts.append(min(d, max(cuts[-1] + 1, int(np.searchsorted(n, base + events, "right")))))
        parts = [_pairs(p, es[x:y], group[x:y], least, ib, w, up) for x, y in zip(cuts, cuts[1:])]
        key, *sums = parts[0]
        if len(parts) > 1:
            cat = [np.concatenate(c) for c in zip(*parts)]
            order = np.argsort(cat[0], kind="stable")
            key = cat[0][order]
            first = _firsts(key)
            key, sums = key[first], [np.add.reduceat(v[order], first) if len(first) else v for v in cat[1:]]
        if len(key):
            yield (key >> ib) + least, key & (1 << ib) - 1, *sums
        c = d


def lists(p: Pack, n: int, low: int = 0, high: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(item, nbr, sim): the n most similar others of each item, ties in order of the id."""
    out, ib = [], _bits(len(p.items))
    for a, b, dot, n2a, n2b, _ in pair_rows(p, low, high):
        sim = np.floor(dot / np.sqrt((n2a * n2b).astype(np.float64)) * FP + 0.5).astype(np.int64)
        least = int(a[0])
        key = ((a - least) << SIM | FP - sim) << ib | b
        key.sort()
        a = key >> (ib + SIM)
        first = _firsts(a)
        rank = np.arange(len(a)) - np.repeat(first, np.diff(np.append(first, len(a))))
        key = key[rank < n]
        out.append(((key >> (ib + SIM)) + least, key & (1 << ib) - 1, FP - (key >> ib & (1 << SIM) - 1)))
    return tuple(np.concatenate(c) for c in zip(*out)) if out else (np.zeros(0, np.int64),) * 3


def _entries(p: Pack, m: Model) -> Iterator[tuple]:
    """(g, h, who, item, sim, rating) of the list entries that the users g to h look up, and (who, item) of what they rated; in parts of whole users."""
    ib, w = _widths(p)
    lo, hi = np.searchsorted(m.nbr, p.item, "left"), np.searchsorted(m.nbr, p.item, "right")
    done = _starts(hi - lo + 1)[p.start]
    most, g = 1 << (62 - ib - SIM - w), 0
    while g < len(p.user):
        h = min(max(g + 1, int(np.searchsorted(done, done[g] + EVENTS, "right")) - 1), g + most, len(p.user))
        x, y = int(p.start[g]), int(p.start[h])
        at, size = ragged(lo[x:y], hi[x:y] - lo[x:y])
        own = np.repeat(np.arange(h - g), np.diff(p.start[g : h + 1]))
        yield g, h, np.repeat(own, size), m.item[at], m.sim[at], np.repeat(p.rating[x:y], size), (own, p.item[x:y])
        g = h


def _widths(p: Pack) -> tuple[int, int]:
    return _bits(len(p.items)), _bits(int(p.rating.max())) if len(p.rating) else 1


def _predicted(p: Pack, g: int, who, item, sim, rating, own) -> tuple[np.ndarray, ...]:
    """(group, item, p_fp, support) from list entries, without what is rated."""
    ib, w = _widths(p)
    key = (who << ib | item) << (SIM + 1 + w) | sim.astype(np.int64) << w | rating
    key = np.concatenate([key, (own[0] << ib | own[1]) << (SIM + 1 + w)])  # a rating of zero marks what is rated
    key.sort()
    pair = key >> (SIM + 1 + w)
    first = _firsts(pair)
    if not len(first):
        return (pair,) * 4
    r, sim = key & (1 << w) - 1, key >> w & (1 << (SIM + 1)) - 1
    num, den = np.add.reduceat(sim * r, first), np.add.reduceat(sim, first)
    keep = (r[first] > 0) & (den > 0)
    pair, support = pair[first][keep], np.diff(np.append(first, len(key)))[keep]
    return (pair >> ib) + g, pair & (1 << ib) - 1, np.floor(num[keep] / den[keep] * FP + 0.5).astype(np.int64), support


def scored(p: Pack, m: Model) -> Iterator[tuple[np.ndarray, ...]]:
    """(group, item, p_fp, support) of all predictions of the given users, in order, in parts of whole users."""
    for g, _, *entries in _entries(p, m):
        yield _predicted(p, g, *entries)


@dataclass
class Spots:
    """Where the users of `homes` and the items are, and each user's `probe` nearest items: those up to squared distance d2, at d2 with a place below `last`."""

    ux: np.ndarray
    uy: np.ndarray
    asks: np.ndarray
    d2: np.ndarray
    last: np.ndarray
    ix: np.ndarray
    iy: np.ndarray

    def far(self, group, item) -> np.ndarray:
        dx, dy = self.ux[group] - self.ix[item], self.uy[group] - self.iy[item]
        return dx * dx + dy * dy


def penalty(d2: np.ndarray) -> np.ndarray:
    """As distance.travel_penalty, of squared distances."""
    return np.floor(np.sqrt(d2.astype(np.float64)) / DIAGONAL * MAX_RATING * FP + 0.5).astype(np.int64)


def reached(sent, k: int, max_rating: int):
    """For Pyramid.ask: (group, item, p_fp, pen_fp) of the items that travel.reached predicts, and no others are added up: the nearest
    items, and those beyond whose penalty is within what the k-th best score of the nearest leaves."""

    def how(mine, m, a):
        spots = sent.value
        for g, h, who, item, sim, rating, own in _entries(mine, m):
            at = who + (g + a)
            d2, asks = spots.far(at, item), spots.asks[at]
            first = asks & ((d2 < spots.d2[at]) | ((d2 == spots.d2[at]) & (item < spots.last[at])))
            known = _predicted(mine, g, who[first], item[first], sim[first], rating[first], own)
            pen = penalty(spots.far(known[0] + a, known[1]))
            pick, rank = best_travel_at(*known[:3], pen, k)
            pick = pick[rank == k]
            room = np.full(h - g, np.iinfo(np.int64).max)  # no bound
            room[known[0][pick] - g] = max_rating * FP - (known[2][pick] - pen[pick])
            late = np.flatnonzero(asks & ~first)
            late = late[penalty(d2[late]) <= room[who[late]]]
            more = _predicted(mine, g, who[late], item[late], sim[late], rating[late], own)
            both = [np.concatenate(c) for c in zip(known[:3], more[:3])]
            order = np.argsort(both[0], kind="stable")
            group, item, p_fp = (c[order] for c in both)
            yield group, item, p_fp, penalty(spots.far(group + a, item))

    return how


def best(group: np.ndarray, item: np.ndarray, score: np.ndarray, k: int, ib: int) -> tuple[np.ndarray, ...]:
    """(group, item, score, rank) of the k highest scores (from 0 up) of each group, ties in order of the item."""
    if not len(group):
        return group, item, score, group
    top, base = int(score.max()), int(group[0])
    sb = _bits(top)
    key = ((group - base) << sb | top - score) << ib | item
    key.sort()
    g = key >> (sb + ib)
    first = _firsts(g)
    rank = np.arange(len(g)) - np.repeat(first, np.diff(np.append(first, len(g))))
    keep = rank < k
    key, g = key[keep], g[keep]
    return g + base, key & (1 << ib) - 1, top - (key >> ib & (1 << sb) - 1), rank[keep] + 1


def answers(p: Pack, m: Model, k: int) -> tuple[np.ndarray, ...]:
    """(group, item, p_fp, rank): the k best of each user."""
    ib = _bits(len(p.items))
    parts = [best(g, i, s, k, ib) for g, i, s, _ in scored(p, m)]
    return tuple(np.concatenate(c) for c in zip(*parts)) if parts else (np.zeros(0, np.int64),) * 4


def have(p: Pack, step: int | None = None) -> set[int]:
    """The cells that have lists, when every user rates in one finest cell: someone rated two items in them."""
    size = np.diff(p.start) if step is None else np.add.reduceat(p.step == step, p.start[:-1], dtype=np.int32)
    leaves = np.unique(p.cid[size > 1])
    return {int(c) for s in range(p.leaf + 1) for c in np.unique(leaves >> (2 * s))}


def census(p: Pack) -> dict[int, tuple[int, int]]:
    """(ratings, pairs of ratings of one user) of each cell, when every user rates in one finest cell."""
    n, out = np.diff(p.start), {}
    for s in range(p.leaf + 1):
        cells, at = np.unique(p.cid >> (2 * s), return_inverse=True)
        size, pairs = np.zeros(len(cells), np.int64), np.zeros(len(cells), np.int64)
        np.add.at(size, at, n)
        np.add.at(pairs, at, n * (n - 1) // 2)
        out |= {int(c): (int(x), int(y)) for c, x, y in zip(cells, size, pairs)}
    return out


def lowest(cid: int, cells: set[int], leaf: int, top: int | None = None) -> int | None:
    """The lowest of the given cells at or above a finest cell, from level `top` up."""
    for s in range(leaf - (leaf if top is None else top), leaf + 1):
        if cid >> (2 * s) in cells:
            return cid >> (2 * s)
    return None


def regions(p: Pack, cells: set[int], top: int | None = None) -> dict[int, int]:
    """The region of each finest cell where someone asks."""
    found = {int(c): lowest(int(c), cells, p.leaf, top) for c in np.unique(p.cid)}
    return {c: r for c, r in found.items() if r is not None}


def asking(p: Pack, users: np.ndarray, cid: np.ndarray) -> Pack:
    """All ratings of the users who ask, in order of the cells that they ask at; p: one group for each user, in any order."""
    by = np.argsort(p.user, kind="stable")
    at = np.searchsorted(p.user[by], users)
    there = at < len(by)
    there[there] = p.user[by][at[there]] == users[there]
    users, cid, g = users[there], cid[there], by[at[there]]
    order = np.lexsort((users, cid))
    g = g[order]
    e, size = ragged(p.start[g], np.diff(p.start)[g])
    return Pack(p.items, p.item[e], p.rating[e], cid[order], users[order], _starts(size), p.leaf)


def columns(df: DataFrame) -> list[np.ndarray]:
    return [c.to_numpy() for c in df.toArrow().columns]


@dataclass
class Surveyed:
    """What a survey says of the cells: sizes of their lists, answers lost to the cell above, merge decisions."""

    table: DataFrame
    queries: DataFrame
    k: int = 10
    leaf: int = LEAF

    def sizes(self) -> DataFrame:
        return self.table.where("kind = 0 AND n > 0").select("cid", F.col("n").alias("entries"))

    def losses(self) -> DataFrame:
        """(cid, users, lost, loss) as pyramid.locality_loss of all quads."""
        lost = self.table.where("kind = 1").groupBy(parent("cid").alias("cid")).agg(F.sum("n").alias("lost"))
        users = self.queries.groupBy("cid").agg(F.count(F.lit(1)).alias("n")).select("n", F.explode(ancestors("cid", self.leaf)).alias("cid")).groupBy("cid").agg(F.sum("n").alias("users"))
        return lost.join(users, "cid").select("cid", "users", "lost", (100.0 * F.col("lost") / (F.col("users") * self.k)).alias("loss"))

    def decisions(self, ms: tuple[float, ...]) -> DataFrame:
        both = self.losses().join(pyramid.scalability_gain(self.sizes()).select("cid", "gain"), "cid").withColumn("m", F.explode(F.array(*[F.lit(float(m)) for m in ms])))
        return both.select("m", "cid", "gain", "loss", pyramid.should_merge(F.col("gain"), F.col("loss"), F.col("m")).alias("merge"))

    def merged(self, ms: tuple[float, ...]) -> DataFrame:
        """(m, cid): the maintained cells after the bottom-up pass, for each tradeoff."""
        decided = materialize(self.decisions(ms).where("merge").select("m", "cid"))
        return materialize(pyramid.merged_directory(self.sizes().select("cid"), decided, ms, self.leaf))

    def storage(self, ms: tuple[float, ...], entry_bytes: int = 16) -> DataFrame:
        both = self.merged(ms).join(self.sizes(), "cid")
        return both.groupBy("m").agg(F.count(F.lit(1)).alias("cells"), (F.sum("entries") * entry_bytes).alias("bytes"))

    def loss_by_tradeoff(self, ms: tuple[float, ...]) -> DataFrame:
        """(m, users, lost, loss) as engine.loss_by_tradeoff; the survey has to be one with `far`."""
        alive = self.merged(ms)
        far = self.table.where("kind = 2").select(F.col("cid").alias("own"), F.col("other").alias("cid"), "n")
        lost = far.join(alive, "cid").groupBy("m", "own").agg(F.max_by("n", "cid").alias("lost")).groupBy("m").agg(F.sum("lost").alias("lost"))
        users = F.lit(self.queries.count()).cast("long")
        lost = alive.select("m").distinct().join(lost, "m", "left").withColumn("lost", F.coalesce("lost", F.lit(0)).cast("long"))
        return lost.select("m", users.alias("users"), "lost", (100.0 * F.col("lost") / (users * self.k)).alias("loss"))


# ---- tasks


def limit_of(n: int) -> int:
    return max(LIMIT, n // 16)


def big_cells(p: Pack, limit: int) -> list[int]:
    """Cells of more than `limit` ratings, from the root down."""
    out, at = [], [1]
    while at:
        c = at.pop()
        if p.size(c) > limit:
            out.append(c)
            at += [4 * c + i for i in range(4)] if c < 1 << (2 * p.leaf) else []
    return sorted(out)


def units(p: Pack, homes: Pack, limit: int) -> list[tuple[int, int, int]]:
    """(cell, first group, last group) of the users that one task asks for: a cell that is not large, or part of a large finest cell."""
    out, big = [], set(big_cells(p, limit))
    if 1 not in big:
        return [(1, *homes.groups(1))]
    for c in sorted(big):
        if c >= 1 << (2 * p.leaf):
            a, b = homes.groups(c)
            step = max(1, (b - a) * limit // max(1, int(homes.start[b] - homes.start[a])))
            out += [(c, x, min(b, x + step)) for x in range(a, b, step)]
            continue
        for kid in range(4 * c, 4 * c + 4):
            a, b = homes.groups(kid)
            if kid not in big and (p.size(kid) or a < b):
                out.append((kid, a, b))
    return out


def run(spark, sent, rows: list[tuple], work, schema: str) -> DataFrame:
    """One task for each row: work(sent, row) gives tuples of arrays or scalars' columns."""
    names = [c.split()[0] for c in schema.split(", ")]

    def each(batches):
        for batch in batches:
            for i in batch.column(0).to_pylist():
                for cols in work(sent.value, rows[i]):
                    kinds = [pa.int64() if t.endswith("long") else pa.int32() if t.endswith("int") else pa.binary() for t in schema.split(", ")]
                    out = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names)
                    for at in range(0, out.num_rows, 1 << 16):
                        yield out.slice(at, 1 << 16)

    return spark.range(0, len(rows), 1, max(1, len(rows))).mapInArrow(each, schema)


def cell_pack(p: Pack, cid: int, single: bool, step: int | None = None) -> Pack:
    mine = p.part(*p.groups(cid), step)
    return mine if single else mine.by_user()


def ranged_lists(spark, sent, sizes: dict, taken, items: int, n: int, limit: int) -> dict:
    """The lists of large regions, each made by ranges of items. sizes: ratings of each region; taken(sent, region): its ratings."""
    rows, keys = [], sorted(sizes)
    for at, key in enumerate(keys):
        each = -(-items // -(-2 * sizes[key] // limit))
        rows += [(at, key, i, min(items, i + each)) for i in range(0, items, each)]

    def work(sent, row):
        at, key, low, high = row
        yield [[at], *[[v.astype(np.int32).tobytes()] for v in lists(taken(sent, key), n, low, high)]]

    found: dict[int, list] = {at: [] for at in range(len(keys))}
    for r in materialize(run(spark, sent, rows, work, "at long, item binary, nbr binary, sim binary")).toLocalIterator() if rows else []:
        found[r["at"]].append([np.frombuffer(r[v], np.int32) for v in ("item", "nbr", "sim")])
    return {keys[at]: Model.of(*[np.concatenate(v) for v in zip(*parts)]) for at, parts in found.items()}


@dataclass
class Pyramid:
    """Packed ratings in the tasks, with the lists of the large cells; homes: the users' ratings in order of where they ask from."""

    spark: object
    pack: Pack
    homes: Pack
    single: bool
    n: int
    limit: int
    sent: object
    big: dict[int, Model]
    models: object
    step: int | None = None
    parts: dict[int, tuple[int, ...]] | None = None

    @staticmethod
    def of(spark, p: Pack, homes: Pack | None = None, n: int = 20, limit: int | None = None, only: set[int] | None = None, step: int | None = None, single: bool | None = None, parts: dict[int, tuple[int, ...]] | None = None) -> Pyramid:
        """homes: None when every user asks from the finest cell of their ratings. single: every user rates in one finest cell, as
        when homes is None if it is not said. only: the cells whose lists are needed.
        step: lists and answers come from the ratings of that step alone. parts: the finest cells of merged regions, each named by its least
        cell, when every user rates in one finest cell; no survey then."""
        single, limit = homes is None if single is None else single, limit_of(len(p.item)) if limit is None else limit
        sc = spark.sparkContext
        sent = sc.broadcast((p, p if homes is None else homes))
        merged = parts or {}
        sizes = {c: p.size(c) for c in big_cells(p, limit) if (only is None or c in only) and c not in merged}
        sizes |= {c: size for c, cells in merged.items() if (size := sum(map(p.size, cells))) > limit}
        models = ranged_lists(spark, sent, sizes, lambda both, c: both[0].joined(merged[c]) if c in merged else cell_pack(both[0], c, single, step), len(p.items), n, limit)
        return Pyramid(spark, p, p if homes is None else homes, single, n, limit, sent, models, sc.broadcast(models), step, parts)

    def survey(self, k: int = 10, far: bool = False) -> DataFrame:
        """(kind, cid, other, n) to be added up. kind 0: n list entries of a cell; 1: answers of users in a cell that the cell above it lacks;
        2 (far): answers from their lowest cell cid that the cell `other` lacks."""
        single, n, models = self.single, self.n, self.models

        def work(both, row):
            (p, homes), (top, a, b) = both, row
            out, ib = [], _bits(len(p.items))

            def ask(m, x, y):
                g, i, _, _ = answers(homes.part(x, y), m, k)
                return np.sort((g + x) << ib | i)

            def lost(own, theirs):
                return int(len(own) - np.isin(own, theirs, assume_unique=True).sum())

            def between(keys, x, y):
                return keys[np.searchsorted(keys, x << ib) : np.searchsorted(keys, y << ib)]

            def end(path, x, y):
                if far and x < y:
                    own = between(path[-1][1], x, y)
                    out.extend((2, path[-1][0], c, lost(own, between(keys, x, y))) for c, keys in path)

            def visit(c, x, y, path):
                """Users x to y ask at the cell; path: the cells above it with their answers."""
                if c in models.value:
                    m = models.value[c]
                else:
                    m = Model.of(*lists(cell_pack(p, c, single), n))
                    out.append((0, c, 0, len(m.nbr)))
                if not len(m.nbr):
                    return end(path, x, y) if path else None
                keys = ask(m, x, y) if x < y else np.zeros(0, np.int64)
                if path:
                    out.append((1, c, 0, lost(keys, between(path[-1][1], x, y))))
                path = [*path, (c, keys)]
                if c >= 1 << (2 * p.leaf):
                    return end(path, x, y)
                s = top.bit_length() - c.bit_length()
                if s > 0 and top >> s == c:  # on the way down to the task's own cell
                    return visit(top >> (s - 2), x, y, path)
                for kid in range(4 * c, 4 * c + 4):
                    u, v = homes.groups(kid)
                    if p.size(kid):
                        visit(kid, max(u, x), min(v, y), path)
                    else:
                        end(path, max(u, x), min(v, y))
                return None

            visit(1, a, b, [])
            yield [[r[j] for r in out] for j in range(4)]

        rows = units(self.pack, self.homes, self.limit)
        got = run(self.spark, self.sent, rows, work, "kind int, cid long, other long, n long")
        sums = got.groupBy("kind", "cid", "other").agg(F.sum("n").alias("n"))
        own = [(0, c, 0, len(m.nbr)) for c, m in self.big.items()]
        return sums.unionByName(self.spark.createDataFrame(own, sums.schema)) if own else sums

    def at(self, homes: Pack) -> Pyramid:
        """The same lists for others who ask."""
        return replace(self, homes=homes, sent=self.spark.sparkContext.broadcast((self.pack, homes)))

    def segments(self, regions: list[dict[int, int]]) -> list[tuple[int, int, int, int]]:
        """(cell, first group, last group, i): who asks where, by a map of each i from the finest cells of `homes`."""
        first = np.append(_firsts(self.homes.cid), len(self.homes.cid))
        return [(to[int(self.homes.cid[a])], int(a), int(b), i) for i, to in enumerate(regions) for a, b in zip(first, first[1:]) if int(self.homes.cid[a]) in to]

    def ask(self, segments: list[tuple[int, int, int, int]], tell, schema: str, how=lambda mine, m, a: scored(mine, m)) -> DataFrame:
        """Rows of tell(homes, users, first group, parts of (group, item, p_fp, support), i's): each cell's lists are made once, and users who ask there under several i are asked once.
        how(users, lists, first group): the parts."""
        by: dict[int, dict[tuple[int, int], list[int]]] = {}
        for c, a, b, i in segments:
            by.setdefault(c, {}).setdefault((a, b), []).append(i)
        rows, small, load, merged = [], [], 0, self.parts or {}
        for c in sorted(by):
            runs: list = []  # neighbours with the same i's are one run
            for (a, b), tags in sorted(by[c].items()):
                if runs and runs[-1][1] == a and runs[-1][2] == tags:
                    runs[-1] = (runs[-1][0], b, tags)
                else:
                    runs.append((a, b, tags))
            if c in self.big:
                for a, b, tags in runs:
                    step = max(1, (b - a) * self.limit // max(1, int(self.homes.start[b] - self.homes.start[a])))
                    rows += [[(c, [(x, min(b, x + step), tags)])] for x in range(a, b, step)]
                continue
            small.append((c, runs))
            load += sum(map(self.pack.size, merged.get(c, (c,)))) + 1000
            if load > self.limit // 2:
                rows, small, load = [*rows, small], [], 0
        rows += [small] if small else []
        models, single, n, step = self.models, self.single, self.n, self.step

        def work(both, row):
            p, homes = both
            for c, runs in row:
                m = models.value[c] if c in models.value else Model.of(*lists(p.joined(merged[c]) if c in merged else cell_pack(p, c, single, step), n))
                for a, b, tags in runs if len(m.nbr) else []:
                    mine = homes.part(a, b, step)
                    yield from tell(homes, mine, a, c, how(mine, m, a), tags)

        return run(self.spark, self.sent, rows, work, schema)


def pack_by_user(ratings: DataFrame, leaf: int = LEAF, most: int | None = None) -> Pack | None:
    """Ratings in one group for each user, with the finest cell of each, less the first of its level, as the step; None as for pack."""
    if leaf > 7:
        return None
    df = with_leaf(ratings, leaf).select("user_id", "item_id", "rating", F.lit(1).alias("cid"), (F.col("cid") - F.lit(1 << 2 * leaf)).alias("step"))
    p = pack(df, 0, most)
    return replace(p, item=p.item.astype(np.uint16)) if p is not None and len(p.items) < 1 << 16 else p


def inside(p: Pack, cid: int, leaf: int) -> Pack:
    """The ratings of pack_by_user in a cell of any level; all groups stay."""
    level = (cid.bit_length() - 1) // 2
    if not level:
        return p
    keep = _where(len(p.step), lambda part: p.step[part] >> (2 * (leaf - level)) == cid - (1 << 2 * level))
    return Pack(p.items, p.item[keep], p.rating[keep], p.cid, p.user, np.searchsorted(keep, p.start), p.leaf)


def pyramid_pairs(spark, p: Pack, leaf: int = LEAF, limit: int | None = None) -> DataFrame:
    """Pair sums of every cell of every level, as pyramid.roll_up, from pack_by_user; no pair is exchanged, and no task sorts the ratings again."""
    limit = limit_of(len(p.item)) if limit is None else limit
    rows, small, load = [], [], 0
    finest = sum(np.bincount(p.step[x : x + (1 << 20)], minlength=1 << 2 * leaf) for x in range(0, len(p.step), 1 << 20))
    for level in range(leaf + 1):
        sizes = finest.reshape(1 << 2 * level, -1).sum(axis=1)
        for at in np.flatnonzero(sizes).tolist():
            c, size = (1 << 2 * level) + at, int(sizes[at])
            if size > limit:
                each = -(-len(p.items) // -(-4 * size // limit))
                rows += [[(c, i, min(len(p.items), i + each))] for i in range(0, len(p.items), each)]
                continue
            small.append((c, 0, len(p.items)))
            load += size + 1000
            if load > limit // 4:
                rows, small, load = [*rows, small], [], 0
    rows += [small] if small else []

    def work(p, row):
        for c, low, high in row:
            for a, b, *sums in pair_rows(inside(p, c, leaf), low, high, True, EVENTS // 4):
                yield [np.full(len(a), c), p.items[a], p.items[b], *sums]

    return run(spark, spark.sparkContext.broadcast(p), rows, work, "cid long, a long, b long, dot long, n2a long, n2b long, sa long, sb long, overlap long")


def best_travel_at(group, item, p_fp, pen, k: int):
    """(index, rank) of the k highest p_fp - pen of each group, ties by pen, then the item."""
    if not len(group):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    score, base = p_fp - pen, int(group[0])
    top = int(score.max())
    key = (group - base) << 40 | top - score
    ordered = np.sort(key)
    first = _firsts(ordered >> 40)
    last = np.minimum(first + k, np.append(first[1:], len(ordered))) - 1
    worst = np.repeat(ordered[last], np.diff(np.append(_firsts(group), len(group))))
    keep = np.flatnonzero(key <= worst)
    keep = keep[np.lexsort((item[keep], pen[keep], key[keep]))]
    first = _firsts(group[keep])
    rank = np.arange(len(keep)) - np.repeat(first, np.diff(np.append(first, len(keep)))) + 1
    return keep[rank <= k], rank[rank <= k]


def best_travel(group, item, p_fp, pen, k: int):
    """(group, item, rank) by the highest p_fp - pen, ties by pen, then the item."""
    at, rank = best_travel_at(group, item, p_fp, pen, k)
    return group[at], item[at], rank


def hits(k: int, held: int, places=None):
    """For Pyramid.ask: (i, way, rank, n), withheld ratings (those of step `held`) whose item is among the k answers. way 0: by prediction,
    1 (with places, a broadcast of ux, uy by group and ix, iy by item): less the travel penalty."""

    def tell(homes, mine, a, c, parts, tags):
        ib = _bits(len(mine.items))
        kept = homes.part(a, a + len(mine.user), held)
        there = np.repeat(np.arange(len(kept.user)), np.diff(kept.start)) << ib | kept.item
        n = np.zeros((2, k + 1), np.int64)

        def count(way, g, i, rank):
            at = np.minimum(np.searchsorted(there, g << ib | i), max(0, len(there) - 1))
            if len(there) and len(g):
                n[way] += np.bincount(rank[there[at] == g << ib | i], minlength=k + 1)

        for g, i, s, _ in parts:
            top = best(g, i, s, k, ib)
            count(0, top[0], top[1], top[3])
            if places is not None:
                ux, uy, ix, iy = places.value
                dx, dy = (ux[g + a] - ix[i]).astype(np.float64), (uy[g + a] - iy[i]).astype(np.float64)
                count(1, *best_travel(g, i, s, np.floor(np.sqrt(dx * dx + dy * dy) / DIAGONAL * MAX_RATING * FP + 0.5).astype(np.int64), k))
        for t in tags:
            for way in range(2):
                yield [np.full(k, t, np.int32), np.full(k, way, np.int32), np.arange(1, k + 1, dtype=np.int32), n[way][1:]]

    return tell


HITS = "i int, way int, rank int, n long"


def told(k: int, support: bool = False):
    """For Pyramid.ask: (i, region, user_id, item_id, p_fp, rank), the k best answers; support: how many lists each came from, too."""

    def tell(homes, mine, a, c, parts, tags):
        ib = _bits(len(mine.items))
        for g, i, s, n in parts:
            pair = g << ib | i
            g, i, s, rank = best(g, i, s, k, ib)
            more = [n[np.searchsorted(pair, g << ib | i)]] if support else []
            for t in tags:
                yield [np.full(len(g), t, np.int32), np.full(len(g), c), mine.user[g], mine.items[i], s, rank.astype(np.int32), *more]

    return tell


TOLD = "i int, region long, user_id long, item_id long, p_fp long, rank int"


def told_travel(k: int):
    """For Pyramid.ask with `reached`: (user_id, item_id, p_fp, pen_fp, score, rank), the k best answers less the travel penalty."""

    def tell(homes, mine, a, c, parts, tags):
        for g, i, s, pen in parts:
            at, rank = best_travel_at(g, i, s, pen, k)
            yield [mine.user[g[at]], mine.items[i[at]], s[at], pen[at], s[at] - pen[at], rank.astype(np.int32)]

    return tell


def topk_lazy(py: Pyramid, queries: DataFrame, items: DataFrame, cells: DataFrame, k: int = 10, probe: int = 30, max_rating: int = MAX_RATING) -> DataFrame:
    """travel.topk_lazy with the lists of the lowest of `cells`: (qid, item_id, p_fp, pen_fp, score, rank).

    queries: (qid, user_id, x, y, cid), each user once and from the cell that `homes` has. Places are whole numbers.
    """
    p, homes = py.pack, py.homes
    if len(p.rating) and int(p.rating.max()) > max_rating:
        raise ValueError(f"a rating of {int(p.rating.max())} on a scale that ends at {max_rating}")
    last = travel.ring_nearest(queries, items, probe).groupBy("qid").agg(F.max(F.struct("d", "item_id")).alias("last")).select("qid", F.col("last.item_id").alias("last"))
    user, qid, x, y, cid, last = columns(queries.select("user_id", "qid", "x", "y", "cid").join(last, "qid").select("user_id", "qid", "x", "y", "cid", "last").orderBy("user_id"))
    item, ix, iy = columns(items.select("item_id", "ix", "iy").orderBy("item_id"))
    at = np.minimum(np.searchsorted(user, homes.user), max(0, len(user) - 1))
    asks = user[at] == homes.user if len(user) else np.zeros(len(homes.user), bool)
    if len(_firsts(user)) < len(user) or (cid[at[asks]] != homes.cid[asks]).any():
        raise ValueError("each user asks once, from home")
    at, there, near = np.where(asks, at, 0), np.searchsorted(item, p.items), np.searchsorted(item, last)
    whole = [v.astype(np.int64) for v in (x, y, ix, iy)] if len(user) else [np.zeros(1, np.int64)] * 4
    d2 = (whole[0] - whole[2][near]) ** 2 + (whole[1] - whole[3][near]) ** 2 if len(user) else np.zeros(1, np.int64)
    below = np.searchsorted(p.items, last, "right") if len(user) else np.zeros(1, np.int64)
    spots = py.spark.sparkContext.broadcast(Spots(*[v[at].astype(np.int32) for v in whole[:2]], asks, d2[at].astype(np.int32), below[at].astype(np.int32), *[v[there].astype(np.int32) for v in whole[2:]]))
    to = regions(homes, {row["cid"] for row in cells.select("cid").distinct().toLocalIterator()})
    rows = py.ask(py.segments([to]), told_travel(k), "user_id long, item_id long, p_fp long, pen_fp long, score long, rank int", reached(spots, k, max_rating))
    if len(user) and (user != qid).any():
        rows = rows.join(queries.select("user_id", "qid"), "user_id")
    else:
        rows = rows.withColumnRenamed("user_id", "qid")
    return rows.select("qid", "item_id", "p_fp", "pen_fp", "score", "rank")


def region_rows(homes, mine, a, c, m, tags):
    """For Pyramid.ask, with how=model: one row (see functions.tables) with the lists of a region and the ratings of users who ask there."""
    blob = lambda v: [np.ascontiguousarray(v).tobytes()]
    yield [[c], blob(mine.user), blob(np.diff(mine.start)), blob(_ids(mine, mine.item)), blob(mine.rating), blob(_ids(mine, m.nbr)), blob(_ids(mine, m.item)), blob(m.sim)]


REGION_ROWS = "region long, user binary, size binary, rated binary, rating binary, nbr binary, item binary, sim binary"


def _ids(p: Pack, at: np.ndarray) -> np.ndarray:
    return _narrow(p.items[at]) if len(at) else np.zeros(0, np.int32)


def model(mine, m, a):
    return m


def region_answers(row, k: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(user_id, rank, item_id, p_fp) from one of region_rows."""
    whole = lambda name, n: np.frombuffer(row[name], np.int32 if len(row[name]) == 4 * n else np.int64)
    rating, sim = np.frombuffer(row["rating"], np.int8), np.frombuffer(row["sim"], np.int32)
    rated, nbr, item = whole("rated", len(rating)), whole("nbr", len(sim)), whole("item", len(sim))
    ids = np.unique(np.concatenate([np.unique(v) for v in (rated, nbr, item)]).astype(np.int64))
    place = lambda v: np.searchsorted(ids, v).astype(np.int32)
    user = np.frombuffer(row["user"], np.int64)
    p = Pack(ids, place(rated), rating, np.ones(len(user), np.int64), user, _starts(np.frombuffer(row["size"], np.int64)), 0)
    for g, i, s, _ in scored(p, Model(place(nbr), place(item), sim)):
        g, i, s, rank = best(g, i, s, k, _bits(len(ids)))
        yield user[g], rank, ids[i], s


# ---- nearest users


@dataclass
class Raters:
    """Ratings by user and by item: a place of an item (or of a user, in order) and the rating in one number. Users and items are numbered in order of their ids."""

    user: np.ndarray
    items: np.ndarray
    of_user: np.ndarray
    rated: np.ndarray
    of_item: np.ndarray
    raters: np.ndarray
    w: int

    @staticmethod
    def of(p: Pack) -> Raters:
        """p: one group for each user, in order."""
        w, n = _widths(p)[1], len(p.item)
        small = lambda bits: np.int32 if bits + w < 32 else np.int64
        of_item = _starts(np.bincount(p.item, minlength=len(p.items)))
        raters, to = np.empty(n, small(_bits(len(p.user)))), of_item[:-1].copy()
        for x in range(0, n, 1 << 21):  # in order of the users, so each item has them in order
            item = p.item[x : x + (1 << 21)]
            who = np.searchsorted(p.start, np.arange(x, x + len(item)), "right") - 1
            order = np.argsort(item, kind="stable")
            first = _firsts(item[order])
            size = np.diff(np.append(first, len(item)))
            at = to[item[order]] + np.arange(len(item)) - np.repeat(first, size)
            raters[at] = (who << w | p.rating[x : x + (1 << 21)])[order]
            to[item[order][first]] += size
        return Raters(p.user, p.items, p.start, p.item.astype(small(_bits(len(p.items)))) << w | p.rating, of_item, raters, w)

    def nearest(self, us: np.ndarray, n: int, few: int = 32) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(index in us, user, sim): the n most similar others of each user, ties in order of the user.

        No similarity is above one, and ties go to the first users. So the first `few` raters of each item are looked at, and all pairs below
        the first rater left out are complete: with n similarities of one among them a user is done, the others look at more.
        """
        todo, out, w, ub = np.arange(len(us)), [], self.w, _bits(len(self.user))
        while len(todo):
            at, size = ragged(self.of_user[us[todo]], np.diff(self.of_user)[us[todo]])
            who, mine = np.repeat(np.arange(len(todo)), size), self.rated[at]
            item = mine >> w
            start, all_ = self.of_item[item], self.of_item[item + 1]
            end = np.minimum(all_, start + few)
            edge = np.full(len(todo), len(self.user), np.int64)  # users below are complete
            more = np.flatnonzero(end < all_)
            np.minimum.at(edge, who[more], self.raters[end[more]] >> w)
            at, size = ragged(start, end - start)
            other, own = self.raters[at].astype(np.int64), np.repeat(who, size)
            keep = ((other >> w) < edge[own]) & ((other >> w) != us[todo][own])
            other, own, r = other[keep], own[keep], np.repeat(mine & (1 << w) - 1, size)[keep]
            key = (own << ub | other >> w) << (2 * w) | r.astype(np.int64) << w | other & (1 << w) - 1
            key.sort()
            x, y = key >> w & (1 << w) - 1, key & (1 << w) - 1
            key >>= 2 * w
            first = _firsts(key)
            if len(first):
                dot, n2a, n2b = (np.add.reduceat(v, first) for v in (x * y, x * x, y * y))
                sim = np.floor(dot / np.sqrt((n2a * n2b).astype(np.float64)) * FP + 0.5).astype(np.int64)
                key = ((key[first] >> ub) << (SIM + 1) | FP - sim) << ub | key[first] & (1 << ub) - 1
                key.sort()
            own, less, v = key >> (ub + SIM + 1), key >> ub & (1 << (SIM + 1)) - 1, key & (1 << ub) - 1
            first = _firsts(own)
            best_n = np.arange(len(own)) - np.repeat(first, np.diff(np.append(first, len(own)))) < n
            own, less, v = own[best_n], less[best_n], v[best_n]
            done = (edge == len(self.user)) | (np.bincount(own[less == 0], minlength=len(todo)) >= n)
            keep = done[own]
            out.append((todo[own[keep]], v[keep], FP - less[keep]))
            todo, few = todo[~done], few * 8
        return tuple(np.concatenate(c) for c in zip(*out)) if out else (np.zeros(0, np.int64),) * 3

    def answers(self, us: np.ndarray, k: int, n: int) -> tuple[np.ndarray, ...]:
        """(index in us, item, p_fp, rank): the k best by the weighted mean of the nearest users' ratings."""
        who, v, sim = self.nearest(us, n)
        order = np.argsort(who, kind="stable")
        who, v, sim = who[order], v[order], sim[order]
        sizes = np.diff(self.of_user)
        at, size = ragged(self.of_user[v], sizes[v])
        theirs = self.rated[at].astype(np.int64)
        mine, own = ragged(self.of_user[us], sizes[us])
        p = Pack(self.items, np.zeros(0, np.int32), np.full(1, (1 << self.w) - 1, np.int8), us, us, us, 0)
        got = _predicted(p, 0, np.repeat(who, size), theirs >> self.w, np.repeat(sim, size), theirs & (1 << self.w) - 1, (np.repeat(np.arange(len(us)), own), self.rated[mine].astype(np.int64) >> self.w))
        return best(*got[:3], k, _bits(len(self.items)))


def user_based(spark, users: DataFrame | None, p: Pack, k: int, n: int) -> DataFrame:
    """(qid, item_id, p_fp, rank) of cf.recommend_user_based; each user's neighbours and answers are found inside one task. p: one group for each user; users: None for all."""
    sc = spark.sparkContext
    sent, given = sc.broadcast(Raters.of(p)), users is not None

    def work(batches):
        for batch in batches:
            us, of = batch.column(0).to_numpy(), sent.value
            if given:
                ids = us
                us = np.minimum(np.searchsorted(of.user, ids), len(of.user) - 1)
                us = us[of.user[us] == ids]
            for x in range(0, len(us), 256):
                some = us[x : x + 256]
                who, item, p_fp, rank = of.answers(some, k, n)
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in (of.user[some[who]], of.items[item], p_fp, rank.astype(np.int32))], ["qid", "item_id", "p_fp", "rank"])

    parts = max(sc.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    asked = spark.range(0, len(p.user), 1, parts) if users is None else users.select(F.col("user_id").cast("long").alias("user_id")).repartition(parts)
    return asked.mapInArrow(work, "qid long, item_id long, p_fp long, rank int")


# ---- partial merges


def merge_tests(spark, p: Pack, n: int = 20, k: int = 10, threshold: int = 1000, limit: int | None = None) -> DataFrame:
    """(cid, mask, kids, own, lost) of each part that the cells of a finest quad can be merged to: mask has its cells as bits, kids and own are
    the entries of its cells' lists and of its own, lost the answers that its cells' users lack there. Its lists come from a half sample as in
    pyramid.speculative_merge. Every user rates in one finest cell. Ways that merge the same cells are tested once, and only counts leave the tasks."""
    limit, quads = limit_of(len(p.item)) if limit is None else limit, {}
    for c in sorted(have(p)):
        if c >> (2 * p.leaf):
            quads.setdefault(c >> 2, []).append(c)
    bits, sent = {q: sorted({sum(1 << (c & 3) for c in kids if c & 3 in part) for ways in pyramid.partial_masks() for part in ways} - {0}) for q, kids in quads.items()}, spark.sparkContext.broadcast(p)

    def cells(quad, mask):
        return tuple(4 * quad + i for i in range(4) if mask >> i & 1)

    def taken(p, key):
        quad, mask, whole = key  # whole: a cell's own lists; else a part's from its half sample
        mine = p.joined(cells(quad, mask))
        return mine if whole else mine.half(threshold)

    def tests(known):
        def work(p, row):
            quad, ranges = row
            ib, model = _bits(len(p.items)), lambda key: known.value[key] if known and key in known.value else Model.of(*lists(taken(p, key), n))

            def ask(m, c):
                a, b = ranges[c]
                g, i, _, _ = answers(p.part(a, b), m, k)
                return np.sort(g << ib | i)

            kids, mine = {}, {}
            for c in ranges:
                m = model((quad, 1 << (c & 3), True))
                kids[c], mine[c] = len(m.nbr), ask(m, c)
            for mask in bits[quad]:
                part, m = cells(quad, mask), model((quad, mask, False))
                lost = sum(int(len(mine[c]) - np.isin(mine[c], ask(m, c), assume_unique=True).sum()) for c in part) if len(m.nbr) else sum(len(mine[c]) for c in part)
                yield [[quad], [mask], [sum(kids[c] for c in part)], [len(m.nbr)], [lost]]

        return work

    schema = "cid long, mask long, kids long, own long, lost long"
    small = sorted((q for q in quads if p.size(q) <= limit), key=p.size, reverse=True)
    out = run(spark, sent, [(q, {c: p.groups(c) for c in quads[q]}) for q in small], tests(None), schema)
    for quad in sorted(q for q in quads if p.size(q) > limit):  # at most 16, as each holds a sixteenth of the ratings
        keys = [(quad, 1 << (c & 3), True) for c in quads[quad]] + [(quad, mask, False) for mask in bits[quad]]
        models = spark.sparkContext.broadcast(ranged_lists(spark, sent, {key: sum(map(p.size, cells(*key[:2]))) for key in keys}, taken, len(p.items), n, limit))
        times = -(-p.size(quad) // limit)
        cut = {c: np.linspace(*p.groups(c), times + 1).astype(int).tolist() for c in quads[quad]}
        rows = [(quad, {c: (x[i], x[i + 1]) for c, x in cut.items()}) for i in range(times)]
        got = run(spark, sent, rows, tests(models), schema).groupBy("cid", "mask").agg(F.max("kids").alias("kids"), F.max("own").alias("own"), F.sum("lost").alias("lost"))
        out = out.unionByName(materialize(got))
    return out


def partial_decisions(spark, p: Pack, queries: DataFrame, m: float, k: int = 10, n: int = 20, threshold: int = 1000, limit: int | None = None) -> DataFrame:
    """As pyramid.partial_decisions of the finest level."""
    cells = spark.createDataFrame([(c,) for c in sorted(have(p))], "cid long")
    cand = materialize(pyramid.partial_merge_candidates(cells, p.leaf).join(cells.select(F.col("cid").alias("child")), "child", "left_semi"))
    users = queries.groupBy(F.col("cid").alias("child")).agg(F.count(F.lit(1)).alias("users"))
    parts = cand.join(users, "child").groupBy("cid", "way", "part").agg(F.sum("users").alias("users"), F.sum(F.expr("shiftleft(1L, cast(child & 3 as int))")).alias("mask"))
    tests = materialize(merge_tests(spark, p, n, k, threshold, limit)).where("own > 0")
    tested = parts.join(tests, ["cid", "mask"]).select("cid", "way", "part", pyramid.saved(F.col("kids"), F.col("own")).alias("gain"), (100.0 * F.col("lost") / (F.col("users") * k)).alias("loss"))
    return pyramid.best_partial(cand, materialize(tested), m)
