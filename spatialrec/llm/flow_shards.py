"""Minimum-cost-flow resharding: fewest bytes moved from an old layout to new capacities.

The law is `rows`: the new shards' counts are at most one apart. The flow network has a
supply per old shard, a free arc to the shard of the same number, arcs out of it by size
class (cost: mean bytes of a row) into a hub, and sinks with the new capacities, of which
just enough may take one row more. Its solution says how many rows of each old shard's
size classes move; the rows that move are the smallest ones, so only shards with a
surplus lose rows and only shards with room gain them: `rewrite` touches no other files.
The row at the margin of each shard, the only one that the choice of the larger shards
turns on, has an arc of its own with its exact size, so the bytes moved are the fewest.

Counts by (old shard, size class) are bounded by shards x classes, and slots are given by
a fixed number of hash buckets, so nothing that grows with the rows is gathered.

Cases: a null text has no bytes; a null doc_id is placed like an empty id; equal rows are
rows of their own; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections import defaultdict

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import materialize as checkpointed

BUCKETS = 4096  # fixed bound of the slot offsets: BUCKETS x shards rows


class Flow:
    """Successive shortest paths with potentials; capacities and costs are whole numbers."""

    def __init__(self):
        self.arcs: list[list] = []  # to, room, cost
        self.out: dict = defaultdict(list)

    def arc(self, a, b, room: int, cost: int) -> int:
        for x, y, r, c in ((a, b, room, cost), (b, a, 0, -cost)):
            self.out[x].append(len(self.arcs))
            self.arcs.append([y, r, c])
        return len(self.arcs) - 2

    def used(self, k: int) -> int:
        return self.arcs[k ^ 1][1]

    def solve(self, source, sink) -> int:
        """Cost of a largest flow that costs least."""
        total, high = 0, dict.fromkeys(self.out, 0)
        while True:
            dist, via, heap = {source: 0}, {}, [(0, 0, source)]
            tick = 0
            while heap:
                d, _, a = heapq.heappop(heap)
                if d > dist[a]:
                    continue
                for k in self.out[a]:
                    b, room, cost = self.arcs[k]
                    e = d + cost + high[a] - high[b]
                    if room and e < dist.get(b, e + 1):
                        dist[b], via[b] = e, k
                        tick += 1
                        heapq.heappush(heap, (e, tick, b))
            if sink not in dist:
                return total
            far = max(dist.values())
            for a in high:
                high[a] += dist.get(a, far)
            path, a = [], sink
            while a != source:
                path.append(via[a])
                a = self.arcs[via[a] ^ 1][0]
            push = min(self.arcs[k][1] for k in path)
            for k in path:
                self.arcs[k][1] -= push
                self.arcs[k ^ 1][1] += push
                total += push * self.arcs[k][2]


def plan_moves(held: dict[int, list[tuple[int, int, int]]], n_new: int, margin: dict[int, tuple[int, int, int, int]] = {}):
    """held: per old shard (class, rows, bytes), classes in order of size.

    margin: per old shard (class, rows of it that go in any case, their bytes, size of the row after
    them): the one row that stays only if its shard is among those with a row more. Its arc has the exact
    cost, so the flow's choice is exact although the other arcs have mean costs.
    Returns (rows out by (old, class), rows in by new shard).
    """
    total = sum(r for rows in held.values() for _, r, _ in rows)
    base, extra = divmod(total, n_new)
    flow, outs, ins = Flow(), defaultdict(list), {}
    for i, rows in sorted(held.items()):
        count = sum(r for _, r, _ in rows)
        flow.arc("s", ("old", i), count, 0)
        if i < n_new:
            flow.arc(("old", i), ("new", i), count, 0)
        for c, r, b in rows:
            parts = [(r, b)]
            if i in margin and margin[i][0] == c:
                _, sure, below, size = margin[i]
                parts = [(sure, below), (1, size), (r - sure - 1, b - below - size)]
            outs[i, c] += [flow.arc(("old", i), "hub", n, x * 16 // n) for n, x in parts if n]
    for j in range(n_new):
        ins[j] = flow.arc("hub", ("new", j), total, 0)
        flow.arc(("new", j), "t", base, 0)
        flow.arc(("new", j), "more", 1, 0)
    flow.arc("more", "t", extra, 0)
    flow.solve("s", "t")
    return {k: n for k, arcs in outs.items() if (n := sum(map(flow.used, arcs)))}, {j: n for j, a in ins.items() if (n := flow.used(a))}


def marginal_classes(held: dict[int, list[tuple[int, int, int]]], n_new: int) -> dict[int, tuple[int, int]]:
    """Per old shard with a surplus: the class of its marginal row, and how many rows of the class come before it."""
    base = sum(r for rows in held.values() for _, r, _ in rows) // n_new
    out = {}
    for i, rows in held.items():
        left = sum(r for _, r, _ in rows) - base - 1  # rows that go even if the shard may hold one more
        if i < n_new and left >= 0:
            for c, r, _ in rows:
                if left < r:
                    out[i] = (c, left)
                    break
                left -= r
    return out


def size_class(size: Column) -> Column:
    """Four classes to each power of two: at most some 250."""
    return F.floor(F.log2(size.cast("double")) * 4).cast("int")


def _numbered(rows: DataFrame, by: list[str], order: list[str], name: str) -> DataFrame:
    """rows with `name`: gapless numbers from 0 within `by`, given through hash buckets."""
    bucket = F.pmod(F.xxhash64("row"), F.lit(BUCKETS)).cast("int")
    rows = rows.withColumn("_b", bucket)
    count = rows.groupBy(*by, "_b").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    count = count.select(*by, "_b", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_at"))
    own = F.row_number().over(Window.partitionBy(*by, "_b").orderBy(*order)) - 1
    return rows.withColumn("_own", own).join(F.broadcast(count), [*by, "_b"]).withColumn(name, (F.col("_at") + F.col("_own")).cast("long")).drop("_at", "_own", "_b")


def _ladder(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """plan (old, class, n) with the size at which its n smallest rows end: (limit, at, below).

    at and below: how many rows of the class are smaller than limit, and their bytes.
    """
    steps = rows.join(F.broadcast(plan), ["old", "class"]).groupBy("old", "class", "n", "size").agg(F.count(F.lit(1)).alias("c"))
    under = Window.partitionBy("old", "class").orderBy("size").rowsBetween(Window.unboundedPreceding, -1)
    steps = steps.withColumn("at", F.coalesce(F.sum("c").over(under), F.lit(0))).withColumn("below", F.coalesce(F.sum(F.col("c") * F.col("size")).over(under), F.lit(0)))
    return steps.where("at < n and at + c >= n").select("old", "class", "n", F.col("size").alias("limit"), "at", "below")


def reshard(docs: DataFrame, old_shard: Column, n_new: int = 24, row: Column | None = None) -> DataFrame:
    """(doc_id, size, text_crc32, old, shard, slot, moved) of each row, and `row` if it was given.

    row: a column that tells the rows of docs apart in every reading, such as file_row().
    """
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    own = F.monotonically_increasing_id() if row is None else row
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), old_shard.cast("int").alias("old"), own.alias("row"))
    rows = checkpointed(rows.withColumn("class", size_class(F.col("size"))))
    held = defaultdict(list)
    for r in rows.groupBy("old", "class").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("b")).orderBy("old", "class").collect():
        held[r["old"]].append((r["class"], r["n"], r["b"]))
    session = docs.sparkSession
    told_off = "old int, class int, n long"
    edge = marginal_classes(held, n_new)
    known = _ladder(rows, session.createDataFrame([(i, c, k + 1) for i, (c, k) in edge.items()], told_off)).collect() if edge else []  # a row for each old shard at most
    margin = {r["old"]: (r["class"], r["n"] - 1, r["below"] + (r["n"] - 1 - r["at"]) * r["limit"], r["limit"]) for r in known}
    outs, ins = plan_moves(held, n_new, margin)
    counts = {(i, c): r for i, own_ in held.items() for c, r, _ in own_}
    plan = session.createDataFrame([(i, c, n, n == counts[i, c]) for (i, c), n in outs.items()] or [(-1, -1, 0, False)], f"{told_off}, whole boolean")
    told = rows.join(F.broadcast(plan.select("old", "class", "whole")), ["old", "class"], "left")
    # of a class that moves in part, the smallest rows go: all below a limit, and enough of the limit's size
    limits = _ladder(rows, plan.where("not whole").select("old", "class", "n")).select("old", "class", "limit", (F.col("n") - F.col("at")).alias("need"))
    limits = checkpointed(limits)  # a row for each entry of the plan at most
    told = told.join(F.broadcast(limits), ["old", "class"], "left")
    ties = _numbered(told.where("size = limit"), ["old", "class"], ["row"], "k").where("k < need").select("row", F.lit(True).alias("goes"))
    told = told.join(ties, "row", "left").withColumn("moved", F.coalesce("whole", F.lit(False)) | F.coalesce(F.col("size") < F.col("limit"), F.lit(False)) | F.coalesce("goes", F.lit(False)))
    told = checkpointed(told.select("row", "doc_id", "size", "text_crc32", "old", "moved"))
    gone = _numbered(told.where("moved").withColumn("_one", F.lit(0)), ["_one"], ["row"], "nth").drop("_one")
    ends, at = [], 0
    for j, n in sorted(ins.items()):
        at += n
        ends.append((j, at))
    to = F.lit(None).cast("int")
    for j, end in reversed(ends):
        to = F.when(F.col("nth") < end, F.lit(j)).otherwise(to)
    placed = told.where("not moved").withColumn("shard", F.col("old")).unionByName(gone.withColumn("shard", to).drop("nth"))
    out = _numbered(checkpointed(placed), ["shard"], ["doc_id", "row"], "slot")
    return out.drop("row") if row is None else out


def file_row() -> Column:
    """File and place in the file of each row of a file scan: the same in every reading."""
    return F.struct(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at"))


def rewrite(docs: DataFrame, old_shard: Column, path: str, n_new: int = 24) -> DataFrame:
    """Write anew the files of the shards that gain or lose rows, all columns kept; returns the layout.

    docs: a file scan. Rows keep to their file and place, so null and repeated ids are rows like
    others. The folder has one subfolder for each shard; a column named shard or slot gives way to the new ones.
    """
    assigned = checkpointed(reshard(docs, old_shard, n_new, file_row()))
    ends = assigned.where("moved").select(F.explode(F.array("old", "shard")).alias("s")).distinct().collect()  # old and new shards at most
    touched = sorted({r["s"] for r in ends})
    rows = assigned.where(F.col("shard").isin(touched)).select(F.col("row").alias("_row"), F.col("shard").alias("_shard"), F.col("slot").alias("_slot"))
    near = docs.withColumn("_here", file_row()).where(old_shard.cast("int").isin(touched))  # a row of a touched shard comes from one
    out = near.join(rows, F.col("_here") == F.col("_row")).drop("_here", "_row", "shard", "slot").withColumnsRenamed({"_shard": "shard", "_slot": "slot"})
    out.repartition("shard", F.floor(F.col("slot") / 1_000_000)).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
    return assigned


def old_layout(n_old: int = 20) -> Column:
    """The layout that the query starts from: a hash of the id over 20 shards."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % n_old


def op3_flow_shards(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = reshard(docs, old_layout())
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "old", "moved")
