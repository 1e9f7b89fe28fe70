"""N-gram Jaccard join with a MinHash LSH forest and exact verification.

Documents are sets of five-word shingles (lower-cased ASCII; a text of one to four words
is one shingle; without a word there is none, and no link). Equal sets are one class.

The forest has `trees` trees. In each a text has a string of `deepest` MinHash values; the strings in
order are a prefix trie: texts under one node are neighbours and share its prefix. The search begins at
the longest common prefixes and shortens them a value at a time. At each node texts are
not paired: they are compared, by their whole signatures, with the node's pivots and linked to those that are alike.
A text so close to a pivot that the pivot meets all that it would meet (`same`) stops there; for it the
target recall is reached. All others go on to the node with a shorter prefix, until the prefix length at which a
pair at the threshold meets in some tree with probability `recall`: 1 - (1 - s**depth)**trees, depth 4
at the defaults. How far a stopped text may lie from the last pivot of its chain is bounded by the same distance,
so if two texts are similar, their pivots are alike, and the links connect every pair to be found.
Tasks climb the part of the tries that they hold and pass on only pivots, so a hot node reaches
its bucket as a few pivots; buckets stream the sorted strings with the pivots alone in memory.

Each component of these links is verified exactly: shingle sets are intersected by
counting, in blocks of `block` members; larger components are dealt to block pairs.

Result: doc_id, class_id (least doc_id of the class), n_links (documents linked at the
threshold, copies included), n_copies (documents with the same set, itself included).

Cases: null or blank texts form classes of their own; repeated rows of one id count as
one document (the rows are kept); rows without an id come back with null class and no
links; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.store import materialize as checkpointed
from .bytekit import LOWER, U64, PrefixHash, gather, mix, words
from .components import components

_RNG = np.random.Generator(np.random.PCG64(41))
_MULT = _RNG.integers(1, 1 << 63, 1024, dtype=np.uint64) | U64(1)
_PLUS = _RNG.integers(1, 1 << 63, 1024, dtype=np.uint64)
BLOOM_BITS = 1 << 26  # fixed bound of the one broadcast: 8 MiB


def depth_for(threshold: float, trees: int, recall: float, deepest: int = 8) -> int:
    """How far prefixes are shortened at most: the longest one, up to deepest, that reaches the target recall."""
    for depth in range(deepest, 0, -1):
        if 1 - (1 - threshold**depth) ** trees >= recall:
            return depth
    raise ValueError("too few trees for this recall")


def shingles(texts: list[bytes], n: int = 5):
    """(index, distinct sorted hashes, bounds of each text) for buffers of the texts."""
    for at, buf, bounds in gather(texts, 1_000_000):
        m = len(bounds) - 1
        if not len(buf):
            yield at, np.zeros(0, U64), np.zeros(m + 1, np.int64)
            continue
        low = LOWER[buf]
        begin, end = words(low, bounds)
        h, doc = PrefixHash(low).span(begin, end), np.searchsorted(bounds, begin, "right") - 1
        count = np.bincount(doc, minlength=m)
        key, own = np.zeros(0, U64), np.zeros(0, np.int64)
        if len(h) >= n:
            k = len(h) - n + 1
            key = np.zeros(k, U64)
            for i in range(n):
                key = mix(key * U64(31) + h[i : i + k])
            inside = doc[:k] == doc[n - 1 :]
            key, own = key[inside], doc[:k][inside]
        brief = np.flatnonzero((count > 0) & (count < n))
        if len(brief):
            first = np.concatenate([[0], np.cumsum(count)])
            more = np.zeros(len(brief), U64)
            for j, d in enumerate(brief):
                for x in h[first[d] : first[d + 1]]:
                    more[j : j + 1] = mix(more[j : j + 1] * U64(31) + x + U64(count[d]))
            key, own = np.concatenate([key, more]), np.concatenate([own, brief])
        order = np.lexsort((key, own))
        key, own = key[order], own[order]
        if len(key):
            new = np.concatenate([[True], (key[1:] != key[:-1]) | (own[1:] != own[:-1])])
            key, own = key[new], own[new]
        yield at, key, np.searchsorted(own, np.arange(m + 1))


def _signatures(key: np.ndarray, bounds: np.ndarray, size: int) -> np.ndarray:
    """[texts, size] MinHash values; texts without a shingle get zeros."""
    full = np.flatnonzero(np.diff(bounds) > 0)
    out = np.zeros((len(bounds) - 1, size), U64)
    first = bounds[:-1][full]
    if len(full):
        for i in range(size):
            x = key * _MULT[i] + _PLUS[i]
            x ^= x >> U64(29)
            out[full, i] = np.minimum.reduceat(x * U64(0xBF58476D1CE4E5B9), first)
    return out


def _digest(key: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """[texts, 2] a 128-bit hash of each shingle set."""
    total = np.concatenate([np.zeros((1, 2), U64), np.cumsum(np.stack([mix(key), mix(key ^ U64(0x5851F42D4C957F2D))], 1), axis=0, dtype=U64)])
    return total[bounds[1:]] - total[bounds[:-1]]


def _describe(docs: DataFrame, trees: int, depth: int, deepest: int) -> DataFrame:
    """(doc_id, hi, lo, n, sig): hash of the shingle set, its size, and the signature.

    sig: for each tree the hash of its first `depth` values, then a byte of each of its `deepest` values.
    """

    def work(batches):
        for batch in batches:
            ids = batch.column(0)
            for at, key, bounds in shingles(batch.column(1).fill_null(b"").to_pylist()):
                n, both = np.diff(bounds), _digest(key, bounds)
                full = _signatures(key, bounds, trees * deepest)
                nodes = np.empty((len(n), trees), U64)
                for tree in range(trees):
                    node = np.full(len(n), tree + 1, U64)
                    for i in range(tree * deepest, tree * deepest + depth):
                        node = mix(node * U64(0x9E3779B97F4A7C15) + full[:, i])
                    nodes[:, tree] = node
                sig = np.concatenate([nodes.view(np.uint8), (full >> U64(40)).astype(np.uint8)], axis=1)
                cols = [ids.slice(at, len(n)), pa.array(both[:, 0].view(np.int64)), pa.array(both[:, 1].view(np.int64)), pa.array(n, pa.int64()), pa.array([x.tobytes() for x in sig], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "hi", "lo", "n", "sig"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text")).mapInArrow(work, "doc_id long, hi long, lo long, n long, sig binary")


NODE = "key long, path long, id long, other long, far int, sig binary"
_NODE = pa.schema([("key", pa.int64()), ("path", pa.int64()), ("id", pa.int64()), ("other", pa.int64()), ("far", pa.int32()), ("sig", pa.binary())])


class Climb:
    """The search in tries: members are linked to pivots, and stop where a pivot stands for them.

    Distances are numbers of differing signature bytes. near: most of a link; same: most of a text from the
    pivot that stands for it, with what already lies behind the text (`far`) counted in.
    """

    def __init__(self, size: int, near: float, same: float):
        self.near, self.same, self.links = int(size * (1 - near)), int(size * (1 - same)), []

    def cover(self, sig, ids, far, pivots: list) -> None:
        """Compare members with pivots in order; who stops at none becomes one: [id, signature, far, index]."""
        open_ = np.ones(len(ids), bool)

        def meet(pivot, pick):
            off = (sig[pick] != pivot[1]).sum(axis=1)
            self.links += [(pivot[0], x) for x in ids[pick[off <= self.near]].tolist() if x != pivot[0]]
            stop = off + far[pick] <= self.same
            if stop.any():
                pivot[2] = max(pivot[2], int((off + far[pick])[stop].max()))
                open_[pick[stop]] = False

        for pivot in pivots:
            pick = np.flatnonzero(open_)
            if not len(pick):
                return
            meet(pivot, pick)
        while open_.any():
            p = int(open_.argmax())
            open_[p] = False
            pivots.append([int(ids[p]), sig[p], int(far[p]), p])
            meet(pivots[-1], np.flatnonzero(open_))

    def trie(self, path, sig, ids, far):
        """Members of one node in order of their paths, from the longest common prefixes towards it: (index, far) of who is left.

        The node itself, whose prefix all have in common, is left to the caller, who has its pivots.
        """
        alive, far = np.arange(len(ids)), far.copy()
        for depth in range(8, 0, -1) if len(ids) > 2 else ():
            cuts = _runs(path[alive] >> U64(8 * (8 - depth)))
            if len(cuts) == 2:
                break
            if len(cuts) == len(alive) + 1:
                continue  # no two have a prefix of this length in common
            left = []
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                part, pivots = alive[a:b], []
                if b - a > 1:
                    self.cover(sig[part], ids[part], far[part], pivots)
                    far[part[[p[3] for p in pivots]]] = [p[2] for p in pivots]
                    part = part[[p[3] for p in pivots]]
                left.append(part)
            alive = np.sort(np.concatenate(left))
        return alive, far


def _forest(links: list) -> list:
    """A spanning forest of the links: connectivity is all that later steps need."""
    root: dict = {}

    def find(x):
        path = []
        while root.get(x, x) != x:
            path.append(x)
            x = root[x]
        for y in path:
            root[y] = x
        return x

    out = []
    for a, b in links:
        x, y = find(a), find(b)
        if x != y:
            root[max(x, y)] = min(x, y)
            out.append((min(a, b), max(a, b)))
    return sorted(set(out))


def _runs(key: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin, and the end."""
    return np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]])) if len(key) else np.zeros(1, int)


def _node_batch(*cols) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _NODE)], schema=_NODE)


def candidate_links(reps: DataFrame, trees: int, deepest: int, near: float = 0.3, same: float = 0.9) -> DataFrame:
    """(a, b) links that connect all texts that meet in a trie node and look alike."""
    size = trees * deepest

    def paths(sig, tree):  # the bytes of a tree, from the left, as one number
        out = np.zeros(len(sig), U64)
        for i in range(8):
            out = (out << U64(8)) | (sig[:, tree * deepest + i].astype(U64) if i < deepest else U64(0))
        return out

    def plant(batches):
        for batch in batches:
            ids = batch.column(0).to_numpy()
            if not len(ids):
                continue
            rows = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint8).reshape(len(ids), 8 * trees + size)
            nodes, sig = np.ascontiguousarray(rows[:, : 8 * trees]).view(U64), rows[:, 8 * trees :]
            climb, none = Climb(size, near, same), np.zeros(len(ids), np.int64)
            for tree in range(trees):
                key, path = nodes[:, tree], paths(sig, tree)
                order = np.lexsort((ids, path, key))
                cuts = _runs(key[order])
                many = np.diff(cuts) > 1
                keep, far = [order[cuts[:-1][~many]]], [none[: (~many).sum()]]
                for a, b in zip(cuts[:-1][many].tolist(), cuts[1:][many].tolist()):
                    part, pivots = order[a:b], []
                    left, f = climb.trie(path[part], sig[part], ids[part], none[part])
                    climb.cover(sig[part][left], ids[part][left], f[left], pivots)
                    keep.append(part[left[[p[3] for p in pivots]]])
                    far.append(np.array([p[2] for p in pivots]))
                keep, far = np.concatenate(keep), np.concatenate(far)
                yield _node_batch(key[keep].view(np.int64), path[keep].view(np.int64), ids[keep], np.zeros(len(keep), np.int64), far, [x.tobytes() for x in sig[keep]])
            if links := _forest(climb.links):
                a, b = np.array(links, np.int64).T
                zero = np.zeros(len(a), np.int64)
                yield _node_batch(a, zero, a, b, zero, [None] * len(a))

    def join(batches):
        last, pivots = None, []
        for batch in batches:
            key, path, ids, far = (batch.column(i).to_numpy() for i in (0, 1, 2, 4))
            linked = np.asarray(batch.column(5).is_null())
            climb, sigs = Climb(size, near, same), batch.column(5)
            climb.links += list(zip(ids[linked].tolist(), batch.column(3).to_numpy()[linked].tolist()))
            pick = np.flatnonzero(~linked)
            cuts = _runs(key[pick])
            for n, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist())):
                k = int(key[pick[a]])
                if k != last:
                    last, pivots = k, []
                    if b - a == 1 and n < len(cuts) - 2:
                        continue  # alone in its node
                own = pick[a:b]
                sig = np.frombuffer(b"".join(sigs[i].as_py() for i in own.tolist()), np.uint8).reshape(len(own), size)
                left, f = climb.trie(path[own].view(U64), sig, ids[own], far[own].astype(np.int64))
                climb.cover(sig[left], ids[own][left], f[left], pivots)
            found = _forest(climb.links)
            a, b = np.array(found, np.int64).reshape(-1, 2).T
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    nodes = reps.select("id", "sig").mapInArrow(plant, NODE)
    return nodes.repartition("key").sortWithinPartitions("key", "path", "id").mapInArrow(join, "a long, b long").distinct()


def _bloom(ids: DataFrame, bits: int = BLOOM_BITS) -> bytes:
    """A bit map of the hashed ids, of a fixed size; false positives only send more rows."""
    words_ = ids.select(F.pmod(F.xxhash64("id"), F.lit(bits)).alias("h")).select(F.expr("shiftright(h, 6)").alias("w"), F.expr("shiftleft(1L, cast(pmod(h, 64) AS INT))").alias("m"))
    words_ = words_.groupBy("w").agg(F.bit_or("m").alias("m"))
    out = np.zeros(bits // 64, np.int64)
    for r in words_.toLocalIterator():  # bits / 64 rows at most
        out[r["w"]] = r["m"]
    return out.tobytes()


def _pairs_within(rows: list, threshold: float, cross: bool):
    """Exact links of [(id, weight, part, shingles)]: (id, links, root) rows."""
    ids, weight = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    side, size = np.array([r[2] for r in rows]), np.array([len(r[3]) for r in rows])
    m = len(rows)
    key, own = np.concatenate([r[3] for r in rows]), np.repeat(np.arange(m), size)
    order = np.argsort(key, kind="stable")
    key, own = key[order], own[order]
    new = np.concatenate([[True], key[1:] != key[:-1]])
    col = np.cumsum(new) - 1
    many = np.bincount(col)[col] > 1
    col, own = col[many], own[many]
    col = np.unique(col, return_inverse=True)[1] if len(col) else col
    common = np.zeros((m, m), np.float32)
    width = max(64, 2_000_000 // max(m, 1))
    for lo in range(0, int(col.max()) + 1 if len(col) else 0, width):
        pick = (col >= lo) & (col < lo + width)
        x = np.zeros((m, min(width, int(col.max()) + 1 - lo)), np.float32)
        x[own[pick], col[pick] - lo] = 1
        common += x @ x.T
    like, links = np.zeros((m, m), bool), np.zeros(m, weight.dtype)
    for lo in range(0, m, 256):  # in strips, so that nothing but `common` and `like` is as wide as the block pair
        part = common[lo : lo + 256]
        like[lo : lo + 256] = part >= threshold * (size[lo : lo + 256, None] + size[None, :] - part) - 1e-6
        if cross:
            like[lo : lo + 256] &= side[lo : lo + 256, None] != side[None, :]
        like[np.arange(lo, min(lo + 256, m)), np.arange(lo, min(lo + 256, m))] = False
        links[lo : lo + 256] = like[lo : lo + 256] @ weight
    root, todo = np.arange(m), np.ones(m, bool)
    for s in range(m):  # components of the links, breadth first
        if todo[s]:
            todo[s], front = False, np.array([s])
            while len(front):
                front = np.flatnonzero(like[front].any(axis=0) & todo)
                todo[front], root[front] = False, s
    return ids, links, ids[root]


def _verify(docs: DataFrame, members: DataFrame, threshold: float, block: int) -> DataFrame:
    """(id, links, root) of every block (pair) that a candidate component is dealt to."""
    sent = docs.sparkSession.sparkContext.broadcast(_bloom(members))

    def sets(batches):
        bits = np.frombuffer(sent.value, np.uint64)
        for batch in batches:
            h = batch.column(2).to_numpy().astype(np.int64)
            hit = np.flatnonzero((bits[h >> 6] >> (h & 63).astype(U64)) & U64(1))
            if not len(hit):
                continue
            text = batch.column(1)
            texts = [text[i].as_py() or b"" for i in hit.tolist()]
            blobs, both = [], []
            for _, key, bounds in shingles(texts):
                blobs += [key[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:])]
                both.append(_digest(key, bounds))
            hi, lo = np.concatenate(both).T
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(hit)), pa.array(hi.view(np.int64)), pa.array(lo.view(np.int64)), pa.array(blobs, pa.binary())], ["doc_id", "hi", "lo", "shingles"])

    n = len(sent.value) * 8
    few = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    few = few.where("doc_id is not null").withColumn("h", F.pmod(F.xxhash64("doc_id"), F.lit(n)))
    # of an id with several texts the one that stands for it: rows of equal hashes are equal sets
    found = few.mapInArrow(sets, "doc_id long, hi long, lo long, shingles binary").withColumnRenamed("doc_id", "id").join(members, ["id", "hi", "lo"]).dropDuplicates(["id"])
    g = F.ceil(F.col("members") / F.lit(block)).cast("int")
    found = found.withColumn("g", g).withColumn("part", F.pmod(F.xxhash64("id"), F.col("g")).cast("int"))
    tasks = F.transform(F.sequence(F.lit(0), F.col("g") - 1), lambda j: F.struct(F.least(F.col("part"), j).alias("i"), F.greatest(F.col("part"), j).alias("j")))
    found = found.withColumn("task", F.explode(tasks)).select("id", "root", "weight", "part", "shingles", F.col("task.i").alias("i"), F.col("task.j").alias("j"))

    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) * 4
    # components of one block are many and small: they share groups; a block pair is a group of its own
    found = found.withColumn("deal", F.when((F.col("i") == 0) & (F.col("j") == 0), F.pmod(F.xxhash64("root"), F.lit(parts))).otherwise(F.xxhash64("root", "i", "j")))

    def check(table: pa.Table) -> pa.Table:
        table = table.sort_by([("root", "ascending"), ("i", "ascending"), ("j", "ascending"), ("id", "ascending")])
        root, i, j = (table.column(c).to_numpy() for c in ("root", "i", "j"))
        cuts = np.flatnonzero(np.concatenate([[True], (root[1:] != root[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1]), [True]]))
        ids, weight, part = (table.column(c).to_numpy() for c in ("id", "weight", "part"))
        blobs, out = table.column("shingles"), []
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
            rows = [(ids[r], weight[r], part[r], np.frombuffer(blobs[r].as_py(), U64)) for r in range(a, b)]
            out.append(_pairs_within(rows, threshold, i[a] != j[a]))
        x, y, z = (np.concatenate(c).astype(np.int64) for c in zip(*out))
        return pa.table({"id": x, "links": y, "root": z})

    return found.groupBy("deal").applyInArrow(check, "id long, links long, root long")


def similarity_classes(docs: DataFrame, threshold: float = 0.8, trees: int = 16, recall: float = 0.999, block: int = 1024, deepest: int = 8) -> DataFrame:
    """One row per document row: doc_id, class_id, n_links, n_copies. deepest: 8 at most."""
    if not 1 <= deepest <= 8:
        raise ValueError("deepest: 1 to 8")
    told = checkpointed(_describe(docs, trees, depth_for(threshold, trees, recall, deepest), deepest))
    once = told.where("doc_id is not null and n > 0").groupBy("doc_id").agg(F.min_by(F.struct("hi", "lo", "sig"), F.struct("hi", "lo")).alias("x")).select("doc_id", "x.*")
    reps = checkpointed(once.groupBy("hi", "lo").agg(F.min("doc_id").alias("id"), F.count(F.lit(1)).alias("weight"), F.first("sig").alias("sig")))
    near = components(candidate_links(reps, trees, deepest)).withColumnRenamed("node", "id")
    sized = near.join(near.groupBy("root").agg(F.count(F.lit(1)).alias("members")), "root")
    members = checkpointed(sized.join(reps.select("id", "hi", "lo", "weight"), "id"))
    checked = checkpointed(_verify(docs, members, threshold, block))
    links = checked.groupBy("id").agg(F.sum("links").alias("links"))
    classes = components(checked.select(F.col("id").alias("a"), F.col("root").alias("b")))
    rows = reps.select("hi", "lo", "id", "weight").join(links, "id", "left").join(classes.withColumnRenamed("node", "id"), "id", "left")
    rows = rows.select("hi", "lo", F.coalesce("root", "id").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.col("weight").alias("n_copies"))
    out = told.select("doc_id", F.when(F.col("n") > 0, F.col("hi")).alias("hi"), F.when(F.col("n") > 0, F.col("lo")).alias("lo")).join(rows, ["hi", "lo"], "left")
    own = F.col("doc_id").isNotNull()
    return out.select(
        "doc_id",
        F.when(own, F.coalesce("class_id", "doc_id")).alias("class_id"),
        F.when(own, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long").alias("n_links"),
        F.when(own, F.coalesce("n_copies", F.lit(1))).otherwise(1).cast("long").alias("n_copies"),
    )


def keep_documents(docs: DataFrame, **how) -> DataFrame:
    """One document of each class (the least id), with all columns; rows without an id stay."""
    gone = similarity_classes(docs, **how).where("class_id <> doc_id").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, docs["doc_id"].cast("long") == gone["_gone"], "left_anti")


def op7_lsh_forest(spark, sf_dir: str) -> DataFrame:
    return similarity_classes(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
