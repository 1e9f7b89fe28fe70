"""Quality rules with an isolation forest on their statistics.

The rule statistics of a text (symbols, repeated lines and word windows, capitals,
word lengths ...) are one vectorised pass over Arrow batches. The forest isolates rows
by random splits of the box that the labelled rows span; short paths are anomalies.
It is fitted on all labelled rows. Half of them, by a hash of their id, grow the trees (the good ones) and span
the box: as isolation forests do, each tree isolates `size` rows of its own, drawn from all of them. The other
half, which the trees never saw, calibrates the threshold with both labels, by exact order statistics of all its paths:
it may reject the share `allow` of the good ones (default 0.001), and goes down from there
to the middle between the bad ones that it still rejects and the next good one.

Cases: a null or empty text has no words and fails the base rule; without labelled good
rows only the base rule rejects; labels of one document count once; repeated rows and
null ids are judged each by its own text; other columns are ignored (or, by
keep_documents, passed through unchanged); an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.store import materialize as checkpointed
from .bytekit import U64, WHITE, PrefixHash, gather, mix, words

ROWS = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_marks", "n_lines", "n_distinct", "n_adjacent")
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_MARK = np.zeros(256, bool)
_MARK[[ord(c) for c in "!?~^=_+{}[]\\@/"]] = True
_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True
_LETTER[192:] = True


def _twice(doc: np.ndarray, key: np.ndarray) -> np.ndarray:
    """2 where a (doc, key) was seen before, 1 where it comes again later, by position; 0 if alone."""
    order = np.lexsort((np.arange(len(key)), key, doc))
    same = np.zeros(len(key), bool)
    if len(key) > 1:
        same[1:] = (doc[order][1:] == doc[order][:-1]) & (key[order][1:] == key[order][:-1])
    first = np.zeros(len(key), np.int8)
    first[order] = np.where(same, 2, np.append(same[1:], False) * 1)
    return first


def statistics(texts: list[bytes]) -> np.ndarray:
    """[documents, COUNTS] exact counts."""
    out = np.zeros((len(texts), len(COUNTS)), np.int64)
    for at, buf, bounds in gather(texts, 1_000_000):
        n = len(bounds) - 1
        if not len(buf):
            continue
        begin, end = words(buf, bounds)
        doc = np.searchsorted(bounds, begin, "right") - 1
        ph = PrefixHash(buf)
        h = ph.span(begin, end)
        total = lambda flags: np.diff(np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])[bounds])
        part = out[at : at + n]
        part[:, 0] = np.bincount(doc, minlength=n)
        part[:, 1] = total(((buf & 0xC0) != 0x80) & ~WHITE[buf])
        part[:, 2] = total(_SYMBOL[buf])
        part[:, 5], part[:, 6] = total(_UPPER[buf]), total(_MARK[buf])
        # lines: between \n of one text
        cut = np.flatnonzero(buf == 10)
        starts = np.unique(np.concatenate([bounds[:-1], cut + 1]))
        starts = starts[starts < len(buf)]
        own = np.searchsorted(bounds, starts, "right") - 1
        ends = np.minimum(bounds[own + 1], np.append(cut, len(buf))[np.searchsorted(cut, starts)])
        solid = np.concatenate([[0], np.cumsum(~WHITE[buf], dtype=np.int64)])
        full = solid[ends] > solid[starts]
        starts, ends, own = starts[full], ends[full], own[full]
        part[:, 3] = np.bincount(own[_twice(own, ph.span(starts, ends)) == 2], minlength=n)
        part[:, 7] = np.bincount(own, minlength=n)
        # five-word windows
        if len(h) >= 5:
            m = len(h) - 4
            key = np.zeros(m, U64)
            for i in range(5):
                key = mix(key + h[i : i + m])
            inside = np.flatnonzero(doc[:m] == doc[4:])
            again = inside[_twice(doc[inside], key[inside]) > 0]
            edge = np.zeros(len(h) + 1, np.int64)
            edge[again] += 1
            edge[again + 5] -= 1
            part[:, 4] = np.bincount(doc[np.cumsum(edge[:-1]) > 0], minlength=n)
        part[:, 8] = np.bincount(doc[_twice(doc, h) != 2], minlength=n)
        alike = np.flatnonzero((h[1:] == h[:-1]) & (doc[1:] == doc[:-1]))
        part[:, 9] = np.bincount(doc[alike], minlength=n)
    return out


def features(c: np.ndarray) -> np.ndarray:
    """Rule ratios, each in a bounded range, from the counts."""
    c = c.astype(float)
    w, ch = np.maximum(c[:, 0], 1), np.maximum(c[:, 1], 1)
    return np.stack([
        np.minimum(4 * c[:, 2] / w, 1), c[:, 3] / np.maximum(c[:, 7], 1), c[:, 4] / w, np.minimum(c[:, 5] / ch, 1),
        np.minimum(c[:, 6] / w, 1), np.minimum(4 * c[:, 9] / w, 1), np.minimum(ch / w, 40) / 40,
    ], axis=1)


class IsolationForest:
    """Random axis splits of the box [low, high]; `paths` gives the mean path length.

    rows: in an order that has nothing to do with them; if there are enough, each tree has `size` that no other has.
    """

    def __init__(self, rows: np.ndarray, low: np.ndarray, high: np.ndarray, trees: int = 200, size: int = 256, depth: int = 32, seed: int = 7):
        self.depth, rng = depth, np.random.Generator(np.random.PCG64(seed))
        self.trees = []
        for tree in range(trees):
            pick = rows[tree * size : (tree + 1) * size] if len(rows) >= trees * size else rows[rng.permutation(len(rows))[:size]]
            nodes: list[list[float]] = []  # feature, cut, left, right, path added at a leaf

            def grow(part, lo, hi, level):
                at = len(nodes)
                nodes.append([-1, 0.0, at, at, float(level + _rest(len(part)))])
                open_ = np.flatnonzero(hi > lo)
                if len(part) > 1 and level < depth and len(open_):
                    f = int(open_[rng.integers(len(open_))])
                    cut = rng.uniform(lo[f], hi[f])
                    down, up = hi.copy(), lo.copy()
                    down[f] = up[f] = cut
                    left = grow(part[part[:, f] <= cut], lo, down, level + 1)
                    nodes[at][:4] = [f, cut, left, grow(part[part[:, f] > cut], up, hi, level + 1)]
                return at

            grow(pick, low.astype(float), high.astype(float), 0)
            self.trees.append(np.array(nodes))

    def paths(self, x: np.ndarray) -> np.ndarray:
        total, rows = np.zeros(len(x)), np.arange(len(x))
        for t in self.trees:
            feature, at = t[:, 0].astype(np.int32), np.zeros(len(x), np.int64)
            kids = t[:, 2:4].astype(np.int64)
            for _ in range(self.depth):
                f = feature[at]
                if (f < 0).all():
                    break
                at = kids[at, (x[rows, np.maximum(f, 0)] > t[at, 1]).astype(np.int8)]
            total += t[at, 4]
        return total / len(self.trees)


def _rest(n: int) -> float:
    """Mean path of an unsuccessful search among n rows, as isolation forests add at a leaf."""
    return 0.0 if n < 2 else 1.0 if n == 2 else 2.0 * (np.log(n - 1) + 0.5772156649) - 2.0 * (n - 1) / n


def _labelled(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, x, good, grows): features of each labelled document that the base rule lets through."""

    def work(batches):
        for batch in batches:
            c = statistics(batch.column(1).fill_null(b"").to_pylist())
            passed = np.flatnonzero(~base_rule(c))  # the forest judges only what the base rule lets through
            ids = batch.column(0).take(pa.array(passed))
            grows = mix(ids.to_numpy().view(U64) ^ U64(0x2545F4914F6CDD1D)) & U64(1) == 0
            yield pa.RecordBatch.from_arrays([ids, pa.array(list(features(c[passed])), pa.list_(pa.float64())), pa.array(grows)], ["doc_id", "x", "grows"])

    own = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").where("doc_id is not null AND quality IN (0, 1)")
    own = own.groupBy("doc_id").agg((F.max("quality") == 1).alias("good"))
    few = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text")).where("doc_id is not null")
    found = few.mapInArrow(work, "doc_id long, x array<double>, grows boolean").join(own, "doc_id")
    return found.groupBy("doc_id").agg(F.min("x").alias("x"), F.first("good").alias("good"), F.first("grows").alias("grows"))  # one row of a repeated id


def fit(docs: DataFrame, labels: DataFrame, trees: int = 200, size: int = 256, allow: float = 0.001):
    """(forest, threshold) from all labelled rows, or None without good ones.

    The driver gets counts, the box, the trees' own rows (trees * size at most) and the three values of the threshold.
    """
    rows = checkpointed(_labelled(docs, labels))
    count = {(r["good"], r["grows"]): r["count"] for r in rows.groupBy("good", "grows").count().collect()}
    if not any(good for good, _ in count):
        return None
    if min(count.get((True, True), 0), count.get((True, False), 0)) < 2:  # too few to hold any out
        rows, held = rows.withColumn("grows", F.lit(True)), rows
    else:
        held = rows.where("NOT grows")
    grown, n = rows.where("grows"), len(features(np.zeros((1, len(COUNTS)))).T)
    box = grown.agg(*[f(F.col("x")[i]) for f in (F.min, F.max) for i in range(n)]).first()
    low, high = np.array(box[:n]), np.array(box[n:])
    own = grown.where("good").orderBy(F.xxhash64("doc_id"), "doc_id").select("x").limit(trees * size)
    forest = IsolationForest(np.array([r["x"] for r in own.collect()]), low, np.maximum(high, low + 1e-9), trees, size)
    return forest, _threshold(_paths(held, forest), allow)


def _paths(rows: DataFrame, forest: IsolationForest) -> DataFrame:
    """(good, path) of each row."""

    def work(batches):
        for batch in batches:
            if batch.num_rows:
                path = forest.paths(np.array(batch.column(1).to_pylist()))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(path)], ["good", "path"])

    return checkpointed(rows.select("good", "x").mapInArrow(work, "good boolean, path double"))


def _threshold(paths: DataFrame, allow: float) -> float:
    """calibrate() of all rows at any number of them."""
    good, bad = paths.where("good").select("path"), paths.where("NOT good")
    most = good.orderBy("path").offset(int(good.count() * allow)).limit(1).first()[0]
    low = bad.where(F.col("path") < most).agg(F.max("path")).first()[0]
    return _edge(most, low, None if low is None else good.where(F.col("path") > low).agg(F.min("path")).first()[0])


def calibrate(good: np.ndarray, bad: np.ndarray, allow: float) -> float:
    """The least mean path that is kept; good: paths of held-out good rows in order, bad: of bad ones."""
    most = float(good[int(len(good) * allow)])  # what is below is rejected: at most the share `allow`
    caught = bad[bad < most]
    low = float(caught.max()) if len(caught) else None
    return _edge(most, low, None if low is None else float(good[np.searchsorted(good, low, "right")]))


def _edge(most: float, low: float | None, above: float | None) -> float:
    """low: the last bad one that is caught, above: the next good one after it."""
    return most - 1e-9 if low is None else (low + above) / 2


def base_rule(c: np.ndarray) -> np.ndarray:
    return (c[:, 0] < 10) | (100 * c[:, 4] > 20 * c[:, 0])


def _verdict(texts: list[bytes], model):
    c = statistics(texts)
    failed = base_rule(c)
    kept = ~failed
    if model is not None and kept.any():
        kept[kept] = model[0].paths(features(c[kept])) >= model[1]
    return c, failed, kept


def judge(docs: DataFrame, model) -> DataFrame:
    """The counts and the verdict of each document."""

    def work(batches):
        for batch in batches:
            c, failed, kept = _verdict(batch.column(1).fill_null(b"").to_pylist(), model)
            cols = [batch.column(0), *[pa.array(c[:, i]) for i in range(5)], pa.array(failed), pa.array(kept)]
            yield pa.RecordBatch.from_arrays(cols, [x.split()[0] for x in ROWS.split(", ")])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text")).mapInArrow(work, ROWS)


def keep_documents(docs: DataFrame, model) -> DataFrame:
    """The kept documents with all their columns, without a shuffle."""
    at = docs.columns.index("text")

    def work(batches):
        for batch in batches:
            texts = [(t or "").encode() for t in batch.column(at).to_pylist()]
            yield batch.filter(pa.array(_verdict(texts, model)[2]))

    return docs.mapInArrow(work, docs.schema)


def op10_quality_forest(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return judge(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
