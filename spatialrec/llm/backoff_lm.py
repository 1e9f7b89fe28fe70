"""Language-model scoring with a weighted backoff automaton learnt from the corpus.

A smoothed n-gram model (order 4 by default) is an automaton. Its states are the histories of up to
three tokens that training texts go on from; the empty history is the root. A state has an arc for
each continuation seen in training, and a failure arc to the state of its history without the first token:

    arc of w from state h      log10 p(w | h), p(w | h) = (c(h w) + k p(w | h')) / (c(h) + k)
    failure arc of h to h'     log10(k / (c(h) + k))
    arc of w from the root     log10 p(w), p(w) = (c(w) + 0.1) / (N + 0.1 (V + 1))

with one weight k for each order, so the probabilities after each state sum to one. A text is
walked once from left to right from the state of the beginning; the walk carries its state, takes
the arc of the next token or else failure arcs until one has it, and adds up the weights. An arc leads to
the longest history that training texts go on from. A block walks all its texts side by side.

Counting. Blocks send their distinct words and bigrams with training counts to buckets, which tell
each block what others hold beside it. A longer n-gram can come in another block only if all its bigrams do, so
a second exchange asks for those alone; of all others the block has the whole count itself. (Held-out texts
ask too, so that whoever holds such an n-gram in training sends its count.)
Each block builds the part of the automaton that its texts can reach. No table of the vocabulary
is gathered in one place, and no count is cut off.

Words are compared by 64-bit hashes of their lower-cased bytes (N is exact; V and n_known are but for
colliding hashes, of which fewer than one is expected below some 6e9 distinct words). Longer n-grams
have keys of 40 bits beside their bucket: one in some 300,000 is counted together with another, at any size.

Cases: a null text is empty and has one token, the end; a null doc_id is held in
training as the text of no id and comes back null; with no training rows every token
is unknown and N is 0; repeated rows count once each; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import DIRECT, NO_ID, by_bucket, by_code, code, deal, dealt, opened, put, relay, size_blocks, take, thick, thin
from .bytekit import LOWER, U64, PrefixHash, gather, mix, words
from .suffix_dedup import _ANSWER, _MESSAGE, ANSWER, MESSAGE, _firsts, _table

END = U64(0x5EED0000000000E1)  # fixed value: the end token, also the state that a text begins in
WEIGHTS = (100.0, 10.0, 1.0)  # k of the second, third and fourth order: of eight triples the best on held-out texts at scale 0.1
ROWS = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def held_out(ids: np.ndarray, folds: int = 10) -> np.ndarray:
    return np.array([x != NO_ID and zlib.crc32(str(x).encode()) % folds == 0 for x in ids.tolist()], bool)


def tokens(bounds: np.ndarray, buf: np.ndarray):
    """(hash, document index) of each token in order: the words of each text, then its end."""
    low = LOWER[buf]
    begin, end = words(low, bounds)
    n = len(bounds) - 1
    doc = np.searchsorted(bounds, begin, "right") - 1
    h = np.concatenate([PrefixHash(low).span(begin, end) if len(begin) else np.zeros(0, U64), np.full(n, END)])
    doc = np.concatenate([doc, np.arange(n)])
    order = np.argsort(doc, kind="stable")
    return h[order], doc[order]


def _index(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, and the index of each key among them."""
    n = len(keys)
    low, free = U64(max(1, n.bit_length())), U64(64 - max(1, int(keys.max()).bit_length() if n else 1))
    packed = np.sort((keys << free >> low << low) | np.arange(n, dtype=U64))  # the place in the low bits: one fast sort
    at = (packed & ((U64(1) << low) - U64(1))).astype(np.int64)
    new = _firsts(packed >> low)
    ordered = keys[at]
    if (ordered[1:] != ordered[:-1])[~new[1:]].any():  # keys that differ in the low bits alone
        at = np.argsort(keys, kind="stable")
        ordered = keys[at]
        new = _firsts(ordered)
    out = np.empty(n, np.int32)
    out[at] = np.cumsum(new, dtype=np.int32) - 1
    return ordered[new], out


class Grams:
    """The n-grams of a block by the token they end at; the beginning of a text counts as END before it.

    codes[k]: distinct codes of order k + 1 in order; at[k]: the index of each token's gram, -1 where
    the text has no such gram; count[k]: training counts, first the block's own; told[k]: where other
    blocks hold the gram too.
    """

    def __init__(self, table: pa.Table, n: int, folds: int):
        self.n, self.told, self.ids, hs, docs, base = n, {}, [], [], [], 0
        for ids, bounds, buf in dealt(table):
            h, doc = tokens(bounds, buf)
            hs.append(h)
            docs.append((doc + base).astype(np.int32))
            self.ids.append(ids)
            base += len(ids)
        self.ids, self.doc, h = np.concatenate(self.ids), np.concatenate(docs), np.concatenate(hs)
        self.first = np.flatnonzero(_firsts(self.doc))
        self.place = (np.arange(len(h)) - np.repeat(self.first, np.diff(np.append(self.first, len(h))))).astype(np.int32)
        self.out = held_out(self.ids, folds)
        self.train, self.hash, self.gram = ~self.out[self.doc], h, h
        self.codes, self.at, self.count = [], [], []

    def add(self, k: int, where: np.ndarray | None = None) -> None:
        """Order k + 1, of all tokens or of those given."""
        if k:
            before = np.concatenate([[END], self.gram[:-1]])
            before[self.first] = END
            self.gram = mix(before * U64(0x9FB21C651E98DF25) + self.hash + U64(k))
        pick = self.place >= k - 1 if where is None else where & (self.place >= k - 1)
        whole = bool(pick.all())
        keys, at = _index(self.gram if k == 0 else code(self.gram if whole else self.gram[pick], self.n))
        if whole:
            every, train = at, self.train
        else:
            every, train = np.full(len(self.hash), -1, np.int32), self.train[pick]
            every[pick] = at
        self.codes.append(keys)
        self.at.append(every)
        self.count.append(np.bincount(at[train], minlength=len(keys)))

    def wide(self, k: int) -> np.ndarray:
        """The tokens at which a gram of order k + 1 ends whose bigrams all come in other blocks too, trained on or not."""
        more = self.told[1][self.at[1]]
        run = more.copy()
        for j in range(1, k):
            run[j:] &= more[:-j]
        return run & (self.place >= k - 1)

    def asked(self, k: int) -> np.ndarray:
        if k < 2:
            return np.arange(len(self.codes[k]))
        mark = np.zeros(len(self.codes[k]), bool)
        mark[self.at[k][self.wide(k)]] = True
        return np.flatnonzero(mark)

    def slices(self, k: int):
        """(bucket, indexes) of what is asked about order k + 1."""
        pick = self.asked(k)
        cut = by_bucket if k == 0 else by_code
        for bucket, s in cut(self.codes[k][pick], self.n):
            yield bucket, pick[s]

    def hear(self, answers: pa.Table, orders: tuple[int, ...]) -> None:
        """Whole counts in place of own ones."""
        known: dict[int, list] = {k: [] for k in orders}
        if answers.num_rows:
            for bucket, kind, blob in zip(*(answers.column(c).to_pylist() for c in ("bucket", "kind", "blob"))):
                if kind in known:
                    known[kind].append((bucket, *take(blob)))
        for k in orders:
            asked = dict(self.slices(k)) if known[k] else {}
            self.told[k] = np.zeros(len(self.codes[k]), bool)
            for bucket, mask, total in known[k]:
                pick = asked[bucket][np.flatnonzero(np.unpackbits(mask)[: len(asked[bucket])])]
                self.count[k][pick], self.told[k][pick] = total, True


def grams_of(table: pa.Table, n: int, folds: int, order: int) -> Grams:
    out = Grams(table, n, folds)
    for k in range(order):
        out.add(k)
    return out


def _tally(keys: np.ndarray, weight: np.ndarray):
    order = np.argsort(keys)
    keys, weight = keys[order], weight[order]
    begin = np.flatnonzero(_firsts(keys))
    return keys[begin], (np.add.reduceat(weight, begin) if len(begin) else weight).astype(np.int64)


def _message(codes: np.ndarray, count: np.ndarray) -> bytes:
    """Keys in order and the counts that are not one."""
    more = np.flatnonzero(count != 1)
    return put(thin(codes), more.astype(np.int32), count[more])


def _read(blob: bytes):
    planes, more, c = take(blob)
    keys = thick(planes)
    count = np.ones(len(keys), np.int64)
    count[more] = c
    return keys, count


def _ask(grams: Grams, block: int, orders: tuple[int, ...]) -> pa.Table:
    return _table([(b, block, k, _message(grams.codes[k][pick], grams.count[k][pick])) for k in orders for b, pick in grams.slices(k)], _MESSAGE)


def _ask_more(table: pa.Table, answers: pa.Table, n: int, folds: int, order: int) -> pa.Table:
    if not table.num_rows or order < 3:
        return _table([], _MESSAGE)
    grams = grams_of(table, n, folds, 2)
    grams.hear(answers, (0, 1))
    for k in range(2, order):
        grams.add(k, grams.wide(k))
    return _ask(grams, table.column("block")[0].as_py(), tuple(range(2, order)))


def _rows(table: pa.Table, kind: int) -> list[tuple]:
    return [(b, *_read(x)) for b, k, x in zip(*(table.column(c).to_pylist() for c in ("block", "kind", "blob"))) if k == kind]


def _tell(table: pa.Table, orders: tuple[int, ...]) -> pa.Table:
    bucket, out = table.column("bucket")[0].as_py(), []
    for kind in orders:
        rows = _rows(table, kind)
        if not rows:
            continue
        known, own = _index(np.concatenate([r[1] for r in rows]))
        total = np.bincount(own, np.concatenate([r[2] for r in rows]), len(known)).astype(np.int64)  # exact below 2**53
        holders, at = np.bincount(own, minlength=len(known)), 0
        for block, keys, _ in rows:
            mine = own[at : (at := at + len(keys))]
            more = holders[mine] > 1  # else the block has the whole count; it knows the order in which it asked
            if more.any():
                out.append((block, bucket, kind, put(np.packbits(more), total[mine[more]])))
    return _table(out, _ANSWER)


def totals(docs: DataFrame, n: int, folds: int, direct: int = DIRECT) -> tuple[int, int]:
    """(N, V): training tokens and distinct training tokens, counted over all documents."""

    def ask(batches):
        for batch in batches:
            ids = batch.column(0).fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64)
            found = []
            for at, buf, bounds in gather(batch.column(1).fill_null(b"").to_pylist(), 1_000_000):
                h, doc = tokens(bounds, buf)
                train = ~held_out(ids[at : at + len(bounds) - 1], folds)[doc]
                found.append(_tally(h[train], np.ones(train.sum(), np.int64)))
            if found:
                keys, count = _tally(*(np.concatenate(x) for x in zip(*found)))
                yield from _table([(b, 0, 0, _message(keys[s], count[s])) for b, s in by_bucket(keys, n)], _MESSAGE).to_batches()

    def tell(table: pa.Table) -> pa.Table:
        rows = _rows(opened(table), 0)
        known, count = _tally(np.concatenate([r[1] for r in rows]), np.concatenate([r[2] for r in rows]))
        return pa.table({"tokens": pa.array([int(count.sum())], pa.int64()), "words": pa.array([len(known)], pa.int64())})

    few = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    sums = relay(few.mapInArrow(ask, MESSAGE), "bucket", n, direct).groupBy("bucket").applyInArrow(tell, "tokens long, words long").agg(F.sum("tokens"), F.sum("words")).first()
    return int(sums[0] or 0), int(sums[1] or 0)


class Automaton:
    """States, arcs and failure arcs over the n-grams that a block's texts hold.

    The state of gram i of order k + 1 is first[k] + i, the root is 0. arc[k][i] is the weight of the arc that
    adds the last token of gram i of order k + 1 to the history before it; fail[k][i] that of the failure arc of
    the state of gram i. lives[k]: the gram is an arc, and, unless a text ends with it, a state.
    """

    def __init__(self, grams: Grams, sums: tuple[int, int], weights: tuple[float, ...]):
        n_all, v = sums
        self.order, self.grams = len(weights) + 1, grams
        self.lives = [c > 0 for c in grams.count]
        self.end = int(np.searchsorted(grams.codes[0], END))
        self.first = 1 + np.concatenate([[0], np.cumsum([len(c) for c in grams.codes[:-1]])]).astype(np.int64)
        p = (grams.count[0] + 0.1) / (n_all + 0.1 * (v + 1))
        self.arc, self.fail = [np.log10(p)], []
        for k in range(1, self.order):
            self.fail.append(np.log10(weights[k - 1] / (grams.count[k - 1] + weights[k - 1])))
            word, prefix, suffix = self.parts(k)
            history = grams.count[k - 1][prefix]
            p = np.where(history > 0, (grams.count[k] + weights[k - 1] * p[suffix]) / (history + weights[k - 1]), p[suffix])
            self.arc.append(np.log10(p))

    def parts(self, k: int):
        """Of each gram of order k + 1: its last token, the gram before it and the gram without its first token."""
        at = self.grams.at
        some = np.flatnonzero(at[k] >= 0)
        end = np.empty(len(self.grams.codes[k]), np.int64)  # a token at which the gram ends
        end[at[k][some]] = some
        prefix = at[k - 1][end - 1]
        if k == 1:  # the first token of a text comes after END
            prefix = np.where(self.grams.place[end] == 0, self.end, prefix)
        return at[0][end], prefix, at[k - 1][end]

    def walk(self) -> np.ndarray:
        """log10 probability of each token of the block's texts, each text from its beginning.

        The grams that end at a token are known by index, so arcs need no search: the state carried to a token is the
        longest history before it that is one, failure arcs are taken while its arc is missing, and
        the arc that is found leads to the next state. All tokens take the step of one order at a time.
        """
        at, n = self.grams.at, len(self.grams.doc)
        found = np.zeros(n, np.int8)  # tokens of the longest gram that is an arc
        for k in range(self.order):
            found[self.lives[k][at[k]] & (at[k] >= 0)] = k + 1
        state = np.empty(n, np.int8)  # tokens of the state before each token
        state[1:] = np.minimum(found[:-1], self.order - 1)
        state[self.grams.first] = self.lives[0][self.end]
        found = np.maximum(found, 1)  # the root has an arc for every token
        total = self.arc[0][at[0]]
        for k in range(1, self.order):
            here = np.flatnonzero(found == k + 1)
            total[here] = self.arc[k][at[k][here]]
        for k in range(1, self.order):
            here = np.flatnonzero((state >= k) & (found <= k))  # the state of k tokens lacks the arc
            before = at[k - 1][here - 1]
            if k == 1:
                before = np.where(self.grams.place[here] == 0, self.end, before)
            total[here] += self.fail[k - 1][before]
        return total

    def step(self, state: int, word: int) -> tuple[int, float]:
        """(next state, log10 probability) of one token from any state: the walk of a single reader."""
        if not hasattr(self, "_arcs"):
            self._arcs, self._down = {}, {}
            reach = {0: np.where(self.lives[0] & (np.arange(len(self.arc[0])) != self.end), self.first[0] + np.arange(len(self.arc[0])), 0)}
            for k in range(1, self.order):
                last, prefix, suffix = self.parts(k)
                short = reach[k - 1][suffix]
                own = self.first[k] + np.arange(len(last)) if k < self.order - 1 else short
                reach[k] = np.where(self.lives[k] & (last != self.end), own, short)
                for i in np.flatnonzero(self.lives[k]).tolist():
                    self._arcs[int(self.first[k - 1] + prefix[i]), int(last[i])] = int(reach[k][i]), float(self.arc[k][i])
                if k < self.order - 1:
                    self._down |= {int(self.first[k]) + i: int(x) for i, x in enumerate(short.tolist())}
            self._root = reach[0]
        total = 0.0
        while state:
            if (state, word) in self._arcs:
                to, weight = self._arcs[state, word]
                return to, total + weight
            k = int(np.searchsorted(self.first, state, "right")) - 1
            total += float(self.fail[k][state - self.first[k]])
            state = self._down.get(state, 0)
        return int(self._root[word]), total + float(self.arc[0][word])


def _score(table: pa.Table, answers: pa.Table, sums: tuple[int, int], weights: tuple[float, ...], folds: int, n: int) -> pa.Table:
    if not table.num_rows:
        return pa.Table.from_batches([], _SCORES)
    order = len(weights) + 1
    grams = grams_of(table, n, folds, order)
    grams.hear(answers, (0, 1)[:order])
    grams.hear(answers, tuple(range(2, order)))
    machine, m = Automaton(grams, sums, weights), len(grams.ids)
    add = lambda x: np.bincount(grams.doc, x, minlength=m)
    columns = [
        [None if x == NO_ID else x for x in grams.ids.tolist()], grams.out, np.bincount(grams.doc, minlength=m), add(machine.lives[0][grams.at[0]]).astype(np.int64),
        np.full(m, sums[0]), add(machine.arc[0][grams.at[0]]), add(machine.walk()),
    ]
    return pa.table([pa.array(c, f.type) for c, f in zip(columns, _SCORES)], schema=_SCORES)


_SCORES = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])


def score(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, folds: int = 10, block_bytes: int = 6_000_000, n_blocks: int | None = None, direct: int = DIRECT) -> DataFrame:
    """One row per document. weights: k of the orders from the second on; their number gives the model's order (2 or more)."""
    if not weights:
        raise ValueError("weights: one or more")
    n, order = n_blocks or size_blocks(docs, block_bytes), len(weights) + 1
    sums = totals(docs, n, folds, direct)
    text = deal(docs, n)
    go = lambda df, by: relay(df, by, n, direct).groupBy(by)
    asked = text.groupBy("block").applyInArrow(lambda t: _ask(grams_of(t, n, folds, 2), t.column("block")[0].as_py(), (0, 1)), MESSAGE)
    answers = go(asked, "bucket").applyInArrow(lambda t: _tell(opened(t), (0, 1)), ANSWER)
    if order > 2:
        asked = text.groupBy("block").cogroup(go(answers, "block")).applyInArrow(lambda t, a: _ask_more(t, opened(a), n, folds, order), MESSAGE)
        answers = answers.unionByName(go(asked, "bucket").applyInArrow(lambda t: _tell(opened(t), tuple(range(2, order))), ANSWER))
    return text.groupBy("block").cogroup(go(answers, "block")).applyInArrow(lambda t, a: _score(t, opened(a), sums, weights, folds, n), ROWS)


def op9_backoff_lm(spark, sf_dir: str) -> DataFrame:
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
