"""Suffix-array removal of byte strings that an earlier document already holds.

Every window of `length` bytes that also starts in a document with a smaller id
is removed. A window is found through the smallest of its `key`-byte hashes (its
anchor): equal windows have equal anchors, so only anchors that two documents
share can matter, about one byte in thirteen is an anchor, and no window is missed.

1. blocks send the distinct anchor hashes to buckets, which say which are shared;
2. blocks send the distinct byte contexts of shared anchors (what stands left and right
   of them, and a second hash of the anchor); a bucket sorts the suffixes behind equal
   anchors by a mergesort whose comparisons are binary searches on prefix polynomial
   hashes, checks the neighbours' bytes (a collision falls back to the bytes themselves)
   and finds the least document of each window;
3. blocks mark and remove. Anchors in more than `hot` documents are asked for by
   window instead of by anchor, so a bucket holds at most `hot` contexts of an anchor (some 2.5 MB); windows
   take far more bytes, so only anchors that need it go that way.

Cases: a null text is empty; documents shorter than `length` lose nothing; rows with
equal doc_id never remove each other's bytes; a null doc_id counts as the smallest id
and comes back null; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import DIRECT, NO_ID, by_bucket, by_code, code, deal, opened, pieces, put, relay, size_blocks, take, thick, thin
from .bytekit import U64, PrefixHash, mix, slide

ROWS = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
MESSAGE = "bucket int, block int, kind int, blob binary"
ANSWER = "block int, bucket int, kind int, blob binary"
_MESSAGE = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())])
_ANSWER = pa.schema([("block", pa.int32()), ("bucket", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())])


class Windows:
    """Geometry: windows of `length` bytes, anchors of `key` bytes, `reach` offsets of an anchor."""

    def __init__(self, length: int):
        self.length = length
        self.reach = length // 2
        self.key = length - self.reach + 1
        self.side = self.reach - 1  # bytes on either side of an anchor that its windows can hold

    def anchors(self, buf: np.ndarray, bounds: np.ndarray):
        """(prefix hashes, position, hash, document index) of each anchor in a buffer."""
        ph, n = PrefixHash(buf), len(buf)
        none = np.zeros(0, np.int64)
        if n < self.length:
            return ph, none, np.zeros(0, U64), none
        h = ph.every(self.key)
        open_ = np.zeros(n + 1, np.int32)  # window starts that stay within their document
        wide = np.diff(bounds) >= self.length
        np.add.at(open_, bounds[:-1][wide], 1)
        np.add.at(open_, bounds[1:][wide] - self.length + 1, -1)
        valid = np.cumsum(open_)[: n - self.length + 1] > 0
        low = np.where(valid, slide(h, self.reach, np.minimum), U64(0))
        padded = np.concatenate([np.zeros(self.side, U64), low, np.zeros(self.side, U64)])
        at = np.flatnonzero(slide(padded, self.reach, np.maximum) == h)
        # anchors are small hashes: mixed again, they are even over the buckets
        return ph, at, mix(h[at] ^ U64(0x6A09E667F3BCC909)), np.searchsorted(bounds, at, "right") - 1

    def context(self, bounds, at, doc):
        left = np.minimum(self.side, at - bounds[doc])
        right = np.minimum(self.side, bounds[doc + 1] - (at + self.key))
        return left, right

    def context_key(self, ph, at, left, right):
        return mix(ph.span(at - left, at + self.key + right) ^ (left.astype(U64) * U64(0x9E3779B97F4A7C15)))

    def sides(self, buf, at, left, right):
        """[n, 2 * side] bytes left and right of anchors; 0 outside of the document."""
        pad = np.concatenate([np.zeros(self.side, np.uint8), buf, np.zeros(self.side, np.uint8)])
        col = np.arange(self.side)
        m = pad[at[:, None] + np.concatenate([col, col + self.side + self.key])]
        m[:, : self.side][col[None, :] < (self.side - left)[:, None]] = 0
        m[:, self.side :][col[None, :] >= right[:, None]] = 0
        return m

    def check(self, buf, at):
        """A second, independent hash of each anchor's bytes."""
        up = np.cumprod(np.full(self.key, 0x01000193, np.uint64)).astype(np.uint32)
        out = np.zeros(len(at), np.uint32)
        for i in range(self.key):
            out += (buf[at + i].astype(np.uint32) + np.uint32(7)) * up[i]
        return out


def _firsts(*keys: np.ndarray) -> np.ndarray:
    """Where sorted rows begin a new key."""
    new = np.ones(len(keys[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    return new


# ---- 1. which anchors are shared


def _ask_shared(table: pa.Table, w: Windows, n: int) -> pa.Table:
    block, hs, base = table.column("block")[0].as_py(), [], 0
    for ids, bounds, buf in pieces(table):
        _, _, h, doc = w.anchors(buf, bounds)
        order = np.argsort(h, kind="stable")  # documents stay in order within a hash
        h, doc = h[order], doc[order]
        hs.append(h[_firsts(h, doc)])
        base += len(ids)
    h = np.sort(np.concatenate(hs)) if hs else np.zeros(0, U64)
    begin = np.flatnonzero(_firsts(h))
    count = np.diff(np.append(begin, len(h)))
    h, count = h[begin], np.minimum(count, 65535).astype(np.uint16)
    h, count = _tallied(code(h, n), count)
    return _table([(b, block, 0, put(thin(h[s]), count[s])) for b, s in by_code(h, n)], _MESSAGE)


def _tallied(codes: np.ndarray, count: np.ndarray):
    """Distinct codes in order with their counts: two hashes may share a code."""
    order = np.argsort(codes, kind="stable")
    codes, count = codes[order], count[order].astype(np.int64)
    begin = np.flatnonzero(_firsts(codes))
    return codes[begin], (np.minimum(np.add.reduceat(count, begin), 65535) if len(begin) else count).astype(np.uint16)


def _tell_shared(table: pa.Table, hot: int) -> pa.Table:
    bucket = table.column("bucket")[0].as_py()
    blocks, parts = table.column("block").to_pylist(), [take(b) for b in table.column("blob").to_pylist()]
    own = [thick(p[0]) for p in parts]
    h = np.concatenate(own)
    c = np.concatenate([p[1] for p in parts]).astype(np.int64)
    order = np.argsort(h)
    begin = np.flatnonzero(_firsts(h[order]))
    total = np.add.reduceat(c[order], begin) if len(begin) else c
    state = np.empty(len(h), np.uint8)
    state[order] = np.repeat(np.where(total < 2, 0, np.where(total < hot, 1, 2)).astype(np.uint8), np.diff(np.append(begin, len(h))))
    out, at = [], 0
    for block, x in zip(blocks, own):
        mine = state[at : at + len(x)]
        at += len(x)
        if mine.any():
            out.append((block, bucket, 0, put(thin(x[mine > 0]), mine[mine > 0])))
    return _table(out, _ANSWER)


# ---- 2. contexts of the shared ones


def _known(answers: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    parts = [take(x) for x in answers.column("blob").to_pylist()] if answers.num_rows else []
    if not parts:
        return np.zeros(0, U64), np.zeros(0, np.uint8)
    h, s = np.concatenate([thick(p[0]) for p in parts]), np.concatenate([p[1] for p in parts])
    order = np.argsort(h)
    return h[order], s[order]


def _find(sorted_keys: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Index of each key among the sorted ones, or -1."""
    if not len(sorted_keys):
        return np.full(len(keys), -1)
    at = np.minimum(np.searchsorted(sorted_keys, keys), len(sorted_keys) - 1)
    return np.where(sorted_keys[at] == keys, at, -1)


def _window_rows(w: Windows, buf, at, left, right, ids):
    """Every window of hot anchors: bytes, id."""
    bits, own = [], []
    for o in range(w.reach):  # o bytes of the window lie right of the anchor
        ok = (left >= w.side - o) & (right >= o)
        bits.append(buf[(at[ok] - (w.side - o))[:, None] + np.arange(w.length)])
        own.append(ids[ok])
    return np.concatenate(bits), np.concatenate(own)


def _matrix_hash(m: np.ndarray) -> np.ndarray:
    flat = np.ascontiguousarray(m).reshape(-1)
    start = np.arange(len(m), dtype=np.int64) * m.shape[1]
    return PrefixHash(flat).span(start, start + m.shape[1])


def _least(m: np.ndarray, h: np.ndarray, ids: np.ndarray):
    """Distinct byte rows by hash order, checked by their bytes, with the least id of each."""
    order = np.lexsort((ids, h))
    m, h, ids = m[order], h[order], ids[order]
    new = _firsts(h)
    if len(m) > 1:
        new[1:] |= (m[1:] != m[:-1]).any(axis=1)
    return m[new], h[new], ids[new], order, np.cumsum(new) - 1


def _once(h: np.ndarray, key: np.ndarray, ids: np.ndarray):
    """Rows of distinct (h, key) in order, and the least id of each."""
    order = np.lexsort((key, h))
    begin = np.flatnonzero(_firsts(h[order], key[order]))
    return order[begin], (np.minimum.reduceat(ids[order], begin) if len(begin) else ids)


def _ask_contexts(table: pa.Table, answers: pa.Table, w: Windows, n: int) -> pa.Table:
    if not table.num_rows:
        return _table([], _MESSAGE)
    known, state = _known(answers)
    block = table.column("block")[0].as_py()
    cold, hot, hot_anchors = [], [], []
    for ids, bounds, buf in pieces(table):
        ph, at, h, doc = w.anchors(buf, bounds)
        found = _find(known, code(h, n))
        kind = np.where(found >= 0, state[found] if len(state) else 0, 0)
        pick = np.flatnonzero(kind == 1)
        if len(pick):
            left, right = w.context(bounds, at[pick], doc[pick])
            key = w.context_key(ph, at[pick], left, right)
            first, least = _once(h[pick], key, ids[doc[pick]])
            pick, key, left, right = pick[first], key[first], left[first], right[first]
            cold.append((h[pick], key, w.check(buf, at[pick]), w.sides(buf, at[pick], left, right), left.astype(np.uint8), right.astype(np.uint8), least))
        pick = np.flatnonzero(kind == 2)
        if len(pick):
            left, right = w.context(bounds, at[pick], doc[pick])
            m, own = _window_rows(w, buf, at[pick], left, right, ids[doc[pick]])
            m, x, own, _, _ = _least(m, _matrix_hash(m), own)
            hot.append((m, x, own))
            hot_anchors.append(np.unique(h[pick]))
    rows = []
    if cold:
        h, key, check, m, left, right, ids = (np.concatenate(x) for x in zip(*cold))
        keep, least = _once(h, key, ids)
        h, check, m, left, right = (x[keep] for x in (h, check, m, left, right))
        rows += [(b, block, 0, put(h[s], check[s], m[s], left[s], right[s], least[s])) for b, s in by_bucket(h, n)]
    if hot:
        m, h, ids = (np.concatenate(x) for x in zip(*hot))
        m, h, ids, _, _ = _least(m, h, ids)
        rows += [(b, block, 1, put(h[s], m[s], ids[s])) for b, s in by_bucket(h, n)]
        own = np.unique(np.concatenate(hot_anchors))  # a bucket sends them back as they are
        rows += [(b, block, 2, put(own[s])) for b, s in by_bucket(own, n)]
    return _table(rows, _MESSAGE)


def merge_sort(ph: PrefixHash, buf: np.ndarray, start: np.ndarray, length: np.ndarray, group: np.ndarray) -> np.ndarray:
    """Order of the suffixes [start, start + length) within each group (groups in order).

    Bottom-up mergesort over all groups at once. The place of a suffix in a merge is
    its rank in the sibling run, found by binary search; each comparison is a binary
    search for the common extension on prefix hashes and one byte.
    """
    n = len(start)
    first = np.flatnonzero(_firsts(group))
    size = np.diff(np.append(first, n))
    g0, gs = np.repeat(first, size), np.repeat(size, size)
    perm, local, width = np.arange(n), np.arange(n) - g0, 1
    while width < (size.max() if n else 0):
        run = local // width
        sib = (run ^ 1) * width
        s0, s1 = np.minimum(sib, gs), np.minimum(sib + width, gs)
        lo, hi = s0.copy(), s1.copy()
        act = np.flatnonzero(lo < hi)
        while len(act):
            mid = (lo[act] + hi[act]) >> 1
            a, b = perm[act], perm[g0[act] + mid]
            most = np.minimum(length[a], length[b])
            ext = ph.common(start[a], start[b], most)
            end = ext >= most
            x = np.where(end, -1, buf[np.minimum(start[a] + ext, len(buf) - 1)].astype(np.int16))
            y = np.where(end, -1, buf[np.minimum(start[b] + ext, len(buf) - 1)].astype(np.int16))
            x, y = np.where(end, length[a], x), np.where(end, length[b], y)
            ahead = np.where(run[act] & 1, y <= x, y < x)  # the sibling's element comes before
            lo[act], hi[act] = np.where(ahead, mid + 1, lo[act]), np.where(ahead, hi[act], mid)
            act = act[lo[act] < hi[act]]
        rank = lo - s0
        place = g0 + (run & ~1) * width + (local - run * width) + rank
        fresh = np.empty_like(perm)
        fresh[place] = perm
        perm = fresh
        width *= 2
    return perm


def _window_minima(w: Windows, h, check, m, left, right, ids) -> np.ndarray:
    """[n, reach] least document id that holds each window of each context."""
    content = mix(_matrix_hash(m) ^ (left.astype(U64) << U64(8)) ^ right.astype(U64) ^ (check.astype(U64) << U64(32)))
    order = np.lexsort((content, check, h))
    new = _firsts(h[order], check[order], content[order])
    if len(order) > 1:  # equal hashes with other bytes stay apart
        new[1:] |= (m[order][1:] != m[order][:-1]).any(axis=1) | (left[order][1:] != left[order][:-1]) | (right[order][1:] != right[order][:-1])
    begin = np.flatnonzero(new)
    back = np.empty(len(order), np.int64)
    back[order] = np.cumsum(new) - 1
    least, first = np.minimum.reduceat(ids[order], begin), order[begin]
    return _distinct_minima(w, h[first], check[first], m[first], left[first].astype(np.int64), right[first].astype(np.int64), least)[back]


def _distinct_minima(w: Windows, h, check, m, left, right, ids) -> np.ndarray:
    """The same for distinct contexts, equal anchors next to each other."""
    side = w.side
    out = np.repeat(ids[:, None], w.reach, axis=1)
    group = np.cumsum(_firsts(h, check)) - 1
    order = np.flatnonzero(np.bincount(group)[group] > 1)
    if not len(order):
        return out
    m, left, right, ids, group = m[order], left[order], right[order], ids[order], group[order]
    flat = np.ascontiguousarray(m).reshape(-1)
    ph = PrefixHash(flat)
    row = np.arange(len(m), dtype=np.int64) * (2 * side)
    tail = row + side
    perm = merge_sort(ph, flat, tail, right, group)

    def neighbours(perm):
        a, b = perm[:-1], perm[1:]
        most = np.minimum(right[a], right[b])
        differ = m[a, side:] != m[b, side:]
        return ph.common(tail[a], tail[b], most), np.minimum(np.where(differ.any(axis=1), differ.argmax(axis=1), side), most)

    hashed, lcp = neighbours(perm)
    if (hashed != lcp).any():  # a collision in the sort: order by the bytes
        perm = np.lexsort((right, *[m[:, side + i] for i in range(side - 1, -1, -1)], group))
        lcp = neighbours(perm)[1]
    m, left, right, ids, group, row, back = m[perm], left[perm], right[perm], ids[perm], group[perm], row[perm], order[perm]
    apart = group[1:] != group[:-1]
    for o in range(w.reach):
        need = side - o
        cls = np.concatenate([[0], np.cumsum(apart | (lcp < o))])
        ok = np.flatnonzero((left >= need) & (right >= o))
        crowd = np.bincount(cls[ok], minlength=1)
        ok = ok[crowd[cls[ok]] > 1]  # alone behind its anchor: nothing to compare
        if not len(ok):
            continue
        head = ph.raw(row[ok] + o, row[ok] + side)
        both = mix(head + cls[ok].astype(U64) * U64(0xC2B2AE3D27D4EB4F))
        seq = np.argsort(both)
        x = ok[seq]
        new = _firsts(both[seq], cls[x])
        if need and len(x) > 1:
            new[1:] |= ~new[1:] & (m[x[1:], o:side] != m[x[:-1], o:side]).any(axis=1)
        begin = np.flatnonzero(new)
        out[back[x], o] = np.repeat(np.minimum.reduceat(ids[x], begin), np.diff(np.append(begin, len(x))))
    return out


def _tell_contexts(table: pa.Table, w: Windows) -> pa.Table:
    bucket = table.column("bucket")[0].as_py()
    rows = list(zip(table.column("block").to_pylist(), table.column("kind").to_pylist(), table.column("blob").to_pylist()))
    out = [(b, bucket, 2, x) for b, k, x in rows if k == 2]
    cold = [(b, take(x)) for b, k, x in rows if k == 0]
    hot = [(b, take(x)) for b, k, x in rows if k == 1]
    if cold:
        low, at = _window_minima(w, *(np.concatenate(x) for x in zip(*[p for _, p in cold]))), 0
        for block, p in cold:  # by distinct anchors; their contexts are in the block's own order
            s = slice(at, at := at + len(p[0]))
            out.append((block, bucket, 0, put(p[0][_firsts(p[0])], low[s])))
    if hot:
        h, m, ids = (np.concatenate(x) for x in zip(*[p for _, p in hot]))
        _, _, low, order, cls = _least(m, h, ids)
        back, at = np.empty(len(h), np.int64), 0
        back[order] = low[cls]
        for block, p in hot:
            s = slice(at, at := at + len(p[0]))
            out.append((block, bucket, 1, put(h[s], back[s])))
    return _table(out, _ANSWER)


# ---- 3. mark and remove


def _answers(table: pa.Table, w: Windows):
    """Of cold anchors: hashes in order and the minima of their contexts; of hot ones: windows."""
    rows = sorted(zip(*(table.column(c).to_pylist() for c in ("kind", "bucket", "blob")))) if table.num_rows else []
    parts = {k: [take(x) for kind, _, x in rows if kind == k] for k in (0, 1, 2)}
    none = np.zeros(0, U64)
    cold = [np.concatenate(x) for x in zip(*parts[0])] if parts[0] else [none, np.zeros((0, w.reach), np.int64)]
    hot = [np.concatenate(x) for x in zip(*parts[1])] if parts[1] else [none, np.zeros(0, np.int64)]
    order = np.argsort(hot[0])
    return cold, (hot[0][order], hot[1][order], np.sort(np.concatenate([none, *[p[0] for p in parts[2]]])))


def _contexts(parts: list, w: Windows, anchors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct (h, key) of the given anchors in the block, in the order they were sent."""
    hs, keys = [np.zeros(0, U64)], [np.zeros(0, U64)]
    for _, bounds, _, (ph, at, h, doc) in parts:
        pick = np.flatnonzero(_find(anchors, h) >= 0)
        left, right = w.context(bounds, at[pick], doc[pick])
        key = w.context_key(ph, at[pick], left, right)
        first, _ = _once(h[pick], key, np.zeros(len(pick), np.int64))
        hs.append(h[pick][first])
        keys.append(key[first])
    h, key = np.concatenate(hs), np.concatenate(keys)
    first, _ = _once(h, key, np.zeros(len(h), np.int64))
    return h[first], key[first]


def _marks(w: Windows, ids, bounds, buf, found_anchors, cold, hot) -> np.ndarray:
    """True for each byte that goes. cold: (mixed key, h, key, minima) by mixed key."""
    ph, at, h, doc = found_anchors
    left, right = w.context(bounds, at, doc)
    begins = [np.zeros(0, np.int64)]
    if len(cold[0]) and len(at):
        hit = np.flatnonzero(_find(cold[4], h) >= 0)
        key = w.context_key(ph, at[hit], left[hit], right[hit])
        found = _find(cold[0], mix(h[hit] ^ (key * U64(3))))
        good = (found >= 0) & (cold[1][found] == h[hit]) & (cold[2][found] == key)
        hit, found = hit[good], found[good]
        low = cold[3][found]
        own = ids[doc[hit]]
        some = (low < own[:, None]).any(axis=1)
        hit, low, own = hit[some], low[some], own[some]
        for o in range(w.reach):
            ok = (low[:, o] < own) & (left[hit] >= w.side - o) & (right[hit] >= o)
            begins.append(at[hit[ok]] - (w.side - o))
    if len(hot[0]):
        hit = np.flatnonzero(_find(hot[2], h) >= 0)
        for o in range(w.reach):
            ok = hit[(left[hit] >= w.side - o) & (right[hit] >= o)]
            begin = at[ok] - (w.side - o)
            found = _find(hot[0], ph.span(begin, begin + w.length))
            begins.append(begin[(found >= 0) & (hot[1][found] < ids[doc[ok]])])
    begin = np.concatenate(begins)
    edge = np.bincount(begin, minlength=len(buf) + 1)
    return np.cumsum((edge - np.bincount(begin + w.length, minlength=len(buf) + 1))[:-1]) > 0


def _remove(table: pa.Table, answers: pa.Table, w: Windows, with_kept: bool) -> pa.Table:
    (anchors, low), hot = _answers(answers, w)
    parts = [(ids, bounds, buf, w.anchors(buf, bounds)) for ids, bounds, buf in pieces(table)]
    h, key = _contexts(parts, w, anchors) if len(anchors) else (anchors, anchors)
    both = mix(h ^ (key * U64(3)))
    order = np.argsort(both)
    cold = (both[order], h[order], key[order], low[order], anchors)
    out: dict[str, list] = {k: [] for k in ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept")}
    for ids, bounds, buf, found_anchors in parts:
        gone = _marks(w, ids, bounds, buf, found_anchors, cold, hot)
        begins = gone.copy()
        begins[1:] &= ~gone[:-1]
        inner = bounds[1:-1]
        inner = inner[inner < len(buf)]
        begins[inner] = gone[inner]
        n_gone = np.diff(np.concatenate([[0], np.cumsum(gone)])[bounds])
        n_spans = np.diff(np.concatenate([[0], np.cumsum(begins)])[bounds])
        for i in range(len(ids)):
            text = buf[bounds[i] : bounds[i + 1]]
            left = text[~gone[bounds[i] : bounds[i + 1]]].tobytes() if n_gone[i] else text.tobytes()
            out["kept_sha256"].append(hashlib.sha256(left).hexdigest())
            out["kept"].append(left if with_kept else None)
        out["doc_id"] += [None if x == NO_ID else x for x in ids.tolist()]
        out["n_bytes"] += np.diff(bounds).tolist()
        out["n_removed"] += n_gone.tolist()
        out["n_spans"] += n_spans.tolist()
    kinds = {"doc_id": pa.int64(), "n_bytes": pa.int64(), "n_removed": pa.int64(), "n_spans": pa.int64(), "kept_sha256": pa.string(), "kept": pa.binary()}
    return pa.table({k: pa.array(v, kinds[k]) for k, v in out.items() if with_kept or k != "kept"})


def _table(rows: list[tuple], schema: pa.Schema) -> pa.Table:
    cols = list(zip(*rows)) if rows else [[] for _ in schema]
    return pa.table([pa.array(list(c), f.type) for c, f in zip(cols, schema)], schema=schema)


def remove_repeats(docs: DataFrame, length: int = 50, block_bytes: int = 4_000_000, hot: int = 32_768, n_blocks: int | None = None, with_kept: bool = False, direct: int = DIRECT) -> DataFrame:
    """One row per document: digest columns, and `kept` (the bytes that stay) if with_kept."""
    if length < 4:
        raise ValueError("length: 4 or more")
    w, n = Windows(length), n_blocks or size_blocks(docs, block_bytes)
    rows = ROWS + (", kept binary" if with_kept else "")
    text = deal(docs, n)
    go = lambda df, by: relay(df, by, n, direct).groupBy(by)
    asked = text.groupBy("block").applyInArrow(lambda t: _ask_shared(t, w, n), MESSAGE)
    shared = go(asked, "bucket").applyInArrow(lambda t: _tell_shared(opened(t), hot), ANSWER)
    asked = text.groupBy("block").cogroup(go(shared, "block")).applyInArrow(lambda t, a: _ask_contexts(t, opened(a), w, n), MESSAGE)
    windows = go(asked, "bucket").applyInArrow(lambda t: _tell_contexts(opened(t), w), ANSWER)
    return text.groupBy("block").cogroup(go(windows, "block")).applyInArrow(lambda t, a: _remove(t, opened(a), w, with_kept), rows)


def op1_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
