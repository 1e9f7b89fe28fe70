"""Packed block exchange: the shape that the corpus-wide text operators share.

Documents are dealt once into blocks of a bounded size by a hash of their id.
A block asks buckets (hash ranges of keys) about what it holds, in one packed
binary row for each (block, bucket); a bucket answers each block in one row.
Per-block aggregation comes before each shuffle, so a key that a third of all
documents hold costs a bucket one entry per block, not one per document.
"""

from __future__ import annotations

import math
import struct

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NO_ID = -(1 << 63)
PACKED = "block int, blob binary"


def size_blocks(docs: DataFrame, block_bytes: int) -> int:
    """Number of blocks so that each holds about block_bytes of text."""
    total = docs.agg(F.sum(F.octet_length("text")).alias("b"), F.count(F.lit(1)).alias("n")).first()
    return max(1, math.ceil((total["b"] or 0) / block_bytes), math.ceil(total["n"] / 50_000))


def compress(data: bytes, level: int = 1) -> bytes:
    return zstandard.ZstdCompressor(level=level).compress(data)


def expand(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def put(*arrays: np.ndarray, level: int = 1) -> bytes:
    """Arrays of any dtype as one compressed blob."""
    out = [struct.pack("<I", len(arrays))]
    for a in arrays:
        a = np.ascontiguousarray(a)
        kind = a.dtype.str.encode()
        out += [struct.pack("<BBq", len(kind), a.ndim, a.nbytes), kind, struct.pack(f"<{a.ndim}q", *a.shape), a.tobytes()]
    return compress(b"".join(out), level)


def take(blob: bytes) -> list[np.ndarray]:
    data, at, out = expand(blob), 4, []
    for _ in range(struct.unpack_from("<I", data)[0]):
        k, dims, size = struct.unpack_from("<BBq", data, at)
        at += struct.calcsize("<BBq")
        kind = data[at : at + k].decode()
        at += k
        shape = struct.unpack_from(f"<{dims}q", data, at)
        at += 8 * dims
        out.append(np.frombuffer(data, np.dtype(kind), count=int(np.prod(shape)), offset=at).reshape(shape))
        at += size
    return out


def deal(docs: DataFrame, n_blocks: int) -> DataFrame:
    """(block, blob) rows: the ids and whole UTF-8 texts of the documents of a block, compressed."""
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))

    def pack(batches):
        for batch in batches:
            ids = batch.column(0).fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64)
            texts = batch.column(1).fill_null(b"").to_pylist()
            block = block_of(ids, n_blocks)
            order = np.argsort(block, kind="stable")
            rows: tuple[list, list] = ([], [])
            for part in np.split(order, np.flatnonzero(np.diff(block[order])) + 1) if len(order) else []:
                own = [texts[i] for i in part]
                rows[0].append(int(block[part[0]]))
                rows[1].append(put(ids[part], np.array([len(t) for t in own], np.int64), np.frombuffer(b"".join(own), np.uint8), level=3))
            yield pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int32()), pa.array(rows[1], pa.binary())], ["block", "blob"])

    return picked.mapInArrow(pack, PACKED)


def block_of(ids: np.ndarray, n: int) -> np.ndarray:
    x = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    return ((x >> np.uint64(33)) % np.uint64(n)).astype(np.int32)


def dealt(table: pa.Table):
    """Each packed row of a block as (ids, bounds, buffer), in a fixed order."""
    parts = [take(b) for b in table.column("blob").to_pylist()]
    parts.sort(key=lambda p: (int(p[0][0]), len(p[0]), int(p[0][-1])))
    for ids, lens, buf in parts:
        yield ids, np.concatenate([[0], np.cumsum(lens)]).astype(np.int64), buf


def pieces(table: pa.Table, most: int = 1_000_000):
    """As dealt(), cut between documents into buffers of about `most` bytes."""
    for ids, bounds, buf in dealt(table):
        at = 0
        while at < len(ids):
            end = max(at + 1, int(np.searchsorted(bounds, bounds[at] + most, "right")) - 1)
            yield ids[at:end], bounds[at : end + 1] - bounds[at], buf[bounds[at] : bounds[end]]
            at = end


def bucket_of(keys: np.ndarray, n: int) -> np.ndarray:
    """Bucket of each 64-bit key by its high bits: keys in order are buckets in order."""
    return (((keys >> np.uint64(32)) * np.uint64(n)) >> np.uint64(32)).astype(np.int64)


def by_bucket(sorted_keys: np.ndarray, n: int):
    """(bucket, slice) of each bucket that the sorted keys reach."""
    bucket = bucket_of(sorted_keys, n)
    cuts = np.flatnonzero(np.diff(bucket)) + 1
    for a, b in zip(np.concatenate([[0], cuts]), np.concatenate([cuts, [len(bucket)]])):
        if b > a:
            yield int(bucket[a]), slice(int(a), int(b))


# ---- keys on the wire: in order, as differences by byte planes, which compress to their entropy


#: Bits of a cut key beside its bucket. A bucket holds about as many keys whatever the number of buckets, so
#: a key meets another's code with the same small probability at any size: some 3e-6 at 4 million keys a bucket.
LOW = 40


def _low(n: int) -> int:
    return min(LOW, 64 - n.bit_length())


def code(h: np.ndarray, n: int) -> np.ndarray:
    """A cut key: (bucket, low bits). Codes in order are buckets in order."""
    low = np.uint64(_low(n))
    return (h & ((np.uint64(1) << low) - np.uint64(1))) | (bucket_of(h, n).astype(np.uint64) << low)


def by_code(sorted_codes: np.ndarray, n: int):
    """(bucket, slice) of each bucket that the sorted codes reach."""
    bucket = (sorted_codes >> np.uint64(_low(n))).astype(np.int64)
    cuts = np.flatnonzero(np.diff(bucket)) + 1
    for a, b in zip(np.concatenate([[0], cuts]), np.concatenate([cuts, [len(bucket)]])):
        if b > a:
            yield int(bucket[a]), slice(int(a), int(b))


def thin(sorted_keys: np.ndarray) -> np.ndarray:
    """[8, n] byte planes of the differences of keys in order; only the first is large."""
    step = np.diff(sorted_keys, prepend=np.uint64(0))
    return np.ascontiguousarray(step.view(np.uint8).reshape(-1, 8).T)


def thick(planes: np.ndarray) -> np.ndarray:
    return np.cumsum(np.ascontiguousarray(planes.T).view(np.uint64).reshape(-1), dtype=np.uint64)


# ---- rows between very many blocks and buckets

#: With more than this many blocks a row from each to each would hold too little, and rows go in two hops.
DIRECT = 8192


def _packed(parts: list[pa.Table], by: str, width: int, name: str):
    """Rows of the tables packed by by // width, one row for each."""
    table = pa.concat_tables(parts)
    group = table.column(by).to_numpy() // width
    order = np.argsort(group, kind="stable")
    table, group = table.take(pa.array(order)), group[order]
    cuts = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1], [True]]))
    blobs = []
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, table.schema) as w:
            w.write_table(table.slice(a, b - a).combine_chunks())
        blobs.append(compress(sink.getvalue().to_pybytes()))
    return pa.RecordBatch.from_arrays([pa.array(group[cuts[:-1]], pa.int32()), pa.array(blobs, pa.binary())], [name, "packed"])


def opened(table: pa.Table) -> pa.Table:
    """The rows behind packed ones; rows that are not packed as they are."""
    if "packed" not in table.column_names or not table.num_rows:
        return table
    return pa.concat_tables([pa.ipc.open_stream(expand(b)).read_all() for b in table.column("packed").to_pylist()])


def relay(rows: DataFrame, by: str, n: int, direct: int = DIRECT, most: int = 16_000_000) -> DataFrame:
    """Rows for `by` (0 .. n - 1), ready for groupBy(by); see opened().

    Up to `direct` addresses they go as they are. Beyond that each task packs what it sends to a range
    of about sqrt(n) addresses, `most` bytes at a time, and the ranges' tasks pack anew by single
    address: a row then holds about most / sqrt(n) bytes, not what one block has for one bucket.
    """
    if n <= direct:
        return rows
    width = int(np.ceil(np.sqrt(n)))

    def pack(step: int, name: str):
        def work(batches):
            parts, size = [], 0
            for batch in batches:
                part = opened(pa.Table.from_batches([batch]))
                if part.num_rows:
                    parts.append(part)
                    size += part.nbytes
                if size > most:
                    yield _packed(parts, by, step, name)
                    parts, size = [], 0
            if parts:
                yield _packed(parts, by, step, name)

        return work

    ranges = rows.mapInArrow(pack(width, "range"), "range int, packed binary").repartition("range")
    return ranges.mapInArrow(pack(1, by), f"{by} int, packed binary")
