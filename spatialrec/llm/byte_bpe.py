"""Byte-level BPE encoding and decoding with tiktoken and a local rank file.

The rank file is read once by the driver and sent to the workers as a broadcast of
checked size. Long texts are cut at safe boundaries first: before a space that
follows a character that is no white space and precedes a letter. No match of the
splitting pattern can span such a place, so the ids of the cut parts, in order, are
the ids of the whole text, and memory follows the part rather than the text.

Cases: a null text is empty and has no ids; special tokens are ordinary text;
repeated rows and repeated or null ids are kept as they are; other columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib

import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fixed value: no rank file of a public vocabulary comes near this size.
MOST_RANK_BYTES = 64_000_000
_SAFE = regex.compile(r"(?<=\S) (?=\p{L})")
_OPEN: dict[str, object] = {}


def encoding(ranks: bytes, pattern: str):
    """The tiktoken encoding of a rank file, built once in each worker."""
    import tiktoken

    key = hashlib.md5(ranks).hexdigest() + pattern
    if key not in _OPEN:
        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.splitlines()) if a}
        _OPEN[key] = tiktoken.Encoding("local_ranks", pat_str=pattern, mergeable_ranks=table, special_tokens={})
    return _OPEN[key]


def safe_parts(text: str, most: int):
    """The text in parts of about `most` characters (longer where no safe boundary comes)."""
    at = 0
    while len(text) - at > most:
        cut = _SAFE.search(text, at + most - 1)
        if not cut:
            break
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:]


def encode(enc, text: str, most: int = 100_000) -> list[int]:
    ids: list[int] = []
    for part in safe_parts(text, most):
        ids += enc.encode_ordinary(part)
    return ids


def read_ranks(rank_file: str) -> bytes:
    with open(rank_file, "rb") as f:
        ranks = f.read(MOST_RANK_BYTES + 1)
    if len(ranks) > MOST_RANK_BYTES:
        raise ValueError("the rank file is larger than MOST_RANK_BYTES")
    return ranks


def round_trip(docs: DataFrame, rank_file: str, pattern: str, most: int = 100_000, with_ids: bool = False) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256), and ids as array<int> if with_ids."""
    sent = docs.sparkSession.sparkContext.broadcast(read_ranks(rank_file))
    rows = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if with_ids else "")

    def work(batches):
        enc = encoding(sent.value, pattern)
        for batch in batches:
            n, a, b, kept = [], [], [], []
            for text in batch["text"]:
                ids = encode(enc, text or "", most)
                n.append(len(ids))
                a.append(hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
                b.append(hashlib.sha256(enc.decode_bytes(ids)).hexdigest())
                kept.append(ids)
            out = pd.DataFrame({"doc_id": batch["doc_id"], "n_tokens": n, "ids_sha256": a, "decoded_sha256": b})
            yield out.assign(ids=kept) if with_ids else out

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInPandas(work, rows)


def decode(ids: DataFrame, rank_file: str, pattern: str) -> DataFrame:
    """(doc_id, raw bytes) of rows with doc_id and ids."""
    sent = ids.sparkSession.sparkContext.broadcast(read_ranks(rank_file))

    def work(batches):
        enc = encoding(sent.value, pattern)
        for batch in batches:
            yield pd.DataFrame({"doc_id": batch["doc_id"], "raw": [enc.decode_bytes([] if x is None else list(x)) for x in batch["ids"]]})

    return ids.select("doc_id", "ids").mapInPandas(work, "doc_id long, raw binary")


def op8_byte_bpe(spark, sf_dir: str) -> DataFrame:
    from spatialrec import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
