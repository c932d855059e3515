"""Byte-level BPE with the tiktoken library and a local rank file.

Long texts are split before encoding at places where every match of the pattern ends: a
single space between two characters that are no white space. The pieces are encoded one by one,
which bounds the library's work a call and leaves the ids unchanged. Decoding goes
through raw bytes, so ids that end inside a character survive.

Defined results: null is the empty text; empty text has no ids; repeated rows give
repeated results; columns besides the id and the text are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

#: Characters after which a long text is split at the next safe place.
LONG = 50_000
_SAFE = re.compile(r"(?<=\S) (?=\S)")


@lru_cache(maxsize=2)
def encoding(ranks_path: str, pattern: str):
    """The tiktoken encoding of a rank file; made once a worker."""
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def pieces(text: str, size: int = LONG) -> list[str]:
    """Cut ``text`` at safe places about every ``size`` characters; the parts join to the text."""
    out, at = [], 0
    while len(text) - at > size:
        m = _SAFE.search(text, at + size - 1)
        if m is None:
            break
        out.append(text[at:m.start()])
        at = m.start()
    out.append(text[at:])
    return out


def encode(enc, text: str) -> list[int]:
    if len(text) <= LONG:
        return enc.encode_ordinary(text)
    ids: list[int] = []
    for p in pieces(text):
        ids += enc.encode_ordinary(p)
    return ids


def decode_bytes(enc, ids) -> bytes:
    """Raw bytes of ids, without any repair of cut characters."""
    return enc.decode_bytes(ids)


def encode_table(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, ids)`` of every row; a general form that keeps the ids. Map only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        for b in batches:
            for at in range(0, len(b), 256):
                part = b.slice(at, 256)
                ids = [encode(enc, x.as_py() or "") for x in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "ids"])

    kind = dict(docs.select(id_col).dtypes)[id_col]
    return docs.select(id_col, text_col).mapInArrow(run, f"{id_col} {kind}, ids array<int>")


def decode_table(encoded: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """``(id, bytes)`` of every row of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        for b in batches:
            raw = [decode_bytes(enc, x.as_py() or []) for x in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(raw, pa.binary())], names=[id_col, "bytes"])

    kind = dict(encoded.select(id_col).dtypes)[id_col]
    return encoded.select(id_col, "ids").mapInArrow(run, f"{id_col} {kind}, bytes binary")


def round_trip(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Encode and decode every text; return counts and digests in place of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        names = [str(i) for i in range(enc.n_vocab)]
        for b in batches:
            for at in range(0, len(b), 256):
                part = b.slice(at, 256)
                n, own, back = [], [], []
                for x in part.column(1):
                    ids = encode(enc, x.as_py() or "")
                    n.append(len(ids))
                    own.append(hashlib.sha256(" ".join([names[i] for i in ids]).encode()).hexdigest())
                    back.append(hashlib.sha256(decode_bytes(enc, ids)).hexdigest())
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(n, pa.int64()), pa.array(own, pa.string()), pa.array(back, pa.string())],
                    names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
