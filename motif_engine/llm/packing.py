"""Packing of token sequences by bounded-space online best fit.

Each partition keeps a fixed number of open windows. Whole windows of a long document
leave at once; its rest goes to the open window that it fills best. When none has
room and all windows are open, the fullest is topped up with the head of the piece and
emitted, and the remainder is placed again. At the end of a partition its windows are
merged into full ones and one leftover; leftovers of up to ``FAN_IN`` partitions meet in
one task, and what remains there is emitted in lengths that are powers of two, which
need no padding.

Defined results: null text is the empty text, whose only id is the closing one; every
row is a document of its own, also when its id is repeated or null; columns besides id
and text are ignored; an empty table gives no pieces.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.llm.store import materialise
from motif_engine.llm.words import slices
from motif_engine.llm.workers import kept, lean

WIDTH, OPEN, FAN_IN = 1024, 64, 128
#: Pieces of text whose ids a worker remembers, at most twice this; bytes of texts encoded at once.
CACHE, SLICE = 300_000, 4_000_000
_SHAPE = pa.schema([
    ("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()),
    ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("ids", pa.binary()), ("part", pa.int64())])
_DDL = ("doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, "
        "ids binary, part long")
#: Bytes that are no part of white space when a space or line feed follows: printable ASCII, and the
#: last byte of any longer character whose first byte leads no white space (those begin with C2, E1, E2 or E3).
_PRINTED = np.zeros(256, bool)
_PRINTED[0x21:0x7F] = True
_SPACED = np.zeros(256, bool)
_SPACED[[0xC2, 0xE1, 0xE2, 0xE3]] = True


def cuts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Places where the texts of a slice may be cut without a change of ids: their starts, and spaces or line
    feeds right behind a character that is no white space. No match of the byte-level pattern goes on there, and
    no special token holds white space."""
    at = np.flatnonzero((data == 0x20) | (data == 0x0A))
    at = at[at > 0]
    before = data[at - 1]
    safe = _PRINTED[before]
    wide = np.flatnonzero(before >= 0x80)
    if len(wide):
        lead = at[wide] - 1
        for _ in range(3):  # step back to the first byte of the character
            lead = np.where((data[lead] & 0xC0) == 0x80, np.maximum(lead - 1, 0), lead)
        safe[wide] = ~_SPACED[data[lead]] & (data[lead] >= 0xC0)
    start = np.zeros(len(data), bool)
    start[at[safe]] = True
    start[offsets[:-1][np.diff(offsets) > 0]] = True
    return np.flatnonzero(start)


class Ids:
    """Ids by the ``tokenizers`` library; equal pieces of texts are encoded once.

    Texts are cut at safe places (``cuts``), and the pieces of a slice are numbered by
    their distinct values. Ids of pieces are remembered in two generations: when the
    younger is full it takes the place of the older, so memory is bounded and pieces that
    are in use stay known.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.young: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.size = np.zeros(max(vocabulary.values()) + 1, np.int64)  # bytes of the text of each id
        added = {t.content for t in self.tokenizer.get_added_tokens_decoder().values()}
        for token, i in vocabulary.items():
            self.size[i] = len(token.encode()) if token in added else len(token)

    def _encode(self, pieces: list[bytes]) -> None:
        """Encode new pieces. Those that begin with a space are joined to one text a run; its ids are parted
        again where their bytes end."""
        texts = [p.decode() for p in pieces]
        inner = [k for k, p in enumerate(pieces) if p[0] == 0x20 and p[-1] != 0x20 and p[-1] != 0x0A]
        alone = sorted(set(range(len(pieces))) - set(inner))
        for k, e in zip(alone, self.tokenizer.encode_batch_fast([texts[k] for k in alone], add_special_tokens=False)):
            self.young[pieces[k]] = np.array(e.ids, np.uint32).tobytes()
        runs = [inner[i:i + 256] for i in range(0, len(inner), 256)]
        for run, e in zip(runs, self.tokenizer.encode_batch_fast(["".join([texts[k] for k in run]) for run in runs], add_special_tokens=False)):
            ids = np.array(e.ids, np.uint32)
            ends = np.searchsorted(np.cumsum(self.size[ids]), np.cumsum([len(pieces[k]) for k in run])) + 1
            raw, at = ids.tobytes(), 0
            for k, end in zip(run, (4 * ends).tolist()):
                self.young[pieces[k]] = raw[at:end]
                at = end

    def many(self, column: pa.Array, end_id: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """``(first_row, ids, first)`` a slice: ids of all its texts, each closed by ``end_id``, and where they begin."""
        for row, data, offsets in slices(column, SLICE):
            start = cuts(data, offsets)
            pieces = pa.Array.from_buffers(pa.large_binary(), len(start), [
                None, pa.py_buffer(np.append(start, len(data)).astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data))]).dictionary_encode()
            values, which = pieces.dictionary.to_pylist(), pieces.indices.to_numpy()
            if len(self.young) > CACHE:
                self.old, self.young = self.young, {}
            raw = list(map(self.young.get, values))
            missed = [k for k, ids in enumerate(raw) if ids is None]
            if missed:
                seen = [self.old.get(values[k]) for k in missed]
                self.young.update((values[k], ids) for k, ids in zip(missed, seen) if ids is not None)
                self._encode([values[k] for k, ids in zip(missed, seen) if ids is None])
                for k in missed:
                    raw[k] = self.young[values[k]]
            size = np.fromiter(map(len, raw), np.int64, len(raw)) // 4
            pool, begin = np.frombuffer(b"".join(raw), np.uint32), np.cumsum(size) - size
            count = size[which]
            edge = np.concatenate(([0], np.cumsum(count)))
            ids = pool[np.repeat(begin[which] - edge[:-1], count) + np.arange(edge[-1])]
            first = edge[np.searchsorted(start, offsets)]
            yield row, np.insert(ids, first[1:], np.uint32(end_id)), first + np.arange(len(first))


@lru_cache(maxsize=2)
def tokenizer(path: str) -> Ids:
    return Ids(path)


kept("tokenizer", tokenizer.cache_clear)


class Packer:
    """Open windows of one task. ``emit`` gets finished windows: lists of (doc, start, tokens, ids)."""

    def __init__(self, emit, width: int = WIDTH, open_windows: int = OPEN):
        self.emit, self.width, self.limit = emit, width, open_windows
        self.windows: dict[int, list] = {}
        self.room: list[tuple[int, int]] = []  # (free, window), sorted
        self.next = 0

    def add(self, doc, start: int, tokens: int, ids: np.ndarray) -> None:
        width = self.width
        while len(ids) >= width:
            self.emit([(doc, start, tokens, ids[:width])])
            start, ids = start + width, ids[width:]
        while len(ids):
            at = bisect_left(self.room, (len(ids), -1))
            if at < len(self.room):  # best fit: the least room that suffices
                self._put(at, (doc, start, tokens, ids))
                return
            if len(self.windows) < self.limit:
                self.windows[self.next] = []
                insort(self.room, (width, self.next))
                self.next += 1
                continue
            free = self.room[0][0]  # none fits: top up the fullest and emit it
            self._put(0, (doc, start, tokens, ids[:free]))
            start, ids = start + free, ids[free:]

    def _put(self, at: int, piece) -> None:
        free, k = self.room.pop(at)
        self.windows[k].append(piece)
        free -= len(piece[3])
        if free:
            insort(self.room, (free, k))
        else:
            self.emit(self.windows.pop(k))

    def close(self) -> list:
        """Merge the open windows; return the pieces of the one that isn't full."""
        left, free = [], self.width
        for _, k in sorted(self.room):
            for doc, start, tokens, ids in self.windows[k]:
                while len(ids):
                    take = ids[:free]
                    left.append((doc, start, tokens, take))
                    start, ids, free = start + len(take), ids[len(take):], free - len(take)
                    if not free:
                        self.emit(left)
                        left, free = [], self.width
        self.windows, self.room = {}, []
        return left


class _Rows:
    """Collects rows of finished windows and of leftovers."""

    def __init__(self, base: int, keep: bool, part: int):
        self.base, self.keep, self.part, self.count = base, keep, part, 0
        self.rows: list[tuple] = []

    def __call__(self, pieces) -> None:
        self._add(pieces, self.base + self.count, False)
        self.count += 1

    def left(self, pieces) -> None:
        self._add(pieces, -1, True)

    def _add(self, pieces, sequence: int, raw: bool) -> None:
        offset = 0
        for doc, start, tokens, ids in pieces:
            data = np.ascontiguousarray(ids, "<u4").tobytes()
            self.rows.append((doc, start, len(ids), zlib.crc32(data), tokens, sequence, offset, data if raw else None, self.part))
            offset += len(ids)

    def batch(self) -> pa.RecordBatch:
        columns = list(zip(*self.rows)) or [[]] * len(_SHAPE)
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _SHAPE)], schema=_SHAPE)


def powers_of_two(pieces: list) -> list[list]:
    """Split the pieces of one window into windows whose lengths are powers of two."""
    total, out = sum(len(p[3]) for p in pieces), []
    sizes = [1 << k for k in range(total.bit_length() - 1, -1, -1) if total >> k & 1]
    current, free = [], sizes.pop(0) if sizes else 0
    for doc, start, tokens, ids in pieces:
        while len(ids):
            take = ids[:free]
            current.append((doc, start, tokens, take))
            start, ids, free = start + len(take), ids[len(take):], free - len(take)
            if not free:
                out.append(current)
                current, free = [], sizes.pop(0) if sizes else 0
    return out


def pack(docs: DataFrame, tokenizer_path: str, end_id: int = 0, width: int = WIDTH,
         open_windows: int = OPEN, fan_in: int = FAN_IN) -> DataFrame:
    """One row per piece; see the module for the method. ``docs(doc_id, text)``."""

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        rows = _Rows(part << 32, False, part)
        packer, encode = Packer(rows, width, open_windows), tokenizer(tokenizer_path)
        for b in batches:
            names = b.column(0).to_pylist()
            for at, ids, begin in encode.many(b.column(1), end_id):
                begin = begin.tolist()
                for k, (i, j) in enumerate(zip(begin, begin[1:])):
                    packer.add(names[at + k], 0, j - i, ids[i:j])
                    if len(rows.rows) >= 4096:
                        yield rows.batch()
                yield rows.batch()
        rows.left(packer.close())
        yield rows.batch()

    def merge(key, table):
        rows = _Rows(1 << 62 | key[0].as_py() << 32, False, 0)
        packer = Packer(rows, width, open_windows)
        order = table.sort_by([("part", "ascending"), ("offset", "ascending")])
        for r in order.to_pylist():
            packer.add(r["doc_id"], r["start"], r["doc_tokens"], np.frombuffer(r["ids"], "<u4"))
        for window in powers_of_two(packer.close()):
            rows(window)
        return pa.Table.from_batches([rows.batch()])

    done = materialise(docs.select("doc_id", "text").mapInArrow(lean(first, "tokenizer"), _DDL), "pack")
    merged = done.where("ids is not null").groupBy(F.expr(f"part div {fan_in}")).applyInArrow(merge, _DDL)
    return done.where("ids is null").unionByName(merged).drop("ids", "part")
