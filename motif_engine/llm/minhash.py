"""Near-duplicate documents on word shingles: fast similarity sketching, banding, exact links.

A sketch of ``BINS`` coordinates is filled in rounds: in each round every shingle goes to
a hashed bin, and a bin keeps the smallest value of the first round that reached it.
After ``BINS`` such rounds, further rounds aim at one bin each, so every coordinate of a
set that isn't empty fills. Bands of coordinates give candidates.

Copies with equal sets are one class from the start. Candidate classes that share a band
are hooked to the smallest of the band, never paired with each other, and the components
of these hooks are families: a superset of the true groups. Within a family every link
is decided on full sets: a search from each unvisited document measures all unvisited
ones of its family at once and drops those that it reaches, so a family of m near copies
needs far fewer than m*m measurements and loses no link. A family larger than ``CAP``
bytes is dealt out in blocks, one task a pair of blocks.

Defined results: null or blank text has an empty set and links with nothing; rows that
repeat an id count as one document; a null id links with nothing and is kept; columns
besides id and text are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.llm.store import components, discard, materialise
from motif_engine.llm.words import grams, mix, row_of, slices, word_hashes
from motif_engine.llm.workers import lean

#: Coordinates, and coordinates a band: at similarity 0.85 a pair shares no band with odds of 7e-9.
BINS, ROWS = 160, 5
#: Bytes of sets in a block of a family.
CAP = 8_000_000
#: Tasks that a family's rows are dealt to before its blocks are known.
SALTS = 64


def shingle_sets(column: pa.Array, width: int):
    """``(first_row, shingles, first)`` a slice: distinct sorted shingles of each row and where they begin."""
    for at, data, offsets in slices(column):
        h, first = word_hashes(data, offsets, lower=True)
        counts = np.diff(first)
        rows, keys = [], []
        if len(h) >= width:
            row = row_of(first)
            inside = row[:len(h) - width + 1] == row[width - 1:]
            keys.append(grams(h, width)[inside])
            rows.append(row[:len(inside)][inside])
        for n in range(1, width):  # fewer words: the whole sequence is the only shingle
            short = np.flatnonzero(counts == n)
            if len(short):
                keys.append(mix(np.full(len(short), n, np.uint64) + sum(
                    mix(h[first[short] + j] + np.uint64(j + 1)) for j in range(n))))
                rows.append(short)
        key = np.concatenate(keys) if keys else np.zeros(0, np.uint64)
        row = np.concatenate(rows) if rows else np.zeros(0, np.int64)
        order = np.lexsort((key, row))
        key, row = key[order], row[order]
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (row[1:] != row[:-1])
        key, row = key[new], row[new]
        yield at, key, np.searchsorted(row, np.arange(len(counts) + 1))


def sketch(key: np.ndarray, first: np.ndarray, bins: int = BINS) -> np.ndarray:
    """Fast similarity sketches of the rows' sets (rows without shingles stay at the maximum)."""
    n = len(first) - 1
    empty = np.uint64(2**64 - 1)
    out = np.full(n * bins, empty, np.uint64)
    row = row_of(first)
    active, elements = row, key
    for r in range(2 * bins):
        if not len(elements):
            break
        h = mix(elements + np.uint64((r + 1) * 0x9E3779B97F4A7C15 & (2**64 - 1)))
        value = (h >> np.uint64(10)) | np.uint64(r << 54)
        at = ((h & np.uint64(1023)) * np.uint64(bins) >> np.uint64(10)).astype(np.int64) if r < bins else r - bins
        np.minimum.at(out, active * bins + at, value)
        full = (out.reshape(n, bins) != empty).all(1)
        left = ~full[active]
        if not left.all():
            active, elements = active[left], elements[left]
    return out.reshape(n, bins)


def _bands(s: np.ndarray, rows: int) -> np.ndarray:
    n, bins = s.shape
    s = s.reshape(n, bins // rows, rows)
    h = np.tile(np.arange(1, bins // rows + 1, dtype=np.uint64) * np.uint64(0xA0761D6478BD642F), (n, 1))
    for j in range(rows):
        h = mix(h + s[:, :, j])
    return h


def _sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    total = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values, out=total[1:])
    return total[first[1:]] - total[first[:-1]]


def signatures(docs: DataFrame, width: int = 3, bins: int = BINS, rows: int = ROWS) -> DataFrame:
    """``(doc_id, n_shingles, d1, d2, bands)``: set size, 128-bit digest of the set, band hashes. Map only."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("d1", pa.int64()), ("d2", pa.int64()),
                        ("bands", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at, key, first in shingle_sets(b.column(1), width):
                n = len(first) - 1
                h = _bands(sketch(key, first, bins), rows).view(np.int64)
                some = np.diff(first) > 0
                sizes = np.where(some, h.shape[1], 0)
                bands = pa.ListArray.from_arrays(
                    pa.array(np.concatenate(([0], np.cumsum(sizes))), pa.int32()), pa.array(h[some].ravel()))
                yield pa.RecordBatch.from_arrays([
                    b.column(0).slice(at, n), pa.array(np.diff(first)),
                    pa.array(_sums(mix(key ^ np.uint64(0x5851F42D4C957F2D)), first).view(np.int64)),
                    pa.array(_sums(mix(key + np.uint64(0x14057B7EF767814F)), first).view(np.int64)), bands], schema=schema)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        lean(run), "doc_id long, n_shingles long, d1 long, d2 long, bands array<long>")


def reach(sets: list[np.ndarray], percent: int) -> np.ndarray:
    """Index of the first member of each set's group under ``100 * common >= percent * union``."""
    m = len(sets)
    root = np.arange(m)
    if m < 2:
        return root
    size = np.array([len(s) for s in sets])
    begin = np.concatenate(([0], np.cumsum(size)))
    names, flat = np.unique(np.concatenate(sets), return_inverse=True)
    mark = np.zeros(len(names), bool)
    left, left_flat = np.arange(m), flat
    while len(left):
        seed, queue = left[0], [left[0]]
        left_flat, left = left_flat[size[seed]:], left[1:]
        while queue and len(left):
            x = queue.pop()
            own = flat[begin[x]:begin[x + 1]]
            mark[own] = True
            sizes = size[left]
            at = np.concatenate(([0], np.cumsum(sizes)[:-1]))
            common = np.add.reduceat(mark[left_flat], at, dtype=np.int64)
            mark[own] = False
            hit = 100 * common >= percent * (size[x] + sizes - common)
            if hit.any():
                found = left[hit]
                root[found] = seed
                queue.extend(found.tolist())
                left_flat, left = left_flat[np.repeat(~hit, sizes)], left[~hit]
    return root


def _by_tile(batches, names):
    """Rows of each run of equal tile keys (the input is sorted by them)."""
    held, key = [], None
    for b in batches:
        at = 0
        keys = list(zip(*(b.column(n).to_pylist() for n in names)))
        while at < len(keys):
            end = at + 1
            while end < len(keys) and keys[end] == keys[at]:
                end += 1
            if held and keys[at] != key:
                yield key, pa.Table.from_batches(held)
                held = []
            key = keys[at]
            held.append(b.slice(at, end - at))
            at = end
    if held:
        yield key, pa.Table.from_batches(held)


def tiles(members: DataFrame, size: str, cap: int, salts: int = SALTS) -> DataFrame:
    """Deal ``members(family, id, ...)`` out to tiles ``(family, lo, hi)``: one where the family's sum of
    ``size`` is within ``cap``, otherwise all pairs of blocks of about ``cap``. Adds ``split``.

    A family may hold a large share of all rows: its rows meet its number of blocks in ``salts`` tasks."""
    big = members.groupBy("family").agg(F.sum(size).alias("total")).where(F.col("total") > cap).select(
        "family", F.ceil(F.col("total") / cap).cast("int").alias("blocks"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    dealt = members.withColumn("salt", F.pmod(F.xxhash64(F.lit(1), "id"), F.lit(salts)).cast("int")).join(big, ["family", "salt"], "left").withColumn(
        "blocks", F.coalesce("blocks", F.lit(1))).withColumn(
        "own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")).withColumn(
        "other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return dealt.withColumn("lo", F.least("own", "other")).withColumn("hi", F.greatest("own", "other")).withColumn(
        "split", F.col("blocks") > 1).drop("blocks", "other", "salt")


def near_duplicates(docs: DataFrame, width: int = 3, percent: int = 85, bins: int = BINS, rows: int = ROWS,
                    cap: int = CAP) -> DataFrame:
    """``(doc_id, n_shingles, component_id, kept)`` of every row of ``docs(doc_id, text)``."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    own = materialise(signatures(docs, width, bins, rows), "sig")
    classes = materialise(own.where("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2", "n_shingles").agg(
        F.min("doc_id").alias("first")), "class")

    entries = own.where("n_shingles > 0").select("doc_id", "d1", "d2", "n_shingles", "bands").join(
        classes.withColumnRenamed("first", "doc_id"), ["doc_id", "d1", "d2", "n_shingles"], "left_semi").select(
        F.explode("bands").alias("band"), "doc_id")
    shared = entries.groupBy("band").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where(
        "low < high").select("band", "low")
    hooks = entries.join(shared, "band").where("doc_id <> low").select(
        F.col("doc_id").alias("src"), F.col("low").alias("dst"))
    families = components(hooks, "family")
    members = families.select(F.col("node").alias("doc_id"), F.col("component").alias("family")).unionByName(
        families.select(F.col("component").alias("doc_id"), F.col("component").alias("family")).distinct())
    members = materialise(members, "members")

    def to_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at, key, first in shingle_sets(b.column(2), width):
                n = len(first) - 1
                sets = [key[i:j].tobytes() for i, j in zip(first[:-1], first[1:])]
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(at, n), b.column(1).slice(at, n), pa.array(sets, pa.binary()), pa.array(np.diff(first) * 8)],
                    names=["family", "id", "shingles", "bytes"])

    # members grow with the table: one plan at every size, texts meet their families in a shuffle
    sets = materialise(docs.join(members.hint("merge"), "doc_id").select("family", "doc_id", "text").mapInArrow(
        lean(to_sets), "family long, id long, shingles binary, bytes long").where("bytes > 0"), "sets")

    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, t in _by_tile(batches, ["family", "lo", "hi"]):
            ids = t.column("id").to_numpy()
            root = reach([np.frombuffer(x.as_py(), np.uint64) for x in t.column("shingles")], percent)
            moved = ids != ids[root]
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids[moved]), pa.array(ids[root][moved]), pa.array(t.column("split").to_numpy()[moved])],
                names=["src", "dst", "split"])

    found = materialise(
        tiles(sets, "bytes", cap).select("family", "lo", "hi", "id", "split", "shingles").repartition("family", "lo", "hi")
        .sortWithinPartitions("family", "lo", "hi", "id").mapInArrow(lean(link), "src long, dst long, split boolean"), "links")
    # a family in one tile is decided; blocks of one family meet again in their components
    roots = found.where("not split").select(F.col("src").alias("node"), F.col("dst").alias("component")).distinct()
    blocks = found.where("split").select("src", "dst")
    if not blocks.isEmpty():
        roots = roots.unionByName(components(blocks, "blocks"))
    discard(sets)

    final = classes.join(roots, classes["first"] == roots["node"], "left").select(
        "d1", "d2", "n_shingles", F.coalesce("component", "first").alias("component"))
    return own.drop("bands").join(final, ["d1", "d2", "n_shingles"], "left").select(
        "doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id")).alias("component_id")
    ).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
