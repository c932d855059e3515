"""Near-duplicate embeddings by sorted projection passes.

In each pass vectors are ordered lexicographically by a concatenation of random sign
hashes, and each is compared with a bounded window of those that follow; verified pairs
of all passes are united. Range partitions keep each task to a stretch of the order, and
the ends of neighbouring stretches meet in a small second step.

The number of passes follows the number of vectors: a pass brings a pair at the threshold
together when its equal leading bits leave no more than a window of vectors, which for
scattered vectors has odds of (window / vectors) to a power given by the threshold's angle,
and passes are added until no more than ``MISS`` of such pairs are missed. Dense regions are
harder, so the result is measured: ``PROBES`` vectors are compared with all rows, and while
fewer than ``RECALL`` of their true partners are in their groups, another round of passes
follows with a window twice as wide. In the end the window holds all vectors, so a
round that suffices always comes.

Inside each group all vectors are compared block against block, which counts the links of
every vector exactly; the links of a vector that no pass has joined to a group stay unknown.

Equal vectors are one class from the start and count as its size.

Defined results: vectors that are null, empty, zero or hold null or non-finite components
link with nothing; vectors of different dimension don't link; rows that repeat an id
count as one vector each, with the larger number of links and the smaller group; columns
besides id and vector are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.llm.minhash import _by_tile, tiles
from motif_engine.llm.store import components, forest, materialise
from motif_engine.llm.vectors import matrix, packed

#: Sign bits of a key, following vectors compared, vectors of a block.
BITS, WINDOW, BLOCK = 63, 256, 4096
#: Share of pairs at the threshold that passes may miss among scattered vectors; vectors compared with all
#: rows to measure the groups, and the share of their partners to be found.
MISS, PROBES, RECALL = 1e-3, 512, 0.995


def passes_for(n: int, threshold: float, window: int, miss: float = MISS) -> int:
    """Passes after which a pair at the threshold among ``n`` scattered vectors is missed with odds of ``miss``."""
    if n <= window:
        return 1
    equal = 1 - math.acos(min(1.0, max(-1.0, threshold))) / math.pi  # odds that a sign bit is the same
    odds = equal ** math.log2(n / window)
    return 1 if odds >= 1 - miss else math.ceil(math.log(miss) / math.log1p(-odds))


def _keys(x: np.ndarray, number: int, bits: int, seed: int) -> np.ndarray:
    """Sort keys of pass ``number``: the sign bits as one integer."""
    r = np.random.default_rng([seed, x.shape[1], number]).standard_normal((x.shape[1], bits))
    return (x @ r > 0) @ (np.int64(1) << np.arange(bits, dtype=np.int64)[::-1])


def _close(x: np.ndarray, ahead: int, window: int, threshold: float):
    """Pairs ``(i, j)``, i < j <= i + window, i < ahead, of unit rows with a cosine of ``threshold`` or more."""
    left, right = [], []
    for i in range(0, ahead, 256):
        end = min(i + 256, ahead)
        g = x[i:end] @ x[i:min(len(x), end + window)].T
        a, b = np.nonzero(g >= threshold)
        near = (b > a) & (b - a <= window)
        left.append(a[near] + i)
        right.append(b[near] + i)
    return (np.concatenate(left), np.concatenate(right)) if left else (np.zeros(0, int), np.zeros(0, int))


def _units(column) -> np.ndarray:
    x = matrix(column)
    x = x / np.abs(x).max(1, keepdims=True)  # no overflow of squares
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _passes(classes: DataFrame, numbers: range, bits: int, window: int, threshold: float, seed: int) -> DataFrame:
    """Links ``(src, dst)`` that join the vectors which some pass brings within the window and the threshold."""

    def key(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            dims = np.array([len(v) // 8 for v in b.column(1).to_pylist()])
            for d in np.unique(dims):
                rows = b.filter(pa.array(dims == d))
                x = _units(rows.column(1))
                for p in numbers:
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(rows), (int(d) << 32) + p)), pa.array(_keys(x, p, bits, seed)), rows.column(0), rows.column(1)],
                        names=["lane", "key", "id", "vec"])

    ordered = classes.select("id", "vec").mapInArrow(key, "lane long, key long, id long, vec binary").repartitionByRange(
        "lane", "key", "id").sortWithinPartitions("lane", "key", "id")

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        names = ["src", "dst", "part", "side", "place", "lane", "vec"]

        def border(rows: pa.RecordBatch, at: int, side: int) -> pa.RecordBatch:
            n = len(rows)
            return pa.RecordBatch.from_arrays(
                [rows.column("id"), pa.nulls(n, pa.int64()), pa.array(np.full(n, at)), pa.array(np.full(n, side)),
                 pa.array(np.arange(n)), rows.column("lane"), rows.column("vec")], names=names)

        def links(ids: np.ndarray, x: np.ndarray) -> pa.RecordBatch:
            root = forest(len(ids), *_close(x, len(x), window, threshold))
            moved = np.flatnonzero(root != np.arange(len(ids)))
            n = len(moved)
            return pa.RecordBatch.from_arrays(
                [pa.array(ids[moved]), pa.array(ids[root[moved]]), *(pa.nulls(n, pa.int64()) for _ in range(4)), pa.nulls(n, pa.binary())],
                names=names)

        held, head, begun = None, [], 0
        for b in batches:
            for at in range(0, len(b), 8192):
                rows = b.slice(at, 8192)
                if begun < window:  # the first rows of the stretch, which may come in several batches
                    head.append(rows.slice(0, window - begun))
                    begun += len(head[-1])
                both = pa.Table.from_batches([rows] if held is None else [held, rows]).combine_chunks()
                lanes = both.column("lane").to_numpy()
                for lane in np.unique(lanes):
                    same = np.flatnonzero(lanes == lane)
                    some = both.slice(same[0], len(same))
                    yield links(some.column("id").to_numpy(), _units(some.column("vec")))
                held = both.slice(max(0, len(both) - window)).to_batches()[0]
        if held is not None:
            yield border(pa.Table.from_batches(head).combine_chunks().to_batches()[0], part, 1)
            yield border(held, part + 1, 0)

    shape = "src long, dst long, part long, side long, place long, lane long, vec binary"
    swept = materialise(ordered.mapInArrow(sweep, shape), "swept")

    def join_borders(key, t):
        t = t.sort_by([("side", "ascending"), ("place", "ascending")])
        lanes, src, dst = t.column("lane").to_numpy(), [], []
        for lane in np.unique(lanes):
            some = t.filter(pa.array(lanes == lane))
            ids = some.column("src").to_numpy()
            root = forest(len(ids), *_close(_units(some.column("vec")), len(ids), window, threshold))
            moved = np.flatnonzero(root != np.arange(len(ids)))
            src.append(ids[moved])
            dst.append(ids[root[moved]])
        return pa.table({"src": np.concatenate(src), "dst": np.concatenate(dst)})

    borders = swept.where("dst is null").groupBy("part").applyInArrow(join_borders, "src long, dst long")
    return swept.where("dst is not null").select("src", "dst").unionByName(borders)


def recall(classes: DataFrame, members: DataFrame, threshold: float, probes: int = PROBES) -> float:
    """Mean share of the true partners of at most ``probes`` vectors that are in their groups ``members(id, family)``."""
    held = classes.select("id", "vec").join(members, "id", "left").select("id", F.coalesce("family", "id").alias("family"), "vec")
    few = held.orderBy(F.xxhash64(F.lit(2), "id"), "id").limit(probes).collect()
    groups: dict[int, tuple] = {}
    for n in {len(r.vec) for r in few}:
        rows = [r for r in few if len(r.vec) == n]
        x = np.stack([np.frombuffer(r.vec, "<f8") for r in rows])
        x = x / np.abs(x).max(1, keepdims=True)
        groups[n] = np.array([r.id for r in rows]), np.array([r.family for r in rows]), x / np.linalg.norm(x, axis=1, keepdims=True)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            size = np.array([len(v) for v in b.column(2).to_pylist()])
            for n in np.unique(size):
                if int(n) in groups:
                    rows, (ids, family, x) = b.filter(pa.array(size == n)), groups[int(n)]
                    hit = x @ _units(rows.column(2)).T >= threshold
                    hit &= ids[:, None] != rows.column(0).to_numpy()[None, :]
                    same = hit & (family[:, None] == rows.column(1).to_numpy()[None, :])
                    some = np.flatnonzero(hit.any(1))
                    yield pa.RecordBatch.from_arrays([pa.array(ids[some]), pa.array(hit.sum(1)[some]), pa.array(same.sum(1)[some])], names=["id", "hits", "same"])

    found = held.mapInArrow(count, "id long, hits long, same long").groupBy("id").agg((F.sum("same") / F.sum("hits")).alias("share")).agg(
        F.avg("share").alias("share")).first().share
    return 1.0 if found is None else found


def near_duplicates(vectors: DataFrame, threshold: float = 0.9, passes: int | None = None, bits: int = BITS,
                    window: int = WINDOW, block: int = BLOCK, probes: int = PROBES, wanted: float = RECALL, seed: int = 11) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` of every row of ``vectors(vec_id, embedding)``; ``passes`` of the
    first round follow the number of vectors unless given."""
    vectors = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    own = packed(vectors, "vec_id", "embedding").withColumn("digest", F.md5("vec"))
    own = materialise(own, "vectors")
    classes = materialise(own.groupBy("digest", "vec").agg(F.min("id").alias("id"), F.count("*").alias("copies")), "class")
    n, at, links = classes.count(), 0, None
    while True:
        number = passes if passes and links is None else passes_for(n, threshold, window)
        more = _passes(classes, range(at, at + number), bits, window, threshold, seed)
        links = more if links is None else links.unionByName(more)
        families = components(links, "near")
        members = families.select(F.col("node").alias("id"), F.col("component").alias("family")).unionByName(
            families.select(F.col("component").alias("id"), F.col("component").alias("family")).distinct())
        if window >= n or recall(classes, members, threshold, probes) >= wanted:
            break
        at, window, links = at + number, 2 * window, families.select(F.col("node").alias("src"), F.col("component").alias("dst"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (_, lo, hi), t in _by_tile(batches, ["family", "lo", "hi"]):
            x, copies, mine = _units(t.column("vec")), t.column("copies").to_numpy(), t.column("own").to_numpy()
            links = np.zeros(len(x), np.int64)
            for i in range(0, len(x), 512):
                hit = x[i:i + 512] @ x.T >= threshold
                if lo != hi:  # pairs within one block are counted in the tile of that block
                    hit &= mine[i:i + 512, None] != mine[None, :]
                links[i:i + 512] = hit @ copies
            if lo == hi:
                links -= copies
            use = links > 0
            yield pa.RecordBatch.from_arrays([t.column("id").combine_chunks().filter(pa.array(use)), pa.array(links[use])], names=["digest", "links"])

    # two vectors of one id are one node of the graph, but have links of their own
    alike = classes.join(members.hint("merge"), "id").select(F.col("digest").alias("id"), "vec", "copies", "family", F.lit(1).alias("one"))
    counted = tiles(alike, "one", block).select("family", "lo", "hi", "id", "own", "copies", "vec").repartition("family", "lo", "hi").sortWithinPartitions(
        "family", "lo", "hi", "id").mapInArrow(count, "digest string, links long").groupBy("digest").agg(F.sum("links").alias("links"))
    result = classes.drop("vec").join(members, "id", "left").join(counted, "digest", "left").select(
        "digest", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("family", "id").alias("component_id"))
    linked = own.select(F.col("id").alias("vec_id"), "digest").join(result, "digest").select("vec_id", "n_links", "component_id")
    linked = linked.groupBy("vec_id").agg(F.max("n_links").alias("n_links"), F.min("component_id").alias("component_id"))
    return vectors.select("vec_id").join(linked, "vec_id", "left").select(
        "vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id")
    ).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
