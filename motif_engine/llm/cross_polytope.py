"""Nearest neighbours by inner product with cross-polytope hashing.

Vectors go to the nearest signed axis after a fast pseudo-rotation (random signs and
Hadamard transforms, three times). A table joins the axes of two rotations of its own to
one code, so it has as many buckets as the square of the axes; stored vectors lie once in
each table. A query probes the buckets of largest summed scores. Inner products are brought
to angles by one more coordinate that completes stored vectors to the largest norm.

How many buckets are probed is fitted: for ``SAMPLE`` queries all vectors are searched
exactly, and the share of the buckets is the least that reaches ``TARGET`` of their
neighbours. Closer neighbours need fewer probes, so the share of the vectors that a query is
compared with falls as a table grows; long-tailed norms or small tables raise it.

Codes are dealt out in blocks of neighbouring codes of about ``BLOCK`` vectors, a
code with more of them in salted ones. A query goes to the blocks in which it probes a bucket, and each
block returns its best, exactly scored on the original vectors. Queries that have found fewer
than k are searched again against all buckets of one table, which holds every vector once, so
few or odd vectors still give whole results.

Defined results: vectors that are null, empty, zero or hold null or non-finite components
take no part; vectors of another dimension than the query's are no candidates; equal
scores go to the smaller id; rows that repeat an id count as one candidate with the larger
score, and as one query with the nearest of both; columns besides id and vector are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motif_engine.llm.store import materialise
from motif_engine.llm.vectors import matrix, packed, width

#: Tables, vectors of a block, queries searched exactly to fit the probes, share of their neighbours to reach.
TABLES, BLOCK, SAMPLE, TARGET = 8, 32_768, 128, 0.97
#: Coordinates of a rotated vector that are hashed, at most; candidate pairs scored at once.
AXES, PAIRS = 64, 40_000


def signed_axes(width: int) -> int:
    return 2 * min(AXES, 1 << max(1, (width - 1).bit_length()))


def rotate(x: np.ndarray, table: int, seed: int) -> np.ndarray:
    """Three rounds of random signs and a Hadamard transform; x is padded to a power of two."""
    d = 1 << max(1, (x.shape[1] - 1).bit_length())
    y = np.zeros((len(x), d))
    y[:, :x.shape[1]] = x
    signs = np.random.default_rng([seed, table, d]).integers(0, 2, (3, d)) * 2.0 - 1
    for s in signs:
        y *= s
        step = 1
        while step < d:
            y = y.reshape(len(x), -1, 2, step)
            y = np.stack((y[:, :, 0] + y[:, :, 1], y[:, :, 0] - y[:, :, 1]), 2).reshape(len(x), d)
            step *= 2
    return y


def scores(x: np.ndarray, table: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Scores of the signed axes under both rotations of a table; of long vectors ``AXES`` coordinates count."""
    both = (rotate(x, 2 * table + i, seed)[:, :AXES] for i in range(2))
    return tuple(np.concatenate((y, -y), 1) for y in both)


def codes(x: np.ndarray, table: int, seed: int) -> np.ndarray:
    a, b = scores(x, table, seed)
    return a.argmax(1) * a.shape[1] + b.argmax(1)


class Index:
    """What hashing needs: tables, seed, the largest norm, and the fitted share of the buckets."""

    def __init__(self, kind: str, norm: float, lift: bool, tables: int, seed: int, count: int, block: int):
        self.kind, self.norm, self.lift, self.tables, self.seed = kind, norm, lift, tables, seed
        self.parts, self.share = -(-max(1, count) // block), 1.0

    def stored(self, x: np.ndarray) -> np.ndarray:
        """Stored vectors with the coordinate that makes angles of products."""
        if not self.lift:
            return x
        return np.concatenate((x, np.sqrt(np.maximum(0, self.norm ** 2 - np.square(x).sum(1)))[:, None]), 1)

    def asked(self, x: np.ndarray) -> np.ndarray:
        x = x / np.linalg.norm(x, axis=1, keepdims=True)
        return np.concatenate((x, np.zeros((len(x), 1))), 1) if self.lift else x

    def probes(self, axes: int) -> int:
        return min(axes * axes, max(1, int(np.ceil(self.share * axes * axes))))

    def blocks(self, code: np.ndarray, axes: int) -> np.ndarray:
        """Blocks of codes; as many as the table needs, and no more than codes."""
        return code * min(self.parts, axes * axes) // (axes * axes)


def _of_one_length(b: pa.RecordBatch, size: int = 1024) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(b), size):
        part = b.slice(at, size)
        long = np.array([len(v) for v in part.column("vec").to_pylist()])
        for n in np.unique(long):
            yield part.filter(pa.array(long == n))


def _points(rows: DataFrame, index: Index, tables: range) -> DataFrame:
    """``(tab, dim, block, kind, id, code, floor, vec)`` of stored vectors, one row a table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for some in _of_one_length(b):
                x = matrix(some.column("vec"), index.kind)
                y, n = index.stored(x), len(x)
                axes = signed_axes(y.shape[1])
                for t in tables:
                    code = codes(y, t, index.seed)
                    yield _hashed(np.full(n, t), np.full(n, x.shape[1]), index.blocks(code, axes), 0, some.column("id"), code, np.zeros(n), some.column("vec"))

    return rows.select("id", "vec").mapInArrow(run, _HASHED)


def _queries(rows: DataFrame, index: Index, tables: range, everything: bool = False) -> DataFrame:
    """The same of queries, a row for each block in which one probes; ``floor`` is the least score of its buckets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for some in _of_one_length(b, 64):
                x = matrix(some.column("vec"), index.kind)
                y = index.asked(x)
                axes = signed_axes(y.shape[1])
                m, which = index.probes(axes), index.blocks(np.arange(axes * axes), axes)
                begin = np.flatnonzero(np.diff(which, prepend=-1))
                for t in tables:
                    a, c = scores(y, t, index.seed)
                    joint = (a[:, :, None] + c[:, None, :]).reshape(len(x), -1)
                    floor = np.full(len(x), -np.inf) if everything else np.partition(joint, -m, axis=1)[:, -m]
                    q, k = np.nonzero(np.maximum.reduceat(joint, begin, axis=1) >= floor[:, None])
                    who = pa.array(q)
                    yield _hashed(np.full(len(q), t), np.full(len(q), x.shape[1]), which[begin][k], 1, some.column("id").take(who),
                                  np.zeros(len(q), np.int64), floor[q], some.column("vec").take(who))

    return rows.select("id", "vec").mapInArrow(run, _HASHED)


_HASHED = "tab long, dim long, block long, kind long, id long, code long, floor double, vec binary"


def _hashed(tab, dim, block, kind: int, ids, code, floor, vec) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array(tab), pa.array(dim), pa.array(block), pa.array(np.full(len(tab), kind)), ids, pa.array(code), pa.array(floor), vec],
        names=["tab", "dim", "block", "kind", "id", "code", "floor", "vec"])


def _top_pairs(q: np.ndarray, ids: np.ndarray, value: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best pairs of each query, equal values by id."""
    order = np.lexsort((ids, -value, q))
    q = q[order]
    begin = np.flatnonzero(np.diff(q, prepend=-1))
    rank = np.arange(len(q)) - np.repeat(begin, np.diff(np.append(begin, len(q))))
    return order[rank < k]


def _rerank(index: Index, k: int):
    """Best candidates of each query within each block; blocks arrive with stored vectors first."""

    def answer(table: int, block, queries: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        ids, x, code, begin, size = block
        q_ids, q, floor = queries.column("id").to_numpy(), matrix(queries.column("vec"), index.kind), queries.column("floor").to_numpy()
        a, c = scores(index.asked(q), table, index.seed)
        axes = a.shape[1]
        first, second = code[begin] // axes, code[begin] % axes
        for i in range(0, len(q), 64):
            who, bucket = np.nonzero(a[i:i + 64][:, first] + c[i:i + 64][:, second] >= floor[i:i + 64, None])
            count = size[bucket]
            edge = np.cumsum(count) - count
            who = np.repeat(who + i, count)
            point = np.repeat(begin[bucket] - edge, count) + np.arange(len(who))
            other = ids[point] != q_ids[who]
            who, point = who[other], point[other]
            value = np.empty(len(who))
            for j in range(0, len(who), PAIRS):
                value[j:j + PAIRS] = (q[who[j:j + PAIRS]] * x[point[j:j + PAIRS]]).sum(-1)
            best = _top_pairs(who, ids[point], value, k)
            yield pa.RecordBatch.from_arrays([pa.array(q_ids[who[best]]), pa.array(ids[point[best]]), pa.array(value[best])], names=["query_id", "vec_id", "score"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, block = None, [], None
        for b in batches:
            keys = np.stack([b.column(c).to_numpy() for c in ("tab", "dim", "block", "salt", "kind")], 1)
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(b)]
            for i, j in zip(cuts[:-1], cuts[1:]):
                own = tuple(keys[i, :4].tolist())
                if own != key:
                    key, held, block = own, [], None
                rows = b.slice(i, j - i)
                if keys[i, 4] == 0:
                    held.append(rows.select(["id", "code", "vec"]))
                elif held:
                    if block is None:
                        t = pa.Table.from_batches(held).sort_by("code").combine_chunks()
                        code = t.column("code").to_numpy()
                        begin = np.flatnonzero(np.diff(code, prepend=-1))
                        block = t.column("id").to_numpy(), matrix(t.column("vec"), index.kind), code, begin, np.diff(np.append(begin, len(code)))
                    yield from answer(key[0], block, rows)

    return run


def _search(points: DataFrame, queries: DataFrame, index: Index, k: int, block: int) -> DataFrame:
    """Top candidates ``(query_id, vec_id, score)`` of hashed queries among hashed points."""
    where = ["tab", "dim", "block"]
    salts = points.groupBy(*where).agg(F.ceil(F.count("*") / (2 * block)).cast("int").alias("salts"))
    p = points.join(salts, where).withColumn("salt", F.pmod(F.xxhash64("id"), F.col("salts")))
    q = queries.join(salts, where).withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts").cast("long") - 1)))
    dealt = p.drop("salts").unionByName(q.drop("salts")).repartition(*where, "salt").sortWithinPartitions(*where, "salt", "kind", "id")
    return dealt.mapInArrow(_rerank(index, k), "query_id long, vec_id long, score double")


def _fit(own: DataFrame, asked: DataFrame, index: Index, k: int, sample: int, target: float) -> float:
    """The least share of the buckets that reaches ``target`` of the true neighbours of at most ``sample`` queries."""
    few = asked.orderBy(F.xxhash64("id"), "id").limit(sample).select("id", "vec").collect()
    by_length: dict[int, list] = {}
    for r in few:
        by_length.setdefault(len(r.vec), []).append(r)
    groups = {n: (np.array([r.id for r in rows]), np.stack([np.frombuffer(r.vec, index.kind).astype(float) for r in rows])) for n, rows in by_length.items()}

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = {n: None for n in groups}
        for b in batches:
            for some in _of_one_length(b, 4096):
                n = len(some.column("vec")[0].as_py())
                if n not in groups:
                    continue
                q_ids, q = groups[n]
                ids, value = some.column("id").to_numpy(), q @ matrix(some.column("vec"), index.kind).T
                who, point = np.nonzero(ids[None, :] != q_ids[:, None])
                now = who, ids[point], value[who, point], np.array(some.column("vec").to_pylist(), object)[point]
                if held[n] is not None:
                    now = tuple(np.concatenate(c) for c in zip(held[n], now))
                best = _top_pairs(*now[:3], k)
                held[n] = tuple(c[best] for c in now)
        for n, found in held.items():
            if found is not None:
                who, ids, value, vec = found
                yield pa.RecordBatch.from_arrays(
                    [pa.array(groups[n][0][who]), pa.array(ids), pa.array(value), pa.array(vec.tolist(), pa.binary())], names=["query_id", "vec_id", "score", "vec"])

    if not few:
        return 1.0
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    near = own.select("id", "vec").mapInArrow(exact, "query_id long, vec_id long, score double, vec binary").withColumn(
        "rank", F.row_number().over(order)).where(F.col("rank") <= k).collect()  # at most sample * k rows
    place = {r.id: r.vec for r in few}
    needed = []
    for n, (q_ids, q) in groups.items():
        pairs = [r for r in near if len(place[r.query_id]) == n and len(r.vec) == n]
        if not pairs:
            continue
        who = np.searchsorted(np.sort(q_ids), [r.query_id for r in pairs])
        y = index.asked(q[np.argsort(q_ids, kind="stable")])
        x = index.stored(np.stack([np.frombuffer(r.vec, index.kind).astype(float) for r in pairs]))
        least = np.full(len(pairs), np.inf)
        for t in range(index.tables):
            a, c = scores(y, t, index.seed)
            code = codes(x, t, index.seed)
            for i in np.unique(who):
                mine = who == i
                joint = np.sort((a[i][:, None] + c[i][None, :]).ravel())
                at = a[i][code[mine] // a.shape[1]] + c[i][code[mine] % a.shape[1]]
                least[mine] = np.minimum(least[mine], (len(joint) - np.searchsorted(joint, at, "left")) / len(joint))
        needed.append(least)
    return float(np.quantile(np.concatenate(needed), target, method="higher")) if needed else 1.0


def _asked(own: DataFrame, is_query) -> DataFrame:
    """The queries among the packed vectors: a filter, so that no list of their ids goes through the driver."""
    return own.withColumnRenamed("id", "vec_id").where(is_query).withColumnRenamed("vec_id", "id")


def neighbours(vectors: DataFrame, is_query, k: int = 20, tables: int = TABLES, block: int = BLOCK, sample: int = SAMPLE,
               target: float = TARGET, seed: int = 5) -> DataFrame:
    """``(query_id, rank, vec_id, score)``; ``is_query`` is a condition on ``vec_id``."""
    kind = width(vectors, "embedding")
    vectors = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    own = materialise(packed(vectors, "vec_id", "embedding", kind), "vectors")
    asked = _asked(own, is_query)

    def norms(batches):
        for b in batches:
            n = [float(np.linalg.norm(np.frombuffer(v, kind).astype(float))) for v in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(n, pa.float64())], names=["norm"])

    stats = own.select("vec").mapInArrow(norms, "norm double").agg(F.max("norm").alias("hi"), F.min("norm").alias("lo"), F.count("*").alias("n")).first()
    lift = bool(stats.hi) and stats.lo < stats.hi * 0.999  # equal norms: products already order as angles
    index = Index(kind, stats.hi or 0.0, lift, tables, seed, stats.n, block)
    index.share = _fit(own, asked, index, k, sample, target)
    found = _search(_points(own, index, range(tables)), _queries(asked, index, range(tables)), index, k, block)
    found = materialise(_top(found, k), "found")
    ranked = found.select("query_id", "rank", "vec_id", "score")
    # exact way for queries whose probes held too few: all buckets of one table; no list of queries is broadcast
    whole = found.where(F.col("rank") == k).select(F.col("query_id").alias("id"))
    short = materialise(asked.join(whole.hint("merge"), "id", "left_anti"), "short")
    if short.isEmpty():
        return ranked
    more = _search(_points(own, index, range(1)), _queries(short, index, range(1), True), index, k, block)
    return ranked.join(short.select(F.col("id").alias("query_id")).distinct().hint("merge"), "query_id", "left_anti").select(ranked.columns).unionByName(
        _top(more, k).select(ranked.columns))


def _top(found: DataFrame, k: int) -> DataFrame:
    best = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
