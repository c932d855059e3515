"""Cells solved in memory: by hashing (shares), by intervals of a small domain, by colours, by runs of pivot edges.

A cell is streamed through one task: its relations are gathered as arrays, joined by the
kernel, and its results leave in bounded batches. Every entry may carry key columns (the heavy
values of a configuration); cells of different keys are solved apart.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from functools import partial, reduce
from itertools import combinations_with_replacement, product
from math import ceil, comb, isqrt, prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motif_engine.operators.kernel import binding_order, local_count, local_lists
from motif_engine.sources.tables import at_once, cleaned, discard, together, written

#: Tuples that a task gathers, and tasks at least while cells are that many; tuples that are packed at once, those of
#: one packed entry, and rows of a batch of results.
TASK, TASKS, PACK, BLOB, OUT = 1 << 22, 48, 1 << 19, 2048, 100_000
#: Copies of tuples in cells beyond which none are dealt out: blocks are written once, and every cell reads its own. So many
#: cells make one job of a count, or four times as many one of a listing, which is planned as a whole.
COPIES, BRANCHES = 1 << 26, 256
#: Runs of buckets of an attribute in which tuples are counted before cells are cut.
GRID = 48
_HEAD = struct.Struct("<IBBBqqq")


def _streams(batches: Iterator[pa.RecordBatch], keys: list[str]):
    """``(key, table)`` of each run of equal keys in sorted batches."""
    key, held = None, []
    for b in batches:
        if not len(b):
            continue
        columns = [b.column(k).to_numpy(zero_copy_only=False) for k in keys]
        new = np.ones(len(b), bool)
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
        cuts = [*np.flatnonzero(new).tolist(), len(b)]
        for i, j in zip(cuts, cuts[1:]):
            own = tuple(c[i].item() for c in columns)
            if own != key:
                if held:
                    yield key, pa.Table.from_batches(held)
                key, held = own, []
            held.append(b.slice(i, j - i))
    if held:
        yield key, pa.Table.from_batches(held)


def _packed(keys: list[str]):
    """Tuples ``(*keys, bx, by, x, y)`` of one block as bytes, so a copy of them in a cell is no row of its own."""
    by = [*keys, "bx", "by"]

    def pack(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held)
        c = [t.column(k).to_numpy() for k in [*by, "x", "y"]]
        order = np.lexsort(c[::-1])
        c = [v[order] for v in c]
        new = np.ones(len(order), bool)
        new[1:] = np.logical_or.reduce([v[1:] != v[:-1] for v in c[:len(by)]])
        cuts = [*np.flatnonzero(new).tolist(), len(order)]
        at = [i for lo, hi in zip(cuts, cuts[1:]) for i in range(lo, hi, BLOB)]
        ends = [*at[1:], len(order)]
        for i in range(0, len(at), 512):
            some = at[i:i + 512]
            blobs = [pairs_to_bytes(c[-2][lo:hi], c[-1][lo:hi]) for lo, hi in zip(some, ends[i:i + 512])]
            yield pa.RecordBatch.from_arrays([*(pa.array(v[some]) for v in c[:len(by)]), pa.array(blobs, pa.binary())], names=[*by, "tuples"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for b in batches:
            held.append(b)
            n += len(b)
            if n >= PACK:
                yield from pack(held)
                held, n = [], 0
        if n:
            yield from pack(held)

    return run


def packed(df: DataFrame) -> DataFrame:
    """``(bx, by, tuples)`` of rows ``(bx, by, x, y)``."""
    return df.mapInArrow(_packed([]), "bx long, by long, tuples binary")


def _narrow(v: np.ndarray) -> tuple[int, int, np.ndarray]:
    """Smallest value, bytes a value, and what lies above the smallest as planes of bytes."""
    low = int(v.min())
    above = v.astype("<i8").view("<u8") - np.int64(low).view(np.uint64)
    width = (int(above.max()).bit_length() + 7) // 8
    return low, width, np.ascontiguousarray(above.view(np.uint8).reshape(-1, 8)[:, :width].T)


def _widened(low: int, width: int, planes: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = planes.reshape(width, n).T
    return (out.view("<u8")[:, 0] + np.int64(low).view(np.uint64)).view(np.int64)


def pairs_to_bytes(x: np.ndarray, y: np.ndarray) -> bytes:
    """Both columns one behind the other, in as few bytes a value as they need, compressed; an ascending ``x`` as its steps."""
    n = len(x)
    if not n:
        return b""
    x, y = np.asarray(x, np.int64), np.asarray(y, np.int64)
    steps = bool((x[1:] >= x[:-1]).all()) and int(x[-1]) - int(x[0]) < 2 ** 62
    (lx, wx, px), (ly, wy, py) = _narrow(np.diff(x, prepend=x[0]) if steps else x), _narrow(y)
    raw = px.tobytes() + py.tobytes()
    return _HEAD.pack(n, steps, wx, wy, int(x[0]) if steps else 0, lx, ly) + pa.compress(raw, "zstd", asbytes=True)


def bytes_to_pairs(blobs: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    heads = [_HEAD.unpack_from(v) if v else (0,) for v in blobs]
    out, at = np.empty((2, sum(h[0] for h in heads)), np.int64), 0
    for v, h in zip(blobs, heads):
        if not v:
            continue
        n, steps, wx, wy, first, lx, ly = h
        raw = np.frombuffer(pa.decompress(v[_HEAD.size:], n * (wx + wy), "zstd"), np.uint8)
        x = _widened(lx, wx, raw[:n * wx], n)
        out[0, at:at + n] = first + np.cumsum(x) if steps else x
        out[1, at:at + n] = _widened(ly, wy, raw[n * wx:], n)
        at += n
    return out[0], out[1]


def _gathered_relations(t: pa.Table) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Both columns of each relation of a cell."""
    rel, blobs = t.column("rel").to_pylist(), t.column("tuples").to_pylist()
    return {i: bytes_to_pairs([v for v, r in zip(blobs, rel) if r == i]) for i in set(rel)}


def _solver(edges: list, names: list[str], keys: list[str]):
    """The join of every cell, from sorted entries ``(*keys, cell, rel, tuples)``; a ``rel`` of -1 belongs to all edges. The
    attribute that is bound last leaves as lists (``_listed``)."""
    order = binding_order(edges, names)

    def batch(held: list) -> pa.RecordBatch:
        heads, counts, lists = zip(*held)
        ends = np.concatenate(([0], np.cumsum(np.concatenate(counts)))).astype(np.int32)
        return pa.RecordBatch.from_arrays([*(pa.array(np.concatenate(c)) for c in zip(*heads)), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(lists)))],
                                          names=[*keys, "cell", *order[:-1], "last"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for key, t in _streams(batches, [*keys, "cell"]):
            own = _gathered_relations(t)
            del t
            none = (np.zeros(0, np.int64),) * 2
            for heads, count, last in local_lists({e: own.get(-1 if -1 in own else i, none) for i, e in enumerate(edges)}, names):
                held.append(([*(np.full(len(count), k) for k in key), *heads], count, last))
                n += len(last)
                if n >= OUT:
                    yield batch(held)
                    held, n = [], 0
        if n:
            yield batch(held)

    return run


def _shape(edges: list, names: list[str], keys: list[str]) -> str:
    return ", ".join(f"`{n}` long" for n in [*keys, "cell", *binding_order(edges, names)[:-1]]) + ", last array<long>"


def _listed(found: DataFrame, edges: list, names: list[str], keys: list[str]) -> DataFrame:
    """One row a result tuple."""
    rows = found.select("*", F.explode("last").alias(binding_order(edges, names)[-1]))
    return rows.select(*keys, "cell", *names)


def solve(placed: list[DataFrame], edges: list, names: list[str], keys: list[str] | None = None) -> DataFrame:
    """Join the entries ``(*keys, cell, rel, tuples)`` of every cell."""
    keys = keys or []
    dealt = reduce(DataFrame.unionByName, placed).repartition(*keys, "cell").sortWithinPartitions(*keys, "cell")
    return _listed(dealt.mapInArrow(_solver(edges, names, keys), _shape(edges, names, keys)), edges, names, keys)


def stored(relations: list[DataFrame], top: int, rels: list[int] | None = None) -> DataFrame:
    """``(block, rel, tuples)``: packed tuples of relations ``(bx, by, x, y)`` with buckets below ``top``, written once and
    parted by block (``block_of``)."""
    parts = [packed(df.select(*(F.col(c).cast("long").alias(c) for c in ("bx", "by", "x", "y")))).select(
        ((F.lit(i).cast("long") * top + F.col("bx")) * top + F.col("by")).alias("block"), F.lit(rels[i] if rels else i).alias("rel"), "tuples") for i, df in enumerate(relations)]
    return written(reduce(DataFrame.unionByName, parts).repartition("block"), "blocks", ["block"])


def block_of(i: int, bx: int, by: int, top: int) -> int:
    return (i * top + bx) * top + by


def cell_blocks(edges: list, names: list[str], g: dict, top: int, some: list[tuple] | None = None) -> list[list[int]]:
    """Blocks of every cell, or of ``some`` of them; a second end that is no attribute lies in the first bucket."""
    out = []
    for at in some if some is not None else product(*(range(g[a]) for a in names)):
        at = dict(zip(names, at))
        out.append([block_of(i, at[x], at.get(y, 0), top) for i, (x, y) in enumerate(edges)])
    return out


def read_cells(held: DataFrame, some: list[tuple[int, list[int]]], run, shape: str) -> DataFrame:
    """``run`` on each of the cells ``(number, blocks)``, in a task that reads their blocks itself: nothing is dealt out.

    A union of frames of one partition each is one partition, too, and one task for all cells. So a cell without blocks, and
    of no known partition, is among them, and each cell has a task of its own."""
    cell = lambda c, blocks: held.where(F.col("block").isin(blocks)).select(F.lit(c).cast("long").alias("cell"), "rel", "tuples")
    return together([cell(-1, [-1]).coalesce(2).mapInArrow(run, shape), *(cell(c, blocks).coalesce(1).mapInArrow(run, shape) for c, blocks in some)])


def copied(sizes: dict, g: dict) -> int:
    """Tuples that reach cells: each is in all that agree with its own buckets."""
    return sum(n * prod(b for a, b in g.items() if a not in e) for e, n in sizes.items())


def count_cells(q: dict, weights: dict, g: dict, sizes: dict, seed: int = 0) -> int:
    """Tuples of the join, each as often as the product of its ``weights`` says (``(a, w)`` by attribute; a value without
    one counts nothing); one number a cell is summed up."""
    edges, held, spark = list(q), list(weights), next(iter(q.values())).sparkSession
    names = list(dict.fromkeys(a for e in edges for a in e))
    ends = [*edges, *((a, "w") for a in held)]
    hashed = [*_hashed(q, names, g, seed).values(), *(weights[a].withColumn("bx", bucket(a, g[a], seed)).withColumn("by", F.lit(0)) for a in held)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, t in _streams(batches, ["cell"]):
            own = _gathered_relations(t)
            del t
            if len(own) < len(edges) + len(held):
                continue
            n = local_count({e: own[i] for i, e in enumerate(edges)}, names, {a: own[i] for i, a in enumerate(held, len(edges))})
            if n:
                yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], names=["n"])

    total = lambda df: int(cleaned(spark, lambda: df.agg(F.coalesce(F.sum(F.col("n").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)")).alias("n"))).n)
    if copied(sizes, g) <= COPIES:
        placed = [place(df, i, e, names, g) for i, (e, df) in enumerate(zip(ends, hashed))]
        return total(reduce(DataFrame.unionByName, placed).repartition("cell").sortWithinPartitions("cell").mapInArrow(run, "n long"))
    top = max(g.values())
    blocks = stored([df.select("bx", "by", F.col(x).alias("x"), F.col(y).alias("y")) for (x, y), df in zip(ends, hashed)], top)
    some, n = list(enumerate(cell_blocks(ends, names, g, top))), 0
    for i in range(0, len(some), BRANCHES):
        n += total(read_cells(blocks, some[i:i + BRANCHES], run, "n long"))
    discard(blocks)
    return n


def place(df: DataFrame, i: int, e, names: list[str], g: dict, keys: list[str] | None = None) -> DataFrame:
    """To every cell that agrees with the buckets ``bx`` and ``by``; the key is one number in mixed radix."""
    df = df.select(*(keys or []), F.col("bx").cast("long"), F.col("by").cast("long"), F.col(e[0]).cast("long").alias("x"), F.col(e[1]).cast("long").alias("y"))
    df = df.mapInArrow(_packed(keys or []), ", ".join([f"`{n}` long" for n in [*(keys or []), "bx", "by"]]) + ", tuples binary")
    key, base = F.lit(0).cast("long"), 1
    for n in names:
        if n in e:
            part = F.col("bx" if n == e[0] else "by")
        else:
            df = df.withColumn(f"_{n}", F.explode(F.sequence(F.lit(0), F.lit(g[n] - 1))))
            part = F.col(f"_{n}")
        key, base = key + part * base, base * g[n]
    return df.select(*(keys or []), key.alias("cell"), F.lit(i).alias("rel"), "tuples")


def gathered(g: dict, sizes: dict, m: int) -> int:
    """So many neighbouring buckets of each attribute go to a task together, as long as it holds the ``m`` tuples of
    all their cells and there are enough tasks: a tuple is then copied to tasks, not to every small cell."""
    w = 1
    while True:
        wide = {a: ceil(b / (w + 1)) for a, b in g.items()}
        if prod(wide.values()) < TASKS or sum(n / (wide[x] * wide[y]) for (x, y), n in sizes.items()) > m or max(wide.values()) == 1:
            return w
        w += 1


def live_cells(counts: dict, names: list[str], g: dict) -> tuple[np.ndarray, np.ndarray]:
    """Cells, by bucket of each of ``names``, whose blocks all hold tuples, and the tuples of each cell."""
    live, load = np.ones([g[a] for a in names], bool), np.zeros([g[a] for a in names], np.int64)
    for e, n in counts.items():
        n = n if names.index(e[0]) < names.index(e[1]) else n.T
        n = n.reshape([g[a] if a in e else 1 for a in names])
        live &= n > 0
        load += n
    return live, load


def measured_grid(blocks: dict, names: list[str], g: dict) -> tuple[int, list[tuple]]:
    """``(w, cells)``: so many neighbouring buckets go to a task together that the largest task holds its tuples and there
    are enough tasks with tuples in all their blocks, which are the cells; numbers of tuples by block come to the driver."""
    wide = lambda w: {a: ceil(b / w) for a, b in g.items()}
    w = 1
    while max(wide(w).values()) > GRID or prod(wide(w).values()) > GRID ** 3:
        w += 1
    rows = [df.select(F.lit(i).alias("rel"), *(F.floor(F.col(c) / w).alias(c) for c in ("bx", "by"))) for i, df in enumerate(blocks.values())]
    found = reduce(DataFrame.unionByName, rows).groupBy("rel", "bx", "by").agg(F.count("*").alias("n")).toPandas()
    fine, best = wide(w), None
    for k in range(1, max(fine.values()) + 1):
        own = wide(w * k)
        counts = {}
        for i, e in enumerate(blocks):
            counts[e] = np.zeros((own[e[0]], own[e[1]]), np.int64)
            part = found[found["rel"] == i]
            np.add.at(counts[e], (part["bx"].to_numpy() // k, part["by"].to_numpy() // k), part["n"].to_numpy())
        live, load = live_cells(counts, names, own)
        if best and (live.sum() < TASKS or load[live].max() > TASK):
            break
        best = w * k, list(map(tuple, np.argwhere(live).tolist()))
    return best


def _solve_blocks(blocks: dict, names: list[str], g: dict, sizes: dict, keys: list[str] | None = None) -> DataFrame:
    """Relations with their buckets ``bx`` and ``by``, in tasks of neighbouring cells."""
    w, live = gathered(g, sizes, TASK), []
    measured = not keys and (sum(sizes.values()) > PACK or copied(sizes, {a: ceil(b / w) for a, b in g.items()}) > COPIES)
    if measured:
        w, live = measured_grid(blocks, names, g)
    g = {a: ceil(b / w) for a, b in g.items()}
    wide = lambda c: F.floor(F.col(c) / w)
    blocks = {e: df.withColumn("bx", wide("bx")).withColumn("by", wide("by")) for e, df in blocks.items()}
    if measured and copied(sizes, g) > COPIES and 0 < len(live) <= 4 * BRANCHES:
        edges, top = list(blocks), max(g.values())
        held = stored([df.select("bx", "by", F.col(x).alias("x"), F.col(y).alias("y")) for (x, y), df in blocks.items()], top)
        found = read_cells(held, list(enumerate(cell_blocks(edges, names, g, top, live))), _solver(edges, names, []), _shape(edges, names, []))
        return _listed(found, edges, names, []).drop("cell")
    placed = [place(df, i, e, names, g, keys) for i, (e, df) in enumerate(blocks.items())]
    return solve(placed, list(blocks), names, keys).drop("cell")


def input_sizes(q: dict) -> dict:
    """Tuples of each relation, counted in one job."""
    found = {r.rel: r.n for r in reduce(DataFrame.unionByName, [df.select(F.lit("".join(e)).alias("rel")) for e, df in q.items()]).groupBy("rel").agg(F.count("*").alias("n")).collect()}
    return {e: found.get("".join(e), 0) for e in q}


def bucket(a: str, g: int, seed: int) -> F.Column:
    return F.pmod(F.xxhash64(F.col(a), F.lit(seed), F.lit(a)), F.lit(g))


def _hashed(q: dict, names: list[str], g: dict, seed: int) -> dict:
    return {e: df.withColumn("bx", bucket(e[0], g[e[0]], seed)).withColumn("by", bucket(e[1], g[e[1]], seed)) for e, df in q.items()}


def cell_loads(q: dict, g: int | dict, seed: int = 0, keys: list[str] | None = None) -> DataFrame:
    """``(*keys, cell, load)``: entries of every cell, before anything is solved. Blocks are counted before they are copied."""
    names = sorted({a for e in q for a in e})
    g = g if isinstance(g, dict) else dict.fromkeys(names, g)
    rows = []
    for e, df in _hashed(q, names, g, seed).items():
        df = df.groupBy(*(keys or []), "bx", "by").agg(F.count("*").alias("n"))
        key, base = F.lit(0).cast("long"), 1
        for n in names:
            if n not in e:
                df = df.withColumn(f"_{n}", F.explode(F.sequence(F.lit(0), F.lit(g[n] - 1))))
            key, base = key + F.col(f"_{n}" if n not in e else "bx" if n == e[0] else "by") * base, base * g[n]
        rows.append(df.select(*(keys or []), key.alias("cell"), "n"))
    return reduce(DataFrame.unionByName, rows).groupBy(*(keys or []), "cell").agg(F.sum("n").alias("load"))


def solve_cells(q: dict, g: int | dict, seed: int = 0, keys: list[str] | None = None, budget: int | None = None, tries: int = 4) -> DataFrame:
    """One round of hashing each attribute into ``g`` buckets, or its own number; without heavy values a cell stays small.

    With a ``budget`` the largest cell is measured first: another seed, then more buckets, are tried while it is over."""
    names = sorted({a for e in q for a in e})
    if budget is not None:
        for t in range(tries):
            most = cell_loads(q, g, seed, keys).agg(F.max("load").alias("n")).first().n or 0
            if most <= budget:
                break
            grown = lambda b: max(b + 1, ceil(b * (most / budget) ** 0.5))  # noqa: B023, E731
            seed, g = seed + 1, g if t % 2 == 0 else {a: grown(b) for a, b in g.items()} if isinstance(g, dict) else grown(g)
    g = g if isinstance(g, dict) else dict.fromkeys(names, g)
    return _solve_blocks(_hashed(q, names, g, seed), names, g, input_sizes(q) if max(g.values()) > 1 else {}, keys)


def buckets_for(n: int, m: int) -> int:
    """Buckets of an attribute: the root of tuples over a task's budget, rounded up."""
    return max(1, ceil((n / m) ** 0.5))


def shares_for(sizes: dict, m: int) -> dict[str, int]:
    """Buckets of each attribute by the sizes of the relations: cells hold ``m`` tuples as under equal buckets, and
    the fewest tuples are copied. Attributes that only small relations lack get the buckets."""
    names = sorted({a for e in sizes for a in e})
    n, equal = sum(sizes.values()), buckets_for(sum(sizes.values()), m)
    top = min(2 * equal.bit_length() + 1, int(1e6 ** (1 / len(names))) - 1)
    grid = 2.0 ** np.stack(np.meshgrid(*[np.arange(max(1, top + 1))] * len(names), indexing="ij"), -1).reshape(-1, len(names))
    grid = np.concatenate((np.full((1, len(names)), float(equal)), grid))
    at = {a: i for i, a in enumerate(names)}
    cells = grid.prod(1)
    met = {e: grid[:, at[e[0]]] * grid[:, at[e[1]]] for e in sizes}
    load = sum(size / met[e] for e, size in sizes.items())
    copies = sum(size * cells / met[e] for e, size in sizes.items())
    copies[1:][load[1:] > min(m, n)] = np.inf
    return dict(zip(names, grid[int(copies.argmin())].astype(int).tolist()))


def ranked(values: DataFrame, column: str) -> DataFrame:
    """``column, place`` of distinct values, places from 0 in order; counted part by part, so no task sees them all.

    What comes to the driver is one count a partition."""
    # written once: another evaluation might cut the range parts elsewhere
    ordered = written(values.repartitionByRange(F.col(column)).sortWithinPartitions(column).withColumn("_part", F.spark_partition_id()), "ranked")
    ahead, at = [], 0
    for r in ordered.groupBy("_part").agg(F.count("*").alias("n")).orderBy("_part").collect():
        ahead.append((r["_part"], at))
        at += r.n
    offsets = F.broadcast(ordered.sparkSession.createDataFrame(ahead, "_part int, _ahead long"))
    within = F.row_number().over(Window.partitionBy("_part").orderBy(column)) - 1
    return ordered.withColumn("_within", within).join(offsets, "_part").select(column, (F.col("_ahead") + F.col("_within")).alias("place"))


def domain(q: dict, attr: str) -> DataFrame:
    return reduce(DataFrame.unionByName, [df.select(F.col(attr).cast("long").alias("val")) for e, df in q.items() if attr in e]).distinct()


def value_intervals(q: dict, attr: str, width: int) -> DataFrame:
    """``val, iid``: runs of ``width`` values of an active domain."""
    return ranked(domain(q, attr), "val").select("val", F.floor(F.col("place") / width).alias("iid"))


def interval_width(m: int, edges: int) -> int:
    """Values of an interval: all blocks of a cell fit a budget of ``m`` tuples."""
    c = isqrt(edges - 1) + 1 if edges > 1 else 1
    return max(1, int(m ** 0.5) // c)


def small_domain_join(q: dict, m: int) -> DataFrame:
    """Blocks of interval pairs, one cell for each vector of intervals."""
    width = interval_width(m, len(q))
    names = sorted({a for e in q for a in e})
    cuts = dict(zip(names, at_once(next(iter(q.values())).sparkSession, [partial(value_intervals, q, a, width) for a in names])))
    sizes = {r.a: r.n for r in reduce(DataFrame.unionByName, [c.agg(F.lit(a).alias("a"), (F.max("iid") + 1).alias("n")) for a, c in cuts.items()]).collect()}
    g = {a: int(sizes[a] or 1) for a in names}
    blocks = {}
    for e, df in q.items():
        for a, b in zip(e, ("bx", "by")):
            df = df.join(cuts[a].toDF(a, b), a)
        blocks[e] = df
    return _solve_blocks(blocks, names, g, input_sizes(q))


def block_directory(q: dict, e, m: int) -> DataFrame:
    """``bx, by, tuples``: sizes of the blocks of one relation under the intervals of a small domain."""
    width, df = interval_width(m, len(q)), q[e]
    for a, b in zip(e, ("bx", "by")):
        df = df.join(value_intervals(q, a, width).toDF(a, b), a)
    return df.groupBy("bx", "by").agg(F.count("*").alias("tuples"))


def ram_generic_join(q: dict, bound: int = 2_000_000) -> DataFrame:
    """Everything in one task, for small inputs: larger ones raise."""
    n = reduce(DataFrame.unionByName, [df.select(F.lit(1).alias("n")) for df in q.values()]).count()
    if n > bound:
        raise ValueError(f"{n} tuples exceed the bound of {bound}")
    return solve_cells(q, 1)


_TRIANGLE = [("A", "B"), ("A", "C"), ("B", "C")]


def triangles_by_colour(g: DataFrame, m: int, seed: int = 0) -> DataFrame:
    """Vertices coloured at random with the root of edges over memory colours; a cell for each set of three colours.

    An edge goes to the cells that hold both its colours; a triangle is reported in the cell of its own three. As many
    colours as a task holds are taken as one."""
    n = g.count()
    c, w = buckets_for(n, m), 1
    while comb(ceil(c / (w + 1)) + 2, 3) >= TASKS and 6 * n / ceil(c / (w + 1)) ** 2 <= TASK:
        w += 1
    fine, c = c, ceil(c / w)
    colour = lambda a: F.floor(F.pmod(F.xxhash64(F.col(a), F.lit(seed)), F.lit(fine)) / w).cast("long")
    blocks = g.select(colour("u").alias("bx"), colour("v").alias("by"), F.col("u").alias("x"), F.col("v").alias("y"))
    if n * c > COPIES and comb(c + 2, 3) <= 4 * BRANCHES:
        trios = [((t[0] * c + t[1]) * c + t[2], sorted({block_of(0, x, y, c) for x in t for y in t})) for t in combinations_with_replacement(range(c), 3)]
        found = read_cells(stored([blocks], c, [-1]), trios, _solver(_TRIANGLE, ["A", "B", "C"], []), _shape(_TRIANGLE, ["A", "B", "C"], []))
        found = _listed(found, _TRIANGLE, ["A", "B", "C"], [])
    else:
        trio = F.array_sort(F.array(F.col("bx"), F.col("by"), F.col("cw")))
        # one copy a third colour; the colours stand in the cell's key in ascending order
        placed = packed(blocks).withColumn(
            "cw", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(c - 1).cast("long")))).withColumn("t", trio).select(
            ((F.col("t")[0] * c + F.col("t")[1]) * c + F.col("t")[2]).alias("cell"), F.lit(-1).alias("rel"), "tuples")
        found = solve([placed], _TRIANGLE, ["A", "B", "C"])
    trio = F.array_sort(F.array(*(colour(a) for a in "ABC")))
    return found.where(F.col("cell") == (trio[0] * c + trio[1]) * c + trio[2]).select(
        F.col("A").alias("v_a"), F.col("B").alias("v_b"), F.col("C").alias("v_c"))


def _lists_packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(cell, rel, tuples)`` of rows ``(cell, rel, b, list)``: tuples (a, b) with a from the list."""
    for b in batches:
        for i in range(0, len(b), 1024):
            part = b.slice(i, 1024)
            lists, last = part.column("list"), part.column("b").to_numpy()
            flat, n = lists.flatten().to_numpy(), lists.value_lengths().to_numpy()
            ends = np.cumsum(n).tolist()
            blobs = [pairs_to_bytes(flat[e - k:e], np.full(k, v)) for e, k, v in zip(ends, n.tolist(), last.tolist())]
            yield pa.RecordBatch.from_arrays([part.column("cell"), part.column("rel"), pa.array(blobs, pa.binary())], names=["cell", "rel", "tuples"])


def triangles_by_pivot(g: DataFrame, m: int) -> DataFrame:
    """Pivot edges (v, w) in runs of about ``m``; each run is met by the edges into its vertices, which form its cell.

    Edges are directed from low to high degree, so a vertex leads few edges; its edges lie in one run, or in
    several of ``m`` where it leads more. As many runs as a task holds, but for some tasks, are taken as one. The edges
    into a vertex travel as lists, parted by their other end where a task would not hold all edges."""
    from motif_engine.operators.joins import oriented

    n = g.count()
    m, parts = max(m, min(TASK, n // 16)), max(1, ceil(2 * n / TASK))
    e = written(oriented(g), "oriented")
    runs = max(1, ceil(n / m))
    ahead = e.groupBy("a").agg(F.ceil(F.count("*") / m).alias("cuts"))
    part = F.pmod(F.xxhash64("b"), F.col("cuts"))
    pivots = e.join(ahead, "a").select(F.when(F.col("cuts") > 1, F.xxhash64(F.pmod(F.xxhash64("a"), F.lit(runs)), part)).otherwise(
        F.pmod(F.xxhash64("a"), F.lit(runs))).alias("cell"), "a", "b")
    first = pivots.select("cell", F.col("a").alias("b"), F.lit(0).alias("rel"))
    second = pivots.select("cell", "b", F.lit(1).alias("rel"))
    into = e.groupBy("b", F.pmod(F.xxhash64("a", F.lit(1)), F.lit(parts)).alias("part")).agg(F.collect_list("a").alias("list"))
    met = first.unionByName(second).distinct().join(into, "b").select(F.xxhash64("cell", "part").alias("cell"), "rel", "b", "list").mapInArrow(_lists_packed, "cell long, rel int, tuples binary")
    own = pivots.select("cell", F.lit(0).cast("long").alias("bx"), F.lit(0).cast("long").alias("by"), F.col("a").alias("x"), F.col("b").alias("y")).mapInArrow(
        _packed(["cell"]), "cell long, bx long, by long, tuples binary").withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long")))).select(F.xxhash64("cell", "part").alias("cell"), F.lit(2).alias("rel"), "tuples")
    found = solve([met, own], _TRIANGLE, ["A", "B", "C"])
    low, high = F.least("A", "B", "C"), F.greatest("A", "B", "C")
    return found.select(low.alias("v_a"), (F.col("A") + F.col("B") + F.col("C") - low - high).alias("v_b"), high.alias("v_c"))
