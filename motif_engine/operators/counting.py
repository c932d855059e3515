"""Sizes of joins and of the tables of a decomposition, counted without listing them.

Attributes that only one relation holds are summed up at their neighbours, one row a value; what remains are cycles,
which are walked through in cells and leave one number each.
"""

from __future__ import annotations

from functools import reduce
from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.operators import cells
from motif_engine.plans.patterns import Anatomy, parts, subsets
from motif_engine.sources.tables import at_once, cleaned

#: Tuples of a cyclic count up to which it runs beside others.
SIDE = 4 * cells.TASK


def _total(df: DataFrame) -> F.Column:
    """Sum of the weights of a row, over all rows."""
    own = [F.col(c) for c in df.columns if c.startswith("_w")]
    return F.coalesce(F.sum(reduce(lambda a, b: a * b, own, F.lit(1).cast("long"))), F.lit(0).cast("long")).alias("n")


def _sum(df: DataFrame) -> int:
    return cleaned(df.sparkSession, lambda: df.agg(_total(df))).n


def _weighed(df: DataFrame, a: str, weights: dict) -> DataFrame:
    """Tuples with the weights of their values of ``a``; a value without one falls out."""
    for w in weights.pop(a, []):
        df = df.join(w.withColumnRenamed("w", f"_w{len(df.columns)}"), a)
    return df


def count_join(q: dict, weights: dict | None = None, sizes: dict | None = None, task: int = cells.TASK // 2) -> int:
    """Tuples of a connected join of relations ``(X, Y)``, each as often as the product of the ``weights`` of its
    values says: lists of ``(X, w)`` by attribute. Without a relation, the sum over one attribute."""
    q, weights = dict(q), {a: list(w) for a, w in (weights or {}).items()}
    if not q:
        ((a, (first, *rest)),) = weights.items()
        return _sum(_weighed(first.withColumnRenamed("w", "_w"), a, {a: rest}))
    while len(q) > 1:
        leaf = next(((a, e) for e in q for a in e if sum(a in f for f in q) == 1), None)
        if leaf is None:
            break
        a, e = leaf
        (b,) = set(e) - {a}
        df = _weighed(q.pop(e), a, weights)
        weights.setdefault(b, []).append(df.groupBy(b).agg(_total(df).alias("w")))
    if len(q) == 1:
        ((e, df),) = q.items()
        return _sum(_weighed(_weighed(df, e[0], weights), e[1], weights))
    sizes = {e: sizes[e] for e in q} if sizes else cells.input_sizes(q)
    own = {}
    for a, some in weights.items():
        df = _weighed(some[0].withColumnRenamed("w", "_w"), a, {a: some[1:]})
        own[a] = df.groupBy(a).agg(_total(df).alias("w"))
    return cells.count_cells(q, own, cells.shares_for(sizes, min(task, max(1 << 16, sum(sizes.values()) // 8))), sizes)


class Sizes:
    """Sizes of the tables of a ``Decomposition`` for every heavy set.

    ``held[edge]`` names the relation of ``dec`` that an edge reads, ``symmetric`` says that it holds each pair in both
    directions; then sizes that differ in the names of attributes only are counted once."""

    def __init__(self, dec, pattern, held: dict, symmetric: bool = False):
        self.dec, self.pattern, self.held, self.symmetric = dec, pattern, held, symmetric

    def subsets(self) -> list[frozenset]:
        """Heavy sets neither empty nor whole, without an empty piece."""
        if self.dec.tagged is None:
            return []
        return [h for h in subsets(self.pattern.vertices)[1:-1] if all(self.tuples(e, self.tag(e, h)) for e in self.pattern.edges)]

    def tag(self, e, h: frozenset) -> str:
        return "".join("h" if a in h else "l" for a in e)

    def tuples(self, e, tag: str) -> int:
        return self.dec.sizes.get(("".join(self.held[e]), tag), 0)

    def _edge(self, e, ends: tuple, tag: str) -> tuple:
        """A relation between two attributes, written in one way whatever its direction."""
        if self.symmetric and (tag == "lh" or tag[0] == tag[1] and ends[0] > ends[1]):
            ends, tag = ends[::-1], tag[::-1]
        return self.held[e], tag, ends

    def _filter(self, e, a: str, tag: str) -> tuple:
        return (self.held[e], tag, 0 if self.symmetric else e.index(a)), a

    def tables(self, h: frozenset) -> dict[str, list[tuple]]:
        """``quantity -> [(relations, filters, heavy attributes)]``: the sizes are sums over the list."""
        an = Anatomy(self.pattern, h)
        edge = lambda e: self._edge(e, e, self.tag(e, h))
        cfg = [edge(e) for e in an.subsumed]
        out = {"configurations": [(cfg, [])], "residual": []}
        for e in an.crossing:
            out["residual"].append(([*cfg, self._edge(e, tuple(a if a in h else "_" for a in e), self.tag(e, h))], []))
        for x in sorted(an.border):
            out[f"border {x}"] = [(cfg + [edge(e) for e in an.crossing if x in e], [self._filter(e, x, "ll") for e in an.light_edges if x in e])]
        for e in an.light_edges:
            if ends := set(e) & an.border:
                out[f"edge {''.join(e)}"] = [(cfg + [edge(e)] + [edge(f) for f in an.crossing if set(f) & ends],
                                              [self._filter(f, x, "ll") for x in sorted(ends) for f in an.light_edges if x in f and f != e])]
        # a filter that one of the relations makes already would tell equal tables apart
        implied = lambda r, f, a: any(x[:2] == f[:2] and (self.symmetric or x[2][f[2]] == a) and a in x[2] for x in r)
        return {name: [(tuple(sorted(r)), tuple(sorted({x for x in f if not implied(r, *x)})), h) for r, f in some] for name, some in out.items()}

    def _key(self, table: tuple) -> tuple:
        """Equal for tables that differ in names only."""
        relations, filters, h = table
        if not self.symmetric:
            return table
        names = sorted({a for _, _, ends in relations for a in ends} | h)
        best = None
        for image in permutations(range(len(names))):
            to = dict(zip(names, image))
            flat = lambda ends, tag: tuple(sorted(map(to.get, ends))) if tag[0] == tag[1] else tuple(map(to.get, ends))  # noqa: B023, E731
            key = (tuple(sorted((tag, flat(ends, tag)) for _, tag, ends in relations)), tuple(sorted((f[1], to[a]) for f, a in filters)), tuple(sorted(to[a] for a in h)))
            best = key if best is None else min(best, key)
        return best

    def _frame(self, held, tag: str) -> DataFrame:
        return self.dec.tagged[held].where(F.col("tag") == tag).select(*held)

    def count(self, table: tuple) -> int:
        relations, filters, h = table
        names, n = {a for _, _, ends in relations for a in ends} | h, 1
        for part in parts(names, [ends for _, _, ends in relations]):
            q = {ends: (held, tag) for held, tag, ends in relations if ends[0] in part}
            weights: dict = {}
            if not q:  # a heavy attribute by itself
                (a,) = part
                n *= self.dec.n_heavy.get(self.dec.pattern.vertices[0] if self.symmetric else a, 0)
                continue
            for (held, tag, at), a in filters:
                if a in part:
                    values = self._frame(held, tag).select(F.col(held[at]).alias(a)).distinct()
                    weights.setdefault(a, []).append(values.withColumn("w", F.lit(1).cast("long")))
            light_first = dict(sorted(q.items(), key=lambda r: r[1][1], reverse=True))
            n *= count_join({ends: self._frame(*r).toDF(*ends) for ends, r in light_first.items()}, weights,
                            {ends: self.dec.sizes["".join(r[0]), r[1]] for ends, r in q.items()})
        return n

    def totals(self) -> list[tuple[str, str, int]]:
        """``(heavy set, quantity, tuples)``; tables equal but for names are counted once, large cyclic ones one after another."""
        wanted = {h: self.tables(h) for h in self.subsets()}
        once = {self._key(t): t for of in wanted.values() for some in of.values() for t in some}
        cyclic = {k for k, (relations, _, h) in once.items() if len(relations) > len({a for _, _, ends in relations for a in ends}) - len(
            parts({a for _, _, ends in relations for a in ends}, [ends for _, _, ends in relations]))}
        tuples = lambda table: sum(self.dec.sizes["".join(held), tag] for held, tag, _ in table[0])
        spark, large = self.dec.degree.sparkSession, {k for k in cyclic if tuples(once[k]) > SIDE}
        small = sorted(set(once) - large, key=lambda k: (k in cyclic, -tuples(once[k]), str(k)))
        found = dict(zip(small, at_once(spark, [lambda t=once[k]: self.count(t) for k in small])))
        found |= {k: self.count(once[k]) for k in sorted(large, key=str)}
        out = []
        for h, of in wanted.items():
            of = {name: sum(found[self._key(t)] for t in some) for name, some in of.items()}
            of["residual"] += of["configurations"] * sum(self.tuples(e, "ll") for e in Anatomy(self.pattern, h).light_edges)
            out += [("".join(sorted(h)), name, n) for name, n in of.items()]
        return out
