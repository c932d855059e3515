"""Joins of binary relations by degree-threshold decomposition, and the plans it is compared with.

A query maps an edge (X, Y) to a DataFrame with the columns X and Y. The values of the
heavy attributes themselves are the key of a configuration: a residual piece is never
copied for each configuration but reached by an equi-join on its heavy value.
"""

from __future__ import annotations

from functools import partial, reduce
from math import ceil, prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.operators import cells, semijoin
from motif_engine.plans import iomodel
from motif_engine.plans.patterns import Anatomy, Pattern, parts, subsets
from motif_engine.sources.graphs import symmetric
from motif_engine.sources.tables import at_once, together, written

#: Heavy values are broadcast up to this many; beyond it Spark chooses the join.
BROADCAST = 1_000_000
#: Tuples that a task holds, the memory of the model: 64 MB of pairs of longs.
MEMORY = 1 << 22
#: Rows of a two-way join that are dealt out with ease; beyond it, what lies on disk counts more than time.
SHUFFLED = 1 << 27
#: Entries of lists that edges carry through a shuffle at most, about 0.5 GB; blocks of vertices whose pairs are tasks, at most.
CARRIED, LIST_BLOCKS = 1 << 26, 24


def to_join(g: DataFrame, pattern: Pattern, orient: bool = True) -> dict:
    """The join whose schema graph is the pattern; an edge that the symmetry order directs holds u < v only."""
    order = set(pattern.symmetry_order) if orient else set()
    out = {}
    for x, y in pattern.edges:
        if (x, y) in order:
            out[x, y] = g.select(F.col("u").alias(x), F.col("v").alias(y))
        elif (y, x) in order:
            out[x, y] = g.select(F.col("v").alias(x), F.col("u").alias(y))
        else:
            out[x, y] = symmetric(g).toDF(x, y)
    return out


def to_occurrences(result: DataFrame, pattern: Pattern) -> DataFrame:
    """Each occurrence once: distinct vertices that keep the symmetry order.

    Only pairs that are no edge need a filter: ``to_join`` has directed the ordered edges, and no edge is a loop.
    """
    names, order = pattern.vertices, pattern.symmetry_order
    edges = {frozenset(e) for e in pattern.edges}
    for i, x in enumerate(names):
        for y in names[i + 1:]:
            if {x, y} not in edges:
                a, b = (y, x) if (y, x) in order else (x, y)
                result = result.where(F.col(a) < F.col(b) if (a, b) in order else F.col(a) != F.col(b))
    return result.select(*[F.col(x).alias(f"v_{x.lower()}") for x in names])


def natural(frames: list[DataFrame]) -> DataFrame:
    """Natural join, at each step with the frame that shares most columns with what is there."""
    out, rest = frames[0], list(frames[1:])
    while rest:
        best = max(range(len(rest)), key=lambda i: (len(set(rest[i].columns) & set(out.columns)), -i))
        nxt = rest.pop(best)
        shared = [c for c in out.columns if c in nxt.columns]
        only = set(nxt.columns) <= set(out.columns)
        out = out.join(nxt, shared, "left_semi" if only else "inner") if shared else out.crossJoin(nxt)
    return out


def binary_plan_join(q: dict) -> DataFrame:
    """What Spark does by itself: a chain of two-way joins."""
    return natural(list(q.values())).select(*sorted({v for e in q for v in e}))


def least_growth(edges: list, tuples: dict, partners, bound: frozenset = frozenset()) -> list:
    """Edges in the order of a chain of joins: from the smallest relation on, or from the attributes that are there,
    the next has the fewest partners a value (``partners(e, a)``), and one whose ends are both there comes at once."""
    left, order = sorted(edges, key=lambda e: (tuples[e], e)), []
    while left:
        there = bound | {a for e in order for a in e}
        growth = lambda e: 0 if set(e) <= there else min((partners(e, a) for a in e if a in there), default=float("inf"))  # noqa: B023, E731
        order.append(min(left, key=growth) if there else left[0])
        left.remove(order[-1])
    return order


def least_volume(edges: list, tuples: dict, values: dict, bound: frozenset = frozenset()) -> list:
    """Edges in the order of a chain of joins that makes the fewest numbers on the way: rows times columns of what each
    attribute adds before closing edges drop some, as tuples and values of the relations let expect. An attribute that
    only multiplies rows, such as one with a few partners for each row, comes last so."""
    names = sorted({a for e in edges for a in e})
    every = {a: max([v for (_, b), v in values.items() if b == a] or [1]) for a in names}
    share = lambda e: tuples[e] / max(1, every[e[0]] * every[e[1]])
    best = {bound: (0.0, 1.0, [])} if bound else {frozenset((a,)): (0.0, float(every[a]), []) for a in names}
    for size in range(len(bound) if bound else 1, len(names)):
        for there in [s for s in best if len(s) == size]:
            cost, rows, order = best[there]
            for a in set(names) - there:
                near = sorted((e for e in edges if a in e and set(e) - {a} <= there), key=lambda e: (share(e), e))
                if near:
                    wide = rows * every[a] * share(near[0])
                    left = wide * prod(min(1.0, share(e)) for e in near[1:])
                    found = cost + wide * (len(there) + 1), left, order + near
                    best[there | {a}] = min(best.get(there | {a}, found), found)
    whole = best.get(bound | frozenset(names))
    return whole[2] if whole else least_growth(edges, tuples, lambda e, a: tuples[e] / max(1, values.get((e, a), 1)), bound)


def ordered_plan_join(q: dict) -> DataFrame:
    """The chain of two-way joins in the order of least growth, for relations of different sizes; one row a relation
    and attribute comes to the driver."""
    known = {(r.rel, r.attr): r for r in degrees(q).groupBy("rel", "attr").agg(F.sum("deg").alias("tuples"), F.count("*").alias("values")).collect()}
    of = lambda e, a: known.get(("".join(e), a))
    order = least_growth(list(q), {e: r.tuples if (r := of(e, e[0])) else 0 for e in q}, lambda e, a: r.tuples / r.values if (r := of(e, a)) else 0)
    return binary_plan_join({e: q[e] for e in order})


def degrees(q: dict) -> DataFrame:
    """``attr, rel, val, deg`` in one aggregation over all relations."""
    rows = [df.select(F.lit(a).alias("attr"), F.lit("".join(e)).alias("rel"), F.col(a).alias("val")) for e, df in q.items() for a in e]
    return reduce(DataFrame.unionByName, rows).groupBy("attr", "rel", "val").agg(F.count("*").alias("deg"))


def heavy_values(deg: DataFrame, lam: float, scope: str = "global") -> DataFrame:
    """``attr, val`` heavy in some relation: everywhere ('global') or by attribute ('attribute')."""
    hot = deg.where(F.col("deg") >= lam)
    if scope == "attribute":
        return hot.select("attr", "val").distinct()
    return deg.select("attr", "val").distinct().join(hot.select("val").distinct(), "val", "left_semi").select("attr", "val")


def heavy_domain(q: dict, attr: str, heavy: DataFrame) -> DataFrame:
    """``val``: heavy values of an attribute's active domain."""
    return cells.domain(q, attr).join(heavy.where(F.col("attr") == attr).select("val"), "val", "left_semi")


def light_domain(q: dict, attr: str, heavy: DataFrame) -> DataFrame:
    return cells.domain(q, attr).join(heavy.where(F.col("attr") == attr).select("val"), "val", "left_anti")


input_sizes = cells.input_sizes


class Decomposition:
    """A query split by heaviness; ``branch(H)`` is the part of the result whose heavy attributes are exactly H.

    ``lam``: degree from which a value is heavy, by default the root of input size times ``memory``. ``inputs``:
    'batched' (semi-joins of all configurations at once, heavy configurations over small domains) or 'textbook'
    (configurations as a reduced product, sorted semi-joins). ``solver``: 'cells', 'stepwise' or 'auto'."""

    def __init__(self, q: dict, lam: float | None = None, scope: str = "global", memory: int = MEMORY, inputs: str = "batched", solver: str = "auto"):
        self.q, self.memory, self.inputs, self.solver = q, memory, inputs, solver
        self.pattern = Pattern(tuple(q))
        deg = written(degrees(q), "degrees")
        known = deg.groupBy("rel", "attr").agg(F.max("deg").alias("most"), F.sum("deg").alias("tuples"), F.count("*").alias("values")).collect()
        self.known = {(r.rel, r.attr): r for r in known}  # two rows a relation
        self.size = sum(r.tuples for r in known) // 2  # a tuple has two ends
        lam = max(2, round(iomodel.threshold(self.size, memory))) if lam is None else lam
        self.lam, self.degree = lam, deg
        all_values = deg.groupBy("attr", "val").agg(F.max("deg").alias("deg"))
        heavy = heavy_values(deg, lam, scope)
        some = max((r.most for r in known), default=0) >= lam
        self.heavy = written(heavy, "heavy") if some else heavy.limit(0)
        if some:
            counts = all_values.join(self.heavy.withColumn("h", F.lit(1)), ["attr", "val"], "left").groupBy("attr").agg(
                F.count("h").alias("heavy"), F.count("*").alias("every")).collect()  # one row an attribute
            self.n_heavy = {r.attr: r.heavy for r in counts}
            self.n_light = {r.attr: r.every - r.heavy for r in counts}
            self.tagged = dict(zip(q, at_once(deg.sparkSession, [partial(written, self._tag(e, df), "tagged", ["tag"]) for e, df in q.items()])))
            each = [df.select(F.lit("".join(e)).alias("rel"), "tag") for e, df in self.tagged.items()]
            self.sizes = {(r.rel, r.tag): r.n for r in reduce(DataFrame.unionByName, each).groupBy("rel", "tag").agg(F.count("*").alias("n")).collect()}
        else:  # nothing is heavy: all tuples are light, and nothing is written
            self.n_heavy, self.n_light, self.tagged, self.sizes = {}, dict.fromkeys(self.pattern.vertices, 1), None, None
        self._made: dict = {}

    def _tag(self, e, df):
        tag = []
        for a in e:
            values = self.heavy.where(F.col("attr") == a).select(F.col("val").alias(a), F.lit("h").alias(f"h_{a}"))
            values = F.broadcast(values) if self.n_heavy.get(a, 0) <= BROADCAST else values
            df = df.join(values, a, "left")
            tag.append(F.coalesce(f"h_{a}", F.lit("l")))
        return df.select(*e, F.concat(*tag).alias("tag"))

    def count(self, e, h: frozenset) -> int:
        """Tuples of a piece."""
        return self.sizes.get(("".join(e), "".join("h" if a in h else "l" for a in e)), 0)

    def subsets(self) -> list[frozenset]:
        """Heavy sets that can have results: every piece of every edge holds tuples."""
        if self.tagged is None:
            return [frozenset()]
        return [h for h in subsets(self.pattern.vertices) if all(self.count(e, h) for e in self.pattern.edges)]

    def piece(self, e, h: frozenset) -> DataFrame:
        if self.tagged is None:
            return self.q[e].select(*e)
        return self.tagged[e].where(F.col("tag") == "".join("h" if a in h else "l" for a in e)).select(*e)

    def sorted_piece(self, e, h: frozenset) -> DataFrame:
        """A crossing piece dealt out by its heavy value and sorted by it and the light one, for merge scans."""
        x, y = sorted(e, key=lambda a: a not in h)
        return self.piece(e, h).repartition(x).sortWithinPartitions(x, y)

    def _heavies(self, a: str) -> DataFrame:
        """Heavy values in the active domain of an attribute."""
        return self.heavy.where(F.col("attr") == a).select(F.col("val").alias(a))

    def configurations(self, h: frozenset, strategy: str | None = None) -> DataFrame:
        """Active configurations. 'components': joins inside the connected parts of H, a product only between them;
        'product': the product of heavy domains, reduced edge by edge; 'small_domain': interval cells, for H = all."""
        if not h:  # one empty tuple
            return self.degree.sparkSession.range(1).toDF("cfg_id")
        an = Anatomy(self.pattern, h)
        if strategy is None:
            strategy = "product" if self.inputs == "textbook" else "small_domain" if h == frozenset(self.pattern.vertices) else "components"
        key = "configurations", h, strategy
        if key not in self._made:
            self._made[key] = self._configurations(an, h, strategy)
        return self._made[key]

    def _configurations(self, an: Anatomy, h: frozenset, strategy: str) -> DataFrame:
        if strategy == "small_domain":
            return cells.small_domain_join({e: self.piece(e, h) for e in an.subsumed}, self.memory)
        if strategy == "product":
            self.check_bound(h)
            out = reduce(DataFrame.crossJoin, [F.broadcast(self._heavies(a)) for a in sorted(h)])
            for e in an.subsumed:
                out = out.join(self.piece(e, h), list(e), "left_semi")
            return out
        frames = []
        for part in parts(h, an.subsumed):
            inside = [self.piece(e, h) for e in an.subsumed if set(e) <= part]
            if not inside:
                (a,) = part
                inside = [self._heavies(a)]
            frames.append(natural(inside))
        if len(frames) > 1:
            self.check_bound(h)
        return reduce(DataFrame.crossJoin, frames)

    def check_bound(self, h: frozenset) -> int:
        """Configurations are no more than the product of heavy domains; a product that no plan could make raises."""
        bound = 1
        for a in h:
            bound *= max(1, self.n_heavy.get(a, 0))
        if bound > 10 ** 12:
            raise ValueError(f"up to {bound} configurations of {sorted(h)}: raise the threshold")
        return bound

    def residual_sizes(self, h: frozenset) -> DataFrame:
        """``(*H, n_eta)``: tuples that the residual join of each configuration reads."""
        an, out = Anatomy(self.pattern, h), self.configurations(h)
        total = F.lit(sum(self.count(e, h) for e in an.light_edges)).cast("long")
        for i, e in enumerate(an.crossing):
            (a,) = set(e) & h
            out = out.join(self.piece(e, h).groupBy(a).agg(F.count("*").alias(f"_n{i}")), a, "left")
            total = total + F.coalesce(F.col(f"_n{i}"), F.lit(0))
        return out.select(*sorted(h), total.alias("n_eta"))

    def borders(self, h: frozenset) -> dict[str, DataFrame]:
        """For each border attribute the values that meet all of its edges, by configuration."""
        if ("borders", h) in self._made:
            return self._made["borders", h]
        an, cfg = Anatomy(self.pattern, h), self.configurations(h)
        out = {}
        for x in sorted(an.border):
            b = cfg
            for e in an.crossing:
                if x in e:
                    b = natural([b, self.piece(e, h)])
            for e in an.light_edges:
                if x in e:
                    b = b.join(self.piece(e, h).select(x), x, "left_semi")
            out[x] = b.select(*sorted(h), x)
        if out and len(an.light_edges) > 1:  # read by several edges: made once
            out = dict(zip(out, at_once(cfg.sparkSession, [partial(written, b, "border") for b in out.values()])))
        self._made["borders", h] = out
        return out

    def simplified(self, h: frozenset) -> tuple[dict, dict]:
        """Light edges reduced by the border sets of their ends, and the sets of isolated attributes."""
        an, border = Anatomy(self.pattern, h), self.borders(h) if h else {}
        edges = {}
        for e in an.light_edges:
            df, ends = self.piece(e, h), [x for x in e if x in border]
            if len(ends) == 2:
                df = self._two_borders(df, e, sorted(h), border)
            elif ends:
                df = natural([df, border[ends[0]]])
            edges[e] = df
        return edges, {x: border[x] for x in an.isolated}

    def _two_borders(self, r: DataFrame, e, h: list[str], border: dict) -> DataFrame:
        """The batched semi-join: configurations are the sets, named by their heavy values."""
        x, y = e
        named = F.struct(*h) if len(h) > 1 else F.col(h[0])
        s, t = (border[a].select(named.alias("i"), F.col(a).alias(c)) for a, c in ((x, "x"), (y, "y")))
        if self.inputs == "textbook":
            found = semijoin.sorted_semijoins(r.toDF("x", "y"), s, t)
        else:
            found = semijoin.batched(r.toDF("x", "y"), s, t)
        names = [F.col(f"i.{a}").alias(a) if len(h) > 1 else F.col("i").alias(a) for a in h]
        return found.select(*names, F.col("x").alias(x), F.col("y").alias(y))

    def _stepwise(self, frames: dict, start: DataFrame | None = None, h: frozenset = frozenset(), plain: bool = False) -> DataFrame:
        """Joins in the order of least growth, or of least volume for ``plain`` pieces, which nothing has reduced, from
        ``start`` on, which holds the attributes h, if given."""
        size = lambda e, a: self.known[key] if (key := ("".join(e), a)) in self.known else None
        tuples = {e: r.tuples if (r := size(e, e[0])) else 0 for e in frames}
        if plain:
            order = least_volume(list(frames), tuples, {(e, a): r.values for e in frames for a in e if (r := size(e, a))}, h)
        else:
            order = least_growth(list(frames), tuples, lambda e, a: r.tuples / r.values if (r := size(e, a)) else 0)
        return natural(([start] if start is not None else []) + [frames[e] for e in order])

    def _solve(self, frames: dict, h: list[str]) -> DataFrame:
        """A connected part of the light graph, for all configurations at once."""
        if self.solver == "stepwise" or len(frames) == 1:
            return self._stepwise(frames)
        free = [e for e, df in frames.items() if not set(h) <= set(df.columns)] if h else []
        if self.solver == "auto" and not self._cells_win(frames, free):
            return self._stepwise(frames)
        n = self.size
        if free:  # edges that no border reaches belong to every configuration
            cfg = F.broadcast(self.configurations(frozenset(h)))
            frames = {e: df.crossJoin(cfg) if e in free else df for e, df in frames.items()}
        g = cells.buckets_for(n, self.memory) if h else cells.shares_for({e: self.known["".join(e), e[0]].tuples for e in frames}, self.memory) if n else 1
        return cells.solve_cells(frames, g, keys=h, budget=8 * self.memory)

    def _cells_win(self, frames: dict, free: list) -> bool:
        """Cells where copying all tuples to their cells moves less than the first two-way join would make."""
        if free or self.tagged is not None:
            return False  # configurations are few and their pieces reduced: joins are the cheaper way
        n = self.size
        copies = n * cells.buckets_for(n, self.memory) ** max(0, len({a for e in frames for a in e}) - 2)
        two = sorted(frames, key=lambda e: "".join(e))[:2]
        shared = set(two[0]) & set(two[1])
        if not shared:
            return True
        (a,) = list(shared)[:1]
        ends = [self.degree.where((F.col("rel") == "".join(e)) & (F.col("attr") == a)).select("val", F.col("deg").cast("double").alias(f"d{i}")) for i, e in enumerate(two)]
        wedges = ends[0].join(ends[1], "val").agg(F.sum(F.col("d0") * F.col("d1")).alias("n")).first().n or 0
        # a tuple in a cell costs about as much time as so many joined rows, and less disk than one
        return wedges > 64 * copies or wedges > max(SHUFFLED, copies)

    def branch(self, h: frozenset, simplify: bool = True) -> DataFrame:
        an, names = Anatomy(self.pattern, h), sorted(h)
        if not simplify:
            frames = {e: self.piece(e, h) for e in an.crossing + an.light_edges}
            return self._stepwise(frames, self.configurations(h) if h else None, h, plain=True).select(*self.pattern.vertices)
        edges, sets = self.simplified(h)
        solved = []
        for part in parts({a for e in edges for a in e}, list(edges)):
            solved.append(self._solve({e: df for e, df in edges.items() if set(e) <= part}, names))
        frames = [*solved, *sets.values()]
        if h and not any(set(names) <= set(f.columns) for f in frames):
            frames = [self.configurations(h), *frames]
        return natural(frames).select(*self.pattern.vertices)

    def count_branch(self, h: frozenset) -> DataFrame:
        """``occurrences`` of one branch; isolated attributes multiply counts and are never joined."""
        an, names = Anatomy(self.pattern, h), sorted(h)
        if not h or not an.isolated:
            return self.branch(h).agg(F.count("*").alias("results"))
        edges, sets = self.simplified(h)
        counts = [s.groupBy(*names).agg(F.count("*").alias(f"_n{i}")) for i, s in enumerate(sets.values())]
        for part in parts({a for e in edges for a in e}, list(edges)):
            solved = self._solve({e: df for e, df in edges.items() if set(e) <= part}, names)
            n = F.count("*").alias(f"_n{len(counts)}")
            counts.append(solved.groupBy(*names).agg(n) if set(names) <= set(solved.columns) else
                          self.configurations(h).crossJoin(F.broadcast(solved.agg(n))))  # one row
        product = reduce(lambda a, b: a * b, [F.col(f"_n{i}") for i in range(len(counts))])
        return natural(counts).agg(F.coalesce(F.sum(product), F.lit(0)).cast("long").alias("results"))

    def result(self, simplify: bool = True, mark: bool = False) -> DataFrame:
        """All results, each in one branch, so no distinct is needed. ``mark`` adds the heavy set as text."""
        found = self.subsets()
        out = at_once(self.degree.sparkSession, [partial(self.branch, h, simplify) for h in found])
        if mark:
            out = [df.withColumn("heavy_set", F.lit("".join(sorted(h)))) for h, df in zip(found, out)]
        return reduce(DataFrame.unionByName, out) if out else natural([df.limit(0) for df in self.q.values()]).select(*self.pattern.vertices)

    def counts(self) -> DataFrame:
        """``(heavy_set, results)`` of all branches with results, without listing them where attributes stand alone."""
        found = self.subsets()
        if not found:  # an empty relation beside heavy values
            return self.degree.sparkSession.createDataFrame([], "heavy_set string, results long")
        each = at_once(self.degree.sparkSession, [partial(self.count_branch, h) for h in found])
        return reduce(DataFrame.unionByName, [df.select(F.lit("".join(sorted(h))).alias("heavy_set"), "results") for h, df in zip(found, each)]).where("results > 0")

    def materialise_inputs(self, h: frozenset, path: str) -> list[str]:
        """Configurations and the inputs of all simplified residual joins of H, written below ``path``; returns the folders."""
        edges, sets = self.simplified(h)
        frames = {"configurations": self.configurations(h)} | {"".join(e): df for e, df in edges.items()} | {x: df for x, df in sets.items()}
        for name, df in frames.items():
            df.write.parquet(f"{path}/{name}")
        return [f"{path}/{name}" for name in frames]


def enumerate_join(q: dict, lam: float | None = None, scope: str = "global", simplify: bool = True, **how) -> DataFrame:
    if len(q) == 1:  # a join of one relation is the relation
        ((e, df),) = q.items()
        return df.select(*sorted(e))
    return Decomposition(q, lam, scope, **how).result(simplify)


def acyclic_join(q: dict, root: str) -> DataFrame:
    """Tree queries: semi-joins from the leaves up and from the root down, then joins without dangling tuples."""
    order, seen, rels = [], {root}, dict(q)
    while len(order) < len(q):
        e = next(e for e in q if e not in order and set(e) & seen)
        if set(e) <= seen:
            raise ValueError("the query has a cycle")
        order.append(e)
        seen |= set(e)
    inner = {e: next((a for a in e if any(a in f for f in order[:i])), root) for i, e in enumerate(order)}
    for i in range(len(order) - 1, 0, -1):
        a = inner[order[i]]
        up = next((f for f in order[:i] if a in f))
        rels[up] = rels[up].join(rels[order[i]].select(a), a, "left_semi")
    for i in range(1, len(order)):
        a = inner[order[i]]
        up = next((f for f in order[:i] if a in f))
        rels[order[i]] = rels[order[i]].join(rels[up].select(a), a, "left_semi")
    return natural([rels[e] for e in order]).select(*sorted(seen))


def oriented(g: DataFrame) -> DataFrame:
    """``a, b``: edges directed from low to high degree, equal degrees by id."""
    deg = symmetric(g).groupBy("u").agg(F.count("*").alias("d"))
    return g.join(deg.toDF("u", "du"), "u").join(deg.toDF("v", "dv"), "v").select(
        F.when(F.struct("du", "u") < F.struct("dv", "v"), F.struct(F.col("u").alias("a"), F.col("v").alias("b")))
        .otherwise(F.struct(F.col("v").alias("a"), F.col("u").alias("b"))).alias("e")).select("e.*")


def _ascending(found: DataFrame) -> DataFrame:
    low, high = F.least("a", "b", "c"), F.greatest("a", "b", "c")
    return found.select(low.alias("v_a"), (F.col("a") + F.col("b") + F.col("c") - low - high).alias("v_b"), high.alias("v_c"))


def triangles_sorted(g: DataFrame) -> DataFrame:
    """Edges directed from low to high degree, wedges by sort-merge, closed by a probe."""
    e = oriented(g)
    two = e.hint("merge").join(e.withColumnRenamed("b", "c"), "a").where("b < c")
    return _ascending(two.hint("merge").join(g.toDF("b", "c"), ["b", "c"], "left_semi"))


def triangles_intersect(g: DataFrame, carried: int = CARRIED) -> DataFrame:
    """For each edge directed from low to high degree the common partners ahead of its ends, as one array intersection.

    A vertex has no more partners ahead than the root of twice the edges, so lists stay short beside hubs. Where the
    lists that edges would carry through a shuffle hold more than ``carried`` entries, they are written once in blocks of
    vertices instead, and a task for two blocks reads the lists of both: no list travels."""
    e = written(oriented(written(g, "graph")), "oriented")
    lists = e.groupBy("a").agg(F.collect_list("b").alias("n"))
    sizes = e.groupBy("a").agg(F.count("*").alias("d"))
    total = e.join(sizes, "a").agg(F.count("*").alias("edges"), F.sum("d").alias("d")).first()
    if 2 * (total.d or 0) <= carried:
        return _ascending(e.join(lists, "a").join(lists.toDF("b", "m"), "b").select("a", "b", F.explode(F.array_intersect("n", "m")).alias("c")))
    blocks = min(LIST_BLOCKS, max(6, ceil(total.edges / (MEMORY // 2))))
    block = lambda a: F.pmod(F.xxhash64(a), F.lit(blocks))
    held = written(lists.withColumn("block", block("a")).repartition("block"), "lists", ["block"])
    ahead = [held.where(F.col("block") == i).select("a", "n", F.explode("n").alias("b")) for i in range(blocks)]
    none = ahead[0].where(F.col("a").isNull()).coalesce(2).select("a", "b", F.col("b").alias("c"))  # keeps the tasks apart, as in ``cells.read_cells``
    found = [none] + [ahead[i].where(block("b") == j).coalesce(1).join(held.where(F.col("block") == j).select(F.col("a").alias("b"), F.col("n").alias("m")).coalesce(1).hint("shuffle_hash"), "b").select(
        "a", "b", F.explode(F.array_intersect("n", "m")).alias("c")) for i in range(blocks) for j in range(blocks)]
    return _ascending(together(found))


def relabel_by_degree(g: DataFrame) -> DataFrame:
    """``vertex, degree, label``: labels from 0 by degree, then id."""
    deg = symmetric(g).groupBy(F.col("u").alias("vertex")).agg(F.count("*").alias("degree"))
    key = deg.withColumn("key", F.struct("degree", "vertex"))
    return cells.ranked(key.select("key"), "key").select("key.vertex", "key.degree", F.col("place").alias("label"))


def make_schema_clean(relations: list[DataFrame]) -> list[DataFrame]:
    """Relations of one schema intersected, unary ones folded into a relation that has their attribute."""
    by: dict[tuple, DataFrame] = {}
    for df in relations:
        key = tuple(sorted(df.columns))
        df = df.select(*key)
        by[key] = by[key].intersect(df) if key in by else df.distinct()
    for key in [k for k in by if len(k) == 1]:
        holder = next((k for k in by if len(k) == 2 and key[0] in k), None)
        if holder:
            by[holder] = by[holder].join(by.pop(key), list(key), "left_semi")
    return list(by.values())


def validate(relations: list[DataFrame]) -> None:
    """Raises unless all relations are binary and no schema repeats."""
    seen = set()
    for df in relations:
        key = frozenset(df.columns)
        if len(df.columns) != 2 or len(key) != 2:
            raise ValueError(f"{df.columns} is no binary schema")
        if key in seen:
            raise ValueError(f"{df.columns} repeats: make the query schema-clean first")
        seen.add(key)


def filter_induced(occurrences: DataFrame, g: DataFrame, pattern: Pattern) -> DataFrame:
    """Occurrences without an edge between vertices that the pattern does not join."""
    edges = {frozenset(e) for e in pattern.edges}
    for i, x in enumerate(pattern.vertices):
        for y in pattern.vertices[i + 1:]:
            if frozenset((x, y)) not in edges:
                a, b = f"v_{x.lower()}", f"v_{y.lower()}"
                occurrences = occurrences.join(symmetric(g).toDF(a, b), [a, b], "left_anti")
    return occurrences


def count_induced_c4(g: DataFrame) -> DataFrame:
    """``induced``: cycles of four without a chord, of which none is listed.

    Of all cycles, those with a chord are taken off: each pair of triangles on an edge is one, and a clique of four,
    which holds three cycles but six such pairs, is put back. A cycle is counted at its vertex of largest degree, by the
    wedges from there to the one across, so no wedge goes by way of a vertex that leads to more than the end it starts at."""
    g = written(g, "graph")
    deg = symmetric(g).groupBy("u").agg(F.count("*").alias("d"))
    both = written(symmetric(g).join(deg.toDF("v", "dv"), "v").select("u", F.struct("dv", "v").alias("to")), "ranked")
    own = both.join(deg, "u").where(F.struct("d", "u") < F.col("to")).select("u", F.col("to").alias("top"))
    wedges = own.join(both, "u").where("to < top").groupBy(F.col("top.v").alias("a"), F.col("to.v").alias("c")).agg(F.count("*").alias("n"))
    pairs = lambda df: F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias(df)
    cycles = wedges.agg(pairs("cycles"))
    triangles = written(triangles_sorted(g), "triangles")
    if triangles.isEmpty():
        return cycles.select(F.col("cycles").alias("induced"))
    ends = F.explode(F.array(*[F.struct(F.col(a).alias("u"), F.col(b).alias("v")) for a, b in (("v_a", "v_b"), ("v_a", "v_c"), ("v_b", "v_c"))]))
    chords = triangles.select(ends.alias("e")).groupBy("e").agg(F.count("*").alias("n")).agg(pairs("chords"))
    cliques = triangles.join(triangles.withColumnRenamed("v_c", "v_d"), ["v_a", "v_b"]).where("v_c < v_d").join(
        g.toDF("v_c", "v_d"), ["v_c", "v_d"], "left_semi").agg(F.count("*").alias("cliques"))
    return cycles.crossJoin(chords).crossJoin(cliques).select((F.col("cycles") - F.col("chords") + 3 * F.col("cliques")).alias("induced"))


def count_kinds(g: DataFrame, pattern: Pattern) -> DataFrame:
    """``homomorphisms, injective, occurrences`` of a pattern in one pass over its join."""
    found = natural(list(to_join(g, pattern, orient=False).values()))
    names = pattern.vertices
    distinct = F.size(F.array_distinct(F.array(*names))) == len(names)
    return found.agg(F.count("*").alias("homomorphisms"), F.count_if(distinct).alias("injective")).withColumn(
        "occurrences", (F.col("injective") / len(pattern.automorphisms)).cast("long"))


def audit(found: DataFrame, expected: DataFrame) -> DataFrame:
    """One row: tuples emitted more than once, tuples beyond the expected ones, and expected ones that are missing."""
    times = found.groupBy(*found.columns).agg(F.count("*").alias("times"))
    both = times.withColumn("f", F.lit(1)).join(expected.withColumn("e", F.lit(1)), found.columns, "full")
    return both.agg(F.count_if(F.col("times") > 1).alias("repeated"), F.count_if(F.col("e").isNull()).alias("beyond"), F.count_if(F.col("f").isNull()).alias("missing"))
