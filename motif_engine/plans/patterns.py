"""Patterns and the mathematics that depends on the pattern alone (all on the driver, constant size)."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from functools import cached_property
from itertools import combinations, permutations, product


@dataclass(frozen=True)
class Pattern:
    """A simple connected graph of constant size; edges are pairs of attribute names."""

    edges: tuple[tuple[str, str], ...]

    @classmethod
    def parse(cls, text: str) -> "Pattern":
        return cls(tuple(tuple(part.strip().split("-")) for part in text.split(",")))

    def __post_init__(self):
        seen = set()
        for e in self.edges:
            if len(e) != 2 or e[0] == e[1]:
                raise ValueError(f"{e} is no edge between two vertices")
            if frozenset(e) in seen:
                raise ValueError(f"{e} repeats")
            seen.add(frozenset(e))
        if not self.edges or len(parts(self.vertices, self.edges)) > 1:
            raise ValueError("a pattern is connected and has an edge")

    @cached_property
    def vertices(self) -> tuple[str, ...]:
        return tuple(sorted({v for e in self.edges for v in e}))

    @cached_property
    def automorphisms(self) -> list[dict[str, str]]:
        have = {frozenset(e) for e in self.edges}
        found = []
        for image in permutations(self.vertices):
            f = dict(zip(self.vertices, image))
            if all(frozenset((f[a], f[b])) in have for a, b in self.edges):
                found.append(f)
        return found

    @cached_property
    def symmetry_order(self) -> list[tuple[str, str]]:
        """Pairs (X, Y) meaning v_X < v_Y: one of the |Aut| tuples of each occurrence satisfies all."""
        group, order = self.automorphisms, []
        while len(group) > 1:
            v = next(v for v in self.vertices if len({f[v] for f in group}) > 1)
            order += [(v, w) for w in sorted({f[v] for f in group} - {v})]
            group = [f for f in group if f[v] == v]
        return order

    @cached_property
    def edge_cover(self) -> tuple[Fraction, dict[tuple[str, str], Fraction]]:
        """The fractional edge cover number with optimal weights; for graphs half-integral weights suffice."""
        best = None
        for w in product((0, 1, 2), repeat=len(self.edges)):
            if best is not None and sum(w) >= best[0]:
                continue
            if all(sum(x for x, e in zip(w, self.edges) if v in e) >= 2 for v in self.vertices):
                best = sum(w), w
        return Fraction(best[0], 2), {e: Fraction(x, 2) for e, x in zip(self.edges, best[1])}

    @cached_property
    def vertex_packing(self) -> Fraction:
        """Optimum of the dual, which certifies the cover number."""
        top = 0
        for w in product((0, 1, 2), repeat=len(self.vertices)):
            at = dict(zip(self.vertices, w))
            if sum(w) > top and all(at[a] + at[b] <= 2 for a, b in self.edges):
                top = sum(w)
        return Fraction(top, 2)

    @property
    def rho(self) -> Fraction:
        return self.edge_cover[0]

    @property
    def rho_class(self) -> str:
        """'tight' where the cover number is half the number of vertices, else 'slack'."""
        return "tight" if self.rho == Fraction(len(self.vertices), 2) else "slack"


def parts(vertices, edges) -> list[set[str]]:
    """Connected components."""
    left, out = set(vertices), []
    while left:
        seen, more = set(), {min(left)}
        while more:
            seen |= more
            more = {b for e in edges for a, b in (e, e[::-1]) if a in more} - seen
        out.append(seen)
        left -= seen
    return out


def cycle(k: int) -> Pattern:
    names = "ABCDEFGH"[:k]
    return Pattern(tuple((names[i], names[(i + 1) % k]) for i in range(k)))


def clique(k: int) -> Pattern:
    return Pattern(tuple(combinations("ABCDEFGH"[:k], 2)))


def path(k: int) -> Pattern:
    names = "ABCDEFGH"[:k]
    return Pattern(tuple(zip(names, names[1:])))


def star(leaves: int) -> Pattern:
    return Pattern(tuple(("A", x) for x in "BCDEFGH"[:leaves]))


TRIANGLE = cycle(3)
CATALOGUE = {
    "triangle": TRIANGLE, "wedge": path(3), "path4": path(4), "star3": star(3), "c4": cycle(4), "c5": cycle(5), "c6": cycle(6),
    "c7": cycle(7), "k4": clique(4), "k5": clique(5), "k6": clique(6),
    "diamond": Pattern.parse("A-B,B-C,C-D,A-D,A-C"), "tailed": Pattern.parse("A-B,B-C,A-C,C-D"),
    "house": Pattern.parse("A-B,B-C,C-D,A-D,A-E,B-E"), "bull": Pattern.parse("A-B,B-C,A-C,A-D,B-E"),
    "bowtie": Pattern.parse("A-B,A-C,B-C,A-D,A-E,D-E"), "k23": Pattern.parse("A-C,A-D,A-E,B-C,B-D,B-E"),
    "six_attributes": Pattern.parse("A-B,A-C,A-E,B-C,B-E,D-E,D-F,E-F"),
}


@dataclass(frozen=True)
class Anatomy:
    """Roles of edges and attributes once the attributes in ``heavy`` hold heavy values."""

    pattern: Pattern
    heavy: frozenset

    @cached_property
    def subsumed(self):
        return [e for e in self.pattern.edges if set(e) <= self.heavy]

    @cached_property
    def crossing(self):
        return [e for e in self.pattern.edges if len(set(e) & self.heavy) == 1]

    @cached_property
    def light_edges(self):
        return [e for e in self.pattern.edges if not set(e) & self.heavy]

    @cached_property
    def border(self):
        return {v for e in self.crossing for v in e} - self.heavy

    @cached_property
    def isolated(self):
        return self.border - {v for e in self.light_edges for v in e}


def subsets(names):
    names = sorted(names)
    return [frozenset(c) for n in range(len(names) + 1) for c in combinations(names, n)]
