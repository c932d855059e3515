"""A worst-case-optimal join of binary relations in the memory of one task, on sorted arrays.

Attributes are bound one at a time. Every partial tuple grows along the bound neighbour
that has the fewest partners, and each candidate is looked up in the edges to the other bound
neighbours; no step makes more rows than the smallest partner lists hold. Partial tuples are
taken in strips of bounded size, depth first, so memory does not follow the result.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np

from motif_engine.plans.patterns import parts

#: Candidates of a strip; cells of a matrix of all pairs of values up to which a relation is kept as one, too; candidates
#: that cost as much as so many of its cells to go through.
STRIP, MATRIX, DENSE = 200_000, 1 << 25, 8
_ODD = np.uint64(0x9E3779B97F4A7C15)


class _Partners:
    """Partners of each value under one direction of a relation, values numbered from 0."""

    def __init__(self, a: np.ndarray, b: np.ndarray, n: int):
        keys = a * np.int64(n) + b
        if len(keys) > 1 and not (keys[1:] > keys[:-1]).all():
            keys.sort()
            keys = keys[np.concatenate(([True], keys[1:] != keys[:-1]))]
        self.keys, self.n = keys, n
        self.begin = np.searchsorted(keys, np.arange(n + 1) * n)
        self.partner = keys % n
        self.asked, self._matrix, self._marks = 0, None, None

    def count(self, a: np.ndarray) -> np.ndarray:
        return self.begin[a + 1] - self.begin[a]

    def matrix(self) -> np.ndarray | None:
        """All pairs of values as truth, where they are few enough."""
        if self._matrix is None and self.n * self.n <= MATRIX:
            self._matrix = np.zeros((self.n, self.n), bool)
            self._matrix.reshape(-1)[self.keys] = True
        return self._matrix

    def _mark(self, key: np.ndarray) -> np.ndarray:
        return (key.view(np.uint64) * _ODD) >> self._shift

    def has(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Which pairs the relation holds: looked up in the matrix, or, once pairs are as many as tuples, in marks of hashed
        tuples first, which let few others through to the search."""
        key = a * np.int64(self.n) + b
        self.asked += len(key)
        if self.asked > len(self.keys) // 2:
            if (m := self.matrix()) is not None:
                return m.reshape(-1)[key]
            if self._marks is None:
                bits = min(26, max(10, (8 * len(self.keys)).bit_length()))
                self._shift, marks = np.uint64(64 - bits), np.zeros(1 << bits, bool)
                marks[self._mark(self.keys)] = True
                self._marks = np.packbits(marks, bitorder="little")
            at = self._mark(key)
            hit = (self._marks[(at >> np.uint64(3)).view(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & np.uint8(1) != 0
            some = np.flatnonzero(hit)
            hit[some] = self._found(key[some])
            return hit
        return self._found(key)

    def _found(self, key: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.keys, key)
        return self.keys[np.minimum(at, len(self.keys) - 1)] == key


def binding_order(edges: list, names: list[str]) -> list[str]:
    """Attributes so that each but the first of a connected part touches one before it."""
    left, order = list(names), []
    while left:
        near = [n for n in left if any(n in e and set(e) & set(order) for e in edges)]
        nxt = max(near or left, key=lambda n: (sum(n in e and bool(set(e) & set(order)) for e in edges), sum(n in e for e in edges)))
        order.append(nxt)
        left.remove(nxt)
    return order


def _places(columns: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """Distinct values in order and the place of each value among them: by a table where values lie close together."""
    low, high = min(int(c.min()) for c in columns), max(int(c.max()) for c in columns)
    if high - low < 4 * sum(map(len, columns)) + 1024:
        seen = np.zeros(high - low + 1, bool)
        for c in columns:
            seen[c - low] = True
        place = np.cumsum(seen) - 1
        return np.flatnonzero(seen) + low, [place[c - low] for c in columns]
    values = np.unique(np.concatenate(columns))
    return values, [np.searchsorted(values, c) for c in columns]


def _numbered(relations: dict) -> tuple[np.ndarray, dict]:
    """Values of all relations and, by ordered pair of attributes, partners of their numbers."""
    own = {(id(a), id(b)): (a, b) for a, b in relations.values()}  # one relation under several edges is numbered once
    values, placed = _places([c for pair in own.values() for c in pair])
    n, near, made = len(values), {}, {}
    for same in own:
        a, b = placed.pop(0), placed.pop(0)
        made[same] = _Partners(a, b, n), _Partners(b, a, n)
    for (x, y), (a, b) in relations.items():
        near[x, y], near[y, x] = made[id(a), id(b)]
    return values, near


def _grown(near: dict, names: list[str], bound: list[np.ndarray], a: str, strip: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Partial tuples of ``names`` by place, the number of values of ``a`` that each has, and these values one behind the
    other, in strips; places ascend within a strip."""
    ties = [(k, near[b, a]) for k, b in enumerate(names) if (b, a) in near]
    counts = np.stack([p.count(bound[k]) for k, p in ties])
    least = counts.argmin(0)
    size = counts.min(0)
    rows, n = np.flatnonzero(size > 0), ties[0][1].n
    if len(ties) > 1 and DENSE * int(size.sum()) > n * len(rows) and ties[0][1].matrix() is not None:
        for i in range(0, len(rows), max(1, DENSE * strip // n)):
            some = rows[i:i + max(1, DENSE * strip // n)]
            (k, p), *others = ties
            both = p.matrix()[bound[k][some]]
            for k, p in others:
                both &= p.matrix()[bound[k][some]]
            at = np.flatnonzero(both)
            count = np.diff(np.searchsorted(at, np.arange(len(some) + 1) * n))
            if len(at):
                yield some, count, at - np.repeat(np.arange(len(some)) * n, count)
        return
    for j, (k, lists) in enumerate(ties):
        rows = np.flatnonzero((least == j) & (size > 0))
        total, done = np.cumsum(size[rows]), 0
        while done < len(rows):
            base = total[done - 1] if done else 0
            end = max(done + 1, int(np.searchsorted(total, base + strip, "right")))
            some, count = rows[done:end], size[rows[done:end]]
            who = np.repeat(some, count)
            first = np.repeat(lists.begin[bound[k][some]] - (np.cumsum(count) - count), count)
            value = lists.partner[first + np.arange(len(who))]
            for l, (m, other) in enumerate(ties):
                if l != j and len(who):
                    hit = np.flatnonzero(other.has(bound[m][who], value))
                    who, value = who[hit], value[hit]
            if len(who):
                at = np.flatnonzero(np.concatenate(([True], who[1:] != who[:-1])))
                yield who[at], np.diff(at, append=len(who)), value
            done = end


def _tuples(near: dict, order: list[str], strip: int, upto: int | None = None) -> Iterator[list[np.ndarray]]:
    """Tuples of numbers over ``order``, or its first ``upto`` attributes, depth first in strips."""

    def extend(i: int, bound: list[np.ndarray]) -> Iterator[list[np.ndarray]]:
        if i == (len(order) if upto is None else upto):
            yield bound
            return
        for some, count, value in _grown(near, order[:i], bound, order[i], strip):
            yield from extend(i + 1, [np.repeat(c[some], count) for c in bound] + [value])

    starts = None
    for (x, y), p in near.items():
        if x == order[0]:
            own = np.flatnonzero(np.diff(p.begin))
            starts = own if starts is None else np.intersect1d(starts, own, assume_unique=True)
    for i in range(0, len(starts), strip):
        yield from extend(1, [starts[i:i + strip]])


def local_join(relations: dict, names: list[str], strip: int = STRIP) -> Iterator[list[np.ndarray]]:
    """Result tuples as strips of one array an attribute; ``relations[x, y]`` is a pair of arrays."""
    order = binding_order(list(relations), names)
    for held, count, last in local_lists(relations, names, strip):
        at = dict(zip(order, [np.repeat(c, count) for c in held] + [last]))
        yield [at[a] for a in names]


def local_lists(relations: dict, names: list[str], strip: int = STRIP) -> Iterator[tuple[list[np.ndarray], np.ndarray, np.ndarray]]:
    """Result tuples as strips of lists: partial tuples of all attributes but the last of ``binding_order``, the number of
    its values that each has, and these values one list behind the other."""
    if not all(len(x) for x, _ in relations.values()):
        return
    values, near = _numbered(relations)
    order = binding_order(list(relations), names)
    for bound in _tuples(near, order, strip, len(order) - 1):
        for some, count, value in _grown(near, order[:-1], bound, order[-1], strip):
            yield [values[c[some]] for c in bound], count, values[value]


def _apart(edges: list, names: list[str]) -> list[str]:
    """Most attributes of which none touches another and without which the rest is connected; late names first."""
    fits = lambda some: all(not set(e) <= some for e in edges) and len(parts(set(names) - some, [e for e in edges if not set(e) & some])) == 1
    sets = [set(c) for k in range(len(names)) for c in combinations(names, k) if fits(set(c))]
    return sorted(max(sets, key=lambda s: (len(s), sum(map(names.index, s)))), key=names.index)


def local_count(relations: dict, names: list[str], weights: dict | None = None, strip: int = STRIP) -> int:
    """Result tuples of a connected join, each as often as the product of the ``weights`` (``a -> (values, w)``) says.

    Attributes that touch no other unbound one are counted for each partial tuple and never bound; counts multiply."""
    if not all(len(x) for x, _ in relations.values()):
        return 0
    values, near = _numbered(relations)
    ways, top = {}, 1
    for a, (v, w) in (weights or {}).items():
        at = np.minimum(np.searchsorted(values, v), len(values) - 1)
        ways[a] = np.zeros(len(values), np.int64)
        ways[a][at[values[at] == v]] = w[values[at] == v]
        top *= max(1, int(w.max(initial=0)))
    last = _apart(list(relations), names)
    order = binding_order([e for e in relations if not set(e) & set(last)], [a for a in names if a not in last])
    kind = object if top * len(values) ** len(last) * strip >= 2 ** 63 else np.int64  # sums beyond a long
    total = 0
    for bound in _tuples(near, order, strip):
        each = np.ones(len(bound[0]), kind)
        for a, c in zip(order, bound):
            each = each * ways[a][c] if a in ways else each
        for a in last:
            alive = np.flatnonzero(each)
            bound, each, n = [c[alive] for c in bound], each[alive], np.zeros(len(alive), np.int64)
            for some, count, value in _grown(near, order, bound, a, strip) if len(alive) else ():
                if a in ways:
                    upto = np.concatenate(([0], np.cumsum(ways[a][value])))
                    count = np.diff(upto[np.concatenate(([0], np.cumsum(count)))])
                n[some] += count  # a place stands once in a strip
            each = each * n
        total += int(each.sum())
    return total
