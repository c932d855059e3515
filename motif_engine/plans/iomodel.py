"""Block-transfer bounds of the external-memory model, evaluated on measured cardinalities.

N: join input, E: edges, M: words of memory, B: words of a block, rho: cover number, k: vertices.
"""

from __future__ import annotations

from math import ceil, log, sqrt


def sort_io(n: float, m: float, b: float) -> float:
    return n / b * max(1.0, log(max(2.0, n / b)) / log(m / b))


def threshold(n: float, m: float) -> float:
    """Degree from which a value is heavy."""
    return sqrt(n * m)


def log_gap(e: float, m: float, b: float) -> float:
    """Factor that the previous method loses where the cover number is half the number of vertices."""
    return max(1.0, log(e / b) / log(m / b))


def lower_bound(e: float, m: float, b: float, rho: float) -> float:
    return e ** rho / (m ** (rho - 1) * b)


def table(e: float, m: float, b: float, k: int, rho: float) -> list[tuple[str, float]]:
    """Every published bound for one pattern; constants are taken as one."""
    tri, best = lower_bound(e, m, b, 1.5), lower_bound(e, m, b, rho)
    gap = log_gap(e, m, b)
    return [
        ("triangle randomised", tri), ("triangle sorted", tri * gap), ("triangle deterministic", tri),
        ("acyclic", best * gap), ("previous best", best + lower_bound(e, m, b, k / 2) * gap), ("decomposition", best)]


def small_domain(d: float, n: float, m: float, b: float, k: int) -> float:
    return (1 + d / sqrt(m)) ** k * m / b + sort_io(n, m, b)


def batched_semijoin(r: float, both: float, batch: int, lam: float, m: float, b: float) -> float:
    """``both``: total size of the two families of sets; ``batch``: their number."""
    return (r / lam + lam / m) * both / b + batch * ceil(r / b) + batch * r * r * m / (lam * lam * b) + sort_io(r, m, b)


def textbook_semijoin(r: float, set_blocks: float, batch: int, m: float, b: float) -> float:
    return batch * sort_io(r, m, b) + set_blocks


def lopsided(both: float, batch: int, r: float, m: float) -> bool:
    """Whether the sets are so small that one pass over the relation for each dominates."""
    return both <= batch * sqrt(r * m)


def weight_bound(r: float, lam: float) -> tuple[float, float]:
    """Intervals of a batched semi-join, and tuples of one, at most."""
    return r // lam + 1, 2 * lam


def block_pairs(pairs: list[tuple[float, float]], batch: int, m: float, b: float) -> float:
    """Cost of the batched semi-join from its blocks: (tuples of a block, tuples of all sets that meet it)."""
    return sum(ceil(size / m) * (sets + batch * m) / b for size, sets in pairs)


def full_configurations(n: float, m: float, b: float, k: int, found: float) -> float:
    """All attributes heavy: a small-domain join whose result is written."""
    return small_domain(sqrt(n / m), n, m, b, k) + found / b


def product_configurations(n: float, m: float, b: float, h: int) -> float:
    """Some attributes heavy: a product of heavy domains, sorted for every edge inside."""
    return (n / m) ** (h / 2) * max(1.0, log(max(2.0, n / m)) / log(m / b)) + sort_io(n, m, b)


def border_sets(configurations: float, residual: float, b: float) -> float:
    """One scan of every residual join: their number and the blocks of all their tuples."""
    return configurations + residual / b


def inputs_target(n: float, m: float, b: float, k: int) -> float:
    """What the inputs of all simplified residual joins of one heavy set may cost."""
    return n ** (k / 2) / (m ** (k / 2 - 1) * b)


def border_total(n: float, m: float, k: int) -> float:
    """Tuples of all border sets of one end of a light edge, at most (constant one)."""
    return sqrt(n * m) * (n / m) ** (k / 2 - 1)


def small_domain_regime(d: float, n: float, k: int) -> bool:
    """Whether domains are so small that the small-domain join never loses to the general bound."""
    return d <= sqrt(n) and k >= 3


def cover_bound(sizes: dict, weights: dict) -> float:
    """Largest possible result of a join: the product of relation sizes to the power of their cover weights."""
    out = 1.0
    for e, w in weights.items():
        out *= float(sizes[e]) ** float(w)
    return out


class Ledger:
    """Block transfers of the steps of a run, from measured cardinalities."""

    def __init__(self, m: int, b: int):
        if m < 2 * b:
            raise ValueError("memory holds two blocks at least")
        self.m, self.b, self.steps = m, b, []

    def charge(self, step: str, read: int, written: int = 0) -> None:
        """A scan of ``read`` tuples that writes ``written``."""
        self.steps.append((step, ceil(read / self.b) + ceil(written / self.b)))

    def sort(self, step: str, n: int) -> None:
        self.steps.append((step, ceil(sort_io(n, self.m, self.b))))
