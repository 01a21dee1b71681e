"""Closed forms: accesses to memory that aren't contiguous, and time, up to constants. n vertices, m edges, p workers, c and z of the cache."""

from __future__ import annotations

from dataclasses import dataclass
from math import log2


@dataclass(frozen=True)
class Cost:
    me: float | None
    tc: float

    def __add__(self, other: Cost) -> Cost:
        return Cost(None if self.me is None or other.me is None else self.me + other.me, self.tc + other.tc)


def lg(x: float) -> float:
    return log2(x) if x > 1 else 0.0


def spread(x: float, p: float, c: float = 1, z: float = 2) -> float:
    """Accesses of a sample sort of x items."""
    return x / p * (4 + 2 * c * lg(x / p) / lg(z))


def pick_connect(n: float, m: float, p: float) -> Cost:
    return Cost((n + n * lg(n)) / p, (m + n * lg(n)) / p)


def sample_sort(x: float, p: float, c: float = 1, z: float = 2) -> Cost:
    return Cost(spread(x, p, c, z), x / p * lg(x))


def el_compact(m: float, p: float, c: float = 1, z: float = 2) -> Cost:
    return sample_sort(2 * m, p, c, z)


def el_round(n: float, m: float, p: float, c: float = 1, z: float = 2) -> Cost:
    return Cost(pick_connect(n, m, p).me + el_compact(m, p, c, z).me, m / p * lg(m))


def el(n: float, m: float, p: float, c: float = 1, z: float = 2) -> Cost:
    one = el_round(n, m, p, c, z)
    return Cost(one.me * lg(n), one.tc * lg(n))


def aa_round(n: float, m: float, p: float, c: float = 1, z: float = 2) -> Cost:
    me = (8 * n + 5 * m + n * lg(n)) / p + 2 * c * (n * lg(n / p) + m * lg(m / n)) / (p * lg(z))
    return Cost(me, (n * lg(m) + m * lg(m / n)) / p)


def lt_pieces(n: float, p: float) -> dict[str, float]:
    """Time of one compaction: sorting vertices, setting pointers, updating the lookup."""
    return {"sort": n / p * lg(n), "pointers": n / p, "lookup": n / p}


def lt_compact(n: float, p: float, c: float = 1, z: float = 2) -> Cost:
    """All compactions of a run."""
    return Cost(8 * n / p + 4 * c * n * lg(n / p) / (p * lg(z)), n * lg(n) / p)


def lt_pick(n: float, m: float, p: float) -> Cost:
    """All picks of a run; accesses of one."""
    return Cost(m / p, m * lg(n) / p)


def lt_connect(n: float, p: float, strict: bool = False) -> Cost:
    """strict: the access bound as stated for one worker."""
    return Cost(2 * n * lg(n) / (1 if strict else p), n * lg(n / p))


def lt(n: float, m: float, p: float, c: float = 1, z: float = 2) -> Cost:
    return Cost((8 * n + (2 * n + m) * lg(n)) / p + 4 * c * n * lg(n / p) / (p * lg(z)), (m + n) / p * lg(n))


def cg(n: float, m: float, p: float) -> Cost:
    """Growth on sparse inputs with an even load; accesses depend on the heap and are left open."""
    return Cost(None, m * lg(n) / p)


def table(ns=(10_000, 1_000_000), ratios=(4, 6, 10, 20), ps=(1, 8)) -> list[tuple]:
    """(method, n, m, p, accesses, time) of whole runs and rounds."""
    return table_of([(n, n * k) for n in ns for k in ratios], ps)


def table_of(sizes: list[tuple[int, int]], ps=(1, 8)) -> list[tuple]:
    """The same of graphs of given sizes (n, m)."""
    out = []
    for n, m in sizes:
        for p in ps:
            for name, cost in (("el_round", el_round(n, m, p)), ("el", el(n, m, p)), ("aa_round", aa_round(n, m, p)), ("lt_compact", lt_compact(n, p)), ("lt", lt(n, m, p)), ("cg", cg(n, m, p))):
                out.append((name, n, m, p, None if cost.me is None else round(cost.me), round(cost.tc)))
    return out
