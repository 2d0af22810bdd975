"""The machine model, its parameters and the proven bounds as functions.

n points, m machines (partition slots), s = n/m rows a machine. A round is one
exchange: a shuffle, a broadcast or a collect.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field


@dataclass(frozen=True)
class MachineModel:
    """n points on m machines. ``profile`` strict keeps the memory rule sample <= sqrt(s) as an error, wide only records it."""

    n: int
    m: int
    profile: str = "wide"

    def __post_init__(self):
        if self.n < 0 or self.m < 1 or self.profile not in ("wide", "strict"):
            raise ValueError("n >= 0, m >= 1 and profile wide or strict are asked for")

    @property
    def s(self) -> int:
        return max(1, -(-self.n // self.m))

    @property
    def alpha(self) -> float:
        return math.log(self.s) / math.log(self.n) if self.n > 1 else 1.0

    def capacity(self, level: int) -> float:
        """Words a machine may hold at dimension level 1, 2, ... of a layered index."""
        return self.s * max(1.0, math.log2(max(2, self.n))) ** (level - 1)

    def choose_r(self, deterministic: bool = False, beta: float = 0.2) -> int:
        """Leaves of a top tree: s**(1/5), or s**beta if deterministic, as a power of two of at least 4."""
        if not 0 < beta <= 0.2:
            raise ValueError("beta must be in (0, 1/5]")
        r = self.s ** (beta if deterministic else 0.2)
        return max(4, 2 ** round(math.log2(max(1.0, r))))

    def check_sample(self, words: int) -> float:
        """Sample words over sqrt(s); an error beyond 1 in the strict profile."""
        ratio = words / math.sqrt(self.s)
        if self.profile == "strict" and ratio > 1:
            raise MemoryError(f"a sample of {words} words exceeds sqrt(s) = {math.sqrt(self.s):.0f}")
        return ratio


def sample_size(eps: float, psi: float, vc: int, c: float = 0.5) -> int:
    """Size of a uniform sample that is an eps-approximation with probability 1 - psi."""
    return math.ceil(c / eps**2 * (vc + math.log(1 / psi)))


def sample_size_whp(eps: float, n: int, c: float = 1.0) -> int:
    """The same with probability 1 - 1/n."""
    return math.ceil(c * math.log(max(2, n)) / eps**2)


def sample_failure_bound(r: int, n: int, c: float = 8.0) -> float:
    """Bound on the probability that one Bernoulli attempt has a size outside [c/2, 2c] r^2 ln n."""
    return 2 * math.exp(-(c / 8) * r * r * math.log(max(2, n)))


def height_bound(n: int, s: int, r: int) -> float:
    """Height of a kd index: log2 n plus the two levels each recursion may lose."""
    levels = recursion_levels(n, s, r)
    return math.log2(max(2, n)) + 2 * levels + 2


def recursion_levels(n: int, s: int, r: int) -> int:
    """Levels until groups of at most 2/r of their parents fit one machine."""
    levels, group = 0, float(n)
    while group > s and levels < 64:
        group *= 2 / r
        levels += 1
    return levels


def phi_bound(height: int) -> float:
    """Cells of a kd-tree of that height crossed by an axis-parallel line: phi(h) <= 2 phi(h-2) + 3."""
    a, b = 1.0, 3.0
    for _ in range(height):
        a, b = b, 2 * a + 3
    return a


def packing_bound(radius: float, size: float, d: int) -> int:
    """Disjoint cells of at least ``size`` that meet a ball: ceil(1 + 6 radius / size) ** d."""
    return math.ceil(1 + 6 * radius / size) ** d


def visit_bound(d: int, eps: float) -> int:
    """Cells of one level that an eps-NN search visits: ceil(1 + 6 d / eps) ** d."""
    return math.ceil(1 + 6 * d / eps) ** d


def layered_space_bound(n: int, d: int, c: float = 2.0) -> float:
    """Words of a layered range index: n log^(d-1) n."""
    return c * n * max(1.0, math.log2(max(2, n))) ** (d - 1)


@dataclass
class Ledger:
    """Rounds and work of one operation: R rounds, T sum of each round's largest machine, W all work."""

    rounds: list[tuple[str, dict[int, float]]] = field(default_factory=list)
    persist_counts_as_io: bool = False
    resent: float = 0.0

    def add(self, name: str, work_by_machine: dict[int, float], kept: float = 0.0) -> None:
        """One round; ``kept`` words stay on their machines, which only the older model counts as traffic."""
        self.rounds.append((name, dict(work_by_machine)))
        if self.persist_counts_as_io:
            self.resent += kept

    @property
    def R(self) -> int:
        return len(self.rounds)

    @property
    def T(self) -> float:
        return sum(max(w.values(), default=0.0) for _, w in self.rounds)

    @property
    def W(self) -> float:
        return sum(sum(w.values()) for _, w in self.rounds) + self.resent

    @property
    def touched(self) -> int:
        return len({m for _, w in self.rounds for m, x in w.items() if x})
