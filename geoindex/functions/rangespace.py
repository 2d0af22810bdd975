"""Range spaces: a family of ranges with its VC dimension, closed under union and complement."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from itertools import combinations


@dataclass(frozen=True)
class RangeSpace:
    """Ranges of one kind in R^d: interval, box, halfspace, simplex, nested_box, or a Boolean combination."""

    kind: str
    d: int
    parts: tuple[RangeSpace, ...] = ()

    @property
    def vc_dim(self) -> int:
        """VC dimension, or a bound for simplices, nested boxes and combinations."""
        simple = {"interval": 2, "box": 2 * self.d, "halfspace": self.d + 1}
        if self.kind in simple:
            return simple[self.kind]
        if self.kind == "simplex":
            return (self.d + 1) * (self.d + 1)
        if self.kind == "nested_box":
            return 4 * self.d
        return sum(p.vc_dim for p in self.parts)

    def union(self, other: RangeSpace) -> RangeSpace:
        return RangeSpace("boolean", self.d, (self, other))

    def complement(self) -> RangeSpace:
        """The complements of the ranges, of the same VC dimension."""
        return RangeSpace("boolean", self.d, (self,))


def is_shattered(points: Sequence[Sequence[float]], cuts: Callable[[Sequence, Sequence], bool]) -> bool:
    """Whether ``cuts(inside, outside)`` can part every subset of the points from the rest."""
    points = list(points)
    for size in range(len(points) + 1):
        for chosen in combinations(range(len(points)), size):
            inside = [points[k] for k in chosen]
            outside = [points[k] for k in range(len(points)) if k not in chosen]
            if not cuts(inside, outside):
                return False
    return True


def box_cuts(inside: Sequence, outside: Sequence) -> bool:
    """Whether a closed box holds exactly ``inside``."""
    if not inside:
        return True
    d = len(inside[0])
    lo = [min(p[k] for p in inside) for k in range(d)]
    hi = [max(p[k] for p in inside) for k in range(d)]
    return not any(all(lo[k] <= p[k] <= hi[k] for k in range(d)) for p in outside)
