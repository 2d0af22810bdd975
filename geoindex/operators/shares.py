"""Whole shares of a number."""

from __future__ import annotations

from collections.abc import Sequence


def largest_remainder(weights: Sequence[float], slots: int) -> list[int]:
    """Shares near the weights that sum up to ``slots``, each at least one (so more than ``slots`` if there are more weights)."""
    free = max(0, slots - len(weights))
    total = sum(weights) or 1
    ideal = [w * free / total for w in weights]
    share = [int(x) for x in ideal]
    for k in sorted(range(len(weights)), key=lambda k: share[k] - ideal[k])[: free - sum(share)]:
        share[k] += 1
    return [1 + x for x in share]
