"""Column builders for points, boxes, halfspaces, simplices and cell paths.

All build plain Catalyst expressions, so predicates stay in whole-stage code and
reach the Parquet scan. Coordinates are the flat columns x0, x1, ...
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

Box = Sequence[tuple[float, float]]
Halfspace = tuple[Sequence[float], float]


def _all(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts, F.lit(True))


def _side(col: Column, low, high, closed: str) -> Column:
    lower = col >= low if closed in ("both", "left") else col > low
    upper = col <= high if closed in ("both", "right") else col < high
    return lower & upper


def in_box(box: Box, cols: Sequence[str] | None = None, closed: str = "both") -> Column:
    """Points of a box given as (low, high) by axis; infinite sides are left out of the predicate."""
    if closed not in ("both", "left", "right", "none"):
        raise ValueError("closed is both, left, right or none")
    cols = cols or [f"x{k}" for k in range(len(box))]
    parts = []
    for name, (low, high) in zip(cols, box):
        if low > high:
            raise ValueError(f"reversed bounds on {name}")
        x = F.col(name)
        if math.isinf(low) and math.isinf(high):
            parts.append(x.isNotNull() & ~F.isnan(x))
            continue
        if not math.isinf(low):
            parts.append(x >= low if closed in ("both", "left") else x > low)
        else:
            parts.append(~F.isnan(x))
        if not math.isinf(high):
            parts.append(x <= high if closed in ("both", "right") else x < high)
    return F.coalesce(_all(parts), F.lit(False))


def in_halfspace(a: Sequence[float], b: float, cols: Sequence[str] | None = None) -> Column:
    """Points with a.x <= b, terms added in order of the axes."""
    cols = cols or [f"x{k}" for k in range(len(a))]
    return reduce(lambda p, q: p + q, [F.lit(float(c)) * F.col(x) for c, x in zip(a, cols)]) <= F.lit(float(b))


def in_simplex(halfspaces: Sequence[Halfspace], cols: Sequence[str] | None = None) -> Column:
    """Points of an intersection of halfspaces."""
    return F.coalesce(_all([in_halfspace(a, b, cols) for a, b in halfspaces]), F.lit(False))


def in_ball(centre: Sequence[float], radius: float, cols: Sequence[str] | None = None) -> Column:
    cols = cols or [f"x{k}" for k in range(len(centre))]
    return squared_distance([F.col(c) for c in cols], [F.lit(float(c)) for c in centre]) <= F.lit(float(radius * radius))


def in_rectilinear(boxes: Sequence[Box], op: str = "or", cols: Sequence[str] | None = None) -> Column:
    """Boolean combination of boxes: or, and, or the first without the others."""
    parts = [in_box(b, cols) for b in boxes]
    if op == "or":
        return reduce(lambda a, b: a | b, parts)
    if op == "and":
        return reduce(lambda a, b: a & b, parts)
    if op == "minus":
        return reduce(lambda a, b: a & ~b, parts)
    raise ValueError("op is or, and or minus")


def squared_distance(x: Sequence[Column], y: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a + b, [(p - q) * (p - q) for p, q in zip(x, y)])


def l2_dist(x: Sequence[Column], y: Sequence[Column]) -> Column:
    return F.sqrt(squared_distance(x, y))


def box_dist(x: Sequence[Column], lo: Sequence[Column], hi: Sequence[Column]) -> Column:
    """Distance from a point to a box."""
    gaps = [F.greatest(a - p, F.lit(0.0), p - b) for p, a, b in zip(x, lo, hi)]
    return F.sqrt(reduce(lambda a, b: a + b, [g * g for g in gaps]))


def box_contains(lo: Sequence[Column], hi: Sequence[Column], x: Sequence[Column]) -> Column:
    return _all([(p >= a) & (p <= b) for p, a, b in zip(x, lo, hi)])


def box_intersects(lo: Sequence[Column], hi: Sequence[Column], lo2: Sequence[Column], hi2: Sequence[Column]) -> Column:
    return _all([(a <= d) & (c <= b) for a, b, c, d in zip(lo, hi, lo2, hi2)])


def box_inside(lo: Sequence[Column], hi: Sequence[Column], lo2: Sequence[Column], hi2: Sequence[Column]) -> Column:
    """The first box lies in the second."""
    return _all([(a >= c) & (b <= d) for a, b, c, d in zip(lo, hi, lo2, hi2)])


def aspect_ratio(lo: Sequence[Column], hi: Sequence[Column]) -> Column:
    sides = [b - a for a, b in zip(lo, hi)]
    return F.greatest(*sides) / F.least(*sides) if len(sides) > 1 else F.lit(1.0)


def orient2d(ax: Column, ay: Column, bx: Column, by: Column, cx: Column, cy: Column) -> Column:
    """Twice the signed area of a triangle."""
    return (bx - ax) * (cy - ay) - (by - ay) * (cx - ax)


def barycentric2d(px: Column, py: Column, tri: Sequence[tuple[float, float]]) -> list[Column]:
    """Barycentric coordinates of a point in a triangle given by its corners."""
    (ax, ay), (bx, by), (cx, cy) = [(F.lit(float(x)), F.lit(float(y))) for x, y in tri]
    area = orient2d(ax, ay, bx, by, cx, cy)
    return [orient2d(px, py, bx, by, cx, cy) / area, orient2d(ax, ay, px, py, cx, cy) / area, orient2d(ax, ay, bx, by, px, py) / area]


def morton_code(x: Sequence[Column], box: Box, bits: int = 16) -> Column:
    """Interleaved bits of the coordinates on a grid of 2**bits cells a side over the box; axis 0 has the lowest bit."""
    out = F.lit(0).cast("long")
    for k, (col, (low, high)) in enumerate(zip(x, box)):
        cell = F.least(F.lit(2**bits - 1), F.greatest(F.lit(0), F.floor((col - low) / (high - low) * 2**bits))).cast("long")
        for b in range(bits):
            bit = F.shiftright(cell, b).bitwiseAND(F.lit(1).cast("long"))
            out = out.bitwiseOR(F.shiftleft(bit, b * len(x) + k))
    return out


def heap_parent(node: Column) -> Column:
    return F.shiftright(node, 1)


def heap_depth(node: Column) -> Column:
    """Depth of a heap id (root 1 has depth 0)."""
    return F.length(F.bin(node)) - 1


def heap_ancestors(node: Column) -> Column:
    """All ancestors of a heap id from the root to itself."""
    return F.transform(F.sequence(F.lit(0), heap_depth(node)), lambda k: F.call_function("shiftright", node, (heap_depth(node) - k).cast("int")))
