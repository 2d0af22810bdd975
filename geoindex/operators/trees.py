"""Space-partitioning trees as arrays, built and searched with numpy.

One class for each decomposition; all share node arrays (children, parent,
depth, recursion level, count) and the descent of many points or queries at
once, one level of the tree a step. The same class serves as the top of a
distributed index, whose leaves are blocks of points, and as a whole tree on one
machine, whose leaves hold single points.
"""

from __future__ import annotations

import numpy as np

DISJOINT, CROSSING, INSIDE = 0, 1, 2


def id_hash(pid: np.ndarray) -> np.ndarray:
    """Order of equal coordinates: a bijective hash of the point id."""
    x = np.asarray(pid).astype(np.int64).view(np.uint64) + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Tree:
    """Node arrays that grow by :meth:`_new`; node 0 is the root, -1 means no child."""

    kind = ""

    def __init__(self, d: int):
        self.d = d
        self.left: list[int] = []
        self.right: list[int] = []
        self.parent: list[int] = []
        self.depth: list[int] = []
        self.level: list[int] = []
        self.count: list[int] = []
        self.geometry: list[tuple] = []
        self.split: list[tuple | None] = []
        self._frozen: dict[str, np.ndarray] = {}

    def _new(self, parent: int, geometry: tuple, count: int, level: int = 0) -> int:
        self.left.append(-1)
        self.right.append(-1)
        self.parent.append(parent)
        self.depth.append(self.depth[parent] + 1 if parent >= 0 else 0)
        self.level.append(level)
        self.count.append(count)
        self.geometry.append(geometry)
        self.split.append(None)
        self._frozen.clear()
        return len(self.left) - 1

    def __len__(self) -> int:
        return len(self.left)

    def __getstate__(self):
        return self.__dict__ | {"_frozen": {}}

    def leaves(self) -> list[int]:
        return [k for k, x in enumerate(self.left) if x < 0 and self.right[k] < 0]

    def array(self, name: str) -> np.ndarray:
        """An array over all nodes, made on first use."""
        if name not in self._frozen:
            self._frozen[name] = self._make(name)
        return self._frozen[name]

    def _make(self, name: str) -> np.ndarray:
        return np.array(getattr(self, name))

    def assign(self, x: np.ndarray, h: np.ndarray, start: np.ndarray | int = 0) -> np.ndarray:
        """Leaf of every point, descending all points together."""
        node = np.full(len(x), start, np.int64) if np.isscalar(start) else start.astype(np.int64)
        left, right = self.array("left"), self.array("right")
        active = np.flatnonzero((left[node] >= 0) | (right[node] >= 0))
        while len(active):
            go = self.goes_right(node[active], x[active], h[active])
            node[active] = np.where(go, right[node[active]], left[node[active]])
            active = active[(left[node[active]] >= 0) | (right[node[active]] >= 0)]
        return node

    def goes_right(self, node: np.ndarray, x: np.ndarray, h: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def relation(self, node: np.ndarray, query: np.ndarray) -> np.ndarray:
        """DISJOINT, CROSSING or INSIDE of cells against queries."""
        raise NotImplementedError

    def report(self, queries: np.ndarray) -> dict[str, np.ndarray]:
        """The three-case descent for a batch: surviving leaves and inner nodes wholly inside.

        Returns ``query``, ``node``, ``inside`` of the cells to read, and
        ``visited`` (query, depth) pairs of all nodes looked at.
        """
        left, right, count = self.array("left"), self.array("right"), self.array("count")
        q, node = np.arange(len(queries)), np.zeros(len(queries), np.int64)
        out_q, out_n, out_i, seen_q, seen_n = [], [], [], [], []
        while len(q):
            seen_q.append(q)
            seen_n.append(node)
            rel = self.relation(node, queries[q])
            rel = np.where(count[node] == 0, DISJOINT, rel)
            leaf = (left[node] < 0) & (right[node] < 0)
            done = (rel == INSIDE) | ((rel == CROSSING) & leaf)
            out_q.append(q[done])
            out_n.append(node[done])
            out_i.append(rel[done] == INSIDE)
            go = (rel == CROSSING) & ~leaf
            q, node = np.concatenate([q[go], q[go]]), np.concatenate([left[node[go]], right[node[go]]])
            q, node = q[node >= 0], node[node >= 0]
        cat = lambda v, kind=np.int64: np.concatenate(v) if v else np.zeros(0, kind)
        return {"query": cat(out_q), "node": cat(out_n), "inside": cat(out_i, bool), "visited_query": cat(seen_q), "visited_node": cat(seen_n)}

    def leaf_span(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Leaves in depth-first order, and for every node the range of its leaves in it."""
        order, first, last = [], np.zeros(len(self), np.int64), np.zeros(len(self), np.int64)
        stack = [(0, False)]
        while stack:
            node, closing = stack.pop()
            if closing:
                last[node] = len(order)
                continue
            first[node] = len(order)
            stack.append((node, True))
            if self.left[node] < 0 and self.right[node] < 0:
                order.append(node)
            else:
                stack += [(k, False) for k in (self.right[node], self.left[node]) if k >= 0]
        return np.array(order), first, last

    def add_counts(self, leaf: np.ndarray, counts: np.ndarray) -> None:
        """Set exact counts of leaves and sum them up to the root."""
        total = np.zeros(len(self), np.int64)
        total[leaf] = counts
        for node in range(len(self) - 1, 0, -1):
            total[self.parent[node]] += total[node]
        self.count = total.tolist()
        self._frozen.clear()

    def height(self) -> int:
        return max(self.depth)


class BoxTree(Tree):
    """Trees whose cells have an outer box: geometry starts with (lo, hi)."""

    def _make(self, name: str) -> np.ndarray:
        if name == "lo":
            return np.array([g[0] for g in self.geometry], float).reshape(-1, self.d)
        if name == "hi":
            return np.array([g[1] for g in self.geometry], float).reshape(-1, self.d)
        return super()._make(name)

    def relation(self, node: np.ndarray, query: np.ndarray) -> np.ndarray:
        lo, hi = self.array("lo")[node], self.array("hi")[node]
        qlo, qhi = query[:, : self.d], query[:, self.d :]
        apart = ((hi < qlo) | (lo > qhi)).any(1)
        within = ((qlo <= lo) & (hi <= qhi)).all(1)
        return np.where(apart, DISJOINT, np.where(within, INSIDE, CROSSING))


class KdTree(BoxTree):
    """Median cuts, the axis by depth (cyclic) or the widest side; cells are closed boxes."""

    kind = "kd"

    def __init__(self, d: int, axis_rule: str = "cyclic"):
        super().__init__(d)
        if axis_rule not in ("cyclic", "widest"):
            raise ValueError("axis_rule is cyclic or widest")
        self.axis_rule = axis_rule

    @classmethod
    def build(cls, x: np.ndarray, h: np.ndarray, lo: np.ndarray, hi: np.ndarray, leaf_size: int = 1, depth: int = 0, max_levels: int = 64, axis_rule: str = "cyclic", weight: np.ndarray | None = None) -> KdTree:
        """Cut at the (weighted) median of (coordinate, id hash) until leaves hold ``leaf_size`` points; ``depth`` is that of the root in a larger tree."""
        tree = cls(x.shape[1], axis_rule)
        root = tree._new(-1, (tuple(lo), tuple(hi)), len(x))
        stack = [(root, np.arange(len(x)), 0)]
        while stack:
            node, own, at = stack.pop()
            if len(own) <= max(1, leaf_size) or at >= max_levels:
                continue
            nlo, nhi = np.array(tree.geometry[node][0]), np.array(tree.geometry[node][1])
            axis = (depth + at) % tree.d if axis_rule == "cyclic" else int(np.argmax(nhi - nlo))
            order = own[np.lexsort((h[own], x[own, axis]))]
            half = (len(order) + 1) // 2
            if weight is not None:
                w = np.cumsum(weight[order])
                half = min(max(1, int(np.searchsorted(w, w[-1] / 2)) + 1), len(order) - 1)
            pivot = order[half - 1]
            cut = float(x[pivot, axis])
            tree.split[node] = (axis, cut, int(h[pivot]))
            llo, lhi, rlo, rhi = nlo, nhi.copy(), nlo.copy(), nhi
            lhi[axis] = rlo[axis] = cut
            tree.left[node] = tree._new(node, (tuple(llo), tuple(lhi)), half)
            tree.right[node] = tree._new(node, (tuple(rlo), tuple(rhi)), len(order) - half)
            stack += [(tree.left[node], order[:half], at + 1), (tree.right[node], order[half:], at + 1)]
        return tree

    @staticmethod
    def search(x: np.ndarray, h: np.ndarray, queries: np.ndarray) -> dict[str, np.ndarray]:
        """What :meth:`report` gives on the whole tree :meth:`build` makes (one point a leaf, cyclic axes), cutting only cells that a query crosses.

        Cells are runs of ``order``, the rows dealt by all cuts so far: ``query``, ``first``, ``last``, ``inside`` of
        the cells to read, and ``visits`` of every query. No node is kept, so the memory is that of the points.
        """
        n, d = x.shape
        order, visits = np.arange(n), np.zeros(len(queries), np.int64)
        first, last = np.zeros(min(n, 1), np.int64), np.full(min(n, 1), n)
        lo, hi = (x.min(0)[None], x.max(0)[None]) if n else (np.zeros((0, d)), np.zeros((0, d)))
        q = np.arange(len(queries)) if n else np.zeros(0, np.int64)
        cell, at, out = np.zeros(len(q), np.int64), 0, []
        while len(q):
            visits += np.bincount(q, minlength=len(queries))
            qlo, qhi = queries[q, :d], queries[q, d:]
            apart = ((hi[cell] < qlo) | (lo[cell] > qhi)).any(1)
            inside = ~apart & ((qlo <= lo[cell]) & (hi[cell] <= qhi)).all(1)
            done = inside | (~apart & (last[cell] - first[cell] == 1))
            out.append((q[done], first[cell[done]], last[cell[done]], inside[done]))
            go = ~apart & ~done
            cut, cell = np.unique(cell[go], return_inverse=True)
            q, axis = q[go], at % d
            first, last, lo, hi = first[cut], last[cut], lo[cut], hi[cut]
            middle = first + (last - first + 1) // 2
            _halve(order, x[:, axis], h, first, middle, last)
            value = x[order[middle - 1], axis]
            llast, lhi, rlo = middle, hi.copy(), lo.copy()
            lhi[:, axis] = rlo[:, axis] = value
            first, last = np.concatenate([first, middle]), np.concatenate([llast, last])
            lo, hi = np.concatenate([lo, rlo]), np.concatenate([lhi, hi])
            q, cell, at = np.concatenate([q, q]), np.concatenate([cell, cell + len(cut)]), at + 1
        found = [np.concatenate(c) for c in zip(*out)] if out else [np.zeros(0, np.int64)] * 3 + [np.zeros(0, bool)]
        return dict(zip(("query", "first", "last", "inside"), found)) | {"order": order, "visits": visits}

    def _make(self, name: str) -> np.ndarray:
        if name == "axis":
            return np.array([s[0] if s else 0 for s in self.split])
        if name == "cut":
            return np.array([s[1] if s else 0.0 for s in self.split])
        if name == "cut_hash":
            return np.array([s[2] if s else 0 for s in self.split], np.uint64)
        return super()._make(name)

    def assign(self, x: np.ndarray, h: np.ndarray, start: np.ndarray | int = 0) -> np.ndarray:
        """As in all trees; looks at one coordinate a level, and at the hash of ties only. A node has two children or none."""
        left, right, axis, cut, cut_hash = (self.array(c) for c in ("left", "right", "axis", "cut", "cut_hash"))
        flat, out = np.ascontiguousarray(x).ravel(), np.full(len(x), start, np.int64)
        active = np.flatnonzero(left[out] >= 0)
        node = out[active]
        while len(active):
            value, at = flat[active * self.d + axis[node]], cut[node]
            go = value > at
            tied = np.flatnonzero(value == at)
            go[tied] = h[active[tied]] > cut_hash[node[tied]]
            node = np.where(go, right[node], left[node])
            inner = left[node] >= 0
            if not inner.all():
                out[active[~inner]] = node[~inner]
                active, node = active[inner], node[inner]
        return out

    def goes_right(self, node: np.ndarray, x: np.ndarray, h: np.ndarray) -> np.ndarray:
        value = x[np.arange(len(x)), self.array("axis")[node]]
        cut = self.array("cut")[node]
        return (value > cut) | ((value == cut) & (h > self.array("cut_hash")[node]))


#: rows of a cell from which its median is selected, not sorted
SELECT_ROWS = 2048


def _halve(order: np.ndarray, x: np.ndarray, h: np.ndarray, first: np.ndarray, middle: np.ndarray, last: np.ndarray) -> None:
    """Deal the rows of every run so that the smaller ones by (coordinate, id hash) stand before its middle and their largest just there."""
    small = last - first < SELECT_ROWS
    for a, m, b in zip(*(v[~small].tolist() for v in (first, middle, last))):
        own = order[a:b]
        value = x[own]
        cut = np.partition(value, m - a - 1)[m - a - 1]
        left, ties = np.flatnonzero(value < cut), np.flatnonzero(value == cut)
        ties = ties[np.argpartition(h[own[ties]], m - a - len(left) - 1)]
        order[a:b] = own[np.concatenate([left, ties, np.flatnonzero(value > cut)])]
    first, size = first[small], (last - first)[small]
    run = np.repeat(np.arange(len(first)), size)
    place = np.arange(len(run)) + np.repeat(first - (np.cumsum(size) - size), size)
    own = order[place]
    order[place] = own[np.lexsort((h[own], x[own], run))]


class NestedBoxTree(BoxTree):
    """Cells are boxes or boxes without one inner box, all dyadic in the padded root, so aspect ratios stay at most 2.

    Levels alternate: a midpoint cut of the outer box, then one to three levels
    that shrink to an inner box with at most two thirds of the points.
    """

    kind = "nested_box"

    @staticmethod
    def root_box(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """A cube that holds the points in its half-open inside."""
        lo, hi = x.min(0), x.max(0)
        side = max(float((hi - lo).max()), 1e-9) * (1 + 1e-6) + 1e-12
        return lo, lo + side

    @classmethod
    def build(cls, x: np.ndarray, h: np.ndarray, lo: np.ndarray, hi: np.ndarray, leaf_size: int = 1, hole: tuple | None = None, max_levels: int = 400) -> NestedBoxTree:
        tree = cls(x.shape[1])
        rep = np.argsort(h, kind="stable")
        root = tree._new(-1, (tuple(lo), tuple(hi), hole), len(x))
        stack = [(root, rep, "cut", 0)]
        while stack:
            node, own, phase, at = stack.pop()
            tree.count[node] = len(own)
            if len(own) <= max(1, leaf_size) or at >= max_levels or (x[own] == x[own[0]]).all():
                continue
            if phase == "cut":
                kids = tree._cut(node, x, own)
                stack += [(k, o, "shrink" if len(kids) == 2 else "cut", at + 1) for k, o in kids]
            else:
                stack += [(k, o, "cut", at + 1) for k, o in tree._shrink(node, x, own)]
        return tree

    def _cut(self, node: int, x: np.ndarray, own: np.ndarray) -> list[tuple[int, np.ndarray]]:
        """Midpoint cut of the longest side; the hole goes to its half, and is the half's end if it is all of it."""
        lo, hi, hole = self.geometry[node]
        axis, mid = _longest(lo, hi)
        right = x[own, axis] >= mid
        halves = [(lo, _put(hi, axis, mid), own[~right]), (_put(lo, axis, mid), hi, own[right])]
        kids = []
        for side, (a, b, part) in enumerate(halves):
            if hole and (a, b) == hole:
                continue
            inner = hole if hole and _within(hole, (a, b)) else None
            kid = self._new(node, (a, b, inner), len(part))
            if side == 0:
                self.left[node] = kid
            else:
                self.right[node] = kid
            kids.append((kid, part))
        self.split[node] = ("cut", axis, mid)
        return kids

    def _shrink(self, node: int, x: np.ndarray, own: np.ndarray) -> list[tuple[int, np.ndarray]]:
        """Shrink to the first box on the heavy walk with at most 2/3 of the points, passing the fork with the hole if there is one."""
        lo, hi, hole = self.geometry[node]
        n, box, part, last = len(own), (lo, hi), own, (lo, hi)
        while 3 * len(part) > 2 * n and not (x[part] == x[part[0]]).all():
            axis, mid = _longest(*box)
            right = x[part, axis] >= mid
            heavy = right.sum() * 2 >= len(part)
            box = (_put(box[0], axis, mid), box[1]) if heavy else (box[0], _put(box[1], axis, mid))
            part = part[right] if heavy else part[~right]
            if hole and _within(hole, box):
                last = box
        if box == (lo, hi):
            return self._cut(node, x, own)
        if not hole or _within(hole, box):
            return self._inner(node, box, x, own)
        out = []
        if last != (lo, hi):
            (inner, inner_own), outer = self._inner(node, last, x, own)
            out.append(outer)
            node, own = inner, inner_own
        for kid, kid_own in self._cut(node, x, own):
            klo, khi, _ = self.geometry[kid]
            out += self._inner(kid, box, x, kid_own) if _within(box, (klo, khi)) and box != (klo, khi) else [(kid, kid_own)]
        return out

    def _inner(self, node: int, box: tuple, x: np.ndarray, own: np.ndarray) -> list[tuple[int, np.ndarray]]:
        """Split a cell into an inner box (with the hole, if it holds it) and the rest."""
        lo, hi, hole = self.geometry[node]
        inside = ((x[own] >= box[0]) & (x[own] < box[1])).all(1)
        self.count[node] = len(own)
        self.split[node] = ("inner", box)
        self.left[node] = self._new(node, (box[0], box[1], hole if hole and _within(hole, box) else None), int(inside.sum()))
        self.right[node] = self._new(node, (lo, hi, box), int((~inside).sum()))
        return [(self.left[node], own[inside]), (self.right[node], own[~inside])]

    def _make(self, name: str) -> np.ndarray:
        if name in ("in_lo", "in_hi"):
            k = 0 if name == "in_lo" else 1
            return np.array([s[1][k] if s and s[0] == "inner" else [np.nan] * self.d for s in self.split], float).reshape(-1, self.d)
        if name in ("hole_lo", "hole_hi"):
            k = 0 if name == "hole_lo" else 1
            return np.array([g[2][k] if g[2] else [np.nan] * self.d for g in self.geometry], float).reshape(-1, self.d)
        if name == "axis":
            return np.array([s[1] if s and s[0] == "cut" else 0 for s in self.split])
        if name == "cut":
            return np.array([s[2] if s and s[0] == "cut" else np.nan for s in self.split])
        return super()._make(name)

    def goes_right(self, node: np.ndarray, x: np.ndarray, h: np.ndarray) -> np.ndarray:
        cut = self.array("cut")[node]
        by_cut = x[np.arange(len(x)), self.array("axis")[node]] >= cut
        inside = ((x >= self.array("in_lo")[node]) & (x < self.array("in_hi")[node])).all(1)
        right = np.where(np.isnan(cut), ~inside, by_cut)
        # a cell whose other half is the hole has one child only
        left_id, right_id = self.array("left")[node], self.array("right")[node]
        return np.where(left_id < 0, True, np.where(right_id < 0, False, right))

    def cell_distance2(self, node: np.ndarray, q: np.ndarray, exact: bool = True) -> np.ndarray:
        """Squared distance from query to cell: to the outer box, or to the hole's wall from inside the hole."""
        lo, hi = self.array("lo")[node], self.array("hi")[node]
        gap = np.maximum(np.maximum(lo - q, q - hi), 0)
        out = (gap * gap).sum(1)
        if exact:
            hlo, hhi = self.array("hole_lo")[node], self.array("hole_hi")[node]
            wall = np.minimum(q - hlo, hhi - q).min(1)
            out = np.where(wall > 0, np.maximum(wall, 0) ** 2, out)
        return out


def _longest(lo: tuple, hi: tuple) -> tuple[int, float]:
    sides = [b - a for a, b in zip(lo, hi)]
    axis = sides.index(max(sides))
    return axis, (lo[axis] + hi[axis]) / 2


def _put(v: tuple, axis: int, value: float) -> tuple:
    return (*v[:axis], value, *v[axis + 1 :])


def _within(inner: tuple, outer: tuple) -> bool:
    return all(a >= b for a, b in zip(inner[0], outer[0])) and all(a <= b for a, b in zip(inner[1], outer[1]))


class SimplexTree(Tree):
    """Nested simplices: an edge is cut where the ratio of two barycentric coordinates is at its median.

    Geometry is (corners,) in the given coordinates; ``scale`` normalises lengths
    when the longest edge is chosen. A query is its halfspaces, row by row
    (a, b) for a.x <= b.
    """

    kind = "simplex"

    def __init__(self, d: int, scale: np.ndarray | None = None, edge_rule: str = "longest"):
        super().__init__(d)
        if edge_rule not in ("longest", "test_lines"):
            raise ValueError("edge_rule is longest or test_lines")
        self.scale = np.ones(d) if scale is None else np.where(scale > 0, scale, 1.0)
        self.edge_rule = edge_rule

    @staticmethod
    def root_corners(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """A simplex around a box: a corner below it, and d corners far enough on the axes."""
        d = len(lo)
        side = np.maximum(hi - lo, 1e-9)
        low = lo - 0.01 * side
        return np.array([low] + [low + np.eye(d)[k] * side[k] * (d + 0.1) for k in range(d)])

    @classmethod
    def build(cls, x: np.ndarray, h: np.ndarray, corners: np.ndarray, leaf_size: int = 1, max_levels: int = 200, scale: np.ndarray | None = None, edge_rule: str = "longest", seed: int = 5) -> SimplexTree:
        tree = cls(x.shape[1], scale, edge_rule)
        lines = _test_lines(x, seed) if edge_rule == "test_lines" else None
        root = tree._new(-1, (np.asarray(corners, float),), len(x))
        stack = [(root, np.arange(len(x)), 0)]
        while stack:
            node, own, at = stack.pop()
            if len(own) <= max(1, leaf_size) or at >= max_levels:
                continue
            c = tree.geometry[node][0]
            for a, b in tree._edges(c, lines):
                ratio = _ratio(x[own], c[None], np.array([a]), np.array([b]))
                order = np.lexsort((h[own], ratio))
                half = (len(order) + 1) // 2
                t = float(ratio[order[half - 1]])
                if 0 < t < 1:
                    break
            else:
                continue
            tree.split[node] = (a, b, t, int(h[own[order[half - 1]]]))
            p = c[a] + (c[b] - c[a]) * t
            near, far = c.copy(), c.copy()
            near[b], far[a] = p, p
            tree.left[node] = tree._new(node, (near,), half)
            tree.right[node] = tree._new(node, (far,), len(order) - half)
            stack += [(tree.left[node], own[order[:half]], at + 1), (tree.right[node], own[order[half:]], at + 1)]
        return tree

    def _edges(self, c: np.ndarray, lines: tuple | None) -> list[tuple[int, int]]:
        """Edges in order of preference: longest first, or fewest crossings of weighted test lines by the new facet."""
        pairs = [(a, b) for a in range(self.d + 1) for b in range(a + 1, self.d + 1)]
        length = lambda e: -float((((c[e[0]] - c[e[1]]) / self.scale) ** 2).sum())
        if lines is None:
            return sorted(pairs, key=length)
        normal, offset, weight = lines

        def cost(e: tuple[int, int]) -> tuple[float, float]:
            facet = np.vstack([np.delete(c, e, axis=0), (c[e[0]] + c[e[1]]) / 2])
            side = facet @ normal.T - offset
            return float(weight[(side.min(0) < 0) & (side.max(0) > 0)].sum()), length(e)

        best = sorted(pairs, key=cost)
        side = c @ normal.T - offset
        weight[(side.min(0) < 0) & (side.max(0) > 0)] *= 1.1
        weight /= weight.max()
        return best

    def _make(self, name: str) -> np.ndarray:
        if name == "corners":
            return np.stack([g[0] for g in self.geometry])
        if name in ("a", "b", "t", "cut_hash"):
            k = ("a", "b", "t", "cut_hash").index(name)
            kind = (np.int64, np.int64, float, np.uint64)[k]
            return np.array([s[k] if s else 0 for s in self.split], kind)
        return super()._make(name)

    def goes_right(self, node: np.ndarray, x: np.ndarray, h: np.ndarray) -> np.ndarray:
        t = self.array("t")[node]
        ratio = _ratio(x, self.array("corners")[node], self.array("a")[node], self.array("b")[node])
        return (ratio > t) | ((ratio == t) & (h > self.array("cut_hash")[node]))

    def relation(self, node: np.ndarray, query: np.ndarray) -> np.ndarray:
        c = self.array("corners")[node]
        planes = query.reshape(len(query), -1, self.d + 1)
        value = np.einsum("nkd,nhd->nkh", c, planes[:, :, :-1]) - planes[:, None, :, -1]
        slack = 1e-6 * (np.abs(np.einsum("nkd,nhd->nkh", np.abs(c), np.abs(planes[:, :, :-1]))).max(axis=(1, 2)) + 1e-300)
        inside = (value <= -slack[:, None, None]).all(axis=(1, 2))
        apart = (value > slack[:, None, None]).all(axis=1).any(axis=1)
        return np.where(apart, DISJOINT, np.where(inside, INSIDE, CROSSING))

    def crossed(self, normal: np.ndarray, offset: float) -> int:
        """Nodes whose simplex a hyperplane crosses."""
        side = self.array("corners") @ normal - offset
        return int(((side.min(1) < 0) & (side.max(1) > 0)).sum())


def _test_lines(x: np.ndarray, seed: int, size: int = 64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hyperplanes through random points in random directions, with weights."""
    rng = np.random.default_rng(seed)
    scale = np.maximum(x.max(0) - x.min(0), 1e-9)
    normal = rng.normal(size=(size, x.shape[1])) / scale
    through = x[rng.integers(0, len(x), size)]
    return normal, (normal * through).sum(1), np.ones(size)


def _ratio(x: np.ndarray, corners: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """lambda_b / (lambda_a + lambda_b) of barycentric coordinates; 0 where both vanish or the simplex is flat.

    The same arithmetic point by point wherever it is called, so that building
    and locating agree.
    """
    n, d = x.shape
    corners = np.broadcast_to(corners, (n, d + 1, d))
    origin = corners[:, 0]
    edges = np.swapaxes(corners[:, 1:] - origin[:, None], 1, 2)
    size = np.abs(edges).max(axis=(1, 2))
    flat = np.abs(np.linalg.det(edges / np.where(size > 0, size, 1)[:, None, None])) < 1e-9
    rest = np.linalg.solve(np.where(flat[:, None, None], np.eye(d), edges), (x - origin)[:, :, None])[:, :, 0]
    full = np.concatenate([1 - rest.sum(1, keepdims=True), rest], axis=1)
    rows = np.arange(n)
    la, lb = np.maximum(full[rows, np.broadcast_to(a, n)], 0), np.maximum(full[rows, np.broadcast_to(b, n)], 0)
    total = la + lb
    return np.where((total > 0) & ~flat, lb / np.where(total > 0, total, 1), 0.0)


def nearest(tree: NestedBoxTree, reps: np.ndarray, rep_ids: np.ndarray, queries: np.ndarray, eps: float, exact_cell: bool = True) -> dict[str, np.ndarray]:
    """Level-by-level (1 + eps)-nearest search of many queries.

    A node's representative may improve a query's best; a cell is opened only if
    it is nearer than best / (1 + eps). Nodes without points have no
    representative (nan) and count as infinitely far. Returns best squared
    distance and id of each query, the active leaves, and visits by depth.
    """
    nq = len(queries)
    best, best_id = np.full(nq, np.inf), np.full(nq, np.iinfo(np.int64).max)
    left, right, count = tree.array("left"), tree.array("right"), tree.array("count")
    q, node = np.arange(nq), np.zeros(nq, np.int64)
    leaf_q, leaf_n, seen_q, seen_n = [], [], [], []
    shrink = (1 + eps) ** 2
    while len(q):
        seen_q.append(q)
        seen_n.append(node)
        d2 = ((reps[node] - queries[q]) ** 2).sum(1)
        d2 = np.where(np.isnan(d2), np.inf, d2)
        order = np.lexsort((rep_ids[node], d2, q))
        first = order[np.append(True, np.diff(q[order]) != 0)] if len(order) else order
        better = (d2[first] < best[q[first]]) | ((d2[first] == best[q[first]]) & (rep_ids[node[first]] < best_id[q[first]]))
        win = first[better]
        best[q[win]], best_id[q[win]] = d2[win], rep_ids[node[win]]
        far = tree.cell_distance2(node, queries[q], exact_cell) * shrink
        keep = (count[node] > 0) & ((far < best[q]) | ((eps == 0) & (far <= best[q])))
        leaf = (left[node] < 0) & (right[node] < 0)
        leaf_q.append(q[keep & leaf])
        leaf_n.append(node[keep & leaf])
        go = keep & ~leaf
        q, node = np.concatenate([q[go], q[go]]), np.concatenate([left[node[go]], right[node[go]]])
        q, node = q[node >= 0], node[node >= 0]
    cat = np.concatenate
    lq, ln = cat(leaf_q), cat(leaf_n)
    far = tree.cell_distance2(ln, queries[lq], exact_cell) * shrink
    keep = (far < best[lq]) | ((eps == 0) & (far <= best[lq]))
    return {"best": best, "best_id": best_id, "leaf_query": lq[keep], "leaf_node": ln[keep], "visited_query": cat(seen_q), "visited_node": cat(seen_n)}


def representatives(tree: Tree, x: np.ndarray, pid: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The point with the smallest id in every node (nan and the largest id for empty ones)."""
    leaf = tree.assign(x, id_hash(pid))
    ids = np.full(len(tree), np.iinfo(np.int64).max)
    np.minimum.at(ids, leaf, pid)
    for node in range(len(tree) - 1, 0, -1):
        ids[tree.parent[node]] = min(ids[tree.parent[node]], ids[node])
    order = np.argsort(pid)
    at = np.searchsorted(pid[order], np.minimum(ids, pid.max() if len(pid) else 0))
    reps = x[order][np.minimum(at, len(pid) - 1)].astype(float) if len(pid) else np.full((len(tree), tree.d), np.nan)
    reps[ids == np.iinfo(np.int64).max] = np.nan
    return reps, ids
