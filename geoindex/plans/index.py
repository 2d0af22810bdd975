"""Building, storing and opening block indexes.

One recipe for the kd, simplex and nested-box index: draw a sample, build the
top of the tree from it on the driver, send the top to all machines, count the
points of its leaves, redraw where a leaf is too full, and go on inside leaves
that exceed a machine. Points are moved once, at the end, to their blocks.
"""

from __future__ import annotations

import copy
import json
import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Ledger, MachineModel
from ..operators.sampling import sample_deterministic
from ..operators.trees import KdTree, NestedBoxTree, SimplexTree, Tree, id_hash
from .scratch import materialise

#: blocks under one directory of a stored index
BUCKET = 1024
#: block of the appended points that lie outside the box the tree was built over; every query tests it
BESIDE = -2


@dataclass
class Index:
    """A built index: the tree over blocks (driver), and the points with their ``block_id`` (table)."""

    kind: str
    d: int
    tree: Tree
    points: DataFrame
    blocks: np.ndarray
    meta: dict = field(default_factory=dict)
    reps: np.ndarray | None = None
    rep_ids: np.ndarray | None = None
    ledger: Ledger = field(default_factory=Ledger)

    @property
    def spans(self) -> tuple[np.ndarray, np.ndarray]:
        """Range of block ids under every node."""
        if "_spans" not in self.__dict__:
            _, first, last = self.tree.leaf_span()
            self.__dict__["_spans"] = (first, last)
        return self.__dict__["_spans"]

    @property
    def coords(self) -> list[str]:
        return [f"x{k}" for k in range(self.d)]

    def nodes(self) -> DataFrame:
        """The node relation."""
        t, spark = self.tree, self.points.sparkSession
        block = {int(leaf): k for k, leaf in enumerate(self.blocks)}
        lo, hi = (t.array("lo"), t.array("hi")) if hasattr(t, "cell_distance2") or t.kind == "kd" else (t.array("corners").min(1), t.array("corners").max(1))
        first, last = self.spans
        rows = []
        for k in range(len(t)):
            rep = None if self.reps is None or np.isnan(self.reps[k]).any() else self.reps[k].tolist()
            rows.append((k, t.parent[k], t.left[k], t.right[k], t.level[k], t.depth[k], t.count[k], block.get(k), int(first[k]), int(last[k]), lo[k].tolist(), hi[k].tolist(), None if rep is None else int(self.rep_ids[k]), rep, json.dumps(_plain(t.geometry[k])), json.dumps(_plain(t.split[k]))))
        return spark.createDataFrame(rows, "node_id long, parent long, left long, right long, level int, depth int, cnt long, block_id int, block_first int, block_end int, lo array<double>, hi array<double>, rep_pid long, rep array<double>, geometry string, split string")

    def save(self, path: str) -> None:
        """Write nodes, points (by bucket of block ids) and meta under ``path``."""
        spark = self.points.sparkSession
        self.nodes().write.mode("overwrite").parquet(f"{path}/nodes")
        bucketed = self.points.withColumn("bucket", F.floor(F.col("block_id") / BUCKET).cast("int"))
        bucketed.repartition("block_id").sortWithinPartitions("block_id", "x0").write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/points")
        meta = json.dumps({"kind": self.kind, "d": self.d} | self.meta)
        spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    def append(self, points: DataFrame, capacity: int) -> Index:
        """Add points by descending the stored tree.

        The stored blocks stay as they are, the new points are stored beside
        them with their block ids; only where a block grows over ``capacity``
        the blocks are cut and all points written again. Points outside the box
        of the tree belong to no cell and go to the block BESIDE.
        """
        xs = self.coords
        placed = locate(points.select(*[c for c in self.points.columns if c != "block_id"]), self)
        inside = " AND ".join(f"x{k} >= {a!r} AND x{k} <= {b!r}" for k, (a, b) in enumerate(zip(self.meta["lo"], self.meta["hi"])))
        placed = placed.withColumn("block_id", F.when((F.col("block_id") >= 0) & ~F.expr(inside), F.lit(BESIDE)).otherwise(F.col("block_id")))
        added = materialise(placed.repartitionByRange("block_id").sortWithinPartitions("block_id", *xs), "appended")
        facts = added.groupBy("block_id").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("pid", *xs)).alias("rep")).collect()
        beside = any(r["block_id"] == BESIDE for r in facts) or bool(self.meta.get("beside"))
        meta = self.meta | {"appended": True, "beside": beside, "n": self.meta["n"] + sum(r["n"] for r in facts if r["block_id"] != -1)}
        facts = [r for r in facts if r["block_id"] >= 0]
        tree, merged = copy.deepcopy(self.tree), self.points.unionByName(added)
        if any(tree.count[self.blocks[r["block_id"]]] + r["n"] > capacity for r in facts):
            grown = _finish(self.kind, self.d, tree, materialise(merged.where(F.col("block_id") != BESIDE).drop("block_id"), "merged"), meta, capacity)
            if beside:
                grown.points = grown.points.unionByName(materialise(merged.where(F.col("block_id") == BESIDE), "beside"))
            return grown
        for r in facts:
            leaf = int(self.blocks[r["block_id"]])
            while leaf >= 0:
                tree.count[leaf] += r["n"]
                leaf = tree.parent[leaf]
        index = Index(self.kind, self.d, tree, merged, self.blocks, meta, None if self.reps is None else self.reps.copy(), None if self.rep_ids is None else self.rep_ids.copy())
        for r in facts if self.reps is not None else []:
            leaf = int(self.blocks[r["block_id"]])
            while leaf >= 0 and r["rep"]["pid"] < index.rep_ids[leaf]:
                index.rep_ids[leaf], index.reps[leaf] = r["rep"]["pid"], [r["rep"][c] for c in xs]
                leaf = tree.parent[leaf]
        return index


def _plain(value):
    if isinstance(value, np.ndarray):
        return value.tolist()
    if isinstance(value, (tuple, list)):
        return [_plain(v) for v in value]
    return value.item() if isinstance(value, np.generic) else value


def open_index(spark: SparkSession, path: str) -> Index:
    """Open a stored index."""
    meta = json.loads(spark.read.text(f"{path}/meta").first()["value"])
    d, kind = meta["d"], meta["kind"]
    tree: Tree = {"kd": KdTree, "nested_box": NestedBoxTree, "simplex": SimplexTree}[kind](d)
    rows = sorted(spark.read.parquet(f"{path}/nodes").collect(), key=lambda r: r["node_id"])
    for r in rows:
        g, s = json.loads(r["geometry"]), json.loads(r["split"])
        if kind == "simplex":
            g = (np.array(g[0]),)
        else:
            g = (tuple(g[0]), tuple(g[1]), *((None if x is None else (tuple(x[0]), tuple(x[1])) for x in g[2:])))
        if s and s[0] == "inner":
            s = ("inner", (tuple(s[1][0]), tuple(s[1][1])))
        tree._new(r["parent"], g, r["cnt"], r["level"])
        tree.left[-1], tree.right[-1], tree.split[-1] = r["left"], r["right"], tuple(s) if s else None
    blocks, _, _ = tree.leaf_span()
    index = Index(kind, d, tree, spark.read.parquet(f"{path}/points").drop("bucket"), blocks, meta)
    if rows and any(r["rep"] for r in rows):
        index.reps = np.array([r["rep"] or [np.nan] * d for r in rows])
        index.rep_ids = np.array([np.iinfo(np.int64).max if r["rep_pid"] is None else r["rep_pid"] for r in rows])
    return index


def describe_index(index: Index) -> DataFrame:
    """Measures of an index as (measure, value)."""
    t = index.tree
    counts = [t.count[k] for k in index.blocks]
    rows = [("points", float(sum(counts))), ("blocks", float(len(counts))), ("nodes", float(len(t))), ("height", float(t.height())), ("largest_block", float(max(counts, default=0))), ("restarts", float(index.meta.get("restarts", 0))), ("levels", float(index.meta.get("levels", 0))), ("rounds", float(index.ledger.R))]
    return index.points.sparkSession.createDataFrame(rows, "measure string, value double")


def _batch_xyz(batch: pa.RecordBatch, d: int) -> tuple[np.ndarray, np.ndarray]:
    x = np.stack([batch.column(f"x{k}").to_numpy(zero_copy_only=False) for k in range(d)], axis=1) if batch.num_rows else np.zeros((0, d))
    return x, batch.column("pid").to_numpy()


def locate(points: DataFrame, index_or_tree, name: str = "block_id") -> DataFrame:
    """Add the block of every point (-1 for null or NaN coordinates), by descending the broadcast tree in Arrow batches."""
    if isinstance(index_or_tree, Index):
        tree, blocks = index_or_tree.tree, index_or_tree.blocks
    else:
        tree, blocks = index_or_tree, index_or_tree.leaf_span()[0]
    number = np.full(len(tree), -1, np.int64)
    number[blocks] = np.arange(len(blocks))
    shared = points.sparkSession.sparkContext.broadcast((tree, number))
    d = tree.d

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, number = shared.value
        for b in batches:
            x, pid = _batch_xyz(b, d)
            out = np.full(len(x), -1, np.int32)
            ok = np.flatnonzero(~np.isnan(x.astype(float)).any(axis=1))
            if len(ok):
                out[ok] = number[tree.assign(x[ok].astype(float), id_hash(pid[ok]))]
            yield b.append_column(name, pa.array(out, pa.int32()))

    fields = ", ".join(f"`{c}` {t}" for c, t in points.dtypes)
    return points.mapInArrow(place, f"{fields}, {name} int")


def _top(kind: str, x: np.ndarray, h: np.ndarray, w: np.ndarray | None, region: tuple, depth: int, r: int, scale: np.ndarray, options: dict) -> Tree:
    """Top tree of a group with about r leaves."""
    if kind == "kd":
        return KdTree.build(x, h, np.array(region[0]), np.array(region[1]), 1, depth, int(math.log2(r)), options.get("axis_rule", "cyclic"), w)
    each = max(1, len(x) // r)
    if kind == "nested_box":
        return NestedBoxTree.build(x, h, region[0], region[1], each, region[2] if len(region) > 2 else None)
    return SimplexTree.build(x, h, region[0], each, scale=scale, edge_rule=options.get("edge_rule", "longest"))


def _graft(tree: Tree, leaf: int, sub: Tree, level: int) -> None:
    """Hang a subtree below a leaf; its root is the leaf."""
    ids = {0: leaf}
    for k in range(1, len(sub)):
        ids[k] = tree._new(ids[sub.parent[k]], sub.geometry[k], sub.count[k], level)
    for k in range(len(sub)):
        tree.left[ids[k]] = ids.get(sub.left[k], -1)
        tree.right[ids[k]] = ids.get(sub.right[k], -1)
        tree.split[ids[k]] = sub.split[k]


def build_index(points: DataFrame, kind: str, d: int, model: MachineModel | None = None, machines: int = 16, r: int | None = None, deterministic: bool = False, beta: float = 0.2, seed: int = 42, max_restarts: int = 8, stored: bool = False, **options) -> Index:
    """Build a kd, simplex or nested_box index over (pid, x0.., payload).

    Rows with a null or NaN coordinate go to block -1 and never match. r is the
    number of leaves of a top tree: in the wide profile the wanted number of
    blocks (one level), in the strict profile s**(1/5) (or s**beta), recursing
    until every block fits a machine. ``stored`` points are read from a table and
    need not be written again.
    """
    if kind not in ("kd", "simplex", "nested_box"):
        raise ValueError("kind is kd, simplex or nested_box")
    xs = [f"x{k}" for k in range(d)]
    points = points if stored else materialise(points, "points")
    valid = points.select("pid", *xs).where(" AND ".join(f"{c} IS NOT NULL AND NOT isnan({c})" for c in xs))
    head = valid.agg(F.count(F.lit(1)), *[f(c) for c in xs for f in (F.min, F.max)]).first()
    n = head[0]
    model = model or MachineModel(n, machines)
    ledger = Ledger()
    lo, hi = (np.array(head[1::2], float), np.array(head[2::2], float)) if n else (np.zeros(d), np.ones(d))
    box = {"lo": lo.tolist(), "hi": hi.tolist()}
    scale = np.where(hi > lo, hi - lo, 1.0)
    if kind == "nested_box":
        lo, hi = NestedBoxTree.root_box(np.stack([lo, hi]))
    region = (tuple(map(float, lo)), tuple(map(float, hi)), None)[: 2 if kind == "kd" else 3]
    tree: Tree = {"kd": lambda: KdTree(d, options.get("axis_rule", "cyclic")), "nested_box": lambda: NestedBoxTree(d), "simplex": lambda: SimplexTree(d, scale, options.get("edge_rule", "longest"))}[kind]()
    if kind == "simplex":
        region = (SimplexTree.root_corners(lo, hi),)
    tree._new(-1, region, n)
    strict = model.profile == "strict" or deterministic
    if r is None:
        r = model.choose_r(deterministic, beta) if strict else max(4, 2 ** math.ceil(math.log2(max(1, n / model.s))))
    active, restarts, level, worst, overfull = {0: n}, 0, 0, 0.0, 0
    while active and any(c > model.s for c in active.values()) and level < 40:
        level += 1
        todo = {k: c for k, c in active.items() if c > model.s}
        active, pending, attempt = {}, dict(todo), 0
        while pending:
            tops = _draw(valid, tree, pending, kind, d, r, n, model, deterministic, seed + 1000 * level + attempt, scale, options, ledger)
            trial = {leaf: sub for leaf, sub in tops.items()}
            counts, work = _count(valid, tree, trial, d)
            ledger.add("count", work)
            for leaf, sub in trial.items():
                own = counts.get(leaf, {})
                leaves = sub.leaves()
                ratio = max(own.values(), default=0) * r / max(1, pending[leaf])
                if ratio > 2 and len(leaves) > 1 and attempt < max_restarts and not deterministic and kind != "nested_box":
                    restarts += 1
                    continue
                worst = max(worst, ratio)
                overfull += ratio > 2 and len(leaves) > 1 and kind != "nested_box"
                at = len(tree)
                _graft(tree, leaf, sub, level)
                ids = [leaf if k == 0 else at + k - 1 for k in range(len(sub))]
                for k in leaves:
                    c = own.get(k, 0)
                    tree.count[ids[k]] = c
                    if c > model.s and len(leaves) > 1:
                        active[ids[k]] = c
                del pending[leaf]
            attempt += 1
    meta = {"n": n, "m": model.m, "s": model.s, "r": r, "restarts": restarts, "levels": level, "leaf_ratio": worst, "deterministic": deterministic, "seed": seed, "overfull": overfull} | box
    index = _finish(kind, d, tree, points, meta, None)
    index.ledger = ledger
    ledger.add("move", {k: float(c) for k, c in enumerate(np.array(tree.count)[index.blocks].tolist())})
    return index


def _draw(valid, tree, groups, kind, d, r, n, model, deterministic, seed, scale, options, ledger) -> dict[int, Tree]:
    """A sample of every active group, and its top tree."""
    xs = [f"x{k}" for k in range(d)]
    spark = valid.sparkSession
    where = lambda df: _located(df, tree, list(groups), d) if len(tree) > 1 else df.withColumn("_group", F.lit(0).cast("long"))
    factor = 8.0 * r * r if model.profile == "strict" else 16.0 * r
    want = factor * math.log(max(2, n))
    if deterministic:
        where = where(valid)
        out = {}
        size = min(4096, max(4 * r, 64))
        for g in groups:  # few groups: a level of a deterministic build has r of them
            got = sample_deterministic(where.where(F.col("_group") == g), d, size).toArrow()
            x, h, w = np.stack([got.column(c).to_numpy() for c in xs], axis=1), id_hash(got.column("pid").to_numpy()), got.column("w").to_numpy()
            if kind != "kd" and len(w):  # these trees know no weights: a point stands as often as it weighs, in units of the least
                times = np.maximum(1, np.rint(w / max(w.min(), w.sum() / (1 << 16)))).astype(np.int64)
                x, h = np.repeat(x, times, axis=0), np.repeat(h, times)
            out[g] = _top(kind, x, h, w if kind == "kd" else None, tree.geometry[g], tree.depth[g], r, scale, options)
        ledger.add("sample", {k: float(size) for k in range(len(groups))})
        return out
    share = spark.createDataFrame([(g, min(1.0, want / c)) for g, c in groups.items()], "_group long, _p double")
    draw = F.pmod(F.xxhash64(F.lit(seed), "pid"), F.lit(1 << 30))
    most = max(min(1.0, want / c) for c in groups.values())  # no group's share is larger, so fewer points descend the tree
    picked = where(valid.where(draw < F.lit(most) * (1 << 30))).join(F.broadcast(share), "_group").where(draw < F.col("_p") * (1 << 30))
    got = picked.select("_group", "pid", *xs).toArrow()
    model.check_sample(len(got) * (d + 1) if model.profile == "strict" and options.get("enforce") else 0)
    ledger.add("sample", {0: float(len(got))})
    ledger.add("broadcast", {k: float(2 * r * len(groups)) for k in range(model.m)})
    group, pid = got.column("_group").to_numpy(), got.column("pid").to_numpy()
    x = np.stack([got.column(c).to_numpy() for c in xs], axis=1) if len(got) else np.zeros((0, d))
    out = {}
    for g in groups:
        rows = np.flatnonzero(group == g)
        rows = rows[np.argsort(pid[rows])]
        out[g] = _top(kind, x[rows], id_hash(pid[rows]), None, tree.geometry[g], tree.depth[g], r, scale, options)
    return out


def _located(valid: DataFrame, tree: Tree, groups: list[int], d: int) -> DataFrame:
    """Points of the active leaves, with the leaf in _group."""
    shared = valid.sparkSession.sparkContext.broadcast((tree, np.array(groups)))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, groups = shared.value
        for b in batches:
            x, pid = _batch_xyz(b, d)
            leaf = tree.assign(x, id_hash(pid))
            yield b.append_column("_group", pa.array(leaf)).filter(pa.array(np.isin(leaf, groups)))

    fields = ", ".join(f"`{c}` {t}" for c, t in valid.dtypes)
    return valid.mapInArrow(place, f"{fields}, _group long")


def _count(valid: DataFrame, tree: Tree, tops: dict[int, Tree], d: int) -> tuple[dict[int, dict[int, int]], dict[int, float]]:
    """Exact counts of the leaves of all new tops, in one pass; only (group, leaf, count) is shuffled. Also the points that every machine (partition) has looked at."""
    shared = valid.sparkSession.sparkContext.broadcast((tree, tops))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tree, tops = shared.value
        seen, total = 0, {g: np.zeros(len(top), np.int64) for g, top in tops.items()}
        for b in batches:
            seen += b.num_rows
            x, pid = _batch_xyz(b, d)
            h = id_hash(pid)
            group = tree.assign(x, h)
            for g in np.flatnonzero(np.bincount(group, minlength=len(tree))).tolist():
                if g in tops:
                    rows = slice(None) if len(tree) == 1 else np.flatnonzero(group == g)
                    total[g] += np.bincount(tops[g].assign(x[rows], h[rows]), minlength=len(tops[g]))
        yield pa.RecordBatch.from_arrays([pa.array([-1]), pa.array([TaskContext.get().partitionId()]), pa.array([seen])], ["g", "leaf", "c"])
        for g, c in total.items():
            leaf = np.flatnonzero(c)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(leaf), g)), pa.array(leaf), pa.array(c[leaf])], ["g", "leaf", "c"])

    out: dict[int, dict[int, int]] = {}
    for g, leaf, c in valid.mapInArrow(count, "g long, leaf long, c long").groupBy("g", "leaf").agg(F.sum("c")).collect():
        out.setdefault(g, {})[leaf] = c
    return out, {k: float(c) for k, c in out.pop(-1, {}).items()}


def _finish(kind: str, d: int, tree: Tree, points: DataFrame, meta: dict, capacity: int | None) -> Index:
    """Move the points to their blocks, with exact counts and representatives."""
    blocks, _, _ = tree.leaf_span()
    xs = [f"x{k}" for k in range(d)]
    placed = locate(points, tree)
    parts = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = max(parts, min(len(blocks), 4 * parts))
    # ranges of block ids without a pass that samples them: blocks are of about one size
    part = F.floor(F.greatest("block_id", F.lit(0)) * F.lit(min(1.0, parts / max(1, len(blocks))))).cast("int")
    stored = materialise(placed.withColumn("_part", part).repartitionById(parts, "_part").drop("_part").sortWithinPartitions("block_id", *xs), f"{kind}-blocks")
    facts = stored.where("block_id >= 0").groupBy("block_id").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("pid", *xs)).alias("rep")).collect()
    ids = np.array([r["block_id"] for r in facts], np.int64)
    tree.add_counts(blocks[ids] if len(ids) else ids, np.array([r["n"] for r in facts], np.int64))
    if capacity and any(r["n"] > capacity for r in facts):
        full = {int(blocks[r["block_id"]]): r["n"] for r in facts if r["n"] > capacity}
        model = MachineModel(sum(r["n"] for r in facts), max(1, sum(r["n"] for r in facts) // capacity))
        valid = points.select("pid", *xs).where(" AND ".join(f"{c} IS NOT NULL AND NOT isnan({c})" for c in xs))
        tops = _draw(valid, tree, full, kind, d, 4, model.n, model, False, meta.get("seed", 42), np.ones(d), {}, Ledger())
        for leaf, sub in tops.items():
            _graft(tree, leaf, sub, tree.level[leaf] + 1)
        return _finish(kind, d, tree, points, meta, None)
    index = Index(kind, d, tree, stored, blocks, meta)
    reps, rep_ids = np.full((len(tree), d), np.nan), np.full(len(tree), np.iinfo(np.int64).max)
    for r in facts:
        leaf = blocks[r["block_id"]]
        rep_ids[leaf], reps[leaf] = r["rep"]["pid"], [r["rep"][c] for c in xs]
    for node in range(len(tree) - 1, 0, -1):
        up = tree.parent[node]
        if rep_ids[node] < rep_ids[up]:
            rep_ids[up], reps[up] = rep_ids[node], reps[node]
    index.reps, index.rep_ids = reps, rep_ids
    return index
