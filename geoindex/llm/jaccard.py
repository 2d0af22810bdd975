"""Exact n-gram Jaccard self-join with signature trees.

Documents with equal shingle sets are one class. Only documents that share a
rare shingle of their prefixes can link (the rarest shingles come first, by
counts over the whole corpus in a sketch of fixed size, and a prefix is as long
as the threshold asks), so classes are dealt by prefix shingle. The first links
tried are those of neighbours by size in such a group; the components they form
are then labels that later steps need not link again. In every group that still
has several labels a signature tree is built: nodes hold the OR of their
members' token bitmaps, the range of set sizes and the label if it is only one.
A dual traversal from (root, root) drops node pairs whose largest possible
overlap cannot reach the threshold, and the leaf pairs that stay are verified
on the whole shingle sets. Groups of at most SMALL classes are a single leaf and
are compared side by side.

``jaccard_components`` leaves pairs out that are in one component already;
``jaccard_links`` and ``link_counts`` find every link.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .common import discard, fresh, materialise
from .components import components
from .worker import arrow_map, grouped_arrow_map

#: shingle width in words and similarity threshold in hundredths for ``op2``
WIDTH, PERCENT = 4, 85
#: counters of the frequency sketch (a fixed size, whatever the corpus)
SKETCH = 1 << 20
#: bits of the filters that spare rows a shuffle (fixed too)
FILTER = 1 << 25
#: classes that one traversal takes from a group; larger groups are dealt as pairs of such blocks
BLOCK = 2048
LEAF, FANOUT = 8, 8
#: groups of at most so many members are a leaf and are compared side by side
SMALL = 16
#: pairs of a label that one traversal gives in the rounds before it is asked for all
FEW_PAIRS = (2, 2)
#: rows of two or three longs that may be broadcast (some 12 MB); larger tables are shuffled
BROADCAST_ROWS = 1 << 19


def _slices(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    for batch in batches:
        for part in K.byte_slices(batch, "text"):
            raw, off = K.text_bytes(part.column("text"))
            words = K.words_of(raw, off, K.BLANKS)
            yield part, *K.shingles_of(words, part.num_rows, width)


def frequency_classes(docs: DataFrame, width: int, slots: int = SKETCH) -> np.ndarray:
    """log2 counts of shingles by hash slot over all documents: ``slots`` bytes."""
    blocks = 64

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(slots, np.uint32)
        for _, value, _ in _slices(batches, width):
            np.add.at(total, (value & np.uint64(slots - 1)).astype(np.int64), np.uint32(1))
        yield pa.RecordBatch.from_pydict({"block": pa.array(range(blocks), pa.int32()), "counts": [x.tobytes() for x in total.reshape(blocks, -1)]})

    def add(table: pa.Table) -> pa.Table:
        total = np.zeros(slots // blocks, np.uint64)
        for x in table.column("counts"):
            total += np.frombuffer(x.as_buffer(), np.uint32)
        logs = np.frexp(total.astype(float))[1].astype(np.uint8)
        return pa.table({"block": table.column("block").slice(0, 1), "logs": [logs.tobytes()]})

    spark = docs.sparkSession
    texts = docs.select("text")
    few = texts.coalesce(4 * spark.sparkContext.defaultParallelism)
    parts = grouped_arrow_map(arrow_map(few, count, "block int, counts binary"), ["block"], add, "block int, logs binary").collect()
    out = np.zeros((blocks, slots // blocks), np.uint8)
    for r in parts:
        out[r["block"]] = np.frombuffer(r["logs"], np.uint8)
    return out.ravel()


def id_filter(keys: DataFrame, slots: int = FILTER) -> np.ndarray:
    """A bit set of fixed size over the 64-bit values of the one column of ``keys``: a clear bit means the value is not there.

    Larger key sets only make it let more through; exact joins follow.
    """
    blocks = 64
    name = keys.columns[0]

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(slots // 8, np.uint8)
        for b in batches:
            at = _slot(b.column(0).to_numpy(), slots)
            np.bitwise_or.at(bits, at >> 3, (128 >> (at & 7)).astype(np.uint8))
        packed = bits.reshape(blocks, -1)
        used = np.flatnonzero(packed.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([packed[k].tobytes() for k in used], pa.binary())], ["block", "bits"])

    def merge(table: pa.Table) -> pa.Table:
        total = np.zeros(slots // blocks // 8, np.uint8)
        for x in table.column("bits"):
            total |= np.frombuffer(x.as_buffer(), np.uint8)
        return pa.table({"block": table.column("block").slice(0, 1), "bits": pa.array([total.tobytes()], pa.binary())})

    few = keys.select(F.col(name).cast("long")).where(F.col(name).isNotNull()).coalesce(2 * keys.sparkSession.sparkContext.defaultParallelism)
    out = np.zeros((blocks, slots // blocks // 8), np.uint8)
    for r in grouped_arrow_map(arrow_map(few, mark, "block int, bits binary"), ["block"], merge, "block int, bits binary").collect():
        out[r["block"]] = np.frombuffer(r["bits"], np.uint8)
    return out.ravel()


def _slot(values: np.ndarray, slots: int) -> np.ndarray:
    return (K.mix64(np.ascontiguousarray(values).view(np.uint64)) & np.uint64(slots - 1)).astype(np.int64)


def _may_pass(col: pa.Array, bits: np.ndarray) -> np.ndarray:
    at = _slot(pc.fill_null(col, 0).to_numpy(), 8 * len(bits))
    return (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool) | col.is_null().to_numpy(zero_copy_only=False)


def passing(df: DataFrame, key: str, bits: np.ndarray, keep: bool = True) -> DataFrame:
    """Rows whose key may be in the filter (null keys too), or the others."""
    shared = df.sparkSession.sparkContext.broadcast(bits)

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        for b in batches:
            yield b.filter(pa.array(_may_pass(b.column(key), bits) == keep))

    return arrow_map(df, test)


def prefix_length(n: np.ndarray, percent: int) -> np.ndarray:
    """Prefix of a set of size n: two sets at the threshold share a token in their prefixes."""
    return np.where(n > 0, n - -(-percent * n // 100) + 1, 0)


def signatures(docs: DataFrame, width: int, percent: int, order: np.ndarray) -> DataFrame:
    """Per row of (doc_id, mark, text): doc_id, mark, n, print (fingerprint of the shingle set, equal for a class) and its first 64 bits as key, prefix shingles and bitmap (a power of two of bits, over four times n)."""
    shared = docs.sparkSession.sparkContext.broadcast(order)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        logs = shared.value
        mask = np.uint64(len(logs) - 1)
        for part, value, off in _slices(batches, width):
            n = np.diff(off)
            owner = np.repeat(np.arange(len(n)), n)
            rare = np.lexsort((value, logs[(value & mask).astype(np.int64)], owner))
            place = np.arange(len(value)) - off[:-1][owner]
            keep = place < prefix_length(n, percent)[owner]
            prefix = value[rare][keep].view(np.int64)
            ends = np.concatenate([[0], np.cumsum(np.bincount(owner[keep], minlength=len(n)))])
            rows = [value[a:b] for a, b in zip(off[:-1], off[1:])]
            prints = [_print(r.tobytes()) for r in rows]
            maps = [bitmap(r) for r in rows]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id"), part.column("mark"), pa.array(n, pa.int64()), pa.array(prints, pa.binary()), pa.array([int.from_bytes(p[:8], "little", signed=True) for p in prints], pa.int64()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(prefix, pa.int64())), pa.array(maps, pa.binary())],
                ["doc_id", "mark", "n", "print", "key", "prefix", "bits"],
            )

    return arrow_map(docs.select("doc_id", "mark", "text"), sign, "doc_id long, mark long, n long, print binary, key long, prefix array<long>, bits binary")


def _print(tokens: bytes) -> bytes:
    return xxhash.xxh3_128_digest(tokens)


def bitmap(tokens: np.ndarray) -> bytes:
    size = 1 << max(6, int(4 * len(tokens)).bit_length())
    bits = np.zeros(size, bool)
    bits[(tokens >> np.uint64(20) & np.uint64(size - 1)).astype(np.int64)] = True
    return np.packbits(bits, bitorder="little").tobytes()


def _fold(bits: np.ndarray, words: int) -> np.ndarray:
    """Bitmaps of a smaller power of two: the OR of their halves."""
    while bits.shape[-1] > words:
        half = bits.shape[-1] // 2
        bits = bits[..., :half] | bits[..., half:]
    return bits


class SignatureTree:
    """Members sorted by size, leaves of LEAF members, inner nodes of FANOUT nodes.

    Level 0 is the members. Every node has the OR of the bitmaps, the range of
    sizes, the largest number of tokens that share bits inside one member, and
    the label (-1 if its members have several).
    """

    def __init__(self, n: np.ndarray, bits: np.ndarray, label: np.ndarray):
        spare = n - np.bitwise_count(bits).sum(axis=1).astype(np.int64)
        self.levels = [(bits, n, n, spare, label)]
        fan = LEAF
        while len(self.levels[-1][1]) > 1:
            b, lo, hi, sp, la = self.levels[-1]
            at = np.arange(0, len(lo), fan)
            low, high = np.minimum.reduceat(la, at), np.maximum.reduceat(la, at)
            self.levels.append((np.bitwise_or.reduceat(b, at, axis=0), np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at), np.maximum.reduceat(sp, at), np.where((low == high) & (low >= 0), low, -1)))
            fan = FANOUT

    def fan(self, level: int) -> int:
        return LEAF if level == 1 else FANOUT


def tree_join(left: SignatureTree, right: SignatureTree, percent: int, same: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Member pairs (i of left, j of right; i < j if the trees are the same) that the largest possible overlap leaves, and their largest possible similarity."""
    level = max(len(left.levels), len(right.levels)) - 1
    a, b = np.zeros(1, np.int64), np.zeros(1, np.int64)
    while True:
        lv, rv = min(level, len(left.levels) - 1), min(level, len(right.levels) - 1)
        keep, bounds = [], []
        for at in range(0, len(a), 1 << 14):
            x, y = a[at : at + (1 << 14)], b[at : at + (1 << 14)]
            xb, xlo, xhi, xs, xl = (v[x] for v in left.levels[lv])
            yb, ylo, yhi, ys, yl = (v[y] for v in right.levels[rv])
            ok = (100 * yhi >= percent * xlo) & (100 * xhi >= percent * ylo) & ((xl < 0) | (xl != yl))
            most = np.zeros(len(x), np.int64)
            most[ok] = np.bitwise_count(xb[ok] & yb[ok]).sum(axis=1) + np.minimum(xs[ok], ys[ok])
            most = np.minimum(most, np.minimum(xhi, yhi))
            keep.append(ok & ((100 + percent) * most >= percent * (xlo + ylo)))
            bounds.append(most / np.maximum(1, xlo + ylo - most))
        keep = np.concatenate(keep) if keep else np.zeros(0, bool)
        a, b = a[keep], b[keep]
        if level == 0:
            bound = np.concatenate(bounds)[keep] if bounds else np.zeros(0)
            return (a[a < b], b[a < b], bound[a < b]) if same else (a, b, bound)
        a, b = _children(a, left, lv, level, b, right, rv)
        if same:
            a, b = a[a <= b], b[a <= b]
        level -= 1


def _children(a, left, lv, level, b, right, rv):
    """All pairs of children; a tree that is less high waits at its root."""
    fa = left.fan(lv) if lv == level else 1
    fb = right.fan(rv) if rv == level else 1
    x = np.repeat(a[:, None] * fa + np.arange(fa), fb, axis=1).ravel()
    y = np.tile(b[:, None] * fb + np.arange(fb), (1, fa)).ravel()
    na = len(left.levels[lv - 1][1]) if lv == level else len(left.levels[lv][1])
    nb = len(right.levels[rv - 1][1]) if rv == level else len(right.levels[rv][1])
    ok = (x < na) & (y < nb)
    return x[ok], y[ok]


def _matrix(bits: list) -> np.ndarray:
    """Bitmaps of different powers of two as rows of 64-bit words at the smallest size."""
    words = min(map(len, bits)) // 8
    return np.stack([_fold(np.frombuffer(x, "<u8"), words) for x in bits])


def _candidates(percent: int, most: int | None):
    """Candidate pairs of all groups in a partition that is sorted by (token, base, i, j)."""

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            table = pa.Table.from_batches([batch] if held is None else [*held.to_batches(), batch]).combine_chunks()
            key = np.stack([table.column(c).to_numpy() for c in ("token", "base", "i", "j")])
            new = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1
            if len(new):
                yield _group_pairs(table.slice(0, new[-1]), np.concatenate([[0], new]), percent, most)
            held = table.slice(new[-1] if len(new) else 0)
        if held is not None and held.num_rows:
            yield _group_pairs(held.combine_chunks(), np.array([0, held.num_rows]), percent, most)

    return join


def _group_pairs(table: pa.Table, edges: np.ndarray, percent: int, most: int | None) -> pa.RecordBatch:
    """Pairs of the groups between ``edges``, by their trees, and the tokens of groups that have more pairs than these."""
    n, label, side, i, j = (table.column(c).to_numpy() for c in ("n", "label", "side", "i", "j"))
    bits = [x.as_buffer() for x in table.column("bits")]
    us, vs, cut = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], []
    for g in range(len(edges) - 1):
        rows = np.arange(edges[g], edges[g + 1])
        m = _matrix([bits[r] for r in rows.tolist()])
        trees = []
        for s in (0, 1):
            at = np.flatnonzero(side[rows] == s)
            at = at[np.argsort(n[rows[at]], kind="stable")]
            if len(at):
                trees.append((rows[at], SignatureTree(n[rows[at]], m[at], label[rows[at]])))
        if i[rows[0]] == j[rows[0]]:
            x, y, bound = tree_join(trees[0][1], trees[0][1], percent, True)
            x, y = trees[0][0][x], trees[0][0][y]
        elif len(trees) == 2:
            x, y, bound = tree_join(trees[0][1], trees[1][1], percent, False)
            x, y = trees[0][0][x], trees[1][0][y]
        else:
            continue
        if most is not None and len(x):
            found = len(x)
            x, y = _few(x, y, bound, label, most)
            if len(x) < found:
                cut.append(rows[0])
        us.append(x)
        vs.append(y)
    # groups share many pairs
    node = table.column("node").to_numpy()
    u, v = (node[np.concatenate(x)] for x in (us, vs))
    u, v = np.unique(np.stack([np.minimum(u, v), np.maximum(u, v)]), axis=1)
    more = np.unique(table.column("token").to_numpy()[np.array(cut, np.int64)])
    pairs, tokens = pa.nulls(len(u), pa.int64()), pa.nulls(len(more), pa.int64())
    columns = [pa.concat_arrays([pa.array(u), tokens]), pa.concat_arrays([pa.array(v), tokens]), pa.concat_arrays([pairs, pa.array(more)])]
    return pa.RecordBatch.from_arrays(columns, ["u", "v", "again"])


def _few(x: np.ndarray, y: np.ndarray, bound: np.ndarray, label: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """The ``most`` pairs of the highest bounds for every label: no more of them than there are members, whatever the group."""
    own = np.concatenate([label[x], label[y]])
    at = np.tile(np.arange(len(x)), 2)
    order = np.lexsort((-np.tile(bound, 2), own))
    new = np.ones(len(order), bool)
    new[1:] = own[order][1:] != own[order][:-1]
    first = np.flatnonzero(new)
    place = np.arange(len(order)) - np.repeat(first, np.diff(np.append(first, len(order))))
    keep = np.unique(at[order[place < most]])
    return x[keep], y[keep]


def _side_by_side(percent: int):
    """Pairs of all small groups (a single leaf each) of a partition sorted by token: other labels, near sizes and enough shingles left from the shared one on."""

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            table = pa.Table.from_batches([batch] if held is None else [*held.to_batches(), batch]).combine_chunks()
            token = table.column("token").to_numpy()
            last = int(np.searchsorted(token, token[-1]))
            held = table.slice(last)
            yield pairs(table.slice(0, last))
        if held is not None:
            yield pairs(held)

    def pairs(table: pa.Table) -> pa.RecordBatch:
        token, node, n, label, at = (table.column(c).to_numpy() for c in ("token", "node", "n", "label", "at"))
        n = n.astype(np.int64)
        left = n - at  # shingles from this one on, in the order of all: the first that two sets share bounds their overlap
        us, vs = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for d in range(1, min(SMALL, len(token))):
            ok = (token[d:] == token[:-d]) & (label[d:] != label[:-d]) & (100 * n[:-d] >= percent * n[d:]) & (100 * n[d:] >= percent * n[:-d])
            ok &= (100 + percent) * np.minimum(left[:-d], left[d:]) >= percent * (n[:-d] + n[d:])
            us.append(node[:-d][ok])
            vs.append(node[d:][ok])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(us)), pa.array(np.concatenate(vs))], ["u", "v"])

    return join


def _sized(df: DataFrame) -> DataFrame:
    """A stored table of narrow rows, to be broadcast if it is counted to be small."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def _labels(known: DataFrame | None, links: DataFrame) -> DataFrame:
    """(node, label) after more links; what is known stands as a star around each label, so few rounds follow."""
    if known is not None:
        links = links.union(known.where("node <> label").select(F.col("node").alias("u"), F.col("label").alias("v")))
    return materialise(components(links).withColumnRenamed("component", "label"), "labels")


def _best(pairs: DataFrame, by: list[str], most: int = 2) -> DataFrame:
    """The ``most`` pairs with the highest count c for each value of ``by``; later steps look at all others."""
    w = Window.partitionBy(*by).orderBy(F.desc("c"), "v", "u")
    top = pairs.withColumn("_k", F.row_number().over(w)).where(F.col("_k") <= most)
    return top.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def possible(pairs: DataFrame, single: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose largest possible overlap by bitmaps reaches the threshold."""
    side = lambda c, k: single.select(F.col("node").alias(c), F.col("n").alias(f"n{k}"), F.col("bits").alias(f"b{k}"))

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n1, n2 = b.column("n1").to_numpy(), b.column("n2").to_numpy()
            most = np.empty(b.num_rows, np.int64)
            for k, (x, y) in enumerate(zip(b.column("b1"), b.column("b2"))):
                m = _matrix([x.as_buffer(), y.as_buffer()])
                spare = np.array([n1[k], n2[k]]) - np.bitwise_count(m).sum(axis=1).astype(np.int64)
                most[k] = int(np.bitwise_count(m[0] & m[1]).sum()) + spare.min()
            ok = pa.array((100 + percent) * most >= percent * (n1 + n2))
            yield pa.RecordBatch.from_arrays([b.column("u").filter(ok), b.column("v").filter(ok)], ["u", "v"])

    other = side("v", 2).join(_sized(pairs.select("v").distinct()), "v", "left_semi")
    both = side("u", 1).join(_sized(pairs), "u").join(other, "v")
    return arrow_map(both.select("u", "v", "n1", "n2", "b1", "b2"), test, "u long, v long")


def verified(pairs: DataFrame, docs: DataFrame, classes: DataFrame, width: int, percent: int) -> DataFrame:
    """The pairs (u, v) of classes whose whole shingle sets reach the threshold; only texts of these classes are shuffled."""
    nodes = materialise(pairs.select(F.explode(F.array("u", "v")).alias("node")).distinct(), "nodes")
    wanted = materialise(classes.select("node", "print", "id").join(_sized(nodes), "node"), "wanted")
    bits = docs.sparkSession.sparkContext.broadcast(id_filter(wanted.select("id")))

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, value, off in _slices((b.filter(pa.array(_may_pass(b.column("doc_id"), bits.value))) for b in batches), width):
            data = [value[a:b].tobytes() for a, b in zip(off[:-1], off[1:])]
            yield pa.RecordBatch.from_arrays([pa.array(map(_print, data), pa.binary()), pa.array(data, pa.binary())], ["print", "tokens"])

    # rows that the filter lets through needlessly find no partner by their fingerprint, or repeat a set, and so a pair
    held = arrow_map(docs.select("doc_id", "text"), sets, "print binary, tokens binary").join(_sized(wanted.select("print", "node")), "print").select("node", "tokens")
    held = materialise(held, "sets")
    both = held.select(F.col("node").alias("u"), F.col("tokens").alias("_a")).join(_sized(pairs), "u").join(held.select(F.col("node").alias("v"), F.col("tokens").alias("_b")), "v")

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = np.zeros(batch.num_rows, bool)
            for k, (a, b) in enumerate(zip(batch.column("_a"), batch.column("_b"))):
                x, y = np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)
                at = np.searchsorted(x, y)
                shared = int((x[np.minimum(at, len(x) - 1)] == y).sum())
                ok[k] = 100 * shared >= percent * (len(x) + len(y) - shared)
            yield pa.RecordBatch.from_arrays([batch.column("u").filter(pa.array(ok)), batch.column("v").filter(pa.array(ok))], ["u", "v"])

    return arrow_map(both.select("u", "v", "_a", "_b"), test, "u long, v long").distinct()


def _classes(rows: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Classes (print, node, id, size) of equal shingle sets, one row of signatures for each: (node, n, prefix, bits), and the rows without signatures.

    node is the smallest doc_id of the class, or 64 bits of its fingerprint if
    doc_ids are null or shared by different sets. Rows that have no equal are
    taken as they are; only rows that may have one are joined.
    """
    full = rows.where("n > 0")
    found = full.groupBy("print", "key").agg(F.min("doc_id").alias("id"), F.count(F.lit(1)).alias("size"))
    found = materialise(found, "classes")
    clash = found.groupBy("id").count().where("count > 1 OR id IS NULL").limit(1).count()
    node = F.col("key") if clash else F.col("id")
    found = found.withColumn("node", node)
    copies = found.where("size > 1")
    bits = id_filter(copies.select("key"))
    lone = passing(full, "key", bits, keep=False).select((F.col("key") if clash else F.col("doc_id")).alias("node"), "n", "prefix", "bits")
    same = (F.col("print") == F.col("_print")) & F.col("doc_id").eqNullSafe(F.col("id"))
    rest = passing(full, "key", bits).join(found.select(F.col("print").alias("_print"), "id", "node"), same)
    single = materialise(lone.union(rest.select("node", "n", "prefix", "bits").dropDuplicates(["node"])), "single")
    slim = materialise(rows.select("doc_id", "mark", "n", "print"), "rows")
    discard(rows)
    return found, single, slim


def _group_candidates(open_: DataFrame, bits: DataFrame, percent: int, block: int, most: int | None = None, small: bool = True) -> tuple[DataFrame, DataFrame]:
    """Pairs (u, v) of other labels in the groups of (token, node, n, label, members) that the largest possible overlap leaves: small groups side by side (if asked for), the others by trees (at most ``most`` pairs of a label in a traversal, if given). Besides, the tokens of groups of which ``most`` held pairs back."""
    few = None
    if small:
        few = arrow_map(open_.where(F.col("members") <= SMALL).repartition("token").sortWithinPartitions("token"), _side_by_side(percent), "u long, v long")
        few = few.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
        few = possible(materialise(few, "few"), bits, percent)
    open_ = open_.where(F.col("members") > SMALL)
    # only sizes within the threshold meet: a size class meets itself and the next one
    size_class = F.floor(F.log(F.col("n")) / F.log(F.lit(100.0 / percent)) + 1e-9).cast("int")
    open_ = open_.select("token", "node", "n", "label", size_class.alias("home"))
    counts = open_.groupBy("token", "home").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    above = counts.select("token", (F.col("home") - 1).alias("home"), F.col("blocks").alias("upper"))
    below = counts.select("token", (F.col("home") + 1).alias("home"), F.col("blocks").alias("lower"))
    cuts = counts.join(above, ["token", "home"], "left").join(below, ["token", "home"], "left")
    dealt = open_.join(cuts, ["token", "home"]).withColumn("mine", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    cell = "named_struct('base', {base}, 'i', {i}, 'j', {j}, 'side', {side})"
    within = f"transform(sequence(0, blocks - 1), k -> {cell.format(base='home', i='least(mine, k)', j='greatest(mine, k)', side='IF(mine <= k, 0, 1)')})"
    up = f"transform(sequence(0, coalesce(upper, 1) - 1), k -> {cell.format(base='home', i='mine', j='-1 - k', side='0')})"
    down = f"transform(sequence(0, coalesce(lower, 1) - 1), k -> {cell.format(base='home - 1', i='k', j='-1 - mine', side='1')})"
    cells = dealt.select("token", "node", "n", "label", F.explode(F.expr(f"concat({within}, IF(upper IS NULL, slice({up}, 1, 0), {up}), IF(lower IS NULL, slice({down}, 1, 0), {down}))")).alias("cell"))
    nodes = materialise(open_.select("node").distinct(), "cell-nodes")
    bits = bits.select("node", "bits").join(_sized(nodes), "node", "left_semi")
    cells = cells.select("token", "node", F.col("n").cast("long").alias("n"), "label", "cell.*").join(bits, "node")
    key = ["token", "base", "i", "j"]
    found = materialise(arrow_map(cells.repartition(*key).sortWithinPartitions(*key), _candidates(percent, most), "u long, v long, again long"), "cell-pairs")
    pairs = found.where("again IS NULL").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"))
    again = found.where("again IS NOT NULL").select(F.col("again").alias("token")).distinct()
    return materialise((pairs.union(few) if small else pairs).distinct(), "late-pairs"), materialise(again, "again")


def _slim(docs: DataFrame) -> DataFrame:
    """doc_id, mark (64 bits of the text, null for a null text) and text."""
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.when(text.isNotNull(), F.xxhash64(text)).alias("mark"), text.alias("text"))


def _shared_tokens(single: DataFrame) -> DataFrame:
    """(at, token, node, n, members) of the prefix shingles that several classes have, with their place in the prefix; counts are summed before they are joined back."""
    tokens = single.select(F.posexplode("prefix").alias("at", "token"), "node", F.col("n").cast("int").alias("n"))
    counts = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("members")).where("members > 1")
    return tokens.join(counts, "token")


def _neighbours(shared: DataFrame, percent: int) -> DataFrame:
    """(u, v) of members next to each other in the order of (token, n, node), if their sizes are within the threshold and enough shingles are left from the shared one on.

    The order is cut into ranges of rows, so a token that most classes have lies
    in many tasks; the pairs across cuts are left to later steps.
    """

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            token, node, n, at = (b.column(c).to_numpy() for c in ("token", "node", "n", "at"))
            if held is not None:
                token, node, n, at = (np.concatenate(x) for x in zip(held, (token, node, n, at)))
            held = token[-1:], node[-1:], n[-1:], at[-1:]
            n = n.astype(np.int64)
            left = n - at  # as in _side_by_side
            ok = (token[1:] == token[:-1]) & (100 * n[:-1] >= percent * n[1:])
            ok &= (100 + percent) * np.minimum(left[:-1], left[1:]) >= percent * (n[:-1] + n[1:])
            u, v = node[:-1][ok], node[1:][ok]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v))], ["u", "v"])

    parts = int(shared.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = ["token", "n", "node"]
    return arrow_map(shared.select(*order, "at").repartitionByRange(parts, *order).sortWithinPartitions(*order), pairs, "u long, v long")


def _links(docs: DataFrame, width: int, percent: int, block: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Signature rows, classes, and every pair (u, v) of different classes that reaches the threshold."""
    docs = _slim(docs)
    rows = materialise(signatures(docs, width, percent, frequency_classes(docs, width)), "signatures")
    classes, single, rows = _classes(rows)
    shared = materialise(_shared_tokens(single).withColumn("label", F.col("node")), "shared")
    bits = materialise(passing(single.select("node", "n", "bits"), "node", id_filter(shared.select("node"))), "bitmaps")
    discard(single)
    return rows, classes, materialise(verified(_group_candidates(shared, bits, percent, block)[0], docs, classes, width, percent), "links")


def jaccard_links(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, block: int = BLOCK) -> DataFrame:
    """All links between classes of equal shingle sets: class_id, other_id (smallest doc_ids; null if a class has none), class_size, other_size.

    Every class is a label of its own, so no pair is left out for being in one
    component already; documents of one class are linked too and not listed.
    """
    _, classes, found = _links(docs, width, percent, block)
    side = lambda c, i, n: classes.select(F.col("node").alias(c), F.col("id").alias(i), F.col("size").alias(n))
    both = found.join(side("u", "class_id", "class_size"), "u").join(side("v", "other_id", "other_size"), "v")
    return both.select("class_id", "other_id", "class_size", "other_size")


def link_counts(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, block: int = BLOCK) -> DataFrame:
    """Per row: doc_id and n_links, the number of other rows whose shingle sets reach the threshold with its own."""
    rows, classes, found = _links(docs, width, percent, block)
    size = classes.select(F.col("node").alias("v"), "size")
    near = found.union(found.select("v", "u")).join(size, "v").groupBy("u").agg(F.sum("size").alias("more"))
    total = classes.join(near, F.col("node") == F.col("u"), "left").select(F.col("print").alias("_print"), (F.col("size") - 1 + F.coalesce("more", F.lit(0))).alias("links"))
    out = rows.select("doc_id", "n", "print").join(total, (F.col("print") == F.col("_print")) & (F.col("n") > 0), "left")
    return out.select("doc_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"))


def jaccard_components(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, block: int = BLOCK) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id, class_id (smallest doc_id with the same shingle set), class_size.

    Null, empty and blank texts have no shingles and link with nothing. Every
    row is a document, so rows may share a doc_id; a row with a null doc_id
    takes the ids of its class. An empty table gives no rows; other columns are
    not read.
    """
    rows, known = _components(_slim(docs), width, percent, block)
    lowest = known.groupBy("component").agg(F.min("id").alias("component_id"))
    known = known.join(lowest, "component").select(F.col("print").alias("_print"), F.col("id").alias("class_id"), "component_id", F.col("size").alias("class_size"))
    out = rows.select("doc_id", "n", "print").join(known, (F.col("print") == F.col("_print")) & (F.col("n") > 0), "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("class_size", F.lit(1)).alias("class_size"))


def _components(docs: DataFrame, width: int, percent: int, block: int) -> tuple[DataFrame, DataFrame]:
    """Signature rows of (doc_id, mark, text), and the classes with the component of each."""
    rows = materialise(signatures(docs, width, percent, frequency_classes(docs, width)), "signatures")
    classes, single, rows = _classes(rows)
    shared = materialise(_shared_tokens(single).drop("members"), "shared")
    # signatures of the classes that still have a possible partner
    keep = id_filter(shared.select("node"))
    bits = materialise(passing(single.select("node", "n", "bits"), "node", keep), "bitmaps")
    discard(single)

    # Neighbours by size in the groups first: the two partners of a class, and then the two pairs of two
    # components, that are neighbours in most groups. Most components come out of these few pairs.
    near = _neighbours(shared, percent).groupBy("u", "v").agg(F.count(F.lit(1)).alias("c"))
    near = materialise(near, "neighbours")
    both = near.union(near.select("v", "u", "c"))
    picks = [_best(both, ["u"])]
    label = None
    for turn in range(2):
        if turn:
            few = _sized(label)
            la, lb = (few.select(F.col("node").alias(c), F.col("label").alias(f"l{c}")) for c in ("u", "v"))
            apart = near.join(la, "u", "left").join(lb, "v", "left").withColumn("lu", F.coalesce("lu", "u")).withColumn("lv", F.coalesce("lv", "v")).where("lu <> lv")
            picks.append(_best(apart.select("u", "v", "c", F.least("lu", "lv").alias("lu"), F.greatest("lu", "lv").alias("lv")), ["lu", "lv"]))
        tried = materialise(possible(materialise(picks[turn], "picks"), bits, percent), "pairs")
        found = materialise(verified(tried, docs, classes, width, percent), "links")
        label = _labels(label, found)

    # a few pairs of every label first, which joins most of what belongs together, then all that the bitmaps let through
    open_ = shared
    for turn, most in enumerate((*FEW_PAIRS, None)):
        tagged = materialise(open_.select("at", "token", "node", "n").join(_sized(label), "node", "left").withColumn("label", F.coalesce("label", "node")), "tagged")
        several = tagged.groupBy("token").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("members")).where("lo < hi")
        open_ = materialise(tagged.join(several.select("token", "members"), "token").select("at", "token", "node", "n", "label", "members"), "open")
        pairs, again = _group_candidates(open_, bits, percent, block, most, small=turn == 0)
        label = _labels(label, materialise(verified(pairs, docs, classes, width, percent), "links"))
        # all other groups have been asked for all their pairs
        open_ = open_.where(F.col("members") > SMALL).join(_sized(again), "token", "left_semi")
        if again.isEmpty():
            break

    known = classes.join(_sized(label), "node", "left").withColumn("component", F.coalesce("label", "node")).drop("label")
    return rows, materialise(known, "class-components")


def keep_representatives(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """One row of every group of linked documents: that of the smallest doc_id (null last), of equal ones that of the smallest text hash.

    Rows are told apart by (doc_id, text), not by doc_id: unlike texts under one
    doc_id or under none all stay, while repeated rows are copies of each other.
    Null, empty and blank texts link with nothing and stay. An empty table stays
    empty; other columns are carried along, whatever their names.
    """
    slim = _slim(docs)
    rows, known = _components(slim, width, percent, BLOCK)
    member = rows.where("n > 0").select("doc_id", "mark", "print").join(known.select(F.col("print").alias("_print"), "component"), F.col("print") == F.col("_print"))
    first = member.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.coalesce("doc_id", F.lit(0)).alias("doc"), "mark")).alias("r"))
    none, doc, mark = (fresh(docs, c) for c in ("none", "doc", "mark"))
    first = materialise(first.select(F.col("r.none").alias(none), F.col("r.doc").alias(doc), F.col("r.mark").alias(mark)), "representatives")
    text, key = F.col("text").cast("string"), F.col("doc_id").cast("long")
    wordless = F.coalesce(~text.rlike(r"[^\x20\x09-\x0D]"), F.lit(True))
    keyed = docs.where(~wordless).withColumn(none, key.isNull()).withColumn(doc, F.coalesce(key, F.lit(0))).withColumn(mark, F.xxhash64(text))
    kept = keyed.join(first, [none, doc, mark], "left_semi").dropDuplicates([none, doc, mark]).select(*[keyed[c] for c in docs.columns])
    return kept.union(docs.where(wordless))
