"""SQL surface: Arrow UDFs and table functions over registered indexes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.layered import canonical_nodes as _canonical
from ..operators.trees import id_hash, nearest


def register_index(spark: SparkSession, name: str, index) -> None:
    """Make an index known to SQL: ``geo_descend(name, lo0, hi0, lo1, hi1)``, ``geo_nn(name, q0, q1, eps)`` and the UDFs.

    The tree travels with the functions, so register again after adding an index.
    """
    known = spark.__dict__.setdefault("_geoindex_known", {})
    first, last = index.spans
    known[name] = (index.tree, first, last, index.reps, index.rep_ids)
    shared = dict(known)

    @udtf(returnType="block_id int, inside boolean")
    class Descend:
        """Blocks that a rectangle of a two-dimensional index must read."""

        def eval(self, index: str, lo0: float, hi0: float, lo1: float, hi1: float):
            tree, first, last, _, _ = shared[index]
            got = tree.report(np.array([[lo0, lo1, hi0, hi1]], float))
            for node, inside in zip(got["node"].tolist(), got["inside"].tolist()):
                for block in range(int(first[node]), int(last[node])):
                    yield block, bool(inside)

    @udtf(returnType="pid long, d2 double, final boolean, block_id int")
    class Near:
        """Best representative for a query point, and the blocks still to search (pid null)."""

        def eval(self, index: str, q0: float, q1: float, eps: float):
            tree, first, _, reps, ids = shared[index]
            got = nearest(tree, reps, ids, np.array([[q0, q1]], float), eps)
            yield int(got["best_id"][0]), float(got["best"][0]), len(got["leaf_node"]) == 0, None
            for node in got["leaf_node"].tolist():
                yield None, None, False, int(first[node])

    @udtf(returnType="node long, is_end boolean")
    class Canonical:
        """Canonical nodes and end leaves of a leaf range in an implicit tree."""

        def eval(self, first_leaf: int, last_leaf: int, depth: int):
            inner, ends = _canonical(first_leaf, last_leaf, depth)
            for node in inner:
                yield node, False
            for node in ends:
                yield node, True

    @pandas_udf("int")
    def cell_id(index: pd.Series, pid: pd.Series, x0: pd.Series, x1: pd.Series) -> pd.Series:
        out = np.full(len(index), -1, np.int32)
        for name in index.unique():
            rows = np.flatnonzero((index == name).to_numpy())
            tree, first, _, _, _ = shared[name]
            x = np.stack([x0.to_numpy(float)[rows], x1.to_numpy(float)[rows]], axis=1)
            out[rows] = first[tree.assign(x, id_hash(pid.to_numpy()[rows]))]
        return pd.Series(out)

    spark.udtf.register("geo_descend", Descend)
    spark.udtf.register("geo_nn", Near)
    spark.udtf.register("canonical_nodes", Canonical)
    spark.udf.register("cell_id", cell_id)


@pandas_udf("double")
def median_cut(values: pd.Series) -> float:
    """Lower median of a group: the cut of one kd level as a grouped aggregate."""
    v = np.sort(values.to_numpy(float))
    return float(v[(len(v) - 1) // 2]) if len(v) else float("nan")
