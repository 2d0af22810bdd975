"""Prefix sums and aggregation trees over distributed points."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import accumulate

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scratch import materialise


def _ranged(df: DataFrame, order: Sequence[str], parts: int | None) -> DataFrame:
    """Range-partitioned by ``order`` with the partition in _part, and written, so that partitions are fixed."""
    spark = df.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    return materialise(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()), "ranged")


def _offsets(totals: DataFrame, value: str, fanout: int | None) -> DataFrame:
    """Exclusive sums of one value a partition: on the driver (a number a partition), or by a tree of windows with a fanout."""
    spark = totals.sparkSession
    kind = dict(totals.dtypes)[value]
    if fanout is None:
        rows = sorted(map(tuple, totals.select("_part", value).collect()))
        sums = list(accumulate((v for _, v in rows), initial=None)) if rows else []
        data = [(p, s - v) for (p, v), s in zip(rows, sums)]
        return spark.createDataFrame(data, f"_part int, _offset {kind}")
    tree = totals.withColumn("_up", F.floor(F.col("_part") / fanout))
    above = tree.groupBy("_up").agg(F.sum(value).cast(kind).alias("_sum"))
    before = Window.orderBy("_up").rowsBetween(Window.unboundedPreceding, -1)
    inside = Window.partitionBy("_up").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    above = above.select("_up", F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_base"))
    placed = tree.join(above, "_up").withColumn("_offset", F.col("_base") + F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return placed.select("_part", F.col("_offset").cast(kind))


def prefix_sum(df: DataFrame, order: Sequence[str], value: Column, name: str = "psum", by: Sequence[str] = (), inclusive: bool = True, parts: int | None = None, fanout: int | None = None) -> DataFrame:
    """Running sum of ``value`` along ``order``, which must be a total order.

    Without ``by``: range partitions are summed, the sums of the partitions
    before are added to a window inside each; no row set meets in one task.
    ``fanout`` adds the partition sums by a two-level tree instead of on the
    driver. With ``by``: one window a group.
    """
    frame = (Window.unboundedPreceding, Window.currentRow if inclusive else -1)
    if by:
        w = Window.partitionBy(*by).orderBy(*order).rowsBetween(*frame)
        return df.withColumn(name, F.coalesce(F.sum(value).over(w), F.lit(0)))
    valued = df.withColumn("_value", value)
    kind = {"int": "long", "smallint": "long", "tinyint": "long", "bigint": "long"}.get(dict(valued.dtypes)["_value"], "double")
    fixed = _ranged(valued.withColumn("_value", F.col("_value").cast(kind)), order, parts)
    totals = fixed.groupBy("_part").agg(F.sum("_value").cast(kind).alias("_total"))
    offsets = _offsets(totals, "_total", fanout)
    w = Window.partitionBy("_part").orderBy(*order).rowsBetween(*frame)
    summed = fixed.join(F.broadcast(offsets), "_part").withColumn(name, (F.coalesce(F.sum("_value").over(w), F.lit(0)) + F.col("_offset")).cast(kind))
    return summed.select(*df.columns, name)


def dense_position(df: DataFrame, order: Sequence[str], name: str, parts: int | None = None) -> DataFrame:
    """0-based position of every row in a total order: its place in its sorted range partition, and the rows of those before.

    The sorted table is moved and written once; the positions are a projection of it.
    """
    spark = df.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = materialise(df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("_place", F.monotonically_increasing_id()), "placed")
    placed = placed.withColumn("_part", F.shiftright("_place", 33).cast("int"))
    offsets = _offsets(placed.groupBy("_part").agg(F.count(F.lit(1)).alias("_total")), "_total", None)
    place = F.col("_place").bitwiseAND(F.lit((1 << 33) - 1))
    return placed.join(F.broadcast(offsets), "_part").select((place + F.col("_offset")).alias(name), *df.columns)


def tree_fold(df: DataFrame, value: Column, how: str, fanout: int = 4) -> DataFrame:
    """sum, max or min through a tree over partitions with the given fanout; one row with ``result``."""
    ops = {"sum": F.sum, "max": F.max, "min": F.min}
    if how not in ops:
        raise ValueError("how is sum, max or min")
    parts = max(1, df.rdd.getNumPartitions())
    level = df.select(F.spark_partition_id().alias("_node"), value.alias("_v")).groupBy("_node").agg(ops[how]("_v").alias("_v"))
    while parts > 1:
        level = level.groupBy(F.floor(F.col("_node") / fanout).alias("_node")).agg(ops[how]("_v").alias("_v"))
        parts = -(-parts // fanout)
    return level.groupBy().agg(ops[how]("_v").alias("result"))
