"""Helpers shared by the operators: scratch tables, column picking and distributed ranks."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_scratch: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    Only where neither the session nor its context names one (plain local
    sessions, tests) a folder under /tmp is set.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        found = "file:///tmp/checkpoints/geoindex"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder, removed when the driver ends or by :func:`release`."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _scratch.append((spark, path))
    return path


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as a Parquet table in the shared folder and read it back.

    Cuts the lineage; the rows survive the loss of any executor.
    """
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._table_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the table that :func:`materialise` gave as ``df``; only where all that reads it has been materialised itself."""
    _delete(df.sparkSession, df._table_path)


def _delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def release() -> None:
    """Delete all scratch tables of this driver; their DataFrames are unusable afterwards."""
    while _scratch:
        spark, path = _scratch.pop()
        try:
            _delete(spark, path)
        except Exception:  # the session has ended: nothing can be deleted through it
            return


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, name: str) -> str:
    """A column name like ``name`` that ``df`` does not have, in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def fold_of(doc_id: Column, folds: int) -> Column:
    """crc32 of the id as text modulo ``folds``."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(folds))


def grouped_rank(df: DataFrame, groups: list[str], order: list[str], seed: str, rank: str = "rank", per_bucket: int = 20_000) -> tuple[DataFrame, dict]:
    """0-based rank of each row inside its group, and the size of every group.

    No group is brought into one task: a group is cut by a hash of ``order``
    into buckets of about ``per_bucket`` rows, the bucket counts (a few for each
    shuffle partition, so their number does not follow the data beyond
    rows / per_bucket) are summed up on the driver, and each row adds its
    bucket's start to its place in the bucket. Ranks therefore follow
    (hash, ``order``); ``order`` must tell the rows of a group apart.

    ``df`` is read twice, so pass a materialised one. The number of groups must
    be bounded by the caller (sources, lengths).
    """
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sizes = {tuple(r[:-1]): r[-1] for r in df.groupBy(*groups).count().collect()}
    total = sum(sizes.values())
    target = max(1, min(per_bucket, total // (6 * parts) + 1))
    width = {g: max(1, -(-n // target)) for g, n in sizes.items()}
    fields = ", ".join(f"`{g}` {dict(df.dtypes)[g]}" for g in groups)
    widths = spark.createDataFrame([(*g, w) for g, w in width.items()] or [], f"{fields}, _width long")
    same = [df[g].eqNullSafe(widths[g]) for g in groups]
    hashed = F.xxhash64(F.lit(seed), *[df[c] for c in order])
    put = df.join(F.broadcast(widths), _all(same)).select(*[df[c] for c in df.columns], hashed.alias("_hash"), F.pmod(F.shiftrightunsigned(hashed, 16), F.col("_width")).alias("_bucket"))
    keys = [*groups, "_bucket"]
    counts = put.groupBy(*keys).count().collect()
    start, run = [], {}
    for r in sorted(counts, key=lambda r: r["_bucket"]):
        g = tuple(r[: len(groups)])
        start.append((*g, r["_bucket"], run.get(g, 0)))
        run[g] = run.get(g, 0) + r["count"]
    starts = spark.createDataFrame(start or [], f"{fields}, _bucket long, _start long")
    from pyspark.sql import Window

    local = F.row_number().over(Window.partitionBy(*keys).orderBy("_hash", *order)) - 1
    placed = put.withColumn("_local", local)
    same = [placed[k].eqNullSafe(starts[k]) for k in keys]
    out = placed.join(F.broadcast(starts), _all(same)).select(*[placed[c] for c in df.columns], (placed["_local"] + starts["_start"]).cast("long").alias(rank))
    return out, sizes


def _all(conditions: list[Column]) -> Column:
    out = conditions[0]
    for c in conditions[1:]:
        out = out & c
    return out
