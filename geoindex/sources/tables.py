"""Tables, the point sets made from them, and other sources and sinks of points."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.prefix import dense_position


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_points(spark: SparkSession, path: str, format: str, schema: str, coords: Sequence[str], pid: str) -> DataFrame:
    """Points from files of any built-in format (csv, json, orc, parquet) with a given schema."""
    reader = spark.read.format(format).schema(schema)
    if format == "csv":
        reader = reader.option("header", True)
    return project_points(reader.load(path), [F.col(c) for c in coords], F.col(pid))


def points_from_rows(spark: SparkSession, rows: Sequence[Sequence[float]], d: int) -> DataFrame:
    """In-memory points: pid is the place in ``rows``; None stays null."""
    data = [(k, *(None if v is None else float(v) for v in r)) for k, r in enumerate(rows)]
    return spark.createDataFrame(data, "pid long, " + ", ".join(f"x{k} double" for k in range(d)))


def day(ts: str) -> Column:
    return F.unix_date(F.to_date(F.col(ts))).cast("double")


def micros(ts: str) -> Column:
    """Microseconds of a timestamp without zone since 1970, free of the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', CAST({ts} AS TIMESTAMP_NTZ))").cast("double")


def project_points(df: DataFrame, coords: Sequence[Column], pid: Column, payload: Sequence[str] = ()) -> DataFrame:
    """(pid, x0, x1, ..., payload): coordinates become doubles, and -0.0 becomes 0.0."""
    xs = [(c.cast("double") + 0.0).alias(f"x{k}") for k, c in enumerate(coords)]
    return df.select(pid.cast("long").alias("pid"), *xs, *payload)


#: payload of lineitem points: enough to tell rows apart in results
LINEITEM = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


#: the point sets of lineitem
OF_LINEITEM = ("PS1", "PS2", "PS3", "PS4", "PS9")


def numbered_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem has no key: pid is the position in the order of all columns. The rows are stored, so all its point sets can share them."""
    df = load_table(spark, sf_dir, "lineitem").select(*LINEITEM)
    return dense_position(df, list(LINEITEM), "pid")


def point_set(spark: SparkSession, sf_dir: str, name: str, lineitem: DataFrame | None = None) -> DataFrame:
    """The named point sets on the given tables; ``lineitem`` is the numbered table, if there is one already."""
    t = lambda x: load_table(spark, sf_dir, x)
    if name in OF_LINEITEM:
        df = numbered_lineitem(spark, sf_dir) if lineitem is None else lineitem
        price, qty, ship = F.col("l_extendedprice"), F.col("l_quantity"), day("l_shipdate")
        coords = {"PS1": [price, ship], "PS2": [qty, price], "PS3": [qty, price, ship], "PS4": [F.col("l_discount"), F.col("l_tax")], "PS9": [price]}[name]
        return project_points(df, coords, F.col("pid"), LINEITEM[:4])
    if name == "PS5":
        return project_points(t("orders"), [F.col("o_totalprice"), day("o_orderdate")], F.col("o_orderkey"))
    if name == "PS6":
        return project_points(t("events"), [micros("ts"), F.col("value")], F.col("event_id"))
    if name.startswith("PS7-"):
        d = int(name[4:])
        return project_points(t("embeddings"), [F.element_at("embedding", k + 1) for k in range(d)], F.col("vec_id"))
    if name == "PS8":
        return project_points(t("part"), [F.col("p_size"), F.col("p_retailprice")], F.col("p_partkey"))
    if name == "PS10":
        lines = F.size(F.split(F.coalesce("text", F.lit("")), "\n"))
        return project_points(t("documents"), [F.col("n_chars"), lines], F.col("doc_id"), ("lang",))
    if name == "PS11":
        return project_points(t("customer"), [F.col("c_acctbal"), F.col("c_nationkey")], F.col("c_custkey"))
    if name == "PS11s":
        return project_points(t("supplier"), [F.col("s_acctbal"), F.col("s_nationkey")], F.col("s_suppkey"))
    raise ValueError(f"no point set {name}")


def write_points(df: DataFrame, path: str, format: str = "parquet", cluster: str | None = None, box: Sequence[tuple[float, float]] = (), bits: int = 16) -> None:
    """Sink: files in any built-in format (or noop), as they are, range-partitioned by x0, or in Morton order."""
    from ..functions.geometry import morton_code

    if cluster == "range":
        df = df.repartitionByRange("x0").sortWithinPartitions("x0")
    elif cluster == "morton":
        xs = [F.col(f"x{k}") for k in range(len(box))]
        df = df.withColumn("_code", morton_code(xs, box, bits)).repartitionByRange("_code").sortWithinPartitions("_code").drop("_code")
    elif cluster:
        raise ValueError("cluster is None, range or morton")
    writer = df.write.mode("overwrite").format(format)
    writer.save() if format == "noop" else writer.save(path)
