"""Distributed operators on small inputs, and every registered query against DuckDB."""

import os

import duckdb
import numpy as np
import pytest
from conftest import SF
from pyspark.sql import functions as F

from geoindex import registry
from geoindex.model import MachineModel
from geoindex.operators import prefix, sampling
from geoindex.plans import index as I
from geoindex.plans import query as Q
from geoindex.plans.scratch import scratch_path
from geoindex.sources.tables import points_from_rows

RNG = np.random.default_rng(2)
ROWS = [tuple(r) for r in RNG.random((300, 2)).tolist()] + [(None, 0.5), (float("nan"), 0.1)]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in os.listdir(SF):
        con.execute(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{name}'")
    return con


def _plain(v):
    return "~" if v is None else f"{v + 0.0:.9g}" if isinstance(v, float) else f"{float(v):.9g}" if type(v).__name__ == "Decimal" else str(v)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_sql(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(map(_plain, r)) for r in df.select(*cols).collect())
    cursor = duck.execute(registry.oracle_sql()[name])
    at = [[c[0] for c in cursor.description].index(c) for c in cols]
    assert got == sorted(tuple(_plain(r[k]) for k in at) for r in cursor.fetchall())


@pytest.mark.parametrize("parts", [1, 4, 13])
def test_prefix_sum_any_partitioning(spark, parts):
    rows = [(k, (k * 37) % 11 - 5) for k in range(100)]
    df = spark.createDataFrame(rows, "k long, v long").repartition(5)
    got = {r["k"]: r["psum"] for r in prefix.prefix_sum(df, ["k"], F.col("v"), parts=parts).collect()}
    assert got == dict(zip(range(100), np.cumsum([v for _, v in rows]).tolist()))


def test_partition_case_of_four_machines(spark):
    assert sampling.machine_shares({0: 8, 1: 8}, 4) == {0: (0, 2), 1: (2, 2)}
    assert sampling.machine_shares({0: 12, 1: 4}, 4) == {0: (0, 3), 1: (3, 1)}
    assert sampling.machine_shares({0: 12, 1: 4}, 4, "equal") == {0: (0, 2), 1: (2, 2)}
    df = spark.range(16).select(F.col("id").alias("pid"), (F.col("id") % 2).alias("cell"))
    loads = {r["part_id"]: r["count"] for r in sampling.partition_by_cells(df, 4).groupBy("part_id").count().collect()}
    assert loads == {0: 4, 1: 4, 2: 4, 3: 4}
    assert sampling.PartitionGuard(10, 4, 50).check({0: 90, 1: 1})


@pytest.mark.parametrize("kind", ["kd", "nested_box"])
def test_index_round_trip_append_and_nulls(spark, kind):
    df = points_from_rows(spark, ROWS, 2)
    ix = I.build_index(df, kind, 2, machines=8)
    assert ix.points.where("block_id = -1").count() == 2 and ix.points.count() == 302
    q = Q.box_queries(spark, [(1, [(0.2, 0.6), (0.1, 0.5)])], 2)
    want = {k for k, (a, b) in enumerate(ROWS) if a is not None and 0.2 <= a <= 0.6 and 0.1 <= b <= 0.5}
    assert {r["pid"] for r in Q.report(ix, q).collect()} == want
    path = scratch_path(spark, "stored")
    ix.save(path)
    back = I.open_index(spark, path)
    assert {r["pid"] for r in Q.report(back, q).collect()} == want
    more = back.append(spark.createDataFrame([(1000, 0.3, 0.3), (1001, 0.9, 0.9)], "pid long, x0 double, x1 double"), capacity=60)
    assert {r["pid"] for r in Q.report(more, q).collect()} == want | {1000}
    assert {r["measure"] for r in I.describe_index(back).collect()} >= {"height", "blocks"}


@pytest.mark.parametrize("rows", [[], [(1.0, 2.0)], [(1.0, 2.0)] * 20])
def test_tiny_inputs(spark, rows):
    df = points_from_rows(spark, rows, 2)
    q = Q.box_queries(spark, [(1, [(0, 3), (0, 3)])], 2)
    for kind in ("kd", "nested_box"):
        ix = I.build_index(df, kind, 2, machines=4)
        assert Q.report(ix, q).count() == len(rows)
    found = Q.nn_search(I.build_index(df, "nested_box", 2, machines=4), Q.nn_queries(spark, [(1, (0.0, 0.0))])).collect()
    assert [r["pid"] for r in found] == ([0] if rows else [])


def test_recursion_in_the_strict_profile(spark):
    df = points_from_rows(spark, ROWS[:300], 2)
    ix = I.build_index(df, "kd", 2, MachineModel(300, 20, "strict"), r=4)
    assert ix.meta["levels"] >= 2 and max(ix.tree.count[k] for k in ix.blocks) <= 15 and ix.meta["leaf_ratio"] <= 2


def test_reversed_bounds(spark):
    with pytest.raises(ValueError):
        Q.box_queries(spark, [(1, [(3, 1), (0, 1)])], 2)


def test_knn_less_points_than_k(spark):
    ix = I.build_index(points_from_rows(spark, [(0.0, 0.0), (1.0, 1.0)], 2), "nested_box", 2, machines=2)
    assert [(r["rank"], r["pid"]) for r in Q.knn(ix, Q.nn_queries(spark, [(7, (0.9, 0.9))]), 5).orderBy("rank").collect()] == [(1, 1), (2, 0)]


def test_data_source_prunes(spark):
    from geoindex.sources.datasource import IndexReader, register

    path = scratch_path(spark, "relation")
    I.build_index(points_from_rows(spark, ROWS[:300], 2), "kd", 2, machines=32).save(path)
    register(spark)
    df = spark.read.format("geoindex").option("path", path).load()
    want = sum(0.2 <= a <= 0.3 and b >= 0.5 for a, b in ROWS[:300])
    assert df.where("x0 >= 0.2 AND x0 <= 0.3 AND x1 >= 0.5").count() == want
    reader = IndexReader(path, df.schema)
    every = len(reader.partitions())
    reader.low, reader.high = {0: 0.2}, {0: 0.21}
    assert sum(len(p.blocks) for p in reader.partitions()) < 32 and every >= 1


def test_streams_equal_batches(spark, tmp_path):
    from geoindex.streaming.logmethod import block_sizes, carry
    from geoindex.streaming.queries import StreamSample, answer_stream
    from geoindex.streaming.windows import first_by_id, tumbling_counts

    events = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "value")
    src = str(tmp_path / "events")
    events.coalesce(2).write.parquet(src)
    stream = spark.readStream.schema(events.schema).parquet(src)
    q = tumbling_counts(stream, "1 day", 50, 100).writeStream.outputMode("complete").format("memory").queryName("tumble").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert sorted(spark.table("tumble").collect()) == sorted(tumbling_counts(events, "1 day", 50, 100).collect())
    assert first_by_id(events.union(events), "event_id").count() == events.count()
    assert carry([0, 2], 3) == [3] and block_sizes(events, "user_id").agg(F.sum("size")).first()[0] == events.where("user_id IS NOT NULL").count()
    ix = I.build_index(points_from_rows(spark, ROWS[:300], 2), "kd", 2, machines=4)
    boxes = Q.box_queries(spark, [(k, [(0.1 * k, 0.1 * k + 0.2), (0, 1)]) for k in range(6)], 2)
    boxes.write.parquet(str(tmp_path / "boxes"))
    answer_stream(ix, spark.readStream.schema(boxes.schema).parquet(str(tmp_path / "boxes")), str(tmp_path / "hits"), str(tmp_path / "ck")).awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "hits")).count() == Q.report(ix, boxes).count()
    s = StreamSample(2, 64)
    for part in (ROWS[:150], ROWS[150:300]):
        s.add(points_from_rows(spark, part, 2))
    assert len(s.sample) <= 64 and abs(sum(s.sample.column("w").to_pylist()) - 300) < 1e-6


def test_logarithmic_method_answers_from_its_blocks(spark, tmp_path):
    from geoindex.plans.workloads import QUERIES, W
    from geoindex.sources.tables import point_set
    from geoindex.streaming import logmethod as L

    rng = np.random.default_rng(4)
    x, blocks, at = np.round(rng.random((1000, 2)), 2), {}, 0
    for n in (1, 1, 5, 93, 400, 500):
        L.insert(blocks, np.arange(at, at + n), x[at : at + n])
        at += n
        assert sorted(blocks) == L.carry([], at) and all(len(b.pid) == 1 << k for k, b in blocks.items())
        for q in rng.random((20, 2)):
            want = np.flatnonzero(((x[:at] >= q - 0.1) & (x[:at] <= q + 0.1)).all(axis=1))
            assert sorted(L.ask_within(blocks, q - 0.1, q + 0.1)) == want.tolist()
            d2 = ((x[:at] - q) ** 2).sum(axis=1)
            assert L.ask_nearest(blocks, q) == (d2.min(), np.flatnonzero(d2 == d2.min())[0])

    got = QUERIES["stream_logmethod"](spark, SF).groupBy("user_id").agg(F.sum("size").alias("n"), F.sum("hits").alias("hits")).collect()
    (t0, t1), (v0, v1) = W["W7"][1]
    users = spark.read.parquet(f"{SF}/events.parquet").select(F.col("event_id").alias("pid"), "user_id")
    inside = F.sum(F.expr(f"IF(x0 BETWEEN {t0} AND {t1} AND x1 BETWEEN {v0} AND {v1}, 1, 0)"))
    want = point_set(spark, SF, "PS6").join(users, "pid").groupBy("user_id").agg(F.count(F.lit(1)), inside).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want)) and sum(r["hits"] for r in got) > 0

    schema = "user_id long, pid long, x0 double, x1 double, qid long, lo0 double, hi0 double, lo1 double, hi1 double"
    source = str(tmp_path / "rows")
    for part in (0, 1):
        rows = [(k % 2, k, float(x[k, 0]), float(x[k, 1]), None, None, None, None, None) for k in range(300 * part, 300 * part + 300)]
        rows += [(u, None, None, None, 10 * part + u, 0.2, 0.6, 0.3, 0.9) for u in (0, 1)]
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(source)
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
        try:
            hits = L.stream_answers(spark.readStream.schema(schema).parquet(source), 2)
            hits.writeStream.format("parquet").option("path", str(tmp_path / "hits")).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination(120)
        finally:
            spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    got = {tuple(r) for r in spark.read.parquet(str(tmp_path / "hits")).collect()}
    inside = [k for k in range(600) if 0.2 <= x[k, 0] <= 0.6 and 0.3 <= x[k, 1] <= 0.9]
    assert got == {(k % 2, 10 * part + k % 2, k) for part in (0, 1) for k in inside if k < 300 * part + 300}


def test_crossings_and_costs_are_of_whole_tables(spark):
    from geoindex.operators import measures
    from geoindex.plans import workloads as Wl

    for kind in ("simplex", "kd"):
        ix = Wl.index(spark, SF, "PS5", kind)
        assert ix.meta["n"] == spark.read.parquet(f"{SF}/orders.parquet").count()
        found = measures.crossing_counts(ix)
        assert all((found[a] <= found[b]).all() for a, b in ((16, 4), (4, 1)))
    x, pid = measures.numpy_points(Wl.points(spark, SF, "PS5"), 2)
    ix = I.build_index(Wl.points(spark, SF, "PS5"), "kd", 2, machines=1)
    one = measures.whole_tree("kd", x, pid)
    rng = np.random.default_rng(3)
    rng.normal(size=(40, 2))
    through = x.min(0) + rng.random((40, 2)) * (x.max(0) - x.min(0))
    whole = np.mean([measures.crossings(one, 0, float(p[0])) for p in through])
    assert abs(measures.crossing_counts(ix)[1].mean() / whole - 1) < 0.15
    rows = Wl.cost_table(spark, SF)
    assert {(r["window"], r["method"]) for r in rows} == {(w, m) for w in ("W1", "W2", "W3", "W4") for m in ("scan", "local", "kd", "layered")}
    for w in ("W1", "W2", "W3", "W4"):
        assert len({r["k"] for r in rows if r["window"] == w}) == 1


def _scanned(df):
    """Rows that the scans of the points gave, from the metrics of the plan that ran."""
    df.collect()
    plan, rows = df._jdf.queryExecution().executedPlan(), 0
    stack = [plan]
    while stack:
        node = stack.pop()
        name = node.nodeName()
        if name.startswith("AdaptiveSparkPlan"):
            stack.append(node.executedPlan())
            continue
        if name.startswith("Scan parquet") and node.metrics().contains("numOutputRows"):
            rows += node.metrics().apply("numOutputRows").value()
        if "QueryStage" in name:
            stack.append(node.plan())
        kids = node.children()
        stack += [kids.apply(k) for k in range(kids.size())]
    return rows


def test_queries_read_only_their_blocks(spark, tmp_path):
    from geoindex.plans import query as Q
    from geoindex.plans.index import build_index

    rng = np.random.default_rng(3)
    n = 400_000
    x = rng.random((n, 2))
    df = spark.createDataFrame(__import__("pandas").DataFrame({"pid": np.arange(n), "x0": x[:, 0], "x1": x[:, 1]}))
    ix = build_index(df, "kd", 2, machines=64)
    q = Q.box_queries(spark, [(1, [(0.4, 0.42), (0.4, 0.42)])], 2)
    hits = Q.report(ix, q, ["pid"])
    text = hits._jdf.queryExecution().toString()
    assert "PushedFilters: [" in text and "In(block_id" in text or "EqualTo(block_id" in text
    assert text.count("FileScan parquet") >= 1
    want = {int(k) for k in np.flatnonzero(((x >= 0.4) & (x <= 0.42)).all(axis=1))}
    assert {r["pid"] for r in hits.collect()} == want
    assert _scanned(hits) < n / 2
    _, blocks = Q._planned(ix, q)
    assert 0 < len(blocks) < len(ix.blocks) / 4


@pytest.mark.parametrize("kind", ["kd", "nested_box", "simplex"])
def test_append_outside_the_box(spark, kind):
    from geoindex.plans import query as Q
    from geoindex.plans.index import build_index

    rng = np.random.default_rng(4)
    x = rng.random((400, 2))
    make = lambda rows: spark.createDataFrame(rows, "pid long, x0 double, x1 double")
    ix = build_index(make([(k, float(a), float(b)) for k, (a, b) in enumerate(x)]), kind, 2, machines=8)
    for capacity in (10_000, 40):
        grown = ix.append(make([(1000, 5.0, 5.0), (1001, 0.5, 0.5), (1002, -3.0, 0.5)]), capacity)
        if kind == "simplex":
            got = {r["pid"] for r in Q.report(grown, Q.simplex_queries(spark, [(1, [((-1, 0), -4.0)])]), ["pid"]).collect()}
            assert got == {1000}
            continue
        boxes = [(1, [(4, 6), (4, 6)]), (2, [(-1, 2), (-1, 2)]), (3, [(-9, 9), (-9, 9)])]
        got = {}
        for r in Q.report(grown, Q.box_queries(spark, boxes, 2), ["pid"]).collect():
            got.setdefault(r["qid"], set()).add(r["pid"])
        assert got == {1: {1000}, 2: {*range(400), 1001}, 3: {*range(400), 1000, 1001, 1002}}
        assert {r["qid"]: r["n"] for r in Q.count(grown, Q.box_queries(spark, boxes, 2)).collect()} == {1: 1, 2: 401, 3: 403}
        if kind == "nested_box":
            near = {r["qid"]: r["pid"] for r in Q.nn_search(grown, Q.nn_queries(spark, [(1, (4.9, 5.1)), (2, (-2.5, 0.5))])).collect()}
            assert near == {1: 1000, 2: 1002}


def test_deterministic_builds_use_weights_for_all_trees(spark):
    from geoindex.plans.index import build_index

    rng = np.random.default_rng(5)
    x = rng.random((3000, 2)) ** 3
    df = spark.createDataFrame([(k, float(a), float(b)) for k, (a, b) in enumerate(x)], "pid long, x0 double, x1 double")
    for kind in ("simplex", "nested_box"):
        for beta in (0.05, 0.2):
            a, b = (build_index(df.repartition(k), kind, 2, machines=8, deterministic=True, beta=beta) for k in (2, 5))
            assert a.tree.split == b.tree.split and a.points.count() == 3000
            assert a.ledger.T <= a.ledger.W


def test_costs_of_batches_without_stored_lists(spark):
    from geoindex.operators import baselines, layered

    df = points_from_rows(spark, [*ROWS, *[(0.5, 0.5)] * 40], 2)
    q = Q.box_queries(spark, [(1, [(0.2, 0.6), (0.1, 0.9)]), (2, [(-2, -1), (0, 1)]), (3, [(0, 1), (0, 1)])], 2)
    spread = df.repartition(4, "pid")
    rows = lambda df: {r["qid"]: r.asDict() for r in df.collect()}
    scan, local = rows(baselines.scan_cost(spread, q, 2)), rows(baselines.local_cost(spread, q, 2))
    found = baselines.local_trees(spread, q, 2).groupBy("qid").agg(F.count("pid").alias("k"), (F.sum("visited") + F.sum("tested") + F.count("pid")).alias("W"), F.count_distinct("machine").alias("touched"))
    assert {k: (r["k"], r["W"], r["touched"]) for k, r in rows(found).items()} == {k: (r["k"], r["W"], r["touched"]) for k, r in local.items()}
    assert all(r["W"] == 342 and r["touched"] == 4 for r in scan.values())
    kept, made = (layered.build_layered(df, 2, machines=4, keep_lists=k) for k in (True, False))
    assert made.copies is None and rows(layered.layered_cost(kept, q)) == rows(layered.layered_cost(made, q))
    assert sorted(kept.lists().select("sid", "pid").collect()) == sorted(made.lists().select("sid", "pid").collect())
    kd = rows(Q.cost(I.build_index(df, "kd", 2, machines=4), q))
    costs = [scan, local, kd, rows(layered.layered_cost(made, q))]
    inside = sum(0.2 <= a <= 0.6 and 0.1 <= b <= 0.9 for a, b in ROWS[:300]) + 40
    assert all([c.get(k, {"k": 0})["k"] for k in (1, 2, 3)] == [inside, 0, 340] for c in costs)


@pytest.mark.parametrize("parts", [1, 7])
def test_positions_of_a_total_order(spark, parts):
    rows = [((k * 37) % 101, None if k % 9 == 0 else k % 5) for k in range(400)]
    got = prefix.dense_position(spark.createDataFrame(rows, "a long, b long").repartition(5), ["a", "b"], "pid", parts).collect()
    assert [r["pid"] for r in sorted(got, key=lambda r: r["pid"])] == list(range(400))
    assert [(r["a"], r["b"]) for r in sorted(got, key=lambda r: r["pid"])] == sorted(rows, key=lambda r: (r[0], -1 if r[1] is None else r[1]))


def test_point_sets_of_lineitem_share_one_table(spark):
    from geoindex.plans import workloads as Wl

    a, b = (set(Wl.points(spark, SF, name).inputFiles()) for name in ("PS1", "PS2"))
    assert a and a == b
