import duckdb
import numpy as np
import pytest
from helpers import frame, plain_topk, random_points, rows_of
from pyspark.sql import functions as F

import __spark_entry__
from nearpairs import experiments, sqlapi, workloads
from nearpairs.operators.cursor import staged_cursor, write_pages
from nearpairs.sources import views
from nearpairs.sources.generator import PointSource
from nearpairs.streaming import streams

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
R, S = random_points(21, 120), random_points(22, 90)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", ["sweep_topk_w4", "staged_topk_w5", "within_sort_w6", "estimate_uniform_w3", "estimate_power_w3", "axis_choice_grid_w4", "nearest_per_supplier_w4", "cosine_columns_w8", "asof_events", "outer_within_w4"])
def test_queries_equal_their_sql(spark, duck, name):
    df = workloads.queries()[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr)
    want = duck.sql(workloads.oracle_sql()[name])
    assert sorted(want.columns) == columns
    assert got == sorted(want.select(*[f'"{c}"' for c in columns]).fetchall(), key=repr)


def test_w7_has_all_orders(spark, duck):
    rows = duck.sql("select l_orderkey, datediff('day', date '1995-01-01', l_shipdate::date), round(l_extendedprice * 100)::bigint from lineitem").fetchall()
    shapes = [{}, {}]
    for order, day, y in rows:
        shapes[order % 2].setdefault(order, []).append((day * views.DAY, y))
    assert max(max(x) for x in shapes) > 600
    points = [np.array(sorted((i, *p) for i, own in x.items() for p in own), np.int64) for x in shapes]
    d2 = sum(np.subtract.outer(points[0][:, c], points[1][:, c]) ** 2 for c in (1, 2))
    start = [np.flatnonzero(np.diff(p[:, 0], prepend=-1)) for p in points]
    d2 = np.minimum.reduceat(np.minimum.reduceat(d2, start[0], axis=0), start[1], axis=1)
    i, j = np.unravel_index(np.argsort(d2, axis=None, kind="stable")[:1_000], d2.shape)  # rows stand by order
    want = [(int(d2[a, b]), int(points[0][start[0][a], 0]), int(points[1][start[1][b], 0])) for a, b in zip(i, j, strict=True)]
    for name in ("sweep_topk_w7", "staged_topk_w7"):
        assert rows_of(workloads.queries()[name](spark, SF)) == want


def test_experiments_take_the_whole_range(spark, monkeypatch):
    runs = {}
    monkeypatch.setattr(experiments, "traced", lambda r, s, plan: runs.setdefault("plan", plan))
    monkeypatch.setattr(experiments.views, "VIEWS", {"all": lambda *_: (spark.range(400), spark.range(300))})
    for method in (experiments.kjoin, experiments.cursors):
        runs.clear()
        method("all", spark, SF)
        assert sorted({k for _, k, _ in runs["plan"]}) == workloads.K_RANGE
    for method, name, unit in ((experiments.queue_memory, "capacity", experiments.ENTRY_BYTES), (experiments.tree_buffer, "buffer_nodes", experiments.PAGE_BYTES)):
        runs.clear()
        method("all", spark, SF)
        assert {k for _, k, _ in runs["plan"]} == {100_000}
        assert sorted({how[name] for *_, how in runs["plan"]}) == [kb * 1024 // unit for kb in experiments.MEMORY_KB]


def test_every_oracle_has_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 1000


def test_view_drops_nulls_and_counts_them(spark):
    df = spark.createDataFrame([(1, 2, 3), (2, None, 3), (None, 1, 1)], "k int, a int, b int")
    view = views.SpatialView(df, "k", "a", "b")
    assert view.frame().count() == 1 and view.dropped() == 2


def test_sql_text(spark):
    frame(spark, R).withColumn("name", F.concat(F.lit("h"), "id")).createOrReplaceTempView("hotel")
    frame(spark, S).withColumn("name", F.concat(F.lit("q"), "id")).createOrReplaceTempView("quay")
    rows = sqlapi.closest_pairs_sql(spark, "SELECT a.name AS h, b.name AS q FROM hotel a, quay b ORDER BY distance(a, b) LIMIT 5").collect()
    assert [(r.h, r.q) for r in rows] == [(f"h{i}", f"q{j}") for _, i, j in plain_topk(R, S, 5)]
    with pytest.raises(ValueError):
        sqlapi.closest_pairs_sql(spark, "SELECT 1")


def test_registered_functions(spark):
    sqlapi.register_functions(spark)
    assert spark.sql("select axis_gap(0, 2, 5, 6), point_dist2(0, 0, 3, 4)").first()[:] == (3, 25)
    assert spark.sql("select points_dist2(array(named_struct('x', 0, 'y', 0)), array(named_struct('x', 3, 'y', 4)))").first()[0] == 25
    assert spark.sql("select k_smallest(id, 3L) from range(10)").first()[0] == [0, 1, 2]
    frame(spark, R).withColumn("side", F.lit("r")).unionByName(frame(spark, S).withColumn("side", F.lit("s"))).createOrReplaceTempView("both_sides")
    assert rows_of(spark.sql("select * from closest_pairs(table(both_sides), 6)")) == plain_topk(R, S, 6)


def test_leaf_kernel(spark):
    leaf = lambda rows: spark.createDataFrame([(0, *map(int, r)) for r in rows], "leaf int, id long, x long, y long")
    pairs = spark.createDataFrame([(0, 0, 0)], "pair int, r_leaf int, s_leaf int")
    want = [p for p in plain_topk(R, S, 10**6) if p[0] <= 900]
    assert rows_of(sqlapi.leaf_pair_kernel(pairs, leaf(R), leaf(S), 30.0)) == want


def test_generator(spark):
    spark.dataSource.register(PointSource)
    df = spark.read.format("points").option("rows", 500).option("kind", "duplicated").option("share", 0.5).load()
    assert df.count() == 500 and df.select("xlo", "ylo").distinct().count() < 400


def test_running_pairs_equal_the_join(spark, tmp_path):
    frame(spark, R).repartition(4).write.parquet(str(tmp_path / "in"))
    stream = streams.stream_of(spark, str(tmp_path / "in"), frame(spark, []).schema)
    top = streams.RunningTopK(frame(spark, S), 25, 5.0, 3000.0)
    streams.for_each_batch(stream, top.update)
    assert rows_of(top.result()) == plain_topk(R, S, 25) and len(top.bounds) == 4


def test_windows_and_state(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.repartition(3).write.parquet(str(tmp_path / "ev"))
    stream = streams.stream_of(spark, str(tmp_path / "ev"), events.schema, 10)
    counts = streams.run_to_end(streams.window_counts(stream, "1 day"), "daily", "complete")
    assert counts.agg(F.sum("n")).first()[0] == events.count()
    largest = streams.run_to_end(streams.running_largest(stream, 2), "largest", "update")
    top = events.groupBy("event_type").agg(F.max("value").alias("v")).collect()
    last = {r.event_type: r.v for r in largest.where("nth = 1").groupBy("event_type").agg(F.max("value").alias("v")).collect()}
    assert last == {r.event_type: r.v for r in top}
    once = streams.run_to_end(streams.distinct_events(stream.unionByName(stream)), "once")
    assert once.count() == events.count()


def test_pages_are_written_in_order(spark, tmp_path):
    cursor = staged_cursor(frame(spark, R), frame(spark, S), step=10)
    assert write_pages(cursor, str(tmp_path / "pages"), 10, 3) == 3
    got = spark.read.parquet(str(tmp_path / "pages"))
    assert rows_of(got) == plain_topk(R, S, 30) and got.where("batch = 2").agg(F.min("rank")).first()[0] == 11
