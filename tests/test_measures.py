"""Queue segments, footers, streams and measures."""

import math

import numpy as np
import pytest
from helpers import frame, plain_topk, random_points, rows_of
from pyspark.sql import functions as F

from nearpairs import experiments
from nearpairs.operators import band, baselines
from nearpairs.operators.bestfirst import BestFirst, Plan, Tree, trajectories
from nearpairs.operators.segqueue import SegmentTable, power_boundary
from nearpairs.operators.topk import sweep_topk
from nearpairs.plans import bounds
from nearpairs.plans.bounds import PowerFit, kth_bound, side_stats
from nearpairs.sources.footer import footer_stats
from nearpairs.sources.numbering import numbered
from nearpairs.streaming import streams

SF = "/root/testdata/sf0.001"
R, S = random_points(41, 300), random_points(42, 250)


def tree(points):
    a = np.array(points)
    return Tree.build(a[:, 0], np.c_[a[:, 1:], a[:, 1:]].astype(float), 16)


@pytest.mark.parametrize("capacity", [None, 64])
def test_object_pairs_may_stay_in_the_bound(capacity):
    want = plain_topk(R, S, 200)
    plain = BestFirst(tree(R), tree(S), 200, Plan(capacity=capacity))
    kept = BestFirst(tree(R), tree(S), 200, Plan(capacity=capacity, objects_in_bound=True))
    assert [(int(d), r, s) for r, s, d in kept.finish()] == want
    plain.finish()
    assert kept.n.inserted < plain.n.inserted and kept.n.queue_writes <= plain.n.queue_writes
    with pytest.raises(ValueError):
        BestFirst(tree(R), tree(S), None, Plan(objects_in_bound=True))


def test_object_pairs_in_the_bound_of_a_staged_join():
    want = plain_topk(R, S, 200)
    e = math.sqrt(want[-1][0])
    for factor in (0.2, 1.0, 4.0):
        b = BestFirst(tree(R), tree(S), 200, Plan(estimates=[factor * e], objects_in_bound=True))
        assert [(int(d), r, s) for r, s, d in b.finish()] == want


def test_segments_by_the_power_law():
    edge = power_boundary(100, PowerFit(1e6, 2.0, 1000.0))
    assert math.sqrt(edge(1)) == pytest.approx(10.0) and math.sqrt(edge(4)) == pytest.approx(20.0)
    b = BestFirst(tree(R), tree(S), 200, Plan(capacity=64, boundaries=edge))
    assert [int(d) for *_, d in b.finish()] == [d for d, *_ in plain_topk(R, S, 200)]


def test_pending_pairs_in_segments(spark):
    pairs = spark.createDataFrame([(d, r, s) for d, r, s in plain_topk(R, S, 5_000)], "d2 long, r_id long, s_id long")
    table = SegmentTable(spark, 100, 1.0)
    table.add(pairs)
    for d2 in (0, 150, 3_300, 10**7):
        near = table.upto(d2)
        assert rows_of(near) == [p for p in plain_topk(R, S, 5_000) if p[0] <= d2]
    assert "PartitionFilters: [isnotnull(segment" in table.upto(150)._jdf.queryExecution().toString().replace("#", "").translate({ord(c): None for c in "0123456789"})
    table.remove()


def test_large_k_by_histograms(spark, monkeypatch):
    monkeypatch.setattr(bounds, "LARGE_K", 50)
    df = spark.range(1, 5_001).select((F.col("id") * 3).alias("d2"))
    assert kth_bound(df, 777) == 3 * 777 and kth_bound(df, 6_000) == math.inf


def test_footers_give_counts_and_boxes(spark):
    stats, pushed = footer_stats(spark, f"{SF}/part.parquet", "p_size", "p_partkey")
    part = spark.read.parquet(f"{SF}/part.parquet").selectExpr("p_partkey id", "p_size xlo", "p_partkey ylo", "p_size xhi", "p_partkey yhi")
    own = side_stats(part)
    assert pushed and (stats.n, stats.xlo, stats.ylo, stats.xhi, stats.yhi) == (own.n, own.xlo, own.ylo, own.xhi, own.yhi)


def test_numbers_follow_the_order(spark):
    df = spark.range(1_000).select(F.xxhash64("id").alias("a"), "id").repartition(7)
    rows = numbered(df, ["a"], ["a"], "n").orderBy("a").collect()
    assert [r.n for r in rows] == list(range(1, 1_001))
    assert numbered(df.limit(0), ["a"], ["a"], "n").count() == 0


def test_pages_by_restarted_joins(spark):
    r, s = frame(spark, R), frame(spark, S)
    want = plain_topk(R, S, 90)
    radii = [math.sqrt(want[i][0]) for i in (29, 59, 89)]
    pages = list(baselines.within_sort_pages(r, s, radii, 30))
    assert [x for p in pages for x in rows_of(p)] == want
    assert [p.agg(F.min("rank")).first()[0] for p in pages] == [1, 31, 61]


def test_lateral_join_finds_the_nearest_of_a_group(spark):
    group = lambda v: frame(spark, v).withColumn("g", F.col("id") % 3)
    got = sorted((x.r_id, x.d2, x.s_id) for x in band.nearest_in_group(group(R), group(S), 2, "g").collect())
    every = plain_topk(R, S, 10**6)
    want = sorted((i, d, j) for i, *_ in R for d, j in sorted((d, j) for d, k, j in every if k == i and j % 3 == i % 3)[:2])
    assert got == want


def test_any_ties_have_the_same_distances(spark):
    r, s = frame(spark, random_points(43, 60, 6)), frame(spark, random_points(44, 60, 6))
    strict, any_ = (sorted(x.d2 for x in sweep_topk(r, s, 100, ties=t).collect()) for t in ("strict", "any"))
    assert strict == any_


def test_bound_falls_with_the_work(spark):
    rows = trajectories(frame(spark, R), frame(spark, S), 50, {"maxdist": Plan(), "none": Plan(tie="none")}).orderBy("variant", "step").collect()
    for v in ("maxdist", "none"):
        own = [r for r in rows if r.variant == v]
        assert own and all(a.bound >= b.bound and a.distances <= b.distances for a, b in zip(own, own[1:]))
        assert own[-1].bound == pytest.approx(math.sqrt(plain_topk(R, S, 50)[-1][0]))


def test_times_and_bytes_of_the_joins(spark, monkeypatch):
    monkeypatch.setattr(experiments.views, "VIEWS", {"some": lambda *_: (frame(spark, R), frame(spark, S))})
    monkeypatch.setattr(experiments, "KS", [100])
    rows = {r.method: r for r in experiments.timings("some", spark, SF).collect()}
    assert set(rows) == {"onesided_topk", "sweep_topk", "staged_topk", "within_sort"}
    assert all(r.results == 100 and r.seconds > 0 and r.task_seconds > 0 for r in rows.values())


def test_pairs_of_two_streams(spark, tmp_path):
    rows = [(i, f"2024-01-01 00:{i % 50:02}:00", i % 4, float(i * 7 % 30)) for i in range(120)]
    df = spark.createDataFrame(rows, "id long, t string, user_id long, value double").selectExpr("id", "cast(t as timestamp) ts", "user_id", "value")
    for side, test in (("l", "id % 2 = 0"), ("r", "id % 2 = 1")):
        df.where(test).repartition(2).write.parquet(str(tmp_path / side))
    left, right = (streams.stream_of(spark, str(tmp_path / x), df.schema, 1) for x in "lr")
    got = streams.run_to_end(streams.near_in_time(left, right, 300, 4.0, late="2 hours"), "near_pairs")
    near = lambda a, b: a[2] == b[2] and abs(a[0] % 50 - b[0] % 50) <= 5 and abs(a[3] - b[3]) <= 4.0
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] % 2 == 0 and b[0] % 2 == 1 and near(a, b))
    assert sorted(tuple(x) for x in got.collect()) == want
