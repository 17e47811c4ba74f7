import pytest
from helpers import frame, plain_topk, random_points, rows_of
from pyspark.sql import functions as F

from nearpairs.functions.geometry import hilbert_key, maxdist2, mindist2, points_dist2, zorder_key
from nearpairs.operators import band, baselines
from nearpairs.operators.cursor import staged_cursor
from nearpairs.operators.staged import staged_topk, staged_topk_result
from nearpairs.operators.topk import sweep_topk, sweep_topk_result
from nearpairs.operators.vectors import vector_topk
from nearpairs.plans.bounds import counted_bound, fit_power_law, kth_bound, kth_by_histogram, pair_stats
from nearpairs.plans.frontier import Options, Waves
from nearpairs.plans.index import TileIndex, build_index

R, S = random_points(1, 400), random_points(2, 300)


@pytest.fixture(scope="module")
def sides(spark):
    return frame(spark, R).cache(), frame(spark, S).cache()


@pytest.mark.parametrize("k", [1, 50, 700])
def test_one_stage_join(sides, k):
    assert rows_of(sweep_topk(*sides, k, leaf_cap=16)) == plain_topk(R, S, k)


@pytest.mark.parametrize("factor", [0.1, 1.0, 6.0])
def test_staged_join_does_not_depend_on_the_estimate(sides, factor):
    want = plain_topk(R, S, 60)
    result = staged_topk_result(*sides, 60, est=factor * want[-1][0] ** 0.5, leaf_cap=16)
    assert rows_of(result.rows) == want
    assert (len(result.cutoffs) > 1) == (factor < 1)


@pytest.mark.parametrize("how", [{"packing": "zorder"}, {"packing": "hilbert"}, {"packing": "grid"}, {"options": Options(axis="y", direction="bwd", tie="depth", bound_source="objects")}, {"options": Options(index_mode="table", tie="none")}])
def test_options_do_not_change_rows(sides, how):
    assert rows_of(sweep_topk(*sides, 40, leaf_cap=16, **how)) == plain_topk(R, S, 40)


@pytest.mark.parametrize("metric", ["l1", "linf"])
def test_metrics(sides, metric):
    assert rows_of(sweep_topk(*sides, 40, options=Options(metric=metric))) == plain_topk(R, S, 40, metric)
    assert rows_of(staged_topk(*sides, 40, options=Options(metric=metric))) == plain_topk(R, S, 40, metric)


def test_sides_can_be_exchanged_and_moved(spark, sides):
    want = plain_topk(R, S, 30)
    assert [d for d, *_ in rows_of(sweep_topk(sides[1], sides[0], 30))] == [d for d, *_ in want]
    moved = [df.select("id", *[(F.col(c) - 5000).alias(c) for c in ("xlo", "ylo", "xhi", "yhi")]) for df in sides]
    assert rows_of(sweep_topk(*moved, 30)) == want


def test_pages_of_the_cursor_join_up(sides):
    want = plain_topk(R, S, 250)
    cursor = staged_cursor(*sides, step=50, est=3.0)
    got = [x for _, page in zip(range(5), cursor.pages()) for x in rows_of(page)]
    assert got == want and len(cursor.log) > 1
    rings = staged_cursor(*sides, step=250, est=3.0, ring="recompute")
    assert rows_of(rings.fetch(250)) == want


def test_cursor_ends_with_the_product(spark):
    r, s = random_points(3, 5, 50), random_points(4, 4, 50)
    cursor = staged_cursor(frame(spark, r), frame(spark, s), step=7)
    assert [x for p in cursor.pages() for x in rows_of(p)] == plain_topk(r, s, 20)
    assert cursor.exhausted()


def test_baselines(sides):
    want = plain_topk(R, S, 60)
    assert rows_of(baselines.cross_sort(*sides, 60)) == want
    assert rows_of(baselines.onesided_topk(*sides, 60, leaf_cap=16)) == want
    assert rows_of(baselines.within_sort(*sides, want[-1][0] ** 0.5, 60)) == want
    rounds = []
    assert rows_of(baselines.guess_restart(*sides, 60, 1.0, rounds=rounds)) == want and len(rounds) > 1
    assert rows_of(baselines.guess_restart(*sides, 60, 1.0, grow=None)) == want
    pages = baselines.onesided_cursor(*sides, page=40)
    assert [x for _, p in zip(range(2), pages) for x in rows_of(p)] == want[:0] + plain_topk(R, S, 80)


def expanded(sides, est, k=300):
    return staged_topk_result(*sides, k, est=est, leaf_cap=16)


def test_staged_join_expands_fewer_node_pairs(spark):
    r, s = random_points(31, 3000, 20_000), random_points(32, 3000, 20_000)
    sides = frame(spark, r).cache(), frame(spark, s).cache()
    one = sweep_topk_result(*sides, 300, leaf_cap=16)
    d = one.rows.agg(F.max("dist")).first()[0]
    whole = sum(n for *_, n, _ in one.trace.waves)
    exact = expanded(sides, d)
    assert rows_of(exact.rows) == rows_of(one.rows)
    assert len(exact.cutoffs) == 1 and exact.waves.repaired == 0 and exact.waves.looked_at < whole
    low = expanded(sides, 0.3 * d)
    assert rows_of(low.rows) == rows_of(one.rows)
    assert low.waves.repaired > 0 and low.waves.looked_at <= 2 * whole
    # What the repair finds is what a fresh traversal would find, each pair once.
    key = ["r_strip", "r_tile", "s_strip", "s_tile"]
    again = Waves(low.waves.r, low.waves.s, low.waves.options)
    again.widen(low.cutoffs[-1], bound=low.cutoffs[-1])
    near = lambda w: sorted(map(tuple, w.leaves.where(F.col("mind2") <= low.cutoffs[-1] ** 2).select(*key).collect()))
    assert near(low.waves) == near(again) and len(set(near(again))) == len(near(again))


def test_anchor_example(spark):
    r, s = frame(spark, [(1, 0, 0)]), frame(spark, [(i, i, 0) for i in range(1, 5)])
    result = staged_topk_result(r, s, 4, est=2.5)
    assert rows_of(result.rows) == [(1, 1, 1), (4, 1, 2), (9, 1, 3), (16, 1, 4)] and len(result.cutoffs) > 1


def test_estimate_is_held_against_object_pairs_too(spark):
    # Both axis gaps of the first pair are within the estimate, its distance is not.
    r, s = frame(spark, [(0, 0, 0)]), frame(spark, [(1, 9, 9), (2, 11, 0)])
    assert rows_of(staged_topk(r, s, 1, est=10.0)) == [(121, 0, 2)]


def test_equal_points(spark):
    r = frame(spark, [(i, 0, 0) for i in (1, 2, 3)])
    s = frame(spark, [(i, 0, 0) for i in (1, 2, 3, 4)] + [(5, 1, 0)])
    assert rows_of(sweep_topk(r, s, 5)) == [(0, 1, 1), (0, 1, 2), (0, 1, 3), (0, 1, 4), (0, 2, 1)]
    assert sweep_topk(r, s, 5, ties="with_ties").count() == 12


@pytest.mark.parametrize("join", [sweep_topk, staged_topk, baselines.onesided_topk])
def test_edges(spark, join):
    none, one, few = frame(spark, []), frame(spark, [(1, 5, 5)]), frame(spark, [(i, i, i) for i in range(4)])
    assert join(none, few, 3).count() == 0 and join(few, none, 3).count() == 0
    assert join(few, few, 0).count() == 0
    assert join(few, few, 100).count() == 16
    assert rows_of(join(one, one, 3)) == [(0, 1, 1)]


def test_boxes(spark):
    r = [(i, x, y, x + i % 7, y + i % 5) for i, x, y in random_points(5, 150, 200)]
    s = [(i, x, y, x + i % 3, y + i % 9) for i, x, y in random_points(6, 120, 200)]
    assert rows_of(sweep_topk(frame(spark, r), frame(spark, s), 80, leaf_cap=16)) == plain_topk(r, s, 80)
    touching = [(i, j) for d, i, j in plain_topk(r, s, 10**6) if d == 0]
    assert sorted((x.r_id, x.s_id) for x in band.interval_overlap(frame(spark, r), frame(spark, s)).collect()) == sorted(touching)


def test_joins_within_a_distance(sides):
    near = [(d, i, j) for d, i, j in plain_topk(R, S, 10**6) if d <= 400]
    assert rows_of(band.band_join(*sides, 20.0)) == near
    assert rows_of(band.sweep_pairs(*sides, "y", 20.0, 20.0)) == near
    with_partner = {i for _, i, _ in near}
    assert {x.id for x in band.within_semi(*sides, 20.0).collect()} == with_partner
    assert {x.id for x in band.within_anti(*sides, 20.0).collect()} == {i for i, *_ in R} - with_partner
    outer = band.outer_band_join(*sides, 20.0)
    assert outer.where("s_id is null").count() == len(R) - len(with_partner)


def test_nearest_per_row(sides):
    every = plain_topk(R, S, 10**6)
    want = sorted((d, i, j) for i, *_ in R for d, _, j in sorted((d, i2, j) for d, i2, j in every if i2 == i)[:2])
    assert rows_of(band.nearest_per_row(*sides, 2)) == want


def test_self_pairs(spark):
    r = random_points(9, 200)
    want = sorted((d, i, j) for d, i, j in plain_topk(r, r, 10**6) if i < j)[:30]
    assert rows_of(baselines.self_pairs(frame(spark, r), 30)) == want


def test_order_by_box_is_not_the_order(spark):
    shapes = lambda n, seed: [(i, [(int(x), int(y)) for _, x, y in random_points(seed + i, 4)]) for i in range(n)]
    r, s = shapes(30, 100), shapes(30, 500)
    view = lambda v: spark.createDataFrame(v, "id long, geom array<struct<x:long,y:long>>").selectExpr("id", *[f"array_{m}(geom.{a}) as {a}{e}" for a in "xy" for m, e in (("min", "lo"), ("max", "hi"))], "geom")
    want = sorted((min((a - c) ** 2 + (b - d) ** 2 for a, b in p for c, d in q), i, j) for i, p in r for j, q in s)[:20]
    assert rows_of(sweep_topk(view(r), view(s), 20, geom=True)) == want
    assert rows_of(staged_topk(view(r), view(s), 20, geom=True)) == want
    assert rows_of(baselines.mbr_rank_then_refine(view(r), view(s), 20)) != want


def test_vectors(spark):
    import numpy as np

    g = np.random.default_rng(3)
    a, b = g.normal(size=(40, 8)), g.normal(size=(30, 8))
    view = lambda m: spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(m)], "id long, v array<double>")
    want = sorted((round(float(np.linalg.norm(x - y)), 6), i, j) for i, x in enumerate(a) for j, y in enumerate(b))[:15]
    for rows in (10, 4096):
        got = sorted((x.dist, x.r_id, x.s_id) for x in vector_topk(view(a), view(b), 15, chunk_rows=rows).collect())
        assert got == want
    assert vector_topk(view(a), view(b).limit(0), 15).count() == 0


def test_vectors_of_one_table(spark):
    import numpy as np
    from pyspark.sql import functions as F

    g = np.random.default_rng(4)
    m = g.normal(size=(80, 8))
    m[40:44] = m[:4] * (1 + g.integers(0, 2, (4, 8)) * 3e-4)  # cosine distances that round to 0, between bins a millionth wide
    table = spark.createDataFrame([(i, v.tolist(), int(i >= 40)) for i, v in enumerate(m)], "key long, embedding array<double>, side int")
    both = table.select(F.col("key").alias("id"), F.col("embedding").alias("v"), "side")
    u = m / np.linalg.norm(m, axis=1)[:, None]
    want = sorted((round(float(1 - u[i] @ u[j]), 6), i, j) for i in range(40) for j in range(40, 80))
    for rows in (10, 4096):
        for k in (4, 15):
            got = sorted((x.dist, x.r_id, x.s_id) for x in vector_topk(both.where("side = 0").drop("side"), both.where("side = 1").drop("side"), k, metric="cosine", chunk_rows=rows).collect())
            assert [(i, j) for _, i, j in got] == [(i, j) for _, i, j in want[:k]]


def test_bounds(spark):
    df = spark.createDataFrame([(i,) for i in range(1, 1001)], "d2 long")
    assert kth_bound(df, 10) == 10 and kth_bound(df, 2000) == float("inf")
    assert kth_by_histogram(df, 777, buckets=16) == 777
    pairs = spark.createDataFrame([(100, 3, 2), (400, 10, 10)], "maxd2 long, r_n long, s_n long")
    assert 100 <= counted_bound(pairs, 6) <= 102 and 400 <= counted_bound(pairs, 7) <= 408


def test_power_fit_of_even_points(spark):
    r, s = frame(spark, random_points(11, 4000, 100_000)), frame(spark, random_points(12, 4000, 100_000))
    assert fit_power_law(r, s, pair_stats(r, s), range(2, 7)).slope == pytest.approx(2.0, abs=0.1)


def test_index(spark, tmp_path):
    index = build_index(frame(spark, R), leaf_cap=16, fanout=16)
    assert index.levels[0].agg(F.max("n"), F.sum("n")).first() == (16, len(R)) or index.levels[0].agg(F.max("n")).first()[0] <= 16
    assert index.levels[-1].count() == 1 and index.levels[-1].first()["n"] == len(R)
    index.write(str(tmp_path))
    again = TileIndex.read(spark, str(tmp_path), index.sides)
    assert again.objects.count() == len(R) and again.stats.n == len(R)


def test_column_geometry(spark):
    df = spark.createDataFrame([(0, 0, 2, 2, 5, 6, 7, 8)], "r_xlo long, r_ylo long, r_xhi long, r_yhi long, s_xlo long, s_ylo long, s_xhi long, s_yhi long")
    assert df.select(mindist2(), maxdist2()).first()[:] == (25, 113)
    grid = spark.range(64).select((F.col("id") % 8).alias("x"), F.floor(F.col("id") / 8).alias("y"))
    for key in (zorder_key, hilbert_key):
        rows = grid.select("x", "y", key(F.col("x"), F.col("y"), 3).alias("k")).orderBy("k").collect()
        assert [r.k for r in rows] == list(range(64))
    steps = [abs(a.x - b.x) + abs(a.y - b.y) for a, b in zip(rows, rows[1:])]
    assert set(steps) == {1}  # the Hilbert curve never jumps


def test_points_dist2(spark):
    df = spark.sql("select array(named_struct('x', 0, 'y', 0), named_struct('x', 9, 'y', 9)) a, array(named_struct('x', 3, 'y', 4)) b")
    assert df.select(points_dist2(F.col("a"), F.col("b"))).first()[0] == 25


def test_plans_have_no_product(sides):
    text = band.band_join(*sides, 20.0, extent=0.0)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "NestedLoop" not in text
    top = sweep_topk(*sides, 10)._jdf.queryExecution().toString()
    assert "TakeOrderedAndProject" in top and "CartesianProduct" not in top
