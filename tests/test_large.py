"""Cases that only show on larger tables: points that coincide, boxes that all meet, groups of many rows."""

import duckdb
import numpy as np
import pytest
from helpers import frame, rows_of

from nearpairs import workloads
from nearpairs.operators import band, baselines


def sql_rows(folder, query):
    con = duckdb.connect()
    for file in folder.glob("*.parquet"):
        con.execute(f"create view {file.stem} as select * from '{file}'" if file.is_file() else f"create view {file.stem} as select * from '{file}/*.parquet'")
    return sorted(con.execute(workloads.oracle_sql()[query]).fetchall())


def test_corrected_radius_of_coinciding_points(spark, tmp_path):
    g = np.random.default_rng(5)
    rows = [(i, int(m), float(v)) for i, (m, v) in enumerate(zip(g.integers(0, 5_000, 80), g.integers(0, 900, 80)))]
    events = [(2 * i + odd, m, v, ("error", "purchase")[odd]) for i, m, v in rows for odd in (0, 1)]
    table = spark.createDataFrame(events, "event_id long, m int, value double, event_type string").selectExpr("event_id", "event_type", "value", "timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, 0, m, 0) as ts")
    table.write.parquet(f"{tmp_path}/events.parquet")
    got = sorted(tuple(r) for r in workloads.queries()["correct_radius_w3"](spark, str(tmp_path)).collect())
    assert (10, "geom", 0.0) in got and (50, "min", 0.0) in got
    assert got == sql_rows(tmp_path, "correct_radius_w3")


@pytest.mark.parametrize("side", [5, 900])
def test_boxes_that_meet_need_no_index(spark, side, monkeypatch):
    from nearpairs.operators import topk

    g = np.random.default_rng(6)
    boxes = lambda: [(int(i), *map(int, (x, y, x + side, y + side))) for i, (x, y) in zip(g.permutation(60), g.integers(0, 1_000, (60, 2)))]
    a, b = boxes(), boxes()
    calls, sweep = [], topk.sweep_topk
    monkeypatch.setattr(topk, "sweep_topk", lambda *x, **y: calls.append(1) or sweep(*x, **y))
    corner = lambda v: frame(spark, v).selectExpr("*", "array(struct(xlo as x, ylo as y), struct(xhi as x, yhi as y)) as geom")
    gap = lambda p, q: max(0, p[1] - q[3], q[1] - p[3]) ** 2 + max(0, p[2] - q[4], q[2] - p[4]) ** 2
    first = sorted((gap(p, q), p[0], q[0]) for p in a for q in b)[:20]
    ends = {id(v): {p[0]: [(p[1], p[2]), (p[3], p[4])] for p in v} for v in (a, b)}
    want = sorted((min((u[0] - w[0]) ** 2 + (u[1] - w[1]) ** 2 for u in ends[id(a)][i] for w in ends[id(b)][j]), i, j) for _, i, j in first)
    assert rows_of(baselines.mbr_rank_then_refine(corner(a), corner(b), 20)) == want
    assert bool(calls) == (side == 5)


def test_nearest_in_group_meets_by_cells(spark, monkeypatch):
    from nearpairs import session

    g = np.random.default_rng(7)

    def rows(n):
        return [(i, *map(int, (x, y, x + w, y + w)), None if i % 11 == 0 else int(i % 3)) for i, (x, y, w) in enumerate(g.integers(0, (5_000, 50, 20), (n, 3)))] + [(n, 0, 0, 0, 0, 7)]  # a group of one row

    r, s = rows(50), [*rows(90), (91, 4_000, 0, 4_000, 0, 8)]
    plans, cut = [], session.cut
    monkeypatch.setattr(session, "cut", lambda df: plans.append(df._jdf.queryExecution().optimizedPlan().toString()) or cut(df))
    view = lambda v: spark.createDataFrame(v, "id long, xlo long, ylo long, xhi long, yhi long, g int")
    gap = lambda p, q: max(0, p[1] - q[3], q[1] - p[3]) ** 2 + max(0, p[2] - q[4], q[2] - p[4]) ** 2
    want = [(p[0], d2, j) for p in r for d2, j in sorted((gap(p, q), q[0]) for q in s if p[5] is not None and p[5] == q[5])[:4]]
    assert sorted((x.r_id, x.d2, x.s_id) for x in band.nearest_in_group(view(r), view(s), 4, "g").collect()) == sorted(want)
    joins = [line for plan in plans for line in plan.splitlines() if "Join Inner" in line and "_need" not in line]
    assert any("_cell" in line for line in joins)
