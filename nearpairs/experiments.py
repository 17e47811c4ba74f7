"""The experiments: counters of all methods over the workloads.

Each returns a table of one row per run. Those named cost_* use the traced tier, so the counts
do not depend on the cluster, and inputs must be of a size one task can take. Those named
time_* run the distributed joins and record wall time, task time, bytes and node pairs.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpairs.operators.baselines import onesided_topk, within_sort, within_sort_pages
from nearpairs.operators.bestfirst import Plan, traced, trajectories
from nearpairs.operators.cursor import staged_cursor
from nearpairs.operators.staged import staged_topk_result
from nearpairs.operators.topk import sweep_topk, sweep_topk_result
from nearpairs.plans.bounds import fit_power_law, pair_stats, power_radius, uniform_radius
from nearpairs.plans.frontier import Trace
from nearpairs.plans.index import build_index
from nearpairs.sources import views

#: Bytes of a queue entry and of a page, by which memory sizes become counts.
ENTRY_BYTES, PAGE_BYTES = 48, 4096
MEMORY_KB = [64, 128, 256, 512, 1024]
FACTORS = [0.1, 0.2, 0.5, 0.8, 1.0, 1.25, 2.0, 5.0, 10.0]
KS = [10, 100, 1_000, 10_000, 100_000]


def _pairs(name: str, spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, list[int]]:
    r, s = views.VIEWS[name](spark, d)
    most = r.count() * s.count()
    return r, s, [k for k in KS if k <= most]


def kjoin(name: str, spark: SparkSession, d: str) -> DataFrame:
    """k-joins for every k, without a buffer: all methods."""
    r, s, ks = _pairs(name, spark, d)
    return traced(r, s, [(m, k, {}) for k in ks for m in ("onesided_topk", "sweep_topk", "staged_topk", "within_sort")])


def cursors(name: str, spark: SparkSession, d: str) -> DataFrame:
    """Incremental joins for every k."""
    r, s, ks = _pairs(name, spark, d)
    return traced(r, s, [(m, k, {}) for k in ks for m in ("onesided_cursor", "staged_cursor", "within_sort", "staged_topk")])


def ablation(name: str, spark: SparkSession, d: str) -> DataFrame:
    """Axis and direction by rule or fixed, ties by largest distance or not."""
    r, s, ks = _pairs(name, spark, d)
    fixed = {"axis": "x", "direction": "fwd"}
    variants = {"none": {**fixed, "tie": "none"}, "axis": {"tie": "none"}, "tie": fixed, "both": {}}
    return traced(r, s, [("sweep_topk", k, {**how, "variant": v}) for v, how in variants.items() for k in ks])


def index_modes(name: str, spark: SparkSession, d: str) -> DataFrame:
    """The index by lengths and by probability."""
    r, s, ks = _pairs(name, spark, d)
    return traced(r, s, [("sweep_topk", k, {"index_mode": m, "variant": m}) for m in ("table", "probability") for k in ks])


def queue_memory(name: str, spark: SparkSession, d: str) -> DataFrame:
    """Writes, splits and swap-ins by memory of the pending queue, smallest first: segments by even
    density, by the power law, and with object pairs kept out of the queue."""
    r, s, ks = _pairs(name, spark, d)
    runs = []
    for kb in MEMORY_KB:
        capacity = kb * 1024 // ENTRY_BYTES
        runs += [(m, ks[-1], {"capacity": capacity, "variant": f"{kb} KB"}) for m in ("onesided_topk", "sweep_topk", "staged_topk")]
        runs.append(("sweep_topk", ks[-1], {"capacity": capacity, "boundaries": "power", "variant": f"{kb} KB, power law"}))
        runs.append(("sweep_topk", ks[-1], {"capacity": capacity, "objects_in_bound": True, "variant": f"{kb} KB, objects in bound"}))
    return traced(r, s, runs)


def tree_buffer(name: str, spark: SparkSession, d: str) -> DataFrame:
    """Node fetches by buffer, smallest first."""
    r, s, ks = _pairs(name, spark, d)
    return traced(r, s, [(m, ks[-1], {"buffer_nodes": kb * 1024 // PAGE_BYTES, "variant": f"{kb} KB"}) for kb in MEMORY_KB for m in ("onesided_topk", "sweep_topk", "staged_topk")])


def bound_falls(name: str, spark: SparkSession, d: str) -> DataFrame:
    """The bound of the one-stage join against the work done, with ties by largest distance, by depth and by neither."""
    r, s, ks = _pairs(name, spark, d)
    return trajectories(r, s, min(ks[-1], 1_000), {t: Plan(tie=t) for t in ("maxdist", "depth", "none")})


def measured(spark: SparkSession, run: Callable[[], DataFrame]) -> dict[str, float]:
    """Wall seconds of a run and, over all executors, seconds of tasks and of garbage collection, and MB read and shuffled."""
    store = spark.sparkContext._jsc.sc().statusStore()

    def state() -> list[float]:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        seq = store.executorList(False)
        own = [seq.apply(i) for i in range(seq.size())]
        return [sum(f(e) for e in own) for f in (lambda e: e.totalDuration() / 1e3, lambda e: e.totalGCTime() / 1e3, lambda e: e.totalInputBytes() / 1e6, lambda e: e.totalShuffleRead() / 1e6)]

    before, began = state(), time.perf_counter()
    results = run().count()
    wall = time.perf_counter() - began
    used = [y - x for x, y in zip(before, state(), strict=True)]
    return {"results": results, "seconds": wall, **dict(zip(("task_seconds", "gc_seconds", "read_mb", "shuffle_mb"), used, strict=True))}


def timings(name: str, spark: SparkSession, d: str, factors: tuple[float, ...] = ()) -> DataFrame:
    """The distributed k-joins for every k: times, bytes and node pairs looked at. With factors, the
    staged join with estimates that many times the true distance instead of the other methods."""
    r, s, ks = _pairs(name, spark, d)
    rows = []
    for k in ks if not factors else ks[-1:]:
        one = sweep_topk_result(r, s, k)
        true = one.rows.agg(F.max("dist")).first()[0] or 0.0
        held: dict[str, int] = {}

        def sweep() -> DataFrame:
            out = sweep_topk_result(r, s, k)  # noqa: B023
            held["pairs"] = sum(w[3] for w in out.trace.waves)  # noqa: B023
            return out.rows

        def staged(est) -> DataFrame:
            out = staged_topk_result(r, s, k, est=est)  # noqa: B023
            held["pairs"] = out.waves.looked_at if out.waves else 0  # noqa: B023
            return out.rows

        def one_sided() -> DataFrame:
            trace = Trace()
            out = onesided_topk(r, s, k, trace=trace)  # noqa: B023
            held["pairs"] = sum(w[3] for w in trace.waves)  # noqa: B023
            return out

        if factors:
            runs = {f"staged_topk x{f:g}": lambda f=f: staged(f * true) for f in factors}
        else:
            runs = {"onesided_topk": one_sided, "sweep_topk": sweep, "staged_topk": lambda: staged("uniform"), "within_sort": lambda: within_sort(r, s, true, k)}  # noqa: B023
        for method, run in runs.items():
            held.clear()
            m = measured(spark, run)
            rows.append((method, k, true, m["results"], held.get("pairs"), m["seconds"], m["task_seconds"], m["gc_seconds"], m["read_mb"], m["shuffle_mb"]))
    return spark.createDataFrame(rows, "method string, k long, true_distance double, results long, node_pairs long, seconds double, task_seconds double, gc_seconds double, read_mb double, shuffle_mb double")


def estimate_factors(name: str, spark: SparkSession, d: str) -> DataFrame:
    """The staged join with estimates from a tenth to ten times the true distance, and the one-stage join."""
    r, s, ks = _pairs(name, spark, d)
    return traced(r, s, [("staged_topk", ks[-1], {"factor": f}) for f in FACTORS] + [("sweep_topk", ks[-1], {})])


def estimators(name: str, spark: SparkSession, d: str) -> DataFrame:
    """Both estimates against the true distance, for each k."""
    r, s, ks = _pairs(name, spark, d)
    stats = pair_stats(r, s)
    fit = fit_power_law(r, s, stats)
    true = {x["rank"]: x["dist"] for x in sweep_topk(r, s, max(ks)).where(F.col("rank").isin(ks)).collect()}
    rows = [(k, true[k], *[round(x, 3) for x in (uniform_radius(stats, k), power_radius(fit, k), power_radius(fit, k, "disc"))]) for k in ks]
    table = spark.createDataFrame(rows, "k long, true_distance double, uniform double, power double, power_disc double")
    ratio = lambda c: F.round(F.col(c) / F.nullif("true_distance", F.lit(0.0)), 4)
    return table.withColumns({"uniform_ratio": ratio("uniform"), "power_ratio": ratio("power")})


def stepwise(name: str, spark: SparkSession, d: str, pages: int = 10, size: int = 10_000) -> DataFrame:
    """Page by page: by estimates, by the true distance of each page, and by a join started again for
    each page. Stages and the last cutoff are those that the page needed; seconds add up."""
    r, s = views.VIEWS[name](spark, d)
    true = [x["dist"] for x in sweep_topk(r, s, pages * size).where(F.col("rank") % size == 0).orderBy("rank").collect()]
    rows = []
    for mode, how in (("uniform", {}), ("true", {"estimates": true})):
        cursor, began = staged_cursor(r, s, step=size, **how), time.perf_counter()
        for number, page in enumerate(cursor.pages(), 1):
            rows.append((mode, number, page.count(), len(cursor.log), cursor.log[-1][1], time.perf_counter() - began))
            if number == pages:
                break
        cursor.close()
    began = time.perf_counter()
    for number, page in enumerate(within_sort_pages(r, s, true, size), 1):
        rows.append(("within_sort", number, page.count(), number, true[number - 1], time.perf_counter() - began))
    return spark.createDataFrame(rows, "mode string, page long, pairs long, stages long, cutoff double, seconds double")


def corrections(name: str, spark: SparkSession, d: str) -> DataFrame:
    """Stages of the staged join after a low estimate, by way of correction."""
    r, s, ks = _pairs(name, spark, d)
    low = lambda stats, k: uniform_radius(stats, k) / 8
    rows, indexes = [], (build_index(r), build_index(s))
    for mode in ("arith", "geom", "min", "max"):
        out = staged_topk_result(r, s, ks[-1], est=low, correction=mode, indexes=indexes)
        rows.append((mode, len(out.cutoffs), out.rows.count(), out.cutoffs[-1]))
    return spark.createDataFrame(rows, "mode string, stages long, results long, last_cutoff double")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from functools import partial

    found = {f"cost_kjoin_{w}": partial(kjoin, w) for w in ("w1", "w2", "w3", "w6")}
    found |= {f"cost_ablation_{w}": partial(ablation, w) for w in ("w1", "w4", "w6")}
    found |= {f"cost_index_modes_{w}": partial(index_modes, w) for w in ("w1", "w4")}
    found |= {f"cost_cursors_{w}": partial(cursors, w) for w in ("w1", "w2", "w3")}
    found |= {f"cost_queue_memory_{w}": partial(queue_memory, w) for w in ("w1", "w3")}
    found |= {f"cost_tree_buffer_{w}": partial(tree_buffer, w) for w in ("w1", "w3")}
    found |= {f"cost_duplicates_{w}": partial(kjoin, w) for w in ("w2z", "w5")}
    found |= {f"cost_duplicate_cursors_{w}": partial(cursors, w) for w in ("w2z", "w5")}
    found |= {f"cost_estimate_factors_{w}": partial(estimate_factors, w) for w in ("w1", "w2", "w3")}
    found |= {f"cost_bound_falls_{w}": partial(bound_falls, w) for w in ("w3", "w6")}
    found |= {f"estimator_accuracy_{w}": partial(estimators, w) for w in ("w1", "w2", "w2z", "w3", "w4", "w5", "w6")}
    found |= {f"stepwise_{w}": partial(stepwise, w) for w in ("w2", "w3")}
    found["corrections_w3"] = partial(corrections, "w3")
    found |= {f"time_kjoin_{w}": partial(timings, w) for w in ("w2", "w3")}
    found["time_estimate_factors_w3"] = partial(timings, "w3", factors=tuple(FACTORS))
    return found
