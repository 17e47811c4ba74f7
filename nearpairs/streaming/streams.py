"""Streams around the joins."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpairs.operators.band import band_join, extent_of, ordered_limit, ranked
from nearpairs.plans.bounds import kth_bound
from nearpairs.session import cut


class RunningTopK:
    """The k closest pairs of a growing side and a static one.

    Each micro-batch joins the static side within the bound so far, which only falls; the
    first batches, while fewer than k pairs are known, widen the radius until they have k.
    Pass ``update`` to foreachBatch. A batch that is run again changes nothing: pairs are
    kept by identifier.
    """

    def __init__(self, static: DataFrame, k: int, first_radius: float, limit: float):
        self.static, self.k, self.radius, self.limit = static, k, first_radius, limit
        self.extent = extent_of(static)
        self.best: DataFrame | None = None
        self.seen: DataFrame | None = None
        self.bounds: list[tuple[int, float]] = []

    def update(self, batch: DataFrame, number: int) -> None:
        batch = cut(batch)
        known = self.best.count() if self.best is not None else 0
        if known >= self.k:
            radius = math.sqrt(kth_bound(self.best, self.k))
            pairs = band_join(batch, self.static, radius, extent=self.extent)
        else:
            # Pairs of older rows are known up to the radius so far; only if it must grow do these
            # rows take part again.
            old = self.seen
            self.seen = batch if old is None else cut(batch.unionByName(old).dropDuplicates(["id"]))
            radius = self.radius
            pairs = cut(band_join(batch, self.static, radius, extent=self.extent))
            while known + pairs.count() < self.k and radius < self.limit:
                radius = min(2 * radius, self.limit)
                known, pairs = 0, cut(band_join(self.seen, self.static, radius, extent=self.extent))
            self.radius = radius
        every = pairs if self.best is None else pairs.unionByName(self.best).dropDuplicates(["r_id", "s_id"])
        self.best = cut(ordered_limit(every, self.k))
        self.bounds.append((number, radius))

    def result(self) -> DataFrame:
        return ranked(self.best)


def window_counts(events: DataFrame, length: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts and sums by event type in tumbling or sliding windows; later rows are dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def session_counts(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def near_in_time(left: DataFrame, right: DataFrame, seconds: int, distance: float, late: str = "1 hour") -> DataFrame:
    """Pairs of two streams (id, ts, value) of one user, close in time and in value."""
    a = left.selectExpr("id as l_id", "ts as l_ts", "user_id", "value as l_value").withWatermark("l_ts", late)
    b = right.selectExpr("id as r_id", "ts as r_ts", "user_id as r_user", "value as r_value").withWatermark("r_ts", late)
    close = F.expr(f"user_id = r_user and r_ts between l_ts - interval {seconds} seconds and l_ts + interval {seconds} seconds and abs(l_value - r_value) <= {distance}")
    return a.join(b, close).select("l_id", "r_id")


def running_largest(events: DataFrame, n: int) -> DataFrame:
    """The n largest values of each event type so far, as state that never holds more than n rows."""

    def step(key: tuple, frames: Iterable[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = list(zip(*state.get, strict=True)) if state.exists else []
        for f in frames:
            held += list(zip(f["value"].tolist(), f["event_id"].tolist(), strict=True))
        held = sorted(set(held), key=lambda x: (-x[0], x[1]))[:n]
        state.update(([v for v, _ in held], [i for _, i in held]))
        yield pd.DataFrame({"event_type": key[0], "nth": range(1, len(held) + 1), "event_id": [i for _, i in held], "value": [v for v, _ in held]})

    return events.groupBy("event_type").applyInPandasWithState(
        step, "event_type string, nth long, event_id long, value double", "values array<double>, ids array<long>", "update", "NoTimeout"
    )


def run_to_end(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there into a table in memory."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def for_each_batch(df: DataFrame, f: Callable[[DataFrame, int], None]) -> None:
    q = df.writeStream.foreachBatch(f).trigger(availableNow=True).start()
    q.awaitTermination()


def stream_of(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    """A stream over the Parquet files of a folder, some files at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
