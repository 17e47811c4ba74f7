"""Counts and boxes of stored sides without reading their rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpairs.plans.bounds import SideStats

_CONF = {"spark.sql.sources.useV1SourceList": "", "spark.sql.parquet.aggregatePushdown": "true"}


def pushed_down(df: DataFrame) -> bool:
    """Whether the plan takes its aggregates from the files' footers."""
    return "PushedAggregation: [" in df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")).replace("PushedAggregation: []", "")


def footer_stats(spark: SparkSession, path: str, x: str, y: str, scale: float = 1.0) -> tuple[SideStats, bool]:
    """Count and box of the points (x, y) of a Parquet table, and whether footers alone gave them.

    Bare columns only: footers hold a count, a least and a largest value of each column, so a
    box of computed coordinates needs a pass over the rows (``side_stats``). Null coordinates
    count as rows here. The session's settings are put back.
    """
    before = {k: spark.conf.get(k, None) for k in _CONF}
    try:
        for k, v in _CONF.items():
            spark.conf.set(k, v)
        asked = spark.read.parquet(path).agg(F.count("*").alias("n"), *[f(c).alias(f"{c}_{tag}") for c in (x, y) for f, tag in ((F.min, "lo"), (F.max, "hi"))])
        pushed, r = pushed_down(asked), asked.first()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    low_high = [float(r[f"{c}_{tag}"] or 0) * scale for tag in ("lo", "hi") for c in (x, y)]
    return SideStats(r["n"], *low_high), pushed
