"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearpairs.session import checkpoint_dir, cut


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; an error on a cluster that names none."""
    return checkpoint_dir(spark)


def remove_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder of intermediate files, wherever it lies."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def unused(columns: list[str], *names: str) -> list[str]:
    """Names for helper columns that no column of the input has, whatever its case."""
    taken = {c.lower() for c in columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


#: Rows and bytes of an Arrow batch that carries texts. Batches are held whole on both sides of
#: the exchange with Python, so their size, not the number of texts, decides what a task needs.
BATCH_ROWS, BATCH_BYTES = 1_000, 8 << 20


def small_batches(spark: SparkSession) -> None:
    """Lower the session's Arrow batch size where it is above BATCH_ROWS rows or BATCH_BYTES bytes.

    Plans read the setting when they run, after the operator has returned, so it stays lowered.
    """
    rows, size = "spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.execution.arrow.maxBytesPerBatch"
    if not 0 < int(spark.conf.get(rows, "10000")) <= BATCH_ROWS:
        spark.conf.set(rows, str(BATCH_ROWS))
    given = str(spark.conf.get(size, "64m")).lower()
    if not (given.removesuffix("b").isdigit() and 0 < int(given.removesuffix("b")) <= BATCH_BYTES):
        spark.conf.set(size, f"{BATCH_BYTES}b")


def give_back() -> None:
    """Return a Python worker's free memory to the system, which the C library would keep; workers
    outlive their tasks and share an executor's memory with its heap."""
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def text_bytes(column: str = "text") -> Column:
    """UTF-8 bytes of a text; null counts as empty."""
    return F.coalesce(F.col(column), F.lit("")).cast("binary")


def number_within(df: DataFrame, groups: list[str], order: list[str], out: str) -> DataFrame:
    """Add ``out``: gapless numbers from 0 within each group, ascending by ``order``.

    A window over a group would put a group of any size into one task. Here rows are
    dealt by ranges of (groups, order), so a large group spans many partitions; each
    partition numbers its own rows and adds how many rows of the group lie before it.
    Only one count per group and partition is summed up. Ties in ``order`` are split
    by row number of the input, so repeated rows cannot fill one range.
    """
    dealt = (
        df.withColumn("_row", F.monotonically_increasing_id())
        .repartitionByRange(*groups, *order, "_row")
        .sortWithinPartitions(*groups, *order, "_row")
        .withColumn("_part", F.spark_partition_id())
        .withColumn("_at", F.monotonically_increasing_id())
    )
    dealt = cut(dealt)
    counts = dealt.groupBy(*groups, "_part").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(*groups).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(*groups, "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    own = Window.partitionBy(*groups, "_part").orderBy("_at")
    numbered = dealt.withColumn("_own", F.row_number().over(own) - 1)
    joined = numbered.join(starts, [*groups, "_part"])
    return joined.withColumn(out, (F.col("_start") + F.col("_own")).cast("long")).drop("_row", "_part", "_at", "_own", "_start")
