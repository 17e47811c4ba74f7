"""Gapless numbers in a given order without a window over all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.session import cut

#: What is left of monotonically_increasing_id without the partition.
_WITHIN = (1 << 33) - 1


def numbered(df: DataFrame, order: list[str], keep: list[str], out: str = "id", first: int = 1) -> DataFrame:
    """Columns ``keep`` and ``out``: numbers from ``first``, ascending by ``order``.

    Rows are dealt by ranges of the order, so each partition numbers its own and adds how
    many rows lie in the partitions before it. One count per partition comes to the driver.
    """
    dealt = df.repartitionByRange(*order).sortWithinPartitions(*order)
    placed = cut(dealt.select(*keep, F.spark_partition_id().alias("_part"), F.monotonically_increasing_id().bitwiseAND(F.lit(_WITHIN)).alias("_at")))
    before, starts = first, []
    for part, n in sorted(placed.groupBy("_part").count().collect()):
        starts.append((part, before))
        before += n
    table = df.sparkSession.createDataFrame(starts, "_part int, _start long")
    return placed.join(F.broadcast(table), "_part").select(*keep, (F.col("_start") + F.col("_at")).alias(out))
