"""Dense numbering of rows in a given order, without a window over the whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.folders import staged


def numbered(df: DataFrame, order: list[str], name: str = "place", within: list[str] | None = None, keep: list[str] | None = None) -> DataFrame:
    """``df`` with a BIGINT column of 0-based places in ``order``, counted anew in each group of ``within``; of its columns
    only those to ``keep`` are stored, if they are named.

    Rows are range-partitioned and sorted; each partition's first place follows from the sizes of those before it, a
    table of one row per partition and group.  No task sees more than its range, however large a group is.
    """
    within, keep = within or [], keep or df.columns
    by = [*within, *order]
    ranged = df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("__at", F.monotonically_increasing_id())
    ranged = staged(ranged.select(*dict.fromkeys([*within, *keep]), "__at"), "numbered").withColumn("__part", F.shiftrightunsigned("__at", 33))
    parts = ranged.groupBy(*within, "__part").agg(F.min("__at").alias("__first"), F.count("*").alias("__n"))
    before = Window.partitionBy(*within).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.withColumn("__ahead", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n")
    place = (F.col("__at") - F.col("__first") + F.col("__ahead")).alias(name)
    # Partitions are ranges, so groups meet in few of them: this table has about a row per partition and per group.
    return ranged.join(F.broadcast(parts), [*within, "__part"]).select(*keep, place)
