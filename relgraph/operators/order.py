"""A global order of rows without a task that sorts them all."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import cut


def numbered(df: DataFrame, *by: str, name: str = "number") -> DataFrame:
    """``df`` with each row's place, from 0, in the order of ``by``.

    Rows are dealt out by ranges and written once; a range's first place is the sum of the counts of the
    ranges before it (a window over ranges, not rows), and rows are sorted inside their range alone. Rows that are
    equal in ``by`` meet in one range, so ``by`` should nearly be a key."""
    held = cut(df.repartitionByRange(*by).withColumn("_range", F.spark_partition_id()))
    counts = held.groupBy("_range").agg(F.count("*").alias("_n"))
    upto = F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    counts = counts.select("_range", (upto - F.col("_n")).alias("_before"))  # a row a range
    inside = F.row_number().over(Window.partitionBy("_range").orderBy(*by))
    out = held.join(F.broadcast(counts), "_range").withColumn(name, F.col("_before") + inside - 1)
    return out.select(*df.columns, name)
