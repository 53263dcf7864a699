"""Recursion with a cycle clause and a search clause: walks whose rows know their path."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.order import numbered
from ..plans.storage import Generations, cut_with


def walk(edges: DataFrame, start: list[int], mark: str = "is_cycle", search: str | None = None, depth: int | None = None) -> DataFrame:
    """(id, level, path, mark[, turn]) of the walks from ``start``.

    A row whose node stands on its path already closes a cycle: it is marked and not followed, all others go on, so the
    walk ends on any graph. ``search`` numbers the rows: "breadth" by level, then path, "depth" by path, a row before its
    followers. Walks can be exponentially many; ``depth`` bounds their length."""
    if search not in (None, "breadth", "depth"):
        raise ValueError(f"unknown search {search!r}")
    spark, arcs = edges.sparkSession, edges.select(F.col("src").alias("_from"), F.col("dst").alias("_to"))
    first = spark.createDataFrame([(x,) for x in sorted(set(start))], "id long")
    front, seen = cut_with(first.select("id", F.lit(0).alias("level"), F.array("id").alias("path"), F.lit(False).alias(mark)), n=F.count(F.lit(1)))
    out, level = Generations(front), 0
    while seen["n"] and (depth is None or level < depth):
        level += 1
        met = front.where(~F.col(mark)).join(arcs, F.col("id") == F.col("_from"))
        new = met.select(F.col("_to").alias("id"), F.lit(level).alias("level"), F.array_append("path", F.col("_to")).alias("path"), F.array_contains("path", F.col("_to")).alias(mark))
        front, seen = cut_with(new, n=F.count(F.lit(1)))
        if seen["n"]:
            out.add(front)
    if search is None:
        return out.df
    return numbered(out.df, *(("level", "path") if search == "breadth" else ("path",)), name="turn")
