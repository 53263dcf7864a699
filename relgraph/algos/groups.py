"""Algorithms on graphs given as memberships (id, grp): two nodes are adjacent if they have a group in common.

A value that is folded by a minimum or a bitwise or may meet a node over several groups, and its own value among its neighbours',
without harm. So it goes from nodes to groups and back, and the edges, the square of a group's members, are never made."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import priority
from ..plans.loop import Stats
from ..plans.storage import Generations, cut, cut_with, drop


def spread(members: DataFrame, values: DataFrame, add, value: str = "vw") -> DataFrame:
    """(id, value): each node's ``add`` over itself and its neighbours; ``values`` may lack nodes, which then add nothing."""
    held = members.join(values.select("id", value), "id").groupBy("grp").agg(add(F.col(value)).alias(value))
    return members.join(held, "grp").groupBy("id").agg(add(F.col(value)).alias(value))


def independent_set(members: DataFrame, seed: int = 42, order: str = "min", stats: Stats | None = None) -> DataFrame:
    """(id, round): what ``structure.independent_set`` gives on the graph of ``members``, numbers and rounds included.

    A node joins if it has the extreme number of each of its groups; groups of a joined node go with all their nodes."""
    if order not in ("min", "max"):
        raise ValueError(f"unknown order {order!r}")
    stats, way = stats if stats is not None else Stats(), 1 if order == "min" else -1
    left, r, out, own = members, 0, None, True
    rest = {"rows": 1}
    while rest["rows"]:
        r += 1
        number: Column = F.struct((way * priority(F.col("id"), r, seed)).alias("p"), F.col("id").alias("i"))
        best = left.groupBy("grp").agg(F.min(number).alias("low"))
        held = left.join(best, "grp").groupBy("id").agg(F.min("low").alias("low"))
        won, seen = cut_with(held.where(F.col("low.i") == F.col("id")).select("id", F.lit(r).alias("round")), won=F.count(F.lit(1)))
        if out is None:
            out = Generations(won)
        elif seen["won"]:
            out.add(won)
        if seen["won"]:
            stats.tick(None, seen["won"])
        closed = left.join(won.select("id"), "id", "left_semi").select("grp").distinct()
        gone = left.join(closed, "grp", "left_semi").select("id").distinct()
        old, (left, rest) = left, cut_with(left.join(gone, "id", "left_anti").select("id", "grp"), rows=F.count(F.lit(1)))
        if not own:
            drop(old)
        own = False
    drop(left)
    stats.status = "done"
    return out.df


def independent_runs(members: DataFrame, runs: int = 10, seed: int = 42, order: str = "min") -> DataFrame:
    """As ``structure.independent_runs``. All runs go side by side, so a round of all of them takes as many jobs as a round of one."""
    if order not in ("min", "max"):
        raise ValueError(f"unknown order {order!r}")
    spark, way, r = members.sparkSession, 1 if order == "min" else -1, 0
    size, rounds = dict.fromkeys(range(seed, seed + runs), 0), dict.fromkeys(range(seed, seed + runs), 0)
    left = members.crossJoin(F.broadcast(spark.range(seed, seed + runs).withColumnRenamed("id", "seed"))).select("seed", "id", "grp")
    rest = {"rows": 1}
    while rest["rows"]:
        r += 1
        number: Column = F.struct((way * priority(F.col("id"), r, F.col("seed"))).alias("p"), F.col("id").alias("i"))
        best = left.groupBy("seed", "grp").agg(F.min(number).alias("low"))
        held = left.join(best, ["seed", "grp"]).groupBy("seed", "id").agg(F.min("low").alias("low"))
        won = cut(held.where(F.col("low.i") == F.col("id")).select("seed", "id"))
        for row in won.groupBy("seed").count().collect():
            size[row["seed"]] += row["count"]
            rounds[row["seed"]] = r
        closed = left.join(won, ["seed", "id"], "left_semi").select("seed", "grp").distinct()
        gone = left.join(closed, ["seed", "grp"], "left_semi").select("seed", "id").distinct()
        old, (left, rest) = left, cut_with(left.join(gone, ["seed", "id"], "left_anti").select("seed", "id", "grp"), rows=F.count(F.lit(1)))
        drop(won, old)
    drop(left)
    return spark.createDataFrame([(k, size[k], rounds[k]) for k in size], "seed int, size long, rounds int")


def keyword_roots(members: DataFrame, masks: DataFrame, keywords: int = 3, depth: int = 4) -> DataFrame:
    """As ``structure.keyword_roots``: (id, mask) of nodes that reach every keyword within ``depth`` steps."""
    if not 1 <= keywords <= 63:
        raise ValueError("1 to 63 keywords")
    full = (1 << keywords) - 1
    now = cut(masks.groupBy("id").agg(F.bit_or(F.col("mask").cast("long")).alias("mask")))
    for _ in range(depth):
        sent = spread(members, now, F.bit_or, "mask")
        old, now = now, cut(now.unionByName(sent).groupBy("id").agg(F.bit_or("mask").alias("mask")))
        drop(old)
    return now.where(F.col("mask") == full)
