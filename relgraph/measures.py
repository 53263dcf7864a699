"""Measures of runs: time a round, processor time, shuffle and spill, means of runs, growth with the graph, accuracy of ranks."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Usage:
    """What the stages of a run used."""

    wall_s: float
    cpu_s: float
    shuffle_bytes: int
    spill_bytes: int
    stages: int

    def busy(self, cores: int) -> float:
        """Share of the cores that worked."""
        return self.cpu_s / (self.wall_s * cores) if self.wall_s else 0.0


def _stages(spark: SparkSession) -> dict[tuple[int, int], tuple[float, int, int]]:
    """Processor seconds, shuffled and spilled bytes of each attempt of a stage that Spark still remembers."""
    spark._jsc.sc().listenerBus().waitUntilEmpty()
    jvm, found = spark._jvm, {}
    none = spark.sparkContext._gateway.new_array(jvm.double, 0)
    stages = spark._jsc.sc().statusStore().stageList(None, False, False, none, None)
    for i in range(stages.size()):
        s = stages.apply(i)
        found[s.stageId(), s.attemptId()] = (s.executorCpuTime() / 1e9, s.shuffleWriteBytes(), s.diskBytesSpilled())
    return found


def usage(spark: SparkSession, run: Callable[[], object]) -> Usage:
    """``run`` and what it used, Python workers apart."""
    before, began = _stages(spark), time.time()
    run()
    wall, after = time.time() - began, _stages(spark)
    new = [v for k, v in after.items() if k not in before]
    return Usage(wall, sum(c for c, _, _ in new), sum(b for _, b, _ in new), sum(b for _, _, b in new), len(new))


def mean_of_runs(run: Callable[[int], float], runs: int = 10) -> tuple[float, float]:
    """Mean and standard deviation of ``run(k)`` for k = 0, 1, ..."""
    got = [float(run(k)) for k in range(runs)]
    mean = sum(got) / len(got)
    return mean, (sum((x - mean) ** 2 for x in got) / len(got)) ** 0.5


def line_fit(points: list[tuple[float, float]]) -> tuple[float, float, float]:
    """Intercept, slope and R squared of the least-squares line: with x = m + n a slope and a good fit mean linear rounds."""
    n = len(points)
    mx, my = sum(x for x, _ in points) / n, sum(y for _, y in points) / n
    sxx, sxy = sum((x - mx) ** 2 for x, _ in points), sum((x - mx) * (y - my) for x, y in points)
    slope = sxy / sxx if sxx else 0.0
    rest, all_ = sum((y - my - slope * (x - mx)) ** 2 for x, y in points), sum((y - my) ** 2 for _, y in points)
    return my - slope * mx, slope, 1 - rest / all_ if all_ else 1.0


def rank_accuracy(ranks: DataFrame, exact: DataFrame, k: int = 10) -> DataFrame:
    """(l1, largest, shared): sum and maximum of the differences of two (id, rank), and how many of the k best they share."""
    pair = ranks.select("id", F.col("rank").alias("a")).join(exact.select("id", F.col("rank").alias("b")), "id", "full_outer")
    gap = F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0)))
    best = lambda df: df.orderBy(F.round("rank", 9).desc(), "id").limit(k).select("id")
    shared = best(ranks).join(best(exact), "id", "left_semi").agg(F.count("*").alias("shared"))  # one row
    return pair.agg(F.sum(gap).alias("l1"), F.max(gap).alias("largest")).crossJoin(F.broadcast(shared))
