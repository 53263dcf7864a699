"""Physical layout for long loops: pinned edges, hub salting, skew reports."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import PLUS_TIMES, Semiring
from .storage import drop, shared_dir


def pin(df: DataFrame, by: str, buckets: int) -> DataFrame:
    """A bucketed table in the shared folder: loops that join or group on ``by`` no longer move it."""
    spark, name = df.sparkSession, f"pinned_{uuid.uuid4().hex[:12]}"
    path = f"{shared_dir(spark)}/{name}"
    df.repartition(buckets, by).write.bucketBy(buckets, by).sortBy(by).option("path", path).saveAsTable(name)
    table = spark.table(name)
    table.pinned_name, table.table_path = name, path
    return table


def unpin(*tables: DataFrame) -> None:
    for t in tables:
        if name := getattr(t, "pinned_name", None):
            t.sparkSession.sql(f"drop table if exists {name}")
            drop(t)


def remove(*tables: DataFrame | None) -> None:
    """Delete tables, pinned ones and those of ``storage.cut``."""
    unpin(*tables)
    drop(*tables)


def hubs(edges: DataFrame, by: str = "src", least: int = 100_000) -> DataFrame:
    """(id, n) of ends with so many arcs; counted with map-side combination."""
    return edges.groupBy(F.col(by).alias("id")).agg(F.count("*").alias("n")).where(F.col("n") >= least)


def salted_matvec(edges: DataFrame, c: DataFrame, semiring: Semiring = PLUS_TIMES, on: str = "src", salts: int = 16) -> DataFrame:
    """As matvec, but an end's arcs spread over ``salts`` tasks and its value is sent to each of them.

    Sums are combined twice, which is right for every semiring here. Use it where AQE cannot split the join."""
    other = "dst" if on == "src" else "src"
    e = edges.withColumn("_s", F.pmod(F.xxhash64("src", "dst"), F.lit(salts)))
    v = c.select(F.col("id").alias(on), F.col("vw").alias("_v")).withColumn("_s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    part = e.join(v, [on, "_s"]).groupBy(F.col(other).alias("id"), "_s").agg(semiring.add(semiring.mul(F.col("ew"), F.col("_v"))).alias("vw"))
    return part.groupBy("id").agg(semiring.add(F.col("vw")).alias("vw"))


def exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan, for tests and reports."""
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def plan_operators(df: DataFrame) -> dict[str, int]:
    """Joins, aggregates and exchanges of a plan: the cost model's operators of one round."""
    text = df._jdf.queryExecution().executedPlan().toString()
    names = ("SortMergeJoin", "BroadcastHashJoin", "ShuffledHashJoin", "HashAggregate", "Exchange hashpartitioning", "Window", "CartesianProduct", "BroadcastNestedLoopJoin")
    return {n: text.count(n) for n in names}
