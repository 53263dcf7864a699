"""The four operators once more, from selection, projection, union, difference, product and renaming alone.

Slow on purpose: they are the oracle that tests compare the operators with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import Semiring


def matmat_by_algebra(a: DataFrame, b: DataFrame, semiring: Semiring) -> DataFrame:
    x, y = (m.select(*(F.col(c).alias(f"{n}_{c}") for c in ("src", "dst", "ew"))) for m, n in ((a, "a"), (b, "b")))
    met = x.crossJoin(y).where("a_dst = b_src")
    return met.groupBy(F.col("a_src").alias("src"), F.col("b_dst").alias("dst")).agg(semiring.add(semiring.mul(F.col("a_ew"), F.col("b_ew"))).alias("ew"))


def matvec_by_algebra(a: DataFrame, c: DataFrame, semiring: Semiring) -> DataFrame:
    y = c.select(F.col("id").alias("c_id"), F.col("vw").alias("c_vw"))
    return a.crossJoin(y).where("dst = c_id").groupBy(F.col("src").alias("id")).agg(semiring.add(semiring.mul(F.col("ew"), F.col("c_vw"))).alias("vw"))


def anti_join_by_algebra(r: DataFrame, s: DataFrame, on: str) -> DataFrame:
    kept = r.crossJoin(s.select(F.col(on).alias("_s")).distinct()).where(F.col(on) == F.col("_s")).select(r.columns)
    return r.subtract(kept)


def union_by_update_by_algebra(r: DataFrame, s: DataFrame, key: str) -> DataFrame:
    return anti_join_by_algebra(r, s, key).union(s.select(r.columns)).distinct()
