"""Join-then-aggregate products over a semiring, and the algebra around them.

Both products are an equi-join and a group-by; Spark combines before the shuffle. They never
collect and never cross-join. Absent rows are the semiring's zero."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import PLUS_TIMES, Semiring

_OTHER = {"src": "dst", "dst": "src"}


def matmat(a: DataFrame, b: DataFrame, semiring: Semiring = PLUS_TIMES, a_on: str = "dst", b_on: str = "src") -> DataFrame:
    """(src, dst, ew): a.b, or a transposed form by the choice of join columns."""
    left = a.select(F.col(a_on).alias("_k"), F.col(_OTHER[a_on]).alias("src"), F.col("ew").alias("_a"))
    right = b.select(F.col(b_on).alias("_k"), F.col(_OTHER[b_on]).alias("dst"), F.col("ew").alias("_b"))
    return left.join(right, "_k").groupBy("src", "dst").agg(semiring.add(semiring.mul(F.col("_a"), F.col("_b"))).alias("ew"))


#: Rows of each side that :func:`matmat_blocks` multiplies at a time, and columns it holds densely.
BLOCK, WIDTH = 2048, 4096


def _block_product(left: pa.Table, right: pa.Table) -> pa.Table:
    """(src, dst, ew) of two blocks of (row, key, value) lists: exact integer sums, and a row wherever the two have a key in common."""
    def entries(t: pa.Table, row: str, value: str):
        flat = lambda c: t.column(c).combine_chunks().flatten()
        return flat(row).dictionary_encode(null_encoding="encode"), flat(f"{row}_k").to_numpy(zero_copy_only=False), flat(value).to_numpy(zero_copy_only=False)

    none = pa.table({n: pa.array([], pa.int64()) for n in ("src", "dst", "ew")})
    if not left.num_rows or not right.num_rows:
        return none
    (i, ki, a), (j, kj, b) = entries(left, "src", "a"), entries(right, "dst", "b")
    shared = np.intersect1d(ki, kj)
    if not len(shared):
        return none
    most = int(max(abs(int(a.min())), abs(int(a.max())))) * int(max(abs(int(b.min())), abs(int(b.max())))) * len(shared)
    kind = np.float64 if most < 1 << 53 else np.int64 if most < 1 << 63 else object  # exact in any case
    total = np.zeros((len(i.dictionary), len(j.dictionary)), kind)
    met = np.zeros(total.shape, bool)
    for at in range(0, len(shared), WIDTH):
        part, sides = shared[at : at + WIDTH], []
        for rows, keys, values in ((i, ki, a), (j, kj, b)):
            place = np.searchsorted(part, keys).clip(max=len(part) - 1)
            own = part[place] == keys
            x, there = np.zeros((len(rows.dictionary), len(part)), kind), np.zeros((len(rows.dictionary), len(part)), np.float32)
            row = rows.indices.to_numpy(zero_copy_only=False)[own]
            np.add.at(x, (row, place[own]), values[own])
            there[row, place[own]] = 1
            sides += [x, there]
        total += sides[0] @ sides[2].T
        met |= sides[1] @ sides[3].T > 0
    r, c = np.nonzero(met)
    ew = total[r, c]
    return pa.table({"src": i.dictionary.take(pa.array(r)), "dst": j.dictionary.take(pa.array(c)), "ew": pa.array(ew, pa.int64()) if kind is object else pa.array(ew.astype(np.int64))})


def matmat_blocks(a: DataFrame, b: DataFrame, a_on: str = "dst", b_on: str = "src") -> DataFrame:
    """As :func:`matmat` over plus and times of integers, for dense products: pairs of blocks of ``BLOCK`` rows each are
    multiplied as matrices, so that no row is made for each common key of two rows."""
    def blocks(m: DataFrame, on: str, row: str, value: str) -> tuple[DataFrame, int]:
        e = m.where(F.col(on).isNotNull()).select(F.col(_OTHER[on]).cast("long").alias(row), F.col(on).cast("long").alias(f"{row}_k"), F.col("ew").cast("long").alias(value))
        n = max(1, -(-e.select(row).distinct().count() // BLOCK))
        packed = e.groupBy(F.pmod(F.xxhash64(row), F.lit(n)).alias(f"{row}_b")).agg(F.collect_list(F.struct(F.coalesce(value, F.lit(0)).alias(value), f"{row}_k", row)).alias("x"))
        return packed.select(f"{row}_b", F.col(f"x.{row}").alias(row), F.col(f"x.{row}_k").alias(f"{row}_k"), F.col(f"x.{value}").alias(value)), n

    (left, n), (right, m) = blocks(a, a_on, "src", "a"), blocks(b, b_on, "dst", "b")
    pair = lambda df, other, most: df.withColumn(other, F.explode(F.sequence(F.lit(0).cast("long"), F.lit(most - 1).cast("long"))))
    left, right = pair(left, "dst_b", m), pair(right, "src_b", n)
    return left.groupBy("src_b", "dst_b").cogroup(right.groupBy("src_b", "dst_b")).applyInArrow(_block_product, "src long, dst long, ew long")


def matvec(
    a: DataFrame,
    c: DataFrame,
    semiring: Semiring = PLUS_TIMES,
    on: str = "dst",
    post: Callable[[Column], Column] | None = None,
    value: str = "vw",
) -> DataFrame:
    """(id, vw): edges joined with node values on ``on``, grouped by the other end.

    on="dst" is A.v, on="src" is A'.v. ``c`` may hold a frontier only: nodes that are absent add nothing."""
    right = c.select(F.col("id").alias(on), F.col(value).alias("_v"))
    total = semiring.add(semiring.mul(F.col("ew"), F.col("_v")))
    return a.join(right, on).groupBy(F.col(_OTHER[on]).alias("id")).agg((post(total) if post else total).alias("vw"))


def ewise_add(a: DataFrame, b: DataFrame, semiring: Semiring = PLUS_TIMES) -> DataFrame:
    return a.select("src", "dst", "ew").unionByName(b.select("src", "dst", "ew")).groupBy("src", "dst").agg(semiring.add(F.col("ew")).alias("ew"))


def ewise_mul(a: DataFrame, b: DataFrame, semiring: Semiring = PLUS_TIMES) -> DataFrame:
    right = b.select("src", "dst", F.col("ew").alias("_b"))
    return a.join(right, ["src", "dst"]).select("src", "dst", semiring.mul(F.col("ew"), F.col("_b")).alias("ew"))


def transpose(m: DataFrame) -> DataFrame:
    """A renaming: no data moves."""
    return m.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "ew")


def inverse(m: DataFrame) -> DataFrame:
    """Not an operator of the algebra: no composition of the four operators inverts a matrix in a bounded number of rounds."""
    raise NotImplementedError("matrix inverse is outside the algebra")


def identity(nodes: DataFrame, one=1) -> DataFrame:
    return nodes.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(one).alias("ew"))


def with_unit_diagonal(m: DataFrame, nodes: DataFrame, semiring: Semiring) -> DataFrame:
    """m plus the identity: makes a keyed overwrite keep a node's own value."""
    one = identity(nodes, semiring.one).withColumn("ew", F.col("ew").cast(m.schema["ew"].dataType))
    return ewise_add(m, one, semiring)


def semi_join(r: DataFrame, s: DataFrame, on: list[str]) -> DataFrame:
    return r.join(s.select(*on), on, "left_semi")


def theta_join(r: DataFrame, s: DataFrame, low: Column | None = None, *, value: str, start: str, stop: str, width: float) -> DataFrame:
    """Rows of r with start <= value < stop of s, by bins of ``width``: an equi-join instead of a nested loop.

    Each interval of s is copied into the bins it touches, so choose a width near the usual interval."""
    left = r.withColumn("_bin", F.floor(F.col(value) / width))
    right = s.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(stop) / width))))
    met = left.join(right, "_bin").where((F.col(value) >= F.col(start)) & (F.col(value) < F.col(stop))).drop("_bin")
    return met.where(low) if low is not None else met


def asof_join(r: DataFrame, s: DataFrame, key: str, at: str, s_at: str, value: str) -> DataFrame:
    """Each row of r with the last value of s of the same key at or before its time; one exchange by key."""
    both = r.select("*", F.col(at).alias("_t"), F.lit(1).alias("_k"), F.lit(None).cast(s.schema[value].dataType).alias("_v")).unionByName(
        s.select(key, F.col(s_at).alias("_t"), F.lit(0).alias("_k"), F.col(value).alias("_v")), allowMissingColumns=True
    )
    from pyspark.sql import Window

    last = F.last("_v", ignorenulls=True).over(Window.partitionBy(key).orderBy("_t", "_k").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn(f"{value}_asof", last).where("_k = 1").drop("_t", "_k", "_v")


def difference(r: DataFrame, s: DataFrame) -> DataFrame:
    """Whole rows of r that are not in s, as sets."""
    return r.subtract(s)


def degrees(edges: DataFrame) -> DataFrame:
    """(id, out_degree, in_degree) of every end, in one shuffle."""
    ends = edges.select(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(
        edges.select(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i"))
    )
    return ends.groupBy("id").agg(F.sum("o").alias("out_degree"), F.sum("i").alias("in_degree"))


def normalise(m: DataFrame, by: str = "src", weighted: bool = False) -> DataFrame:
    """Stochastic rows (by="src") or columns. A sum joined back rather than a window, so a hub is not one task's.

    Weights that add up to 0 become 0."""
    total = m.groupBy(by).agg((F.sum("ew") if weighted else F.count("*")).cast("double").alias("_n"))
    part = F.coalesce(F.try_divide(F.col("ew"), F.col("_n")), F.lit(0.0)) if weighted else 1 / F.col("_n")
    return m.join(total, by).select("src", "dst", part.cast("double").alias("ew"))


def attach_labels(nodes: DataFrame, seed: int, labels: int) -> DataFrame:
    from ..functions.semiring import priority

    return nodes.withColumn("label", priority(F.col("id"), 0, seed) % labels)


def attach_weights(nodes: DataFrame, seed: int, most: int = 1000) -> DataFrame:
    from ..functions.semiring import priority

    return nodes.withColumn("vw", priority(F.col("id"), 1, seed) % most + 1)
