"""Weak components by alternating star contraction: O(log n) rounds on any diameter."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import cut, drop


def _stars(edges: DataFrame) -> DataFrame:
    """One large-star and one small-star step over arcs (a, b) with a > b.

    The minimum of a neighbourhood is a map-side combined aggregate that is joined back, so a
    hub's arcs stay spread over tasks (a join that AQE can split) and never meet in one group."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    large = large.where("a > b").distinct()
    low = large.groupBy("a").agg(F.min("b").alias("m"))
    small = large.join(low, "a").where("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return small.unionByName(low.select("a", F.col("m").alias("b"))).distinct()


#: So many arcs are finished in one task; above it, and until a round gets below it, stars are contracted.
SMALL = 100_000


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Components of a counted, small number of arcs by union-find."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        top = x
        while root[top] != top:
            top = root[top]
        while root[x] != top:
            root[x], x = top, root[x]
        return top

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            for x in (a, b):
                root.setdefault(x, x)
            low, high = sorted((find(a), find(b)))
            root[high] = low
    ids = np.fromiter(root, np.int64, len(root))
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array([find(int(x)) for x in ids], pa.int64())], ["id", "component"])


def star_components(links: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 64, finish: int | None = None) -> DataFrame:
    """Every node of ``links`` with the smallest node of its component: (id, component).

    Nulls and loops link nothing; a node known by a loop alone is not returned. Every round is
    written to the shared folder and the one before it deleted. ``finish`` counted arcs or fewer are
    finished by one task (``SMALL`` if None); 0 contracts stars to the end."""
    least = SMALL if finish is None else finish
    arcs = links.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).where(
        F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))
    )
    now, seen = cut(arcs.distinct()), None
    for _ in range(max_rounds):
        state = now.agg(F.count("*"), F.expr("bit_xor(xxhash64(a, b))"), F.sum(F.expr("pmod(xxhash64(b, a), 1000003)"))).first()
        if state == seen or not state[0]:
            break
        if state[0] <= least:
            out = cut(now.coalesce(1).select(F.col("a").cast("long"), F.col("b").cast("long")).mapInArrow(_finish, "id long, component long"))
            drop(now)
            return out
        seen, old = state, now
        now = cut(_stars(now))
        drop(old)
    else:
        raise RuntimeError(f"components not settled after {max_rounds} rounds")
    # settled: every non-root points at its root
    out = now.select(F.col("a").alias("id"), F.col("b").alias("component"))
    out = out.unionByName(now.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct())
    out.table_path = now.table_path
    return out
