"""Nearest neighbours by collision-counting hashing.

``PROJECTIONS`` random lines give every vector as many numbers; an index block keeps one sorted
array for each line. A query opens a window round its own number on every line, and a vector
collides once for each window that holds it. Virtual rehashing widens the windows step by step, from the width that some
vectors of the block itself needed, until enough vectors reach the collision threshold, ``THRESHOLD`` of the lines. Where more do than
are asked for, the threshold rises to the most collisions that leave enough. Vectors at the threshold are verified by exact distance.

The index is made once: a task writes a row for each block of the vectors it reads, with the blocks' sorted orders, to the
shared folder. Queries pass over the stored blocks in groups of at most about ``QUERY_BYTES``, each sent to all tasks, and a block
gives the k nearest of each query; those lists meet in one aggregate by query.

``VERIFY`` is the share of a block's vec_ids that is verified, or a few more where collisions tie. Collisions on 96 lines rank
vectors by distance well enough that a fifth of a block holds 0.95 of the ten nearest even where near and far hardly differ (64
normal coordinates). Results are exact distances in double precision, so a neighbour can be missed but never misrated.

Defined cases: vectors that are null, zero, of another length than most vectors of the table (of equally many, the longer), or hold
null or non-finite components take no part, neither do rows without vec_id; rows with the query's own vec_id are
not its candidates; a vec_id that occurs more than once counts with its nearest vector, as query
with each of its vectors; ties go to the smaller vec_id; fewer candidates than k are all returned; an empty table, or
one without queries, gives no rows; very long vectors pass in smaller blocks; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.storage import cut

PROJECTIONS = 96
THRESHOLD = 0.8
VERIFY = 0.2
INDEX_BLOCK = 1 << 15
QUERY_BYTES = 1 << 25
WIDEN = 1.15
LEVELS = 40
BLOCK = "ids binary, vectors binary, orders binary"
HITS = "query_id long, vec_id long, score double"


def usable(embeddings: DataFrame, vector: str = "embedding") -> DataFrame:
    """(vec_id, v): vectors that take part, but for their length."""
    v = F.col(vector).cast("array<double>")
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    some = F.exists(v, lambda x: x != 0)
    return embeddings.select(F.col("vec_id").cast("long"), v.alias("v")).where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.coalesce(some, F.lit(False)))


@lru_cache(2)
def lines(width: int, number: int = PROJECTIONS) -> np.ndarray:
    return np.random.default_rng(20240229).standard_normal((width, number))


class Index:
    """Sorted projections of one block of vectors."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, order: np.ndarray | None = None):
        self.ids, self.vectors = ids, vectors
        names, self.place = np.unique(ids, return_inverse=True)
        self.number = len(names)
        on = vectors @ lines(vectors.shape[1])
        if order is None:
            order = np.argsort(on, axis=0, kind="stable").T
        self.order = np.ascontiguousarray(order, np.int32)
        self.sorted = np.take_along_axis(on.T, self.order.astype(np.int64), 1)
        spread = on.std(0).mean() if len(ids) > 1 else 1.0
        self.levels = max(float(spread), 1e-9) / 16 * WIDEN ** np.arange(LEVELS)
        # all lines in one sorted array, each moved beyond the one before it
        self.low, self.high = self.sorted[:, 0] - 1, self.sorted[:, -1] + 1
        self.shift = np.concatenate([[0], np.cumsum(self.high - self.low + 1)[:-1]]) - self.low
        self.flat, self.head = (self.sorted + self.shift[:, None]).ravel(), np.arange(len(self.order)) * len(ids)
        self.start: dict[int, int] = {}

    def windows(self, at: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
        """First and last place of the window of each query on each line."""
        ends = (np.clip(at + w, self.low, self.high) + self.shift for w in (-self.levels[level], self.levels[level]))
        low, high = (np.searchsorted(self.flat, e.ravel(), side).reshape(at.shape) for e, side in zip(ends, ("left", "right"), strict=True))
        return np.clip(low - self.head, 0, len(self.ids)), np.clip(high - self.head, 0, len(self.ids))

    def distinct(self, found: np.ndarray) -> int:
        """How many vec_ids the rows ``found`` have."""
        return len(found) if self.number == len(self.ids) else int(np.count_nonzero(np.bincount(self.place[found], minlength=self.number)))

    def collisions(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """In how many windows each vector lies; of windows that hold most of the block the outside is counted."""
        n, number = len(self.ids), len(self.order)
        if 2 * int((high - low).sum()) <= n * number:
            return np.bincount(np.concatenate([o[a:z] for o, a, z in zip(self.order, low, high, strict=True)]), minlength=n)
        outside = [o[:a] for o, a in zip(self.order, low, strict=True)] + [o[z:] for o, z in zip(self.order, high, strict=True)]
        return number - np.bincount(np.concatenate(outside), minlength=n)

    def enough(self, counts: np.ndarray, need: int) -> bool:
        found = counts >= max(1, round(THRESHOLD * len(self.order)))
        return np.count_nonzero(found) >= need and self.distinct(np.flatnonzero(found)) >= need

    def first_level(self, need: int) -> int:
        """The lowest level at which half of some vectors of the block, taken as queries, have enough collisions."""
        if need not in self.start:
            some = np.linspace(0, len(self.ids) - 1, min(8, len(self.ids))).astype(int)
            at, found = self.vectors[some] @ lines(self.vectors.shape[1]), []
            for q in range(len(some)):
                low, high = 0, LEVELS - 1
                while low < high:
                    middle = (low + high) // 2
                    a, z = self.windows(at[q : q + 1], middle)
                    low, high = (low, middle) if self.enough(self.collisions(a[0], z[0]), need) else (middle + 1, high)
                found.append(low)
            self.start[need] = sorted(found)[len(found) // 2]
        return self.start[need]

    def candidates(self, at: np.ndarray, need: int) -> Iterator[np.ndarray]:
        """For each query (a row of projections) the vectors at the collision threshold, of ``need`` vec_ids at least."""
        n, number, start = len(self.ids), len(self.order), self.first_level(need)
        for first in range(0, len(at), 64):
            some = at[first : first + 64]
            low, high = self.windows(some, start)
            for q in range(len(some)):
                level, counts = start, self.collisions(low[q], high[q])
                while not self.enough(counts, need) and level < LEVELS - 1:
                    level += 1
                    a, z = self.windows(some[q : q + 1], level)
                    counts = self.collisions(a[0], z[0])
                if not self.enough(counts, need):
                    yield np.arange(n)
                    continue
                many = np.cumsum(np.bincount(counts, minlength=number + 1)[::-1])
                bar = number - int(np.searchsorted(many, need))
                while self.distinct(np.flatnonzero(counts >= bar)) < need:
                    bar -= 1
                yield np.flatnonzero(counts >= bar)


def needed(index: Index, k: int) -> int:
    """How many vec_ids of a block are verified at least."""
    return min(index.number, 2 * k + 2 + int(np.ceil(VERIFY * index.number)))


def search_block(index: Index, ids: np.ndarray, queries: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place of query, vec_id, distance) of the k nearest verified vec_ids of each query."""
    who, ids_out, far = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
    for q, found in enumerate(index.candidates(queries @ lines(queries.shape[1]), needed(index, k))):
        found = found[index.ids[found] != ids[q]]
        gap = index.vectors[found] - queries[q]
        d = np.sqrt((gap * gap).sum(1))
        # the nearest rows, more of them until they have k vec_ids
        rows = k
        while rows < len(d):
            near = d <= np.partition(d, rows - 1)[rows - 1]
            if index.distinct(found[near]) >= k:
                found, d = found[near], d[near]
                break
            rows *= 4
        order = np.lexsort((index.ids[found], d))
        name = index.ids[found][order]
        _, first = np.unique(name, return_index=True)
        order = order[np.sort(first)][:k]
        who.append(np.full(len(order), q))
        ids_out.append(index.ids[found][order])
        far.append(d[order])
    return np.concatenate(who), np.concatenate(ids_out), np.concatenate(far)


def _matrix(lists: pa.Array, width: int) -> np.ndarray:
    return lists.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def build(rows: DataFrame, width: int, kind: str = "<f8", block: int = INDEX_BLOCK) -> DataFrame:
    """A row for each block of vectors: ids, vectors and the order of the block on every line."""
    most = max(256, min(block, (1 << 26) // (8 * width)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def flush() -> pa.RecordBatch:
            ids, vectors = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
            held.clear()
            columns = (ids.astype("<i8"), vectors.astype(kind), Index(ids, vectors).order.astype("<u2"))
            return pa.RecordBatch.from_arrays([pa.array([c.tobytes()], pa.binary()) for c in columns], ["ids", "vectors", "orders"])

        for batch in batches:
            names, vectors = batch.column(0).to_numpy(), _matrix(batch.column(1), width)
            at = 0
            while at < len(names):
                room = most - sum(len(h[0]) for h in held)
                held.append((names[at : at + room], vectors[at : at + room]))
                at += room
                if sum(len(h[0]) for h in held) >= most:
                    yield flush()
        if held:
            yield flush()

    return rows.mapInArrow(run, BLOCK)


def search(index: DataFrame, ids: np.ndarray, queries: np.ndarray, k: int, kind: str = "<f8") -> DataFrame:
    """(query_id, vec_id, score): the k nearest of each query in each stored block."""
    sent, width = index.sparkSession.sparkContext.broadcast((ids, queries)), queries.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, queries = sent.value
        for batch in batches:
            for names, vectors, orders in zip(*(batch.column(c) for c in ("ids", "vectors", "orders")), strict=True):
                own = np.frombuffer(names.as_buffer(), "<i8")
                block = Index(own, np.frombuffer(vectors.as_buffer(), kind).reshape(-1, width).astype(np.float64), np.frombuffer(orders.as_buffer(), "<u2").reshape(-1, len(own)))
                who, found, far = search_block(block, ids, queries, k)
                yield pa.RecordBatch.from_arrays([pa.array(ids[who]), pa.array(found), pa.array(far)], ["query_id", "vec_id", "score"])

    return index.mapInArrow(run, HITS)


def nearest(embeddings: DataFrame, every: int = 100, k: int = 10, vector: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest of each row whose vec_id is divisible by ``every``."""
    spark, rows = embeddings.sparkSession, usable(embeddings, vector)
    of = embeddings.schema[vector].dataType
    kind = "<f4" if isinstance(of, T.ArrayType) and isinstance(of.elementType, T.FloatType) else "<f8"
    usual = rows.groupBy(F.size("v").alias("width")).count().orderBy(F.col("count").desc(), F.col("width").desc()).first()
    if usual is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    rows = rows.where(F.size("v") == usual.width)
    asked = rows.where(F.col("vec_id") % every == 0).distinct()
    per = max(1, QUERY_BYTES // (8 * usual.width))
    parts = -(-asked.count() // per)
    index, found = cut(build(rows, usual.width, kind)), []
    # rows are dealt to groups by vec_id and vector, so a group is of about ``per`` rows even if one vec_id repeats
    asked = cut(asked.withColumn("part", F.pmod(F.xxhash64("vec_id", "v"), F.lit(max(parts, 1)))))
    for part in range(parts):
        table = asked.where(F.col("part") == part).select("vec_id", "v").orderBy("vec_id").toArrow()
        ids, queries = table.column(0).to_numpy(), _matrix(table.column(1).combine_chunks(), usual.width)
        if len(ids):
            best = _best(search(index, ids, np.ascontiguousarray(queries), k, kind), k)
            found.append(cut(best) if parts > 1 else best)
    if not found:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def _best(hits: DataFrame, k: int) -> DataFrame:
    """The k nearest of each query: a window whose limit is applied before the shuffle as well."""
    each = hits.groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return each.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
