"""Path-oriented algorithms: only what a round changed joins the edges in the next."""

from __future__ import annotations

from collections.abc import Callable
from math import ceil, log2

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import MAX_TIMES, MIN_PLUS, MIN_TIMES, PLUS_TIMES, Semiring
from ..model import Graph, undirected
from ..operators.products import ewise_add, matmat, matvec, transpose
from ..plans.loop import AppendDistinct, Policy, Stats, run
from ..plans.storage import Generations, cut, cut_with, drop


class NegativeCycleError(ValueError):
    """Distances do not settle."""


def relax(
    edges: DataFrame, start: DataFrame, semiring: Semiring, max_rounds: int | None = None, stats: Stats | None = None,
    until: Callable[[DataFrame], bool] | None = None,
) -> DataFrame:
    """(id, vw, round): values folded over incoming arcs until nothing improves, or ``until`` holds of the state.

    One exchange a round: old values and new messages meet by id, the changed rows are the frontier.
    Folding with the old value is what keeps the loop from losing it."""
    stats = stats if stats is not None else Stats()
    state = cut(start.select("id", F.col("vw"), F.lit(0).alias("round"), F.lit(True).alias("changed")))
    at, changes = 0, 0 if state.isEmpty() else 1
    while changes and (max_rounds is None or at < max_rounds) and not (until is not None and until(state)):
        at += 1
        sent = matvec(edges, state.where("changed"), semiring, on="src")
        both = state.select("id", "vw", "round").withColumn("old", F.col("vw")).unionByName(sent.select("id", "vw", F.lit(None).cast("int").alias("round"), F.lit(None).cast(state.schema["vw"].dataType).alias("old")))
        new = both.groupBy("id").agg(semiring.add(F.col("vw")).alias("vw"), F.max("old").alias("old"), F.max("round").alias("round"))
        changed = F.col("old").isNull() | (F.col("vw") != F.col("old"))
        new = new.select("id", "vw", F.when(changed, at).otherwise(F.col("round")).alias("round"), changed.alias("changed"))
        before = state
        state, seen = cut_with(new, rows=F.count(F.lit(1)), changes=F.count(F.when(F.col("changed"), 1)))
        drop(before)
        changes = seen["changes"]
        stats.tick(seen["rows"], changes)
    stats.status = "done" if not changes else "capped"
    return state.select("id", "vw", "round")


def bfs(g: Graph, source: int | list[int], reverse: bool = False, depth: int | None = None) -> DataFrame:
    """(id, visited, level) of what the sources reach."""
    g = g.held()
    edges = (transpose(g.edges) if reverse else g.edges).select("src", "dst", F.lit(1).alias("ew"))
    ids = [source] if isinstance(source, int) else list(source)
    start = g.nodes.where(F.col("id").isin(ids)).select("id", F.lit(1).alias("vw"))
    return relax(edges, start, MAX_TIMES, depth).select("id", F.col("vw").alias("visited"), F.col("round").alias("level"))


def reachable(g: Graph, a: int, b: int) -> bool:
    """Whether a path leads from a to b; stops in the round that meets b."""
    g = g.held()
    there = g.nodes.where(F.col("id") == a).select("id", F.lit(1).alias("vw"))
    met = lambda state: not state.where(F.col("id") == b).isEmpty()
    return met(relax(g.edges.select("src", "dst", F.lit(1).alias("ew")), there, MAX_TIMES, until=met))


def neighbourhood(g: Graph, node: int, hops: int) -> DataFrame:
    return bfs(g, node, depth=hops).select("id", "level")


def closure(g: Graph, mode: str = "linear", max_rows: int | None = None) -> DataFrame:
    """(src, dst) of all paths. ``squaring`` joins paths with paths and needs the logarithm of the rounds."""
    edges = cut(g.edges.select("src", "dst").distinct())

    def step(r: DataFrame, delta: DataFrame, _: int) -> DataFrame:
        left = delta if mode == "linear" else r
        right = (edges if mode == "linear" else r).select(F.col("src").alias("dst"), F.col("dst").alias("_to"))
        return left.join(right, "dst").select("src", F.col("_to").alias("dst"))

    if mode not in ("linear", "squaring"):
        raise ValueError(f"unknown mode {mode!r}")
    return run(edges, step, AppendDistinct(), Policy(max_rows=max_rows)).df


def weak_components(g: Graph, literal_rounds: int | None = None, extreme: str = "min", stats: Stats | None = None) -> DataFrame:
    """(id, component): the smallest id of each component (the largest with ``extreme="max"``), by labels over both directions.

    ``literal_rounds`` overwrites instead of folding and shows why that oscillates."""
    if extreme not in ("min", "max"):
        raise ValueError(f"unknown extreme {extreme!r}")
    ring = MIN_TIMES if extreme == "min" else MAX_TIMES
    g = g.held()
    edges = undirected(g.edges.select("src", "dst", F.lit(1).cast("long").alias("ew"))) if g.directed else g.edges.select("src", "dst", F.lit(1).cast("long").alias("ew"))
    start = g.nodes.select("id", F.col("id").cast("long").alias("vw"))
    if literal_rounds is not None:
        v = start
        for _ in range(literal_rounds):
            v = cut(matvec(edges, v, ring, on="src"))
        return v.select("id", F.col("vw").alias("component"))
    return relax(cut(edges) if g.directed else edges, start, ring, stats=stats).select("id", F.col("vw").alias("component"))


def sssp(g: Graph, source: int, unit: bool = False, parents: bool = False, target: int | None = None, stats: Stats | None = None) -> DataFrame:
    """(id, dist) of what the source reaches; negative arcs are allowed, negative cycles raise.

    With ``target`` the rounds end as soon as no frontier node is nearer than it: its distance is final then, others may
    not be. That needs arcs without negative length, which is checked."""
    g = g.held()
    edges = g.edges.select("src", "dst", (F.lit(1).cast("long") if unit else F.col("ew")).alias("ew"))
    kind = edges.schema["ew"].dataType
    start = g.nodes.where(F.col("id") == source).select("id", F.lit(0).cast(kind).alias("vw"))
    n, stats = g.nodes.count(), stats if stats is not None else Stats()
    until = None
    if target is not None:
        if not edges.where("ew < 0").isEmpty():
            raise ValueError("a target needs arcs of no negative length")

        def until(state: DataFrame) -> bool:
            row = state.agg(F.min(F.when(F.col("changed"), F.col("vw"))).alias("front"), F.min(F.when(F.col("id") == target, F.col("vw"))).alias("far")).first()
            return row.far is not None and (row.front is None or row.front >= row.far)

    out = relax(edges, start, MIN_PLUS, n + 1, stats, until)
    if stats.iterations > n:
        raise NegativeCycleError("a cycle of negative length is reachable")
    out = out.select("id", F.col("vw").alias("dist"))
    if not parents:
        return out
    tight = edges.join(out.select(F.col("id").alias("src"), F.col("dist").alias("_d")), "src").join(out.select(F.col("id").alias("dst"), "dist"), "dst").where("_d + ew = dist")
    return out.join(tight.groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("parent")), "id", "left")


def apsp(g: Graph, max_dense: int = 5000, literal: bool = False) -> DataFrame:
    """(src, dst, dist) by repeated min-plus squaring; refused for more than ``max_dense`` nodes, since it has n * n rows.

    ``literal`` squares without the zero diagonal and loses direct edges."""
    g = g.held()
    n = g.nodes.count()
    if n > max_dense:
        raise ValueError(f"{n} nodes would give up to {n * n} rows; max_dense is {max_dense}")
    kind = g.edges.schema["ew"].dataType
    zero = g.nodes.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(0).cast(kind).alias("ew"))
    now = cut(g.edges.select("src", "dst", "ew") if literal else ewise_add(g.edges, zero, MIN_PLUS))
    for _ in range(max(1, ceil(log2(max(n, 2))))):
        before, now = now, cut(matmat(now, now, MIN_PLUS))
        same = before.exceptAll(now).isEmpty() and now.exceptAll(before).isEmpty()
        drop(before)
        if same:
            break
    return now.select("src", "dst", F.col("ew").alias("dist"))


def diameter(g: Graph, sketch: bool = False) -> DataFrame:
    """(diameter, effective_diameter_90, pairs) from the growth of neighbourhoods, until none grows.

    Exact: pairs grow along arcs, n * n rows at most. ``sketch`` keeps one HLL sketch a node instead."""
    of, g = g, g.held()
    spark, edges = g.nodes.sparkSession, g.edges.select("src", "dst")
    if sketch:
        one = g.nodes.groupBy("id").agg(F.hll_sketch_agg("id").alias("s"))
        total = lambda df: cut_with(df, n=F.sum(F.hll_sketch_estimate("s")), rows=F.count(F.lit(1)))
        state, seen = total(one)
        size = [float(seen["n"] or 0)]
        while True:
            sent = edges.join(state.select(F.col("id").alias("dst"), "s"), "dst").select(F.col("src").alias("id"), "s")
            old = state
            state, seen = total(state.unionByName(sent).groupBy("id").agg(F.hll_union_agg("s").alias("s")))
            drop(old)
            if float(seen["n"] or 0) <= size[-1] * 1.000001:
                break
            size.append(float(seen["n"]))
    else:
        front = cut(g.nodes.select(F.col("id").alias("src"), F.col("id").alias("dst")))
        size, pairs = [front.count()], Generations(front)
        while True:
            new = front.select("src", F.col("dst").alias("_m")).join(edges.select(F.col("src").alias("_m"), "dst"), "_m").select("src", "dst").distinct()
            front, seen = cut_with(new.join(pairs.df, ["src", "dst"], "left_anti"), n=F.count(F.lit(1)))
            if not seen["n"]:
                break
            pairs.add(front)
            size.append(size[-1] + seen["n"])
        drop(front, *pairs.parts)
    g.release(of)
    far = next(k for k, s in enumerate(size) if s >= 0.9 * size[-1])
    return spark.createDataFrame([(len(size) - 1, far, int(round(size[-1])))], "diameter int, effective_diameter_90 int, pairs long")


def path_of(dist: DataFrame, target: int, limit: int = 100_000) -> list[int]:
    """Nodes from the source to ``target`` along the parents of :func:`sssp`; one lookup a step."""
    path, at = [target], target
    for _ in range(limit):
        row = dist.where(F.col("id") == at).select("parent").first()
        if row is None or row.parent is None:
            return path[::-1]
        at = row.parent
        path.append(at)
    raise ValueError("parents form a cycle")


def literal_overwrite(g: Graph, start: DataFrame, semiring: Semiring, rounds: int, on: str = "src", post: Column | None = None) -> DataFrame:
    """The printed loop: each round overwrites a node by its neighbours' sum alone."""
    from ..operators.upsert import union_by_update

    v = cut(start.select("id", "vw"))
    for _ in range(rounds):
        v = cut(union_by_update(v, matvec(g.edges, v, semiring, on=on), ["id"], check=False))
    return v


__all__ = ["PLUS_TIMES", "apsp", "bfs", "closure", "diameter", "literal_overwrite", "neighbourhood", "path_of", "reachable", "relax", "sssp", "weak_components"]
