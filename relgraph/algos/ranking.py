"""Always-active algorithms: every node sends in every round."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.semiring import PLUS_TIMES
from ..model import Graph
from ..operators.products import matmat, matvec, normalise, transpose
from ..operators.upsert import union_by_update
from ..plans.layout import pin, remove
from ..plans.loop import Stats
from ..plans.storage import cut, cut_with, drop

#: Rounds that one job chains where a round reads the state once.
CHAIN = 5


#: So many counted nodes have values of some MB, which are broadcast to the edges; more are joined where both lie by key.
BROADCAST_NODES = 500_000


def laid(df: DataFrame, by: str, nodes: int) -> DataFrame:
    """``df`` written so that rounds that join it with node values on ``by`` do not move it: in any order where the values are
    broadcast, else in as many buckets as the session has shuffle partitions."""
    return cut(df) if nodes <= BROADCAST_NODES else pin(df, by, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def values(v: DataFrame, nodes: int) -> DataFrame:
    """``v`` with the hint of the way in which it meets a table that :func:`laid` wrote."""
    return F.broadcast(v) if nodes <= BROADCAST_NODES else v.hint("shuffle_hash")


def _iterate(state: DataFrame, step, iters: int, chain: int, tolerance: float | None = None, value: str = "vw", stats: Stats | None = None) -> DataFrame:
    """``step`` ``iters`` times; lineage is cut every ``chain`` rounds, and there the largest change is measured."""
    stats = stats if stats is not None else Stats()
    if not iters:
        return cut(state)
    now, held, last = state, state, 0
    for k in range(1, iters + 1):
        now = step(now)
        stats.iterations = k
        if k - last >= chain or k == iters:
            now, seen = cut_with(now, rows=F.count(F.lit(1)))
            stats.iterations = k - 1
            stats.tick(seen["rows"])
            last, done = k, False
            if tolerance is not None:
                pair = now.select("id", F.col(value).alias("_n")).join(held.select("id", F.col(value).alias("_o")), "id", "full_outer")
                done = (pair.agg(F.max(F.abs(F.coalesce("_n", F.lit(0.0)) - F.coalesce("_o", F.lit(0.0))))).first()[0] or 0.0) <= tolerance
            drop(held)
            held = now
            if done:
                break
    stats.status = "done"
    return now


def pagerank(
    g: Graph, c: float = 0.85, iters: int = 15, init: float | None = None, sources: str = "teleport", dangling: str = "ignore",
    weighted: bool = False, strategy: str = "outer_join", tolerance: float | None = None, chain: int = CHAIN,
    start: DataFrame | None = None, stats: Stats | None = None,
) -> DataFrame:
    """(id, rank). Nodes without incoming arcs: ``teleport`` gets (1-c)/n as the textbook says, ``keep`` holds its
    initial value (keyed overwrite), ``drop`` vanishes (the relation is replaced).

    ``init`` is 1/n if None; ``start`` (id, rank) is a warm start, for instance the ranks before some arcs came.
    ``dangling="uniform"`` hands the rank of nodes without outgoing arcs to all. Arcs are laid out by their source
    once; a round exchanges the partial sums alone."""
    if sources not in ("teleport", "keep", "drop") or dangling not in ("ignore", "uniform"):
        raise ValueError("unknown mode")
    of, g = g, g.held()
    n = g.nodes.count()
    e, nodes = laid(normalise(g.edges.select("src", "dst", "ew"), "src", weighted), "src", n), laid(g.nodes.select("id"), "id", n)
    first = (1.0 / n if n else 0.0) if init is None else float(init)
    base = (1 - c) / n if n else 0.0
    lost = cut(nodes.join(e.select(F.col("src").alias("id")).distinct(), "id", "left_anti")) if dangling == "uniform" else None

    def step(v: DataFrame) -> DataFrame:
        sent = matvec(e, values(v, n), PLUS_TIMES, on="src", post=lambda t: c * t + base)
        if sources == "teleport":
            new = nodes.join(values(sent, n), "id", "left").select("id", F.coalesce("vw", F.lit(base)).alias("vw"))
        elif sources == "keep":
            new = union_by_update(v, sent, ["id"], strategy, check=False)
        else:
            new = sent
        if lost is not None:
            extra = lost.join(v, "id").agg((F.coalesce(F.sum("vw"), F.lit(0.0)) * c / n).alias("_x"))  # one row
            new = new.crossJoin(F.broadcast(extra)).select("id", (F.col("vw") + F.col("_x")).alias("vw"))
        return new

    state = nodes.withColumn("vw", F.lit(first))
    if start is not None:
        state = nodes.join(start.select("id", F.col("rank").alias("_r")), "id", "left").select("id", F.coalesce("_r", F.lit(first)).alias("vw"))
    # keep reads the state twice a round and would double the plan with each chained round
    out = _iterate(state, step, iters, 1 if sources == "keep" or lost is not None else chain, tolerance, stats=stats)
    remove(e, nodes, lost)
    g.release(of)
    return out.select("id", F.col("vw").alias("rank"))


def restart_rank(g: Graph, restart: DataFrame, c: float = 0.85, iters: int = 15, chain: int = CHAIN, stats: Stats | None = None) -> DataFrame:
    """(id, rank) with teleports to ``restart`` (id, vw, sum 1); with vw = 1/n everywhere it is PageRank."""
    of, g = g, g.held()
    n = g.nodes.count()
    e = laid(normalise(g.edges.select("src", "dst", "ew"), "src"), "src", n)
    back = laid(g.nodes.select("id").join(restart.select("id", F.col("vw").alias("_p")), "id", "left").select("id", F.coalesce("_p", F.lit(0.0)).alias("_p")), "id", n)

    def step(v: DataFrame) -> DataFrame:
        sent = matvec(e, values(v, n), PLUS_TIMES, on="src")
        return back.join(values(sent, n), "id", "left").select("id", (c * F.coalesce("vw", F.lit(0.0)) + (1 - c) * F.col("_p")).alias("vw"))

    out = _iterate(back.select("id", F.col("_p").alias("vw")), step, iters, chain, stats=stats)
    remove(e, back)
    g.release(of)
    return out.select("id", F.col("vw").alias("rank"))


def hits(g: Graph, iters: int = 15, orientation: str = "textbook", missing: str = "zero", norm: str = "l2", stats: Stats | None = None) -> DataFrame:
    """(id, hub, authority). Authorities sum the hubs that point at them, hubs the authorities of this round.

    ``orientation="printed"`` swaps the roles as on the reversed graph; ``missing="drop"`` joins the
    two halves and loses nodes that lack one, ``"zero"`` keeps them with 0. Where a norm is 0, as without arcs, values are 0.
    Arcs are laid out once by each end, so neither product moves them."""
    if orientation not in ("textbook", "printed") or missing not in ("zero", "drop") or norm not in ("l2", "l1"):
        raise ValueError("unknown mode")
    stats = stats if stats is not None else Stats()
    of, g = g, g.held()
    n = g.nodes.count()
    e = g.edges.select("src", "dst", F.lit(1.0).alias("ew"))
    e = e if orientation == "textbook" else transpose(e)
    by_src, nodes = laid(e, "src", n), laid(g.nodes.select("id"), "id", n)
    by_dst = by_src if n <= BROADCAST_NODES else laid(e, "dst", n)
    size = (lambda x: F.sqrt(F.sum(F.col(x) * F.col(x)))) if norm == "l2" else (lambda x: F.sum(F.abs(x)))

    now = nodes.select("id", F.lit(1.0).alias("hub"), F.lit(1.0).alias("authority"))
    now = now if iters else cut(now)
    for _ in range(iters):
        a = matvec(by_src, values(now.select("id", F.col("hub").alias("vw")), n), PLUS_TIMES, on="src").withColumnRenamed("vw", "authority")
        b = matvec(by_dst, values(a.select("id", F.col("authority").alias("vw")), n), PLUS_TIMES, on="dst").withColumnRenamed("vw", "hub")
        both = b.join(a, "id", "inner" if missing == "drop" else "full_outer")
        if missing == "zero":
            both = nodes.join(both, "id", "left").select("id", F.coalesce("hub", F.lit(0.0)).alias("hub"), F.coalesce("authority", F.lit(0.0)).alias("authority"))
        both, seen = cut_with(both.select("id", "hub", "authority"), rows=F.count(F.lit(1)), h=size("hub"), a=size("authority"))
        old, held = now, both
        part = lambda x, by: F.col(x) / F.lit(float(by)) if by else F.lit(0.0)
        now = both.select("id", part("hub", seen["h"]).alias("hub"), part("authority", seen["a"]).alias("authority"))
        now.table_path = held.table_path
        drop(old)
        stats.tick(seen["rows"])
    stats.status = "done"
    remove(by_src, by_dst, nodes)
    g.release(of)
    return now


def simrank(g: Graph, decay: float = 0.8, iters: int = 5, min_score: float = 0.0, max_dense: int = 5000, top: int | None = None, source: int | None = None) -> DataFrame:
    """(src, dst, score): two nodes are as alike as what points at them; the diagonal is 1.

    ``min_score`` drops small scores each round, which makes the result approximate and sparse. ``source`` gives the rows of one
    node, ``top`` the best others of each node, ties to the smaller id."""
    g = g.held()
    n = g.nodes.count()
    if n > max_dense and min_score <= 0:
        raise ValueError(f"{n} nodes would give up to {n * n} rows; set min_score or max_dense")
    # W: row i holds 1 / indegree for each in-neighbour
    w = cut(transpose(normalise(g.edges.select("src", "dst", F.lit(1.0).alias("ew")), "dst")))
    one = cut(g.nodes.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(1.0).alias("ew")))
    now = one
    for _ in range(iters):
        half = matmat(w, now, PLUS_TIMES)
        full = matmat(half, transpose(w), PLUS_TIMES)
        scaled = full.select("src", "dst", (F.lit(decay) * F.col("ew")).alias("ew"))
        new = scaled.unionByName(one).groupBy("src", "dst").agg(F.max("ew").alias("ew"))
        if min_score > 0:
            new = new.where(F.col("ew") >= min_score)
        now = cut(new)
    out = now.select("src", "dst", F.col("ew").alias("score"))
    if source is not None:
        out = out.where(F.col("src") == source)
    if top is not None:
        turn = F.row_number().over(Window.partitionBy("src").orderBy(F.round("score", 9).desc(), "dst"))
        out = out.where("src <> dst").withColumn("turn", turn).where(F.col("turn") <= top).drop("turn")
    return out
