"""Ordering, label spreading, sets, cores and clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.semiring import OR_AND, PLUS_TIMES, priority
from ..model import Graph, simple, undirected
from ..operators.antijoin import anti_join
from ..operators.products import matmat, normalise
from ..plans.layout import remove
from ..plans.loop import Stats
from ..plans.storage import Generations, cut, cut_with, drop
from .ranking import laid, values
from .traversal import relax


class CycleError(ValueError):
    """Some nodes cannot be ordered."""


def toposort(g: Graph, strategy: str = "left_anti", on_cycle: str = "error", stats: Stats | None = None, fast: bool = False) -> DataFrame:
    """(id, level): a node's level is one more than its latest predecessor's.

    Each round two anti-joins find the nodes without unsorted predecessor, and one table is written: the nodes that
    were left, with a level where they are sorted now. Arcs shrink every few rounds as their sources are
    sorted. ``fast`` counts predecessors down instead. On a cycle: error, or ``report`` what could be ordered."""
    stats = stats if stats is not None else Stats()
    g = g.held()
    arcs, left = cut(g.edges.select("src", "dst").distinct()), g.nodes.select("id")
    if fast:
        return _toposort_counting(arcs, left, on_cycle, stats)
    sorted_: Generations | None = None
    level = 0
    while True:
        open_ = arcs.join(left.select(F.col("id").alias("src")), "src", "left_semi")
        layer = anti_join(left, open_, ("id", "dst"), strategy).select("id", F.lit(level).alias("level"))
        state, seen = cut_with(left.join(layer, "id", "left"), rows=F.count(F.lit(1)), sorted=F.count("level"))
        own = state.where("level is not null")
        own.table_path = state.table_path
        if sorted_ is None:
            sorted_ = Generations(own)
        elif seen["sorted"]:
            sorted_.add(own)
        left, level = state.where("level is null").select("id"), level + 1
        if not seen["sorted"] or seen["rows"] == seen["sorted"]:
            break
        stats.tick(seen["rows"], seen["sorted"])
        if level % 4 == 0:
            old, arcs = arcs, cut(arcs.join(left.select(F.col("id").alias("src")), "src", "left_semi"))
            drop(old)
    stats.iterations, stats.status = level - (not seen["sorted"]), "done"
    if on_cycle == "error" and seen["rows"] != seen["sorted"]:
        raise CycleError("the graph has a cycle")
    return sorted_.df.select("id", "level")


def _toposort_counting(arcs: DataFrame, nodes: DataFrame, on_cycle: str, stats: Stats) -> DataFrame:
    """One table a round: the open predecessors of the nodes that are left. Nodes with none are the round's level."""
    count = {"rows": F.count(F.lit(1)), "ready": F.count(F.when(F.col("need") == 0, 1))}
    need = nodes.join(arcs.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("need")), "id", "left")
    need, seen = cut_with(need.select("id", F.coalesce("need", F.lit(0)).alias("need")), **count)
    ready = lambda df, level: df.where("need = 0").select("id", F.lit(level).alias("level"))
    out = None
    level = 0
    while seen["ready"] or out is None:
        layer = ready(need, level)
        layer.table_path = need.table_path
        if out is None:
            out = Generations(layer)
        else:
            out.add(layer)
        stats.tick(seen["rows"], seen["ready"])
        done = arcs.join(layer.select(F.col("id").alias("src")), "src").groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("done"))
        need, seen = cut_with(need.where("need > 0").join(done, "id", "left").select("id", (F.col("need") - F.coalesce("done", F.lit(0))).alias("need")), **count)
        level += 1
    stats.status = "done"
    if on_cycle == "error" and seen["rows"]:
        raise CycleError("the graph has a cycle")
    return out.df


def keyword_roots(g: Graph, masks: DataFrame, keywords: int = 3, depth: int = 4, stats: Stats | None = None) -> DataFrame:
    """(id, mask) of nodes that reach every keyword within ``depth`` arcs. ``masks`` has (id, mask), a bit a keyword (63 at most)."""
    if not 1 <= keywords <= 63:
        raise ValueError("1 to 63 keywords")
    full = (1 << keywords) - 1
    back = g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit((1 << 63) - 1).alias("ew"))
    start = masks.groupBy("id").agg(F.bit_or(F.col("mask").cast("long")).alias("vw"))
    return relax(cut(back), start, OR_AND, depth, stats).where(F.col("vw") == full).select("id", F.col("vw").alias("mask"))


def keyword_roots_columns(g: Graph, masks: DataFrame, keywords: int = 3, depth: int = 4, stats: Stats | None = None) -> DataFrame:
    """As :func:`keyword_roots`, with one 0/1 column a keyword that is spread by its maximum: (id, k0, k1, ...) of the roots."""
    stats = stats if stats is not None else Stats()
    names = [f"k{i}" for i in range(keywords)]
    back = cut(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    bit = lambda i: (F.shiftright(F.col("mask").cast("long"), i) % 2).cast("int")
    now = cut(masks.groupBy("id").agg(*(F.max(bit(i)).alias(n) for i, n in enumerate(names))))
    for _ in range(depth):
        sent = back.join(now.withColumnRenamed("id", "src"), "src").select(F.col("dst").alias("id"), *names)
        old, (now, seen) = now, cut_with(now.unionByName(sent).groupBy("id").agg(*(F.max(n).alias(n) for n in names)), rows=F.count(F.lit(1)))
        drop(old)
        stats.tick(seen["rows"])
    stats.status = "done"
    return now.where(" and ".join(f"{n} = 1" for n in names))


def token_masks(texts: DataFrame, words: list[str]) -> DataFrame:
    """(id, mask) of ``texts`` (id, text): bit i is set where the text has the i-th word between white space, in any case."""
    tokens = F.split(F.lower(F.coalesce("text", F.lit(""))), r"\s+")
    bits = [F.when(F.array_contains(tokens, w), F.lit(1 << i)).otherwise(F.lit(0)) for i, w in enumerate(words)]
    mask = bits[0]
    for b in bits[1:]:
        mask = mask.bitwiseOR(b)
    return texts.select("id", mask.cast("long").alias("mask")).where("mask <> 0")


def majority_labels(g: Graph, labels: DataFrame, iters: int = 15, stats: Stats | None = None) -> DataFrame:
    """(id, label): all nodes at once take the most frequent label of the nodes that point at them; ties go to the smallest label.

    A node's own label is not counted; nodes without incoming arcs keep theirs. Arcs lie by their source, so a round
    moves the votes, counted by (node, label), and not the arcs."""
    stats = stats if stats is not None else Stats()
    now, seen = cut_with(labels.select("id", F.col("label").cast("long").alias("label")), rows=F.count(F.lit(1)))
    n = seen["rows"]
    e = laid(g.edges.select("src", "dst"), "src", n)
    for _ in range(iters):
        votes = e.join(values(now.select(F.col("id").alias("src"), "label"), n), "src").groupBy(F.col("dst").alias("id"), "label").agg(F.count("*").alias("n"))
        best = votes.groupBy("id").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("new"))
        new = now.join(best, "id", "left").select("id", F.coalesce("new", "label").alias("label"), (F.col("new") != F.col("label")).alias("changed"))
        new, seen = cut_with(new, rows=F.count(F.lit(1)), changed=F.count(F.when(F.col("changed"), 1)))
        drop(now)
        now = new.select("id", "label")
        now.table_path = new.table_path
        stats.tick(seen["rows"], seen["changed"])
        if not seen["changed"]:
            break
    stats.status = "done"
    remove(e)
    return now


def independent_set(g: Graph, seed: int = 42, order: str = "min", stats: Stats | None = None) -> DataFrame:
    """(id, round): no two are adjacent, no further node fits. A node whose number is the smallest (the largest with
    ``order="max"``) among its remaining neighbours joins; it and they go. Numbers come from id, round and seed, ties go to the smaller id.

    Rounds go on until no node is left; each takes at least the node of the extreme number."""
    if order not in ("min", "max"):
        raise ValueError(f"unknown order {order!r}")
    stats, way = stats if stats is not None else Stats(), 1 if order == "min" else -1
    arcs = cut(simple(undirected(g.edges.select("src", "dst", F.lit(1).alias("ew")))).select("src", "dst"))
    left, r, seen, out = g.nodes.select("id"), 0, None, None
    while seen is None or seen["left"]:
        r += 1
        number = lambda c: F.struct((way * priority(F.col(c), r, seed)).alias("p"), F.col(c).alias("i"))  # noqa: B023, E731
        met = arcs.groupBy(F.col("dst").alias("id")).agg(F.min(number("src")).alias("low"))
        won = cut(left.join(met, "id", "left").select("id", (F.col("low").isNull() | (number("id") < F.col("low"))).alias("won")))
        hit = arcs.join(won.where("won").select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id")).distinct().withColumn("hit", F.lit(True))
        state = won.join(hit, "id", "left").select("id", F.when(F.col("won"), r).alias("round"), (~F.col("won") & F.col("hit").isNull()).alias("stays"))
        state, seen = cut_with(state, rows=F.count(F.lit(1)), left=F.count(F.when(F.col("stays"), 1)), won=F.count("round"))
        drop(won)
        own = state.where("round is not null").select("id", "round")
        own.table_path = state.table_path
        if out is None:
            out = Generations(own)
        else:
            out.add(own)
        left = state.where("stays").select("id")
        if seen["left"]:
            stay = lambda c: left.select(F.col("id").alias(c))  # noqa: B023, E731
            old, arcs = arcs, cut(arcs.join(stay("src"), "src", "left_semi").join(stay("dst"), "dst", "left_semi"))
            drop(old)
        if seen["rows"]:
            stats.tick(seen["rows"], seen["won"])
    drop(arcs)
    stats.status = "done"
    return out.df


def independent_runs(g: Graph, runs: int = 10, seed: int = 42, order: str = "min") -> DataFrame:
    """(seed, size, rounds) of ``runs`` runs with different numbers; their mean is what one reports."""
    of, g, rows = g, g.held(), []
    for k in range(runs):
        stats = Stats()
        size = independent_set(g, seed + k, order, stats).count()
        rows.append((seed + k, size, stats.iterations))
    g.release(of)
    return of.nodes.sparkSession.createDataFrame(rows, "seed int, size long, rounds int")


def node_matching(g: Graph, by: str = "node", stats: Stats | None = None) -> DataFrame:
    """(a, b, round), a < b: disjoint adjacent pairs, none left over. Each node prefers its heaviest free neighbour
    (``by="node"``) or edge (``by="edge"``), ties to the smaller id; mutual preferences pair off.

    Rounds go on until no edge is left; the heaviest free node or edge pairs off in each."""
    stats = stats if stats is not None else Stats()
    e = simple(undirected(g.edges)).select("src", "dst", "ew")
    if by == "node":
        e = e.join(g.nodes.select(F.col("id").alias("dst"), F.col("vw").alias("w")), "dst")
    elif by == "edge":
        e = e.withColumn("w", F.col("ew"))
    else:
        raise ValueError(f"unknown preference {by!r}")
    arcs, seen = cut_with(e.select("src", "dst", "w"), rows=F.count(F.lit(1)))
    r, out = 0, None
    while seen["rows"] or out is None:
        r += 1
        # an edge's two ends see one weight; its two ids break ties alike at both
        tie = F.struct("w", (-F.least("src", "dst")).alias("x"), (-F.greatest("src", "dst")).alias("y")) if by == "edge" else F.struct("w", (-F.col("dst")).alias("x"))
        best = cut(arcs.groupBy("src").agg(F.max_by("dst", tie).alias("dst")))
        back = best.select(F.col("src").alias("dst"), F.col("dst").alias("src"))
        pairs = best.join(back, ["src", "dst"]).where("src < dst").select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(r).alias("round"))
        pairs, made = cut_with(pairs, n=F.count(F.lit(1)))
        if out is None:
            out = Generations(pairs)
        else:
            out.add(pairs)
        gone = pairs.select(F.explode(F.array("a", "b")).alias("id"))
        old = arcs
        arcs, seen = cut_with(arcs.join(gone.select(F.col("id").alias("src")), "src", "left_anti").join(gone.select(F.col("id").alias("dst")), "dst", "left_anti"), rows=F.count(F.lit(1)))
        drop(old, best)
        stats.tick(seen["rows"], made["n"])
    stats.status = "done"
    drop(arcs)
    return out.df


def kcore(g: Graph, k: int, strict: bool = True, stats: Stats | None = None) -> DataFrame:
    """(src, dst): arcs whose ends all keep a degree above k (at least k if not strict).

    An undirected graph has both directions of an edge, and a node's degree is its outgoing arcs; in a directed one it is
    incoming and outgoing arcs together."""
    stats = stats if stats is not None else Stats()
    arcs, seen = cut_with(g.edges.select("src", "dst").distinct(), rows=F.count(F.lit(1)))
    while seen["rows"]:
        ends = arcs.select(F.explode(F.array("src", "dst")).alias("id")) if g.directed else arcs.select(F.col("src").alias("id"))
        degree = cut(ends.groupBy("id").agg(F.count("*").alias("n")).where(F.col("n") > k if strict else F.col("n") >= k).select("id"))
        old, was = arcs, seen["rows"]
        kept = arcs.join(degree.select(F.col("id").alias("src")), "src", "left_semi").join(degree.select(F.col("id").alias("dst")), "dst", "left_semi")
        arcs, seen = cut_with(kept.select("src", "dst"), rows=F.count(F.lit(1)))
        drop(old, degree)
        stats.tick(seen["rows"], was - seen["rows"])
        if seen["rows"] == was:
            break
    stats.status = "done"
    return arcs


def core_numbers(g: Graph) -> DataFrame:
    """(id, core): the largest k of a k-core (degree at least k) that holds the node.

    k is raised to the smallest degree left, so there is one peeling for each core number that occurs."""
    g = g.held()
    rest, k = cut(g.edges.select("src", "dst").distinct()), 0
    out = Generations(cut(g.nodes.select("id", F.lit(0).alias("core"))))
    while True:
        ends = rest.select(F.explode(F.array("src", "dst")).alias("id")) if g.directed else rest.select(F.col("src").alias("id"))
        least = ends.groupBy("id").count().agg(F.min("count")).first()[0]
        if least is None:
            break
        k = max(k + 1, least)
        old, rest = rest, kcore(Graph(g.nodes, rest, g.directed), k, strict=False)
        drop(old)
        out.add(cut(rest.select(F.explode(F.array("src", "dst")).alias("id")).distinct().withColumn("core", F.lit(k).cast("int"))))
    return out.df.groupBy("id").agg(F.max("core").alias("core"))


def _triangles(arcs: DataFrame) -> DataFrame:
    """(a, b, c) once a triangle: arcs point from the smaller degree to the larger before they are joined."""
    degree = arcs.groupBy("src").agg(F.count("*").alias("d"))
    ranked = arcs.join(degree.withColumnRenamed("d", "ds"), "src").join(degree.select(F.col("src").alias("dst"), F.col("d").alias("dd")), "dst")
    up = cut(ranked.where("ds < dd or (ds = dd and src < dst)").select("src", "dst"))  # read three times
    two = up.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(up.select(F.col("src").alias("a"), F.col("dst").alias("c")), "a").where("b <> c")
    return two.join(up.select(F.col("src").alias("b"), F.col("dst").alias("c")), ["b", "c"])


def triangle_count(g: Graph) -> int:
    return _triangles(simple(undirected(g.edges)).select("src", "dst")).count()


def ktruss(g: Graph, k: int) -> DataFrame:
    """(src, dst), src < dst: edges that lie in at least k - 2 triangles of the rest."""
    arcs = cut(simple(undirected(g.edges)).select("src", "dst"))
    n = arcs.count()
    while n and k > 2:
        t = _triangles(arcs)
        sides = t.select("a", "b").unionByName(t.select(F.col("a"), F.col("c").alias("b"))).unionByName(t.select(F.col("b").alias("a"), F.col("c").alias("b")))
        kept = sides.groupBy(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).count().where(F.col("count") >= k - 2).select("src", "dst")
        new = cut(kept.unionByName(kept.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
        m = new.count()
        drop(arcs)
        arcs = new
        if m == n:
            break
        n = m
    return arcs.where("src < dst")


def markov_cluster(g: Graph, r: float = 2.0, prune: float = 1e-4, iters: int = 20, max_dense: int = 5000) -> DataFrame:
    """(id, cluster): flow spreads by squaring, is sharpened by powers, and small flow is cut off.

    Columns stay stochastic. A node's cluster is the smallest of the nodes that draw the largest flow from it."""
    n = g.nodes.count()
    if n > max_dense and prune <= 0:
        raise ValueError("without pruning the flow has n * n rows")
    e = g.edges.select("src", "dst", F.col("ew").cast("double").alias("ew")).unionByName(g.nodes.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(1.0).alias("ew")))
    m = cut(normalise(e.groupBy("src", "dst").agg(F.max("ew").alias("ew")), "dst", weighted=True))
    for _ in range(iters):
        wide = matmat(m, m, PLUS_TIMES)
        sharp = normalise(wide.select("src", "dst", F.pow("ew", F.lit(r)).alias("ew")), "dst", weighted=True)
        new = cut(normalise(sharp.where(F.col("ew") >= prune), "dst", weighted=True))
        pair = new.select("src", "dst", F.col("ew").alias("n")).join(m.select("src", "dst", F.col("ew").alias("o")), ["src", "dst"], "full_outer")
        gap = pair.agg(F.max(F.abs(F.coalesce("n", F.lit(0.0)) - F.coalesce("o", F.lit(0.0))))).first()[0]
        drop(m)
        m = new
        if gap is None or gap < 1e-9:
            break
    return m.groupBy(F.col("dst").alias("id")).agg(F.max_by("src", F.struct(F.round("ew", 9), -F.col("src"))).alias("cluster"))


def bisimulation(g: Graph, labels: DataFrame, stats: Stats | None = None) -> DataFrame:
    """(id, block): nodes of one label whose arcs lead to the same blocks, refined until the number of blocks rests.

    A block is named by its smallest member. The number of blocks grows each round, so the loop ends."""
    stats = stats if stats is not None else Stats()
    e = cut(g.edges.select("src", "dst").distinct())

    def named(df: DataFrame, *by: str) -> tuple[DataFrame, int]:
        low = df.groupBy(*by).agg(F.min("id").alias("block"))
        out, seen = cut_with(df.join(low, [df[c].eqNullSafe(low[c]) for c in by]).select(df["id"], low["block"]), blocks=F.count(F.when(F.col("id") == F.col("block"), 1)))
        return out, seen["blocks"]

    now, blocks = named(labels.select("id", "label").distinct(), "label")
    while True:
        to = e.join(now.select(F.col("id").alias("dst"), "block"), "dst").groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_set("block")).alias("to"))
        old, was = now, blocks
        now, blocks = named(now.join(to, "id", "left").select("id", F.col("block").alias("was"), F.coalesce("to", F.array().cast("array<long>")).alias("to")), "was", "to")
        drop(old)
        stats.tick(blocks)
        if blocks == was:
            break
    stats.status = "done"
    drop(e)
    return now


def components_summary(components: DataFrame) -> DataFrame:
    return components.groupBy("component").agg(F.count("*").alias("size"), F.min("id").alias("low"), F.max("id").alias("high"))


def degree_distribution(edges: DataFrame) -> DataFrame:
    return edges.groupBy("src").count().groupBy(F.col("count").alias("degree")).agg(F.count("*").alias("nodes"))


def topk(rank: DataFrame, k: int, value: str = "rank") -> DataFrame:
    return rank.orderBy(F.col(value).desc(), "id").limit(k)


def topk_per_group(df: DataFrame, group: str, k: int, value: str = "rank") -> DataFrame:
    turn = F.row_number().over(Window.partitionBy(group).orderBy(F.col(value).desc(), "id"))
    return df.withColumn("turn", turn).where(F.col("turn") <= k)
