"""What the loop is compared with: windowed recursion, the built-in recursive CTE, and a naive procedure."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.semiring import PLUS_TIMES
from ..model import Graph
from ..operators.products import matvec, normalise
from ..plans.storage import Generations, cut


def windowed_pagerank(g: Graph, iters: int = 15, distinct: bool = True, c: float = 0.85) -> DataFrame:
    """(level, id, rank, n_rows): every level's rows are kept, and a level is a windowed sum over the last one's joined rows.

    With ``distinct`` a level has a row a node; without, a row a joined row, so rows multiply and sums count too often."""
    g = g.held()
    e, n = cut(normalise(g.edges, "src")), g.nodes.count()
    level = cut(g.nodes.select("id", F.lit(0.0).alias("rank")))
    out = level.select(F.lit(0).alias("level"), "id", "rank")
    for k in range(1, iters + 1):
        met = e.join(level.select(F.col("id").alias("src"), "rank"), "src")
        total = F.sum(F.col("rank") * F.col("ew")).over(Window.partitionBy("dst"))
        new = met.select(F.col("dst").alias("id"), (c * total + (1 - c) / n).alias("rank"))
        level = cut(new.dropDuplicates(["id"]) if distinct else new)
        out = out.unionByName(level.select(F.lit(k).alias("level"), "id", "rank"))
    return out


def rows_per_level(levels: DataFrame) -> DataFrame:
    return levels.groupBy("level").agg(F.count("*").alias("n_rows"))


def windowed_sssp(g: Graph, source: int, rounds: int | None = None) -> DataFrame:
    """(id, dist) from all levels of a recursion that may only append; it goes on until a level is empty.

    On a graph with a cycle no level is: after as many levels as there are nodes that raises, unless ``rounds`` says when to stop."""
    g = g.held()
    level, n = cut(g.nodes.where(F.col("id") == source).select("id", F.lit(0).cast("long").alias("dist"))), g.nodes.count()
    out, k = Generations(level), 0
    while not level.isEmpty() and (rounds is None or k < rounds):
        k += 1
        if k > n:
            raise RuntimeError("an append-only recursion does not end on a graph with a cycle")
        met = g.edges.join(level.select(F.col("id").alias("src"), "dist"), "src")
        low = F.min(F.col("dist") + F.col("ew")).over(Window.partitionBy("dst"))
        level = cut(met.select(F.col("dst").alias("id"), low.alias("dist")).distinct())
        out.add(level)
    return out.df.groupBy("id").agg(F.min("dist").alias("dist"))


def sql99_closure(spark: SparkSession, edges: DataFrame, levels: int | None = None) -> DataFrame:
    """Closure of an acyclic graph by the built-in recursive CTE: linear, append only."""
    name = f"arcs_{uuid.uuid4().hex[:10]}"
    edges.select("src", "dst").createOrReplaceTempView(name)
    cap = f" max recursion level {levels}" if levels else ""
    return spark.sql(
        f"with recursive reach(src, dst){cap} as (select src, dst from {name} union all "
        f"select r.src, e.dst from reach r join {name} e on r.dst = e.src) select distinct src, dst from reach"
    )


def sql99_counter(spark: SparkSession, most: int) -> DataFrame:
    return spark.sql(f"with recursive t(n) as (select 1 union all select n + 1 from t where n < {int(most)}) select n from t")


def sql99_counter_of(spark: SparkSession, values: DataFrame) -> DataFrame:
    """(n): 1 up to the largest of ``values``, counted by the built-in recursion from an initial query that reads them."""
    name = f"values_{uuid.uuid4().hex[:10]}"
    values.select(F.col(values.columns[0]).cast("int").alias("v")).createOrReplaceTempView(name)
    return spark.sql(f"with recursive t(n, top) as (select 1, max(v) from {name} union all select n + 1, top from t where n < top) select n from t where n <= top")


def procedural_pagerank(g: Graph, iters: int = 15, c: float = 0.85) -> DataFrame:
    """The hand-written procedure: every relation of a round is a table of its own, and a count decides on the exit."""
    g = g.held()
    e, n = cut(normalise(g.edges, "src")), g.nodes.count()
    v = cut(g.nodes.select("id", F.lit(0.0).alias("vw")))
    for _ in range(iters):
        met = cut(e.join(v.select(F.col("id").alias("src"), "vw"), "src"))
        sent = cut(met.groupBy(F.col("dst").alias("id")).agg((c * F.sum(F.col("ew") * F.col("vw")) + (1 - c) / n).alias("new")))
        if not sent.count():
            break
        v = cut(v.join(sent, "id", "full_outer").select("id", F.coalesce("new", "vw").alias("vw")))
    return v.select("id", F.col("vw").alias("rank"))


def pagerank_power(g: Graph, iters: int = 15, c: float = 0.85) -> DataFrame:
    """Exact reference on small graphs: one product a round, no combination."""
    g = g.held()
    e, n = cut(normalise(g.edges, "src")), g.nodes.count()
    v = cut(g.nodes.select("id", F.lit(1.0 / n).alias("vw")))
    for _ in range(iters):
        sent = matvec(e, v, PLUS_TIMES, on="src", post=lambda t: c * t + (1 - c) / n)
        v = cut(g.nodes.select("id").join(sent, "id", "left").select("id", F.coalesce("vw", F.lit((1 - c) / n)).alias("vw")))
    return v.select("id", F.col("vw").alias("rank"))
