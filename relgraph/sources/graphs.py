"""Graphs derived from the given tables: edges (src, dst, ew) with one row a (src, dst).

Each builder returns a :class:`Graph`. Integer weights stay integers, so results are exact."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import Graph, undirected
from ..operators.order import numbered
from ..plans.storage import cut, drop
from .tables import table


def _counted(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("src", "dst").agg(F.count("*").alias("ew"))


def part_supplier(spark: SparkSession, d: str) -> Graph:
    lines = table(spark, d, "lineitem", "l_partkey", "l_suppkey", "l_quantity")
    e = lines.groupBy((F.col("l_partkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")).agg(F.sum("l_quantity").cast("long").alias("ew"))
    return Graph.of(undirected(e), False)


def cust_supplier(spark: SparkSession, d: str) -> Graph:
    orders, lines = table(spark, d, "orders", "o_orderkey", "o_custkey"), table(spark, d, "lineitem", "l_orderkey", "l_suppkey")
    met = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    return Graph.of(undirected(_counted(met.select((F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")))), False)


def nation_flow(spark: SparkSession, d: str) -> Graph:
    orders, lines = table(spark, d, "orders", "o_orderkey", "o_custkey"), table(spark, d, "lineitem", "l_orderkey", "l_suppkey")
    cust, supp = table(spark, d, "customer", "c_custkey", "c_nationkey"), table(spark, d, "supplier", "s_suppkey", "s_nationkey")
    met = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).join(cust, F.col("o_custkey") == F.col("c_custkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    e = _counted(met.select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst")))
    return Graph.of(e, True, table(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("id"), F.lit(1.0).alias("vw")))


def copart(spark: SparkSession, d: str, max_group: int | None = None) -> Graph:
    """Parts of one order. Quadratic in an order's size, as defined; ``max_group`` leaves out larger orders on demand."""
    lines = table(spark, d, "lineitem", "l_orderkey", "l_partkey").distinct()
    if max_group:
        lines = lines.join(lines.groupBy("l_orderkey").count().where(F.col("count") <= max_group).select("l_orderkey"), "l_orderkey", "left_semi")
    a, b = lines.select("l_orderkey", F.col("l_partkey").alias("src")), lines.select("l_orderkey", F.col("l_partkey").alias("dst"))
    return Graph.of(_counted(a.join(b, "l_orderkey").where("src <> dst").select("src", "dst")), False)


def _event_keys(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events", "event_id", "ts", "user_id", "props").select("event_id", "ts", "user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


def key_transition(spark: SparkSession, d: str) -> Graph:
    """A user's key and the next one in time."""
    after = F.lead("k").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    e = _event_keys(spark, d).withColumn("dst", after).where("k is not null and dst is not null").select(F.col("k").alias("src"), "dst")
    return Graph.of(_counted(e), True)


def user_key(spark: SparkSession, d: str) -> Graph:
    e = _event_keys(spark, d).where("k is not null").select((F.col("user_id") * 2 + 1).alias("src"), (F.col("k") * 2).alias("dst"))
    return Graph.of(_counted(e), True)


def user_key_flow(spark: SparkSession, d: str) -> Graph:
    flow = key_transition(spark, d).edges.select((F.col("src") * 2).alias("src"), (F.col("dst") * 2).alias("dst"), "ew")
    return Graph.of(user_key(spark, d).edges.unionByName(flow), True)


def order_chain(spark: SparkSession, d: str) -> Graph:
    """An order and the next one of its customer; dates tie, so the key decides."""
    orders = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    after = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    e = orders.select(F.col("o_orderkey").alias("src"), after.alias("dst")).where("dst is not null").withColumn("ew", F.lit(1).cast("long"))
    return Graph.of(e, True, orders.select(F.col("o_orderkey").alias("id"), F.lit(1.0).alias("vw")))


KINDS = {"region": 0, "nation": 1, "customer": 2, "supplier": 3, "order": 4, "part": 5}


def schema_hierarchy(spark: SparkSession, d: str) -> Graph:
    def arc(df: DataFrame, a: str, ka: str, b: str, kb: str) -> DataFrame:
        ids = [(F.col(c).cast("long") * 8 + KINDS[k]).alias(n) for c, k, n in ((a, ka, "src"), (b, kb, "dst"))]
        return df.select(*ids).distinct()

    lines, orders = table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey"), table(spark, d, "orders", "o_orderkey", "o_custkey")
    parts = [
        arc(table(spark, d, "nation"), "n_regionkey", "region", "n_nationkey", "nation"),
        arc(table(spark, d, "customer", "c_custkey", "c_nationkey"), "c_nationkey", "nation", "c_custkey", "customer"),
        arc(table(spark, d, "supplier", "s_suppkey", "s_nationkey"), "s_nationkey", "nation", "s_suppkey", "supplier"),
        arc(orders, "o_custkey", "customer", "o_orderkey", "order"),
        arc(orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")), "l_orderkey", "order", "l_partkey", "part"),
        arc(lines, "l_suppkey", "supplier", "l_partkey", "part"),
    ]
    e = parts[0]
    for more in parts[1:]:
        e = e.unionByName(more)
    return Graph.of(e.withColumn("ew", F.lit(1).cast("long")), True)


def _long_lines(spark: SparkSession, d: str, least: int, named: Column | None = None) -> DataFrame:
    """(doc_id, line), once each: trimmed lines of ``least`` characters or more, or what ``named`` makes of them."""
    each = table(spark, d, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return each.select("doc_id", F.trim("line").alias("line")).where(F.length("line") >= least).select("doc_id", (F.col("line") if named is None else named).alias("line")).distinct()


def doc_line(spark: SparkSession, d: str, least: int = 40, max_group: int | None = None) -> Graph:
    """Documents that share a trimmed line of ``least`` characters or more."""
    lines = _long_lines(spark, d, least)
    if max_group:
        lines = lines.join(lines.groupBy("line").count().where(F.col("count").between(2, max_group)).select("line"), "line", "left_semi")
    a, b = lines.select("line", F.col("doc_id").alias("src")), lines.select("line", F.col("doc_id").alias("dst"))
    return Graph.of(_counted(a.join(b, "line").where("src <> dst").select("src", "dst")), False)


def shared_lines(spark: SparkSession, d: str, least: int = 40) -> DataFrame:
    """(id, grp): the same graph as memberships. Documents are adjacent in :func:`doc_line` if they have a ``grp`` (a line's number) in common.

    It has a row a document and shared line, where the edges grow with the square of a line's documents. Texts are read once and
    lines go on as SHA-256 digests, so no exchange moves them."""
    lines = _long_lines(spark, d, least, F.unhex(F.sha2("line", 256))).where("doc_id is not null")
    held = cut(lines)
    names = cut(held.groupBy("line").count().where("count > 1").select("line", F.monotonically_increasing_id().alias("grp")))
    out = cut(held.join(names, "line").select(F.col("doc_id").alias("id"), "grp"))
    drop(held, names)
    return out


def line_stars(spark: SparkSession, d: str, least: int = 40) -> Graph:
    """A graph with the nodes and components of :func:`doc_line`: each document is linked with the smallest one of each of its lines alone."""
    of = shared_lines(spark, d, least)
    low = of.groupBy("grp").agg(F.min("id").alias("src"))
    e = of.join(low, "grp").where("src <> id").select("src", F.col("id").alias("dst"), F.lit(1).cast("long").alias("ew"))
    return Graph.of(undirected(e), False)


#: Vectors that are sent to all tasks at a time.
KNN_BLOCK = 50_000


def embed_knn(spark: SparkSession, d: str, k: int = 8) -> Graph:
    """The k most similar vectors by cosine, ties to the smaller id, both directions.

    Exact, so every pair is compared: blocks of ``KNN_BLOCK`` vectors in turn meet all others as matrix products."""
    rows = cut(table(spark, d, "embeddings", "vec_id", "embedding").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("v")))
    parts, best = -(-rows.count() // KNN_BLOCK), None

    def matrix(lists: pa.Array) -> np.ndarray:
        x = lists.flatten().to_numpy(zero_copy_only=False).reshape(len(lists), -1)
        return x / np.linalg.norm(x, axis=1, keepdims=True)

    for part in range(parts):
        block = rows.where(F.pmod(F.xxhash64("id"), F.lit(parts)) == part).orderBy("id").toArrow()
        sent = spark.sparkContext.broadcast((block.column(0).to_numpy(), matrix(block.column(1).combine_chunks())))

        def near(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            ids, vectors = sent.value
            for batch in batches:
                for at in range(0, batch.num_rows, 256):
                    own = batch.slice(at, 256)
                    names, like = own.column(0).to_numpy(), matrix(own.column(1)) @ vectors.T
                    like[names[:, None] == ids[None, :]] = -np.inf
                    bar = np.partition(like, -min(k, len(ids)), axis=1)[:, -min(k, len(ids))]
                    i, j = np.nonzero(like >= np.maximum(bar, -2.0)[:, None])
                    yield pa.RecordBatch.from_arrays([pa.array(names[i]), pa.array(ids[j]), pa.array(like[i, j])], ["src", "dst", "s"])

        found = rows.mapInArrow(near, "src long, dst long, s double")
        best = found if best is None else best.unionByName(found)
    if best is None:
        best = spark.createDataFrame([], "src long, dst long, s double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.col("s").desc(), "dst"))
    e = best.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst", F.lit(1).cast("long").alias("ew"))
    return Graph.of(cut(undirected(e)), False)


def page_link(spark: SparkSession, d: str) -> Graph:
    """page 2p -> 2 * rank of the link target + 1. Targets are numbered in order, by ranges."""
    href = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    links = cut(table(spark, d, "pages", "page_id", "html").select("page_id", href.alias("href")))
    names = numbered(links.select("href").distinct(), "href", name="r")
    met = links.join(names, "href").select((F.col("page_id") * 2).alias("src"), (F.col("r").cast("long") * 2 + 3).alias("dst"))
    return Graph.of(_counted(met), True)


def turn_chain(spark: SparkSession, d: str) -> Graph:
    turns = table(spark, d, "conversations", "conv_id", "turn").select("conv_id", "turn", (F.col("conv_id") * 1000 + F.col("turn")).alias("src")).distinct()
    after = F.lead("src").over(Window.partitionBy("conv_id").orderBy("turn"))
    e = turns.withColumn("dst", after).where("dst is not null").select("src", "dst", F.lit(1).cast("long").alias("ew"))
    return Graph.of(e, True, turns.select(F.col("src").alias("id"), F.lit(1.0).alias("vw")))


GRAPHS = {
    f.__name__: f
    for f in (
        part_supplier, cust_supplier, nation_flow, copart, key_transition, user_key, user_key_flow,
        order_chain, schema_hierarchy, doc_line, embed_knn, page_link, turn_chain,
    )
}
