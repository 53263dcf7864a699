"""Graphs as two relations: nodes (id, vw) and edges (src, dst, ew)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .plans.storage import cut, drop


class GraphError(ValueError):
    """A relation breaks the data model."""


def ends(edges: DataFrame) -> DataFrame:
    """(id) of all ends, in one pass over the edges."""
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


@dataclass(frozen=True)
class Graph:
    """``edges`` has one row a (src, dst); ``nodes`` has all ends and perhaps more. ``derived`` nodes are just the ends."""

    nodes: DataFrame
    edges: DataFrame
    directed: bool = True
    derived: bool = False
    kept: bool = False

    @staticmethod
    def of(edges: DataFrame, directed: bool = True, nodes: DataFrame | None = None) -> Graph:
        if nodes is None:
            return Graph(ends(edges).withColumn("vw", F.lit(1.0)), edges, directed, True)
        return Graph(nodes, edges, directed)

    def held(self) -> Graph:
        """The graph written once to the shared folder: what follows does not derive it again."""
        if self.kept:
            return self
        edges = cut(self.edges)
        nodes = ends(edges).withColumn("vw", F.lit(1.0)) if self.derived else self.nodes
        return Graph(cut(nodes), edges, self.directed, self.derived, True)

    def release(self, of: Graph) -> None:
        """Delete what :meth:`held` wrote for ``of``, unless ``of`` was written before."""
        if of is not self:
            drop(self.nodes, self.edges)

    def validate(self) -> Graph:
        """Raise GraphError for null ids or a repeated (src, dst); two aggregates."""
        nulls = self.edges.where("src is null or dst is null").limit(1).count() + self.nodes.where("id is null").limit(1).count()
        if nulls:
            raise GraphError("an id is null")
        if not self.edges.groupBy("src", "dst").count().where("count > 1").isEmpty():
            raise GraphError("(src, dst) is not unique")
        return self

    def undirected(self) -> Graph:
        """Both directions of every edge; of two weights the larger."""
        return Graph(self.nodes, undirected(self.edges), False, self.derived)


def undirected(edges: DataFrame) -> DataFrame:
    """One pass over the edges: each gives both directions."""
    ways = F.array(F.struct("src", "dst", "ew"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("ew")))
    return edges.select(F.explode(ways).alias("e")).select("e.*").groupBy("src", "dst").agg(F.max("ew").alias("ew"))


def simple(edges: DataFrame) -> DataFrame:
    """Without loops."""
    return edges.where("src <> dst")
