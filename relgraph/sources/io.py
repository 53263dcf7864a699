"""Edge lists in and out."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def read_edge_list(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """Text lines "src dst [weight]"; # starts a comment; parallel edges are added up."""
    schema = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("ew", T.DoubleType())])
    raw = spark.read.csv(path, sep=sep, comment="#", schema=schema, mode="PERMISSIVE", enforceSchema=True)
    return raw.where("src is not null and dst is not null").groupBy("src", "dst").agg(F.sum(F.coalesce("ew", F.lit(1.0))).alias("ew"))


def read_edge_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("src long, dst long, ew double").json(path).groupBy("src", "dst").agg(F.sum(F.coalesce("ew", F.lit(1.0))).alias("ew"))


def write_edges(edges: DataFrame, path: str) -> None:
    edges.select("src", "dst", "ew").write.parquet(path)


def write_bucketed(df: DataFrame, name: str, by: str, buckets: int) -> DataFrame:
    """A catalog table laid out by ``by``: joins and groups on it need no exchange."""
    df.repartition(buckets, by).write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(name)
    return df.sparkSession.table(name)


def write_stats(stats, path: str) -> None:
    """One JSON line of measures."""
    with open(path, "a") as out:
        out.write(json.dumps(stats if isinstance(stats, dict) else vars(stats)) + "\n")
