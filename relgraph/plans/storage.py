"""Cutting lineage: every intermediate relation of a loop goes to the shared folder."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession


#: Folders that were written and not yet deleted.
_written: set[str] = set()


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Where the session names none, a session of one process gets a
    local folder; on a cluster that would lose data, so it is refused."""
    if named := spark.conf.get("spark.checkpoint.dir", None):
        return named.rstrip("/")
    if not (named := spark.sparkContext.getCheckpointDir()):
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise RuntimeError(f"set spark.checkpoint.dir to a folder that driver and executors share (master is {master})")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="relgraph-"))
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` once and read it back: a fresh leaf plan that survives a lost executor.

    The table has an attribute ``table_path`` so that :func:`drop` can delete it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/relgraph-{uuid.uuid4().hex}"
    _written.add(path)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.table_path = path
    return out


def cut_with(df: DataFrame, **measures: Column) -> tuple[DataFrame, dict]:
    """As :func:`cut`, with aggregates of the rows that are counted while they are written."""
    seen = Observation()
    out = cut(df.observe(seen, *(c.alias(n) for n, c in measures.items())))
    return out, seen.get


class Generations:
    """A relation that grows round by round. Its plan reads ``MOST`` tables at most: then they are merged into one."""

    MOST = 8

    def __init__(self, first: DataFrame):
        self.parts = [first]

    def add(self, part: DataFrame) -> None:
        self.parts.append(part)
        if len(self.parts) > self.MOST:
            old, last = Generations(self.parts[0]), self.parts[-1]
            old.parts = self.parts[:-1]
            self.parts = [cut(old.df), last]  # the last one stays: it may be a frontier
            drop(*old.parts)

    @property
    def df(self) -> DataFrame:
        out = self.parts[0]
        for part in self.parts[1:]:
            out = out.unionByName(part)
        return out


def drop(*tables: DataFrame | None) -> None:
    """Delete tables made by :func:`cut`; others are left alone."""
    for table in tables:
        if path := getattr(table, "table_path", None):
            jvm, conf = table.sparkSession._jvm, table.sparkSession._jsc.hadoopConfiguration()
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(conf).delete(where, True)
            _written.discard(path)


def clear(spark: SparkSession) -> int:
    """Delete what :func:`cut` wrote in this process and nothing dropped; for use when the results are safe elsewhere.

    Tables that a returned DataFrame still reads cannot be dropped by the function that returns it."""
    conf, paths = spark._jsc.hadoopConfiguration(), sorted(_written)
    for path in paths:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(conf).delete(where, True)
        _written.discard(path)
    return len(paths)
