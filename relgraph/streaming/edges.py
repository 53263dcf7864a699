"""Edges as a stream: events replayed as files, windows, late data, keyed state and incremental results."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algos.components import star_components
from ..functions.semiring import MIN_PLUS
from ..operators.products import matvec
from ..operators.upsert import fold, union_by_update
from ..plans.storage import cut, drop, shared_dir


def edge_stream(spark: SparkSession, path: str, like: str | None = None, files_per_batch: int = 1) -> DataFrame:
    """(event_id, ts, src, dst, value) from a folder or pattern of event files; ``like`` names one to take the schema from."""
    schema = spark.read.parquet(like or path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"), "value")


def replay(stream: DataFrame, mode: str, each: Callable[[DataFrame, int], None] | None = None) -> DataFrame | None:
    """Run a stream to the end of what is there. In append mode its rows are returned, in complete mode the last result."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    held: dict[str, DataFrame] = {}

    def keep(batch: DataFrame, _: int) -> None:
        old = held.get("out")
        held["out"] = cut(batch)
        drop(old)

    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{where}/state")
    if each is not None:
        query = writer.foreachBatch(each).outputMode(mode).start()
    elif mode == "append":
        query = writer.format("parquet").outputMode("append").start(f"{where}/out")
    else:
        query = writer.foreachBatch(keep).outputMode(mode).start()
    query.awaitTermination()
    if each is not None:
        return None
    return spark.read.schema(stream.schema).parquet(f"{where}/out") if mode == "append" else held.get("out")


def tumbling(stream: DataFrame, length: str = "1 day", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", length).alias("w")).agg(F.count("*").alias("n"), F.sum("value").alias("ew"))


def sliding(stream: DataFrame, length: str = "7 days", step: str = "1 day", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", length, step).alias("w")).agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("n"))


def deduped(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def transitions(stream: DataFrame) -> DataFrame:
    """(src, dst): a source's key and the one after it. The state of a source is its last key, so batches go on where
    the one before them ended; inside a batch events are taken in order of time."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        keys = [None if pd.isna(k) else int(k) for k in rows["dst"]]
        last = [state.get[0] if state.exists else None, *keys]
        met = [(a, b) for a, b in zip(last, keys, strict=False) if a is not None and b is not None]
        if keys[-1] is None:
            state.remove()
        else:
            state.update((keys[-1],))
        yield pd.DataFrame(met, columns=["src", "dst"]).astype("int64")

    return stream.select("src", "ts", "event_id", "dst").groupBy("src").applyInPandasWithState(step, "src long, dst long", "last long", "append", "NoTimeout")


def replay_counting_late(stream: DataFrame) -> tuple[DataFrame, int]:
    """The rows of a deduplicated stream, and how many came too late for its watermark."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    query = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{where}/state").format("parquet").outputMode("append").start(f"{where}/out")
    query.awaitTermination()
    late = sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)
    return spark.read.schema(stream.schema).parquet(f"{where}/out"), late


def with_static(stream: DataFrame, labels: DataFrame) -> DataFrame:
    """Each edge with a label of its source."""
    return stream.join(labels.select(F.col("id").alias("src"), "label"), "src", "left")


class KeyedState:
    """A relation that each batch updates by key. A batch that is delivered twice changes nothing the second time."""

    def __init__(self, start: DataFrame, keys: list[str], strategy: str = "tagged_agg"):
        self.df, self.keys, self.strategy, self.seen = cut(start), keys, strategy, -1

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.seen:
            return
        old, self.df = self.df, cut(union_by_update(self.df, batch, self.keys, self.strategy, check=False))
        drop(old)
        self.seen = batch_id


def last_value(batch: DataFrame) -> DataFrame:
    """(id, vw): the last value of each source in a batch."""
    return batch.groupBy(F.col("src").alias("id")).agg(F.max_by("value", F.struct("ts", "event_id")).alias("vw"))


class IncrementalComponents:
    """Components under insertions: a batch's arcs link the components that are known; only those meet again."""

    def __init__(self, spark: SparkSession):
        self.df = cut(spark.createDataFrame([], "id long, component long"))

    def add(self, arcs: DataFrame) -> None:
        of = self.df
        ends = arcs.select("src", "dst").distinct()
        named = ends.join(of.select(F.col("id").alias("src"), F.col("component").alias("a")), "src", "left").join(of.select(F.col("id").alias("dst"), F.col("component").alias("b")), "dst", "left")
        links = named.select(F.coalesce("a", "src").alias("a"), F.coalesce("b", "dst").alias("b"))
        merged = star_components(links).withColumnRenamed("component", "to").withColumnRenamed("id", "was")
        every = of.select("id", "component").unionByName(ends.select(F.col("src").alias("id"), F.col("src").alias("component"))).unionByName(ends.select(F.col("dst").alias("id"), F.col("dst").alias("component")))
        every = every.groupBy("id").agg(F.min("component").alias("component"))
        new = cut(every.join(merged, F.col("component") == F.col("was"), "left").select("id", F.coalesce("to", "component").alias("component")))
        drop(self.df)
        self.df = new


def incremental_sssp(edges: DataFrame, dist: DataFrame, new_arcs: DataFrame) -> DataFrame:
    """Distances after insertions: the frontier starts at the ends of the new arcs."""
    every = cut(edges.select("src", "dst", "ew").unionByName(new_arcs.select("src", "dst", "ew")).groupBy("src", "dst").agg(F.min("ew").alias("ew")))
    now = cut(dist.select("id", F.col("dist").alias("vw")))
    front = matvec(new_arcs, now, MIN_PLUS, on="src")
    while True:
        better = front.join(now.withColumnRenamed("vw", "old"), "id", "left").where("old is null or vw < old").select("id", "vw")
        better = cut(better)
        if better.isEmpty():
            return now.select("id", F.col("vw").alias("dist"))
        old, now = now, cut(fold(now, better, ["id"], MIN_PLUS))
        drop(old)
        front = matvec(every, better, MIN_PLUS, on="src")
