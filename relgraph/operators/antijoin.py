"""Rows of r without a partner in s, by five strategies.

``left_anti`` is the default. ``left_outer`` keeps the partner's row until a filter and cannot stop
at the first match. ``not_in`` follows SQL: one NULL in s empties the result. Spark plans it as a
broadcast whatever its size, so above ``NOT_IN_ROWS`` the same rows come from a join by key and counts of s."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

STRATEGIES = ("left_anti", "not_exists", "left_outer", "not_in", "except")
#: So many inner rows are broadcast by NOT IN.
NOT_IN_ROWS = 2_000_000


def _not_in_by_key(r: DataFrame, keys: DataFrame, mine: str) -> DataFrame:
    """NOT IN without a broadcast of ``keys``: all rows if there are none, no row if one is NULL, else non-null rows without a partner."""
    counts = keys.agg(F.count(F.lit(1)).alias("_rows"), F.count("_key").alias("_known"))  # one row
    met = r.join(keys, F.col(mine) == F.col("_key"), "left_anti").crossJoin(F.broadcast(counts))
    return met.where((F.col("_rows") == 0) | ((F.col("_rows") == F.col("_known")) & F.col(mine).isNotNull())).drop("_rows", "_known")


def anti_join(r: DataFrame, s: DataFrame, on: str | tuple[str, str], strategy: str = "left_anti", not_in_rows: int | None = None) -> DataFrame:
    """``on`` names the column of both sides, or (r's, s's). With ``not_in_rows``, ``not_in`` refuses an inner side of more rows."""
    mine, other = (on, on) if isinstance(on, str) else on
    keys = s.select(F.col(other).alias("_key"))
    if strategy == "left_anti":
        return r.join(keys, F.col(mine) == F.col("_key"), "left_anti")
    if strategy == "left_outer":
        marked = keys.distinct().withColumn("_hit", F.lit(True))
        return r.join(marked, F.col(mine) == F.col("_key"), "left_outer").where("_hit is null").drop("_key", "_hit")
    if strategy == "except":
        left = r.select(F.col(mine).alias("_key")).distinct().exceptAll(keys.distinct().where("_key is not null"))
        return r.join(left, F.col(mine).eqNullSafe(F.col("_key")), "left_semi")
    if strategy == "not_in":
        most = NOT_IN_ROWS if not_in_rows is None else not_in_rows
        if keys.limit(most + 1).count() > most:
            if not_in_rows is not None:
                raise ValueError(f"the inner side of not_in has more than {not_in_rows} rows")
            return _not_in_by_key(r, keys, mine)
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy!r}")
    tag = uuid.uuid4().hex[:12]
    r.createOrReplaceTempView(f"anti_r_{tag}")
    keys.createOrReplaceTempView(f"anti_s_{tag}")
    try:
        test = f"not exists (select 1 from anti_s_{tag} s where s._key = r.`{mine}`)" if strategy == "not_exists" else f"r.`{mine}` not in (select _key from anti_s_{tag})"
        return r.sparkSession.sql(f"select r.* from anti_r_{tag} r where {test}")
    finally:
        r.sparkSession.catalog.dropTempView(f"anti_r_{tag}")
        r.sparkSession.catalog.dropTempView(f"anti_s_{tag}")
