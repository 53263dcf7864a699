"""Union by update: rows of s overwrite the rows of r with their key, or are added.

Strategies give the same relation where s has one row a key:

- ``outer_join``  full outer join; a flag tells a missing row from a NULL value
- ``merge``       refuses repeated keys in s, then left update and anti-join insert
- ``update_from`` as merge, but of repeated keys one row wins, the smallest by all its columns
- ``anti_union``  (r without the keys of s) union s
- ``tagged_agg``  union with a generation tag and the latest row of each key: one exchange, and none
  where both sides lie by key already
- ``replace``     s alone; right when s covers all keys of r
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

STRATEGIES = ("outer_join", "merge", "update_from", "anti_union", "tagged_agg", "replace")


class AmbiguousUpdateError(ValueError):
    """Several new rows for one key."""


def union_by_update(r: DataFrame, s: DataFrame, keys: list[str] | None = None, strategy: str = "outer_join", check: bool = True) -> DataFrame:
    """``keys`` = None replaces r as a whole. ``check`` counts repeated keys of s (merge always does)."""
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy!r}")
    s = s.select(r.columns)
    if keys is None or strategy == "replace":
        return s
    if strategy == "update_from":
        rest = F.struct(*[c for c in s.columns if c not in keys])
        s = s.groupBy(*keys).agg(F.min(rest).alias("_row")).select(*keys, "_row.*").select(r.columns)
    elif (check or strategy == "merge") and not s.groupBy(*keys).count().where("count > 1").isEmpty():
        raise AmbiguousUpdateError(f"several new rows for one key of {keys}")
    values = [c for c in r.columns if c not in keys]
    if strategy == "tagged_agg":
        both = r.withColumn("_g", F.lit(0)).unionByName(s.withColumn("_g", F.lit(1)))
        best = both.groupBy(*keys).agg(F.max_by(F.struct(*values), F.col("_g")).alias("_row")) if values else both.select(*keys).distinct()
        return best.select(*keys, "_row.*").select(r.columns) if values else best
    if strategy == "anti_union":
        return r.join(s.select(*keys), keys, "left_anti").select(r.columns).unionByName(s)
    new = s.select(*keys, *[F.col(c).alias(f"_new_{c}") for c in values], F.lit(True).alias("_hit"))
    pick = [F.when(F.col("_hit"), F.col(f"_new_{c}")).otherwise(F.col(c)).alias(c) for c in values]
    if strategy == "outer_join":
        return r.join(new, keys, "full_outer").select(*keys, *pick).select(r.columns)
    updated = r.join(new, keys, "left_outer").select(*keys, *pick).select(r.columns)
    return updated.unionByName(s.join(r.select(*keys), keys, "left_anti").select(r.columns))


def fold(r: DataFrame, s: DataFrame, keys: list[str], semiring, value: str = "vw") -> DataFrame:
    """Keyed sum of old and new: keeps what a plain overwrite would lose."""
    return r.select(*keys, value).unionByName(s.select(*keys, value)).groupBy(*keys).agg(semiring.add(F.col(value)).alias(value))
