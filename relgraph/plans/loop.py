"""Algebra plus a while loop: run a body until the recursive relation rests.

Each round is one query. Its result is written to the shared folder before the next round reads it. Of a relation that is
updated two generations are kept; one that grows is kept in some tables that are merged from time to time, so plans
stay of one size."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import Semiring
from ..operators.upsert import fold, union_by_update
from .storage import Generations, cut, cut_with, drop

MOST_ROUNDS = 32767


class TimedOut(RuntimeError):
    """A run passed its deadline; what it had so far is not a result."""


@dataclass
class Stats:
    """Measures of one run. Algorithms call :meth:`tick` once a round; past ``deadline_s`` that raises :class:`TimedOut`."""

    iterations: int = 0
    status: str = "running"
    total_ms: float = 0.0
    iter_ms: list[float] = field(default_factory=list)
    rows: list[int] = field(default_factory=list)
    delta_rows: list[int] = field(default_factory=list)
    deadline_s: float | None = None
    began: float = field(default_factory=time.time)

    def tick(self, rows: int | None = None, delta: int | None = None) -> None:
        self.iterations += 1
        self.total_ms, spent = 1000 * (time.time() - self.began), self.total_ms
        self.iter_ms.append(self.total_ms - spent)
        if rows is not None:
            self.rows.append(rows)
        if delta is not None:
            self.delta_rows.append(delta)
        if self.deadline_s is not None and self.total_ms > 1000 * self.deadline_s:
            self.status = "timeout"
            raise TimedOut(f"{self.iterations} rounds took {self.total_ms / 1000:.1f} s of {self.deadline_s} s")


@dataclass(frozen=True)
class Policy:
    """When to stop. ``stop``: empty (a round adds nothing), unchanged, max, or tolerance (largest change of ``value``)."""

    stop: str = "empty"
    max_iterations: int | None = None
    tolerance: float = 0.0
    value: str = "vw"
    deadline_s: float | None = None
    max_rows: int | None = None

    def __post_init__(self):
        if self.stop not in ("empty", "unchanged", "max", "tolerance"):
            raise ValueError(f"unknown stop rule {self.stop!r}")
        if self.max_iterations is not None and not 0 <= self.max_iterations <= MOST_ROUNDS:
            raise ValueError(f"a loop has 0 to {MOST_ROUNDS} rounds")
        if self.stop == "max" and self.max_iterations is None:
            raise ValueError("stop='max' needs max_iterations")


@dataclass(frozen=True)
class Append:
    """Bag union; needs a cap, since nothing else ends it on a cycle."""


@dataclass(frozen=True)
class AppendDistinct:
    """Set union: a round's new rows are those not in R yet."""


@dataclass(frozen=True)
class UpdateBy:
    keys: tuple[str, ...]
    strategy: str = "tagged_agg"


@dataclass(frozen=True)
class Replace:
    pass


@dataclass(frozen=True)
class Fold:
    keys: tuple[str, ...]
    semiring: Semiring
    value: str = "vw"


@dataclass
class Result:
    df: DataFrame
    stats: Stats


def _change(old: DataFrame, new: DataFrame, keys: tuple[str, ...] | None, policy: Policy) -> float:
    """Rows that differ, or the largest change of the value."""
    if policy.stop == "tolerance" and keys:
        pair = new.select(*keys, F.col(policy.value).alias("_n")).join(old.select(*keys, F.col(policy.value).alias("_o")), list(keys), "full_outer")
        gap = F.max(F.abs(F.coalesce("_n", F.lit(0.0)) - F.coalesce("_o", F.lit(0.0))))
        return float(pair.agg(gap).first()[0] or 0.0)
    both = new.withColumn("_g", F.lit(1)).unionByName(old.withColumn("_g", F.lit(-1)))
    return both.groupBy(*old.columns).agg(F.sum("_g").alias("_g")).where("_g <> 0").limit(1).count()


def run(init: DataFrame, step: Callable[[DataFrame, DataFrame, int], DataFrame], combine, policy: Policy = Policy()) -> Result:
    """``step(R, delta, round)`` gives the body's relation; ``delta`` is what the last round added (R itself for updates)."""
    stats, began = Stats(), time.time()
    if isinstance(combine, Append) and policy.max_iterations is None:
        raise ValueError("appending without distinct needs max_iterations")
    keys = getattr(combine, "keys", None)
    r = cut(init.distinct() if isinstance(combine, AppendDistinct) else init)
    grown, delta = Generations(r), r
    stats.rows.append(r.count())
    while True:
        if policy.max_iterations is not None and stats.iterations >= policy.max_iterations:
            stats.status = "capped" if policy.stop != "max" else "done"
            break
        if policy.deadline_s is not None and time.time() - began > policy.deadline_s:
            stats.status = "timeout"
            break
        at = time.time()
        made = step(r, delta, stats.iterations + 1).select(r.columns)
        if isinstance(combine, (Append, AppendDistinct)):
            if isinstance(combine, AppendDistinct):
                made = made.distinct().join(r, [made[c].eqNullSafe(r[c]) for c in r.columns], "left_anti")
            delta, seen = cut_with(made, n=F.count(F.lit(1)))
            added = seen["n"]
            grown.add(delta)
            r = grown.df
            stats.rows.append(stats.rows[-1] + added)
            rest = added == 0
        else:
            if isinstance(combine, UpdateBy):
                new = union_by_update(r, made, list(combine.keys), combine.strategy, check=False)
            elif isinstance(combine, Fold):
                new = fold(r, made, list(combine.keys), combine.semiring, combine.value).select(r.columns)
            else:
                new = made
            new = cut(new)
            stats.rows.append(new.count())
            change = _change(r, new, keys, policy) if policy.stop in ("unchanged", "tolerance") else 1
            added = stats.rows[-1]
            rest = change <= policy.tolerance if policy.stop == "tolerance" else change == 0
            if policy.stop == "empty":
                rest = made.isEmpty()
            drop(r)
            r = delta = new
        stats.iterations += 1
        stats.delta_rows.append(added)
        stats.iter_ms.append(1000 * (time.time() - at))
        if policy.max_rows is not None and stats.rows[-1] > policy.max_rows:
            stats.status = "too large"
            break
        if rest and policy.stop != "max":
            stats.status = "done"
            break
    stats.total_ms = 1000 * (time.time() - began)
    return Result(r, stats)
