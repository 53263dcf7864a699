"""Semirings as pairs of Column functions, and deterministic number mixes."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Semiring:
    """``add`` is an aggregate over a group, ``mul`` combines two values; an absent row stands for ``zero``."""

    name: str
    add: Callable[[Column], Column]
    mul: Callable[[Column, Column], Column]
    zero: Any
    one: Any
    plus: Callable[[Any, Any], Any]
    times: Callable[[Any, Any], Any]
    idempotent: bool = False


def _and(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b)


def _less(a: Column, b: Column) -> Column:
    return F.least(a, b)


def _more(a: Column, b: Column) -> Column:
    return F.greatest(a, b)


INF = float("inf")
PLUS_TIMES = Semiring("plus_times", F.sum, lambda a, b: a * b, 0, 1, lambda x, y: x + y, lambda x, y: x * y)
MAX_TIMES = Semiring("max_times", F.max, lambda a, b: a * b, 0, 1, max, lambda x, y: x * y, True)
MIN_TIMES = Semiring("min_times", F.min, lambda a, b: a * b, INF, 1, min, lambda x, y: x * y, True)
MIN_PLUS = Semiring("min_plus", F.min, lambda a, b: a + b, INF, 0, min, lambda x, y: x + y, True)
MAX_PLUS = Semiring("max_plus", F.max, lambda a, b: a + b, -INF, 0, max, lambda x, y: x + y, True)
MAX_MIN = Semiring("max_min", F.max, _less, 0, INF, max, min, True)
MIN_MAX = Semiring("min_max", F.min, _more, INF, 0, min, max, True)
OR_AND = Semiring("or_and", F.bit_or, _and, 0, (1 << 63) - 1, lambda x, y: x | y, lambda x, y: x & y, True)
#: Not a semiring in the strict sense: products are counted, whatever their value.
COUNT = Semiring("count", F.count, lambda a, b: a, 0, 1, lambda x, y: x + y, lambda x, y: 1)

SEMIRINGS = {s.name: s for s in (PLUS_TIMES, MAX_TIMES, MIN_TIMES, MIN_PLUS, MAX_PLUS, MAX_MIN, MIN_MAX, OR_AND)}


def check_semiring(s: Semiring, samples: Iterable[Any]) -> None:
    """Raise ValueError unless the four laws hold on all triples of ``samples``."""
    xs = list(samples)
    plus, times = s.plus, s.times
    for a in xs:
        if plus(a, s.zero) != a or times(a, s.one) != a or times(s.one, a) != a:
            raise ValueError(f"{s.name}: neutral elements fail for {a}")
        if times(a, s.zero) != s.zero or times(s.zero, a) != s.zero:
            raise ValueError(f"{s.name}: zero does not absorb {a}")
        for b in xs:
            if plus(a, b) != plus(b, a):
                raise ValueError(f"{s.name}: sum of {a}, {b} depends on order")
            for c in xs:
                if plus(plus(a, b), c) != plus(a, plus(b, c)) or times(times(a, b), c) != times(a, times(b, c)):
                    raise ValueError(f"{s.name}: not associative on {a}, {b}, {c}")
                if times(a, plus(b, c)) != plus(times(a, b), times(a, c)) or times(plus(a, b), c) != plus(times(a, c), times(b, c)):
                    raise ValueError(f"{s.name}: not distributive on {a}, {b}, {c}")


def priority(id_: Column, round_: int, seed: int | Column) -> Column:
    """A number from 0 to 2**31 - 2 that depends on node, round and seed alone; a retried task sees the same."""
    return F.pmod(id_.cast("long") * F.lit(2654435761) + F.lit(round_ * 40503 + seed), F.lit(2147483647))
