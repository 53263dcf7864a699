"""Is a recursive query safe? Rules, dependency graph, strata and the bi-state test.

A rule says on what a predicate depends and how: positively, or negatively (difference, anti-join,
aggregation). Within one round the recursive predicate may be read as of the round before ("old")
or as of now ("new"). Marked so, the loop has one answer if no negative edge lies on a cycle."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Literal:
    pred: str
    negative: bool = False
    new: bool = False  # read as of this round


@dataclass(frozen=True)
class Rule:
    head: str
    body: tuple[Literal, ...]


@dataclass(frozen=True)
class Report:
    ok: bool
    reason: str
    cycles: int


def dependency_graph(rules: Iterable[Rule]) -> dict[str, list[tuple[str, bool]]]:
    """body predicate -> (head, negative)."""
    out: dict[str, list[tuple[str, bool]]] = {}
    for rule in rules:
        out.setdefault(rule.head, [])
        for x in rule.body:
            out.setdefault(x.pred, []).append((rule.head, x.negative))
    return out


def components(graph: dict[str, list[tuple[str, bool]]]) -> list[set[str]]:
    """Strongly connected components, by two sweeps without recursion."""
    def visit(start: str, follow: dict[str, list[str]], seen: set[str]) -> list[str]:
        order, stack = [], [(start, iter(follow.get(start, ())))]
        seen.add(start)
        while stack:
            node, more = stack[-1]
            step = next((x for x in more if x not in seen), None)
            if step is None:
                order.append(node)
                stack.pop()
            else:
                seen.add(step)
                stack.append((step, iter(follow.get(step, ()))))
        return order

    ahead = {k: [x for x, _ in v] for k, v in graph.items()}
    back: dict[str, list[str]] = {k: [] for k in graph}
    for k, v in ahead.items():
        for x in v:
            back.setdefault(x, []).append(k)
    seen: set[str] = set()
    order = [x for k in graph if k not in seen for x in visit(k, ahead, seen)]
    seen = set()
    return [set(visit(k, back, seen)) for k in reversed(order) if k not in seen]


def is_stratified(rules: Iterable[Rule]) -> bool:
    """No negative edge inside a component."""
    graph = dependency_graph(rules)
    where = {x: i for i, part in enumerate(components(graph)) for x in part}
    return not any(neg and where[a] == where[b] for a, v in graph.items() for b, neg in v)


def cyclic_parts(rules: Iterable[Rule]) -> list[set[str]]:
    graph = dependency_graph(rules)
    return [p for p in components(graph) if len(p) > 1 or any(h in p for x in p for h, _ in graph[x])]


def bistate(rules: Iterable[Rule]) -> list[Rule]:
    """Tell apart what is read as of the last round from what is read as of this one.

    Heads are new; a recursive predicate in a body is new where the rule says so, else old; others stay."""
    rules = list(rules)
    loops = set().union(*cyclic_parts(rules)) if cyclic_parts(rules) else set()
    mark = lambda p, new: f"{p}@new" if new else f"{p}@old"
    return [
        Rule(mark(r.head, True) if r.head in loops else r.head, tuple(Literal(mark(x.pred, x.new) if x.pred in loops else x.pred, x.negative) for x in r.body))
        for r in rules
    ]


def is_xy_stratified(rules: Iterable[Rule]) -> Report:
    rules = list(rules)
    parts = cyclic_parts(rules)
    if len(parts) > 1:
        return Report(False, "more than one recursive component", len(parts))
    if not is_stratified(bistate(rules)):
        return Report(False, "a relation of this round depends negatively on itself", len(parts))
    return Report(True, "stratified within a round", len(parts))


def loop_rules(name: str, lets: list[tuple[str, list[tuple[str, bool]]]], step: list[tuple[str, bool]], update: bool) -> list[Rule]:
    """Rules of one recursive subquery: LET relations are of this round, the recursive one is read as of the last.

    An update adds a positive edge from R and from the step, and a negative one from the step."""
    local = {n for n, _ in lets}

    def body(refs: list[tuple[str, bool]]) -> tuple[Literal, ...]:
        return tuple(Literal(r, neg, r in local) for r, neg in refs)

    rules = [Rule(n, body(refs)) for n, refs in lets]
    rules.append(Rule("_step", body(step)))
    combine = [Literal("_step", False, True), Literal(name)]
    if update:
        combine.append(Literal("_step", True, True))
    rules.append(Rule(name, tuple(combine)))
    return rules


def operator_rules(program: Iterable[tuple], recursive: Iterable[str]) -> list[Rule]:
    """Rules of a loop body written as operators: (operator, result, inputs ...), in the order in which a round computes them.

    Selection, projection, renaming, union, product and joins depend positively on their inputs; a grouping and both
    aggregate-joins negatively on what they aggregate; a difference and an anti-join negatively on what they take away; a
    union by update positively on both sides and negatively on the new one, whose keys hide old rows. What an earlier step of the
    round made is read as new, a relation of ``recursive`` as of the round before; a "+" after an input reads it as it comes to be in this
    round."""
    signs = {
        "select": (False,), "project": (False,), "rename": (False,), "union": (False, False), "product": (False, False), "join": (False, False), "semi": (False, False),
        "group": (True,), "matmat": (True, True), "matvec": (True, True), "difference": (False, True), "anti": (False, True),
    }
    rules, made, loops = [], set(), set(recursive)
    read = lambda x, negative: Literal(x.rstrip("+"), negative, x.endswith("+") or (x in made and x not in loops))
    for operator, out, *inputs in program:
        if operator == "ubu":
            old, new = inputs
            body = (read(old, False), read(new, False), read(new, True))
        else:
            ways = signs[operator]
            if len(inputs) != len(ways):
                raise ValueError(f"{operator} takes {len(ways)} relations")
            body = tuple(read(x, negative) for x, negative in zip(inputs, ways, strict=True))
        rules.append(Rule(out, body))
        made.add(out)
    return rules


def operator_counts(program: Iterable[tuple]) -> dict[str, int]:
    """How many operators of each kind a round runs."""
    out: dict[str, int] = {}
    for operator, *_ in program:
        out[operator] = out.get(operator, 0) + 1
    return out


def judge(bases: DataFrame, key: str) -> DataFrame:
    """(key, safe, stratified) of rule bases given as a table (key, head, body, negative), a row a rule of one literal."""
    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                rules = [Rule(x["head"], (Literal(x["body"], x["negative"]),)) for x in row["rules"]]
                out.append((row[key], is_xy_stratified(rules).ok, is_stratified(rules)))
            names = (key, "safe", "stratified")
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kind) for i, kind in enumerate((batch.schema.field(0).type, pa.bool_(), pa.bool_()))], list(names))

    rules = bases.groupBy(key).agg(F.collect_set(F.struct("head", "body", "negative")).alias("rules"))
    return rules.mapInArrow(each, f"{key} {bases.schema[key].dataType.simpleString()}, safe boolean, stratified boolean")
