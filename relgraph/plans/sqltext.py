"""A text form of the enhanced recursive query. The shell is parsed here, inner SQL stays Spark's.

    ITERATE r(a, b) FROM (select ...), (select ...)
    LET x AS (select ...) LET y(c, d) AS (select ...)
    STEP (select ...)
    APPEND [DISTINCT] | UPSERT ON (a) | REPLACE
    [LIMIT n STEPS] [UNTIL UNCHANGED | EMPTY | DELTA < x OF column]
    SELECT ...
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from .loop import Append, AppendDistinct, Policy, Replace, UpdateBy
from .query import QueryError, RecursiveQuery

_TOKEN = re.compile(r"(?:\s|--[^\n]*(?:\n|$)|/\*.*?\*/)*(?:([A-Za-z_]\w*)|(\d+(?:\.\d+)?(?:[eE]-?\d+)?)|(.))", re.S)


class _Text:
    def __init__(self, text: str):
        self.text, self.at = text.strip(), 0

    def peek(self) -> str:
        m = _TOKEN.match(self.text, self.at)
        return (m[1] or m[2] or m[3]).upper() if m else ""

    def take(self, *expected: str) -> str:
        m = _TOKEN.match(self.text, self.at)
        got = (m[1] or m[2] or m[3]) if m else ""
        if expected and got.upper() not in expected:
            raise QueryError(f"expected {' or '.join(expected)} at {self.text[self.at : self.at + 30]!r}")
        self.at = m.end()
        return got

    def inside(self) -> str:
        """What stands between a parenthesis and its partner; quoted text may hold parentheses."""
        self.take("(")
        start, depth = self.at, 1
        while depth:
            if self.at >= len(self.text):
                raise QueryError("a parenthesis is not closed")
            c = self.text[self.at]
            if self.text.startswith(("--", "/*"), self.at):  # a comment may hold anything
                end = self.text.find("\n" if c == "-" else "*/", self.at + 2)
                if end < 0:
                    raise QueryError("a comment is not closed")
                self.at = end + (1 if c == "-" else 2)
                continue
            if c in "'\"`":
                end = self.text.find(c, self.at + 1)
                if end < 0:
                    raise QueryError("a quotation is not closed")
                self.at = end
            depth += (c == "(") - (c == ")")
            self.at += 1
        return self.text[start : self.at - 1].strip()

    def names(self) -> list[str]:
        return [x.strip() for x in self.inside().split(",")]


def parse(spark: SparkSession, text: str) -> RecursiveQuery:
    t = _Text(text)
    t.take("ITERATE")
    q = RecursiveQuery(spark, t.take(), t.names())
    t.take("FROM")
    q.init(t.inside())
    while t.peek() == ",":
        t.take(",")
        q.init(t.inside())
    while t.peek() == "LET":
        t.take("LET")
        name, columns = t.take(), t.names() if t.peek() == "(" else []
        t.take("AS")
        body = t.inside()
        q.let(name, f"select * from (\n{body}\n) as {name}_body({', '.join(columns)})" if columns else body)
    t.take("STEP")
    q.step(t.inside())
    while t.peek() == ",":
        t.take(",")
        q.step(t.inside())
    how = t.take("APPEND", "UPSERT", "REPLACE").upper()
    stop = "unchanged"
    if how == "APPEND":
        stop = "empty"
        q.combine = Append()
        if t.peek() == "DISTINCT":
            t.take()
            q.combine = AppendDistinct()
    elif how == "UPSERT":
        t.take("ON")
        q.combine = UpdateBy(tuple(t.names()), "outer_join")
    else:
        q.combine = Replace()
    steps, tolerance, value, said = None, 0.0, "vw", False
    while t.peek() in ("LIMIT", "UNTIL"):
        if t.take().upper() == "LIMIT":
            steps = int(t.take())
            t.take("STEPS", "STEP")
        else:
            said = True
            word = t.take("UNCHANGED", "EMPTY", "DELTA").upper()
            stop = word.lower()
            if word == "DELTA":
                stop = "tolerance"
                t.take("<")
                tolerance = float(t.take())
                t.take("OF")
                value = t.take()
    if steps is not None and not said and how != "APPEND":
        stop = "max"
    q.policy = Policy(stop=stop, max_iterations=steps, tolerance=tolerance, value=value)
    if t.peek():
        if t.peek() not in ("SELECT", "WITH"):
            raise QueryError(f"unexpected {t.text[t.at : t.at + 30]!r}")
        q.select(t.text[t.at :].strip())
    return q


def graph_sql(spark: SparkSession, text: str) -> DataFrame:
    return parse(spark, text).run().df
