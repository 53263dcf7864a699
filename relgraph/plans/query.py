"""The enhanced recursive query: initial parts, LET relations, one loop body, a way to combine, a cap.

Bodies are Spark SQL. References and their polarity are read from Spark's own parser, so the safety
test sees what Spark will run."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from .loop import Append, AppendDistinct, Policy, Replace, Result, UpdateBy, run
from .rules import Literal, Report, Rule, components, dependency_graph, is_xy_stratified, loop_rules
from .storage import cut


class QueryError(ValueError):
    """A recursive query breaks a rule."""


class IllegalCombineError(QueryError):
    """A combination that has no single meaning."""


class SchemaMismatchError(QueryError):
    """A part does not fit the declared columns."""


_NEGATIVE = ("Aggregate", "Distinct", "Except", "Window", "LateralJoin")
#: Aggregates without GROUP BY are still plain projections in a parsed plan.
_AGGREGATES = frozenset("sum count min max avg mean min_by max_by first last any every some bool_or bool_and bit_or bit_and bit_xor collect_list collect_set stddev variance approx_count_distinct percentile median mode".split())


def references(spark: SparkSession, sql: str) -> list[tuple[str, bool]]:
    """(relation, negative) for every table that a query names; negative under aggregation, distinct, difference, window or negation."""
    parse = spark._jsparkSession.sessionState().sqlParser().parsePlan
    out: list[tuple[str, bool]] = []

    def expression(e, negative: bool) -> None:
        name = e.getClass().getSimpleName()
        if name in ("Exists", "ScalarSubquery", "ListQuery", "InSubquery", "LateralSubquery"):
            if name != "InSubquery":
                plan(e.plan(), negative)
        if name == "UnresolvedWindowExpression" or name == "WindowExpression":
            negative = True
        kids = e.children()
        for i in range(kids.size()):
            expression(kids.apply(i), negative or name == "Not")
        if name == "InSubquery":
            plan(e.query().plan(), negative)

    def aggregates(e) -> bool:
        if e.getClass().getSimpleName() == "UnresolvedFunction" and e.nameParts().mkString(".").lower() in _AGGREGATES:
            return True
        kids = e.children()
        return any(aggregates(kids.apply(i)) for i in range(kids.size()))

    def plan(p, negative: bool) -> None:
        name = p.getClass().getSimpleName()
        if name == "UnresolvedRelation":
            out.append((p.multipartIdentifier().mkString("."), negative))
            return
        own = negative or name in _NEGATIVE
        exprs = p.expressions()
        own = own or any(aggregates(exprs.apply(i)) for i in range(exprs.size()))
        for i in range(exprs.size()):
            text = exprs.apply(i).getClass().getSimpleName()
            expression(exprs.apply(i), own or text == "UnresolvedWindowExpression")
        kids = p.children()
        for i in range(kids.size()):
            right = name == "Except" and i == 0
            anti = name == "Join" and i == 1 and "Anti" in p.joinType().toString()
            plan(kids.apply(i), (negative if right else own) or anti)
        if name == "UnresolvedWith":
            ctes = p.cteRelations()
            for i in range(ctes.size()):
                plan(ctes.apply(i)._2(), own)

    plan(parse(sql), False)
    return out


def is_monotone(spark: SparkSession, sql: str, name: str) -> bool:
    """Whether more rows of ``name`` can only give more rows."""
    return not any(negative for ref, negative in references(spark, sql) if ref == name)


@dataclass
class RecursiveQuery:
    """Built step by step; ``validate`` is called by ``run``."""

    spark: SparkSession
    name: str
    columns: list[str]
    inits: list[str] = field(default_factory=list)
    steps: list[str] = field(default_factory=list)
    lets: list[tuple[str, str]] = field(default_factory=list)
    combine: object = field(default_factory=AppendDistinct)
    policy: Policy = field(default_factory=Policy)
    final: str | None = None

    def init(self, *sql: str) -> RecursiveQuery:
        self.inits += sql
        return self

    def step(self, *sql: str) -> RecursiveQuery:
        self.steps += sql
        return self

    def let(self, name: str, sql: str) -> RecursiveQuery:
        self.lets.append((name, sql))
        return self

    def upsert_on(self, *keys: str, strategy: str = "outer_join") -> RecursiveQuery:
        self.combine = UpdateBy(tuple(keys), strategy)
        return self

    def replace(self) -> RecursiveQuery:
        self.combine = Replace()
        return self

    def append(self, distinct: bool = True) -> RecursiveQuery:
        self.combine = AppendDistinct() if distinct else Append()
        return self

    def until(self, stop: str = "unchanged", steps: int | None = None, tolerance: float = 0.0, value: str = "vw") -> RecursiveQuery:
        self.policy = Policy(stop=stop, max_iterations=steps, tolerance=tolerance, value=value)
        return self

    def select(self, sql: str) -> RecursiveQuery:
        self.final = sql
        return self

    def classify(self) -> str:
        """linear, nonlinear, or nonrecursive, by how often the body names R."""
        counts = [sum(ref == self.name for ref, _ in references(self.spark, s)) for s in [*self.steps, *(q for _, q in self.lets)]]
        return "nonrecursive" if not sum(counts) else "linear" if sum(counts) == 1 else "nonlinear"

    def semi_naive(self) -> bool:
        """Whether a round may read the last round's rows alone: R is only appended to, named once, and more rows of it
        can only give more rows."""
        bodies = [*self.steps, *(q for _, q in self.lets)]
        return isinstance(self.combine, AppendDistinct) and self.classify() == "linear" and all(is_monotone(self.spark, q, self.name) for q in bodies)

    def to_recursive_cte(self) -> str:
        """The query as built-in recursion, for a linear monotone body without LET; it ends on acyclic data alone."""
        if self.lets or not self.semi_naive():
            raise QueryError("only a linear monotone query without LET can be lowered to the built-in recursion")
        parts = " union all ".join([*self.inits, *self.steps])
        return f"with recursive {self.name}({', '.join(self.columns)}) as ({parts}) {self.final or f'select distinct * from {self.name}'}"

    def rules(self):
        lets = [(n, references(self.spark, q)) for n, q in self.lets]
        step = [x for s in self.steps for x in references(self.spark, s)]
        return loop_rules(self.name, lets, step, isinstance(self.combine, (UpdateBy, Replace)))

    def validate(self) -> Report:
        update = isinstance(self.combine, (UpdateBy, Replace))
        if not self.inits or not self.steps:
            raise QueryError("an initial part and a loop body are needed")
        if update and len(self.steps) != 1:
            raise IllegalCombineError("an update takes exactly one loop body")
        if isinstance(self.combine, UpdateBy) and not set(self.combine.keys) <= set(self.columns):
            raise SchemaMismatchError(f"keys {self.combine.keys} are not among {self.columns}")
        if isinstance(self.combine, Append) and self.policy.max_iterations is None:
            raise QueryError("appending without distinct needs a cap")
        for s in self.inits:
            if any(ref == self.name for ref, _ in references(self.spark, s)):
                raise QueryError("an initial part names the recursive relation")
        seen: list[str] = []
        names = [n for n, _ in self.lets]
        if len(set(names)) < len(names) or self.name in names:
            raise QueryError("a LET name is used twice")
        for n, q in self.lets:
            ahead = {ref for ref, _ in references(self.spark, q)} & set(names) - set(seen)
            if ahead:
                raise QueryError(f"{n} refers to {sorted(ahead)}, which is defined later or is itself")
            seen.append(n)
        if self.classify() == "nonrecursive":
            raise QueryError("the loop body does not name the recursive relation")
        report = is_xy_stratified(self.rules())
        if not report.ok:
            raise QueryError(report.reason)
        return report

    def run(self) -> Result:
        self.validate()
        for view in [self.name, *(n for n, _ in self.lets)]:
            if self.spark.catalog.tableExists(view):
                raise QueryError(f"a table or view {view!r} exists already")
        start = self._union(self.inits, distinct=isinstance(self.combine, AppendDistinct))
        shared = {n for n, _ in self.lets if sum(ref == n for s in [*self.steps, *(q for _, q in self.lets)] for ref, _ in references(self.spark, s)) > 1}

        only_new = self.semi_naive()

        def body(r: DataFrame, delta: DataFrame, _round: int) -> DataFrame:
            (delta if only_new else r).createOrReplaceTempView(self.name)
            for n, q in self.lets:
                df = self.spark.sql(q)
                (cut(df) if n in shared else df).createOrReplaceTempView(n)
            return self._fit(self._union(self.steps, distinct=False), start)

        try:
            result = run(start, body, self.combine, self.policy)
            if self.final:
                result.df.createOrReplaceTempView(self.name)
                result.df = self.spark.sql(self.final)
            return result
        finally:
            for view in [self.name, *(n for n, _ in self.lets)]:
                self.spark.catalog.dropTempView(view)

    def _union(self, parts: list[str], distinct: bool) -> DataFrame:
        dfs = [self.spark.sql(s) for s in parts]
        for df in dfs:
            if len(df.columns) != len(self.columns):
                raise SchemaMismatchError(f"{len(df.columns)} columns for {self.columns}")
        out = dfs[0]
        for df in dfs[1:]:
            out = out.union(df)
        out = out.toDF(*self.columns)
        return out.distinct() if distinct else out

    @staticmethod
    def _fit(df: DataFrame, like: DataFrame) -> DataFrame:
        from pyspark.sql import functions as F

        for c in df.columns:
            a, b = df.schema[c].dataType.simpleString(), like.schema[c].dataType.simpleString()
            if a != b and "string" in (a, b):
                raise SchemaMismatchError(f"column {c} is {b}, the loop body gives {a}")
        return df.select(*(F.col(c).cast(like.schema[c].dataType).alias(c) for c in like.columns))


def fold_mutual(parts: dict[str, DataFrame], tag: str = "part") -> DataFrame:
    """Several recursive relations as one with a tag column; columns that a part lacks are NULL."""
    from pyspark.sql import functions as F

    out = None
    for name, df in parts.items():
        one = df.withColumn(tag, F.lit(name))
        out = one if out is None else out.unionByName(one, allowMissingColumns=True)
    return out


@dataclass
class MutualQuery:
    """Relations that are defined through each other, run as one relation with a tag column.

    Every relation has the same columns, an initial part and a body that may name any of them; rows are appended as sets."""

    spark: SparkSession
    columns: list[str]
    parts: dict[str, tuple[str, str]] = field(default_factory=dict)
    policy: Policy = field(default_factory=Policy)

    def relation(self, name: str, init: str, step: str) -> MutualQuery:
        self.parts[name] = (init, step)
        return self

    def classify(self) -> str:
        """mutual if some relations depend on each other, else the kind of the relations by themselves."""
        names = set(self.parts)
        graph = dependency_graph([Rule(n, tuple(Literal(r, neg) for r, neg in references(self.spark, step) if r in names)) for n, (_, step) in self.parts.items()])
        if any(len(part) > 1 for part in components(graph)):
            return "mutual"
        most = max((sum(r in names for r, _ in references(self.spark, step)) for _, step in self.parts.values()), default=0)
        return "nonrecursive" if not most else "linear" if most == 1 else "nonlinear"

    def validate(self) -> None:
        for name, (init, step) in self.parts.items():
            if any(r in self.parts for r, _ in references(self.spark, init)):
                raise QueryError(f"the initial part of {name} names a recursive relation")
            if any(neg and r in self.parts for r, neg in references(self.spark, step)):
                raise QueryError(f"the body of {name} depends negatively on a relation that only grows")

    def run(self) -> Result:
        """(part, columns): ``part`` names the relation of a row."""
        from pyspark.sql import functions as F

        self.validate()
        start = fold_mutual({n: self.spark.sql(init).toDF(*self.columns) for n, (init, _) in self.parts.items()})

        def body(r: DataFrame, _delta: DataFrame, _round: int) -> DataFrame:
            for n in self.parts:
                r.where(F.col("part") == n).select(*self.columns).createOrReplaceTempView(n)
            return fold_mutual({n: self.spark.sql(step).toDF(*self.columns) for n, (_, step) in self.parts.items()}).select(r.columns)

        try:
            return run(start, body, AppendDistinct(), self.policy)
        finally:
            for n in self.parts:
                self.spark.catalog.dropTempView(n)
