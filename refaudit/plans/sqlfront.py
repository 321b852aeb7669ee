"""SQL front end: recognises generated star-join queries in Spark's own parse tree.

Rewritten are three kinds of generated queries over inner equality joins on declared keys: grouped
aggregates, totals without GROUP BY, and joins that fetch a dimension's columns for fact rows. Joins
may be written with ON, USING, NATURAL or commas. WHERE must split into conditions on one table each;
HAVING, ORDER BY and LIMIT stay on top. All else is left alone, with the reason.

Conditions and expressions are moved as trees, never as text: column references are replaced node by
node, so literals, filters and functions stay what they were.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from refaudit.operators.model import Attr, ForeignKey, StarQuery, check_types
from refaudit.operators.partials import Measure

AGGREGATES = {"sum": "sum", "count": "count", "min": "min", "max": "max", "avg": "avg", "mean": "avg"}
#: Aggregates that cannot be finished from partial results, and nodes that hold a plan or a window of their own.
OTHER_AGGREGATES = {
    "median", "percentile", "percentile_approx", "approx_percentile", "percentile_cont", "percentile_disc", "mode", "collect_list", "collect_set", "array_agg", "first", "first_value", "last", "last_value", "any_value",
    "approx_count_distinct", "stddev", "stddev_samp", "stddev_pop", "std", "variance", "var_samp", "var_pop", "corr", "covar_pop", "covar_samp", "skewness", "kurtosis", "max_by", "min_by", "count_if", "bool_and", "bool_or",
    "every", "some", "any", "bit_and", "bit_or", "bit_xor", "listagg", "string_agg", "grouping", "grouping_id", "count_min_sketch", "histogram_numeric", "try_sum", "try_avg", "regr_slope", "regr_count", "product",
}
FOREIGN = re.compile(r"Subquery|Exists$|ListQuery$|Window|^AggregateExpression$|Generator|Star$|Lambda|^UnresolvedFunctionName|Parameter$")
FACT = "fact"


@dataclass(frozen=True)
class NotApplicable:
    reason: str


@dataclass(frozen=True)
class Rewritten:
    star: StarQuery
    #: Turns the answer, or the labelled rows, into what the query asked for.
    finish: Callable[[DataFrame], DataFrame]
    #: Whether the query labels rows instead of aggregating them.
    labels: bool = False


class _Stop(Exception):
    pass


def _list(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def _sql(expr) -> str:
    return expr.sql()


def _nodes(expr):
    yield expr
    for c in _list(expr.children()):
        yield from _nodes(c)


def _conjuncts(expr) -> list:
    return [*_conjuncts(expr.left()), *_conjuncts(expr.right())] if _kind(expr) == "And" else [expr]


def rewrite(spark: SparkSession, text: str, constraints: tuple[ForeignKey, ...]) -> Rewritten | NotApplicable:
    try:
        plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
        return _Query(spark, text, plan, constraints).rewritten()
    except _Stop as stop:
        return NotApplicable(str(stop))
    except AnalysisException as wrong:
        return NotApplicable(f"Spark refuses it: {wrong.getCondition()}")


@dataclass
class _Tables:
    """What FROM names: tables by alias, the columns of each, and the conditions and merged columns of the joins."""

    names: dict[str, str] = field(default_factory=dict)
    columns: dict[str, dict[str, str]] = field(default_factory=dict)
    conditions: list = field(default_factory=list)
    #: Pairs ((alias, column), (alias, column)) that USING and NATURAL equate.
    equal: list = field(default_factory=list)

    def owners(self, column: str, among: list[str] | None = None) -> list[str]:
        return [a for a in among or self.names if column.lower() in self.columns[a]]


class _Query:
    def __init__(self, spark: SparkSession, text: str, plan, constraints: tuple[ForeignKey, ...]):
        self.spark, self.text, self.plan, self.constraints = spark, text, plan, constraints
        if spark.conf.get("spark.sql.caseSensitive", "false").lower() == "true":
            raise _Stop("names are told apart by case in this session")
        jvm = spark._jvm
        self._attribute = jvm.org.apache.spark.sql.catalyst.analysis.UnresolvedAttribute.quoted
        self._seq, self._column = jvm.PythonUtils.toSeq, jvm.org.apache.spark.sql.classic.ExpressionUtils.column
        self.tables = _Tables()
        self.attrs: dict[tuple[str, str], Attr] = {}
        self.measures: dict[str, Measure] = {}
        self.computed: dict[str, Column] = {}

    # --- trees ---

    def replaced(self, expr, change: Callable):
        """`expr` with every node for which `change` gives another node replaced by that."""
        new = change(expr)
        if new is not None:
            return new
        if FOREIGN.search(_kind(expr)):
            raise _Stop(f"{_sql(expr)} is no plain expression of columns")
        children = _list(expr.children())
        if not children:
            return expr
        return expr.withNewChildren(self._seq([self.replaced(c, change) for c in children]))

    def column(self, expr) -> Column:
        return type(F.lit(1))(self._column(expr))

    def named(self, expr) -> tuple[str, str] | None:
        """(alias, column) of a reference to a table's column."""
        if _kind(expr) != "UnresolvedAttribute":
            return None
        parts = _list(expr.nameParts())
        column = parts[-1].lower()
        if len(parts) > 1:
            found = [a for a in self.tables.names if a.lower() == parts[0].lower() and len(parts) == 2 and column in self.tables.columns[a]]
        else:
            found = self.tables.owners(column)
            if len(found) > 1 and any({x[0] for x in pair} >= set(found) and all(x[1].lower() == column for x in pair) for pair in self.tables.equal):
                # Merged by USING or NATURAL; both sides are equal, the fact's is taken.
                found = [a for a in found if a == getattr(self, "fact", a)][:1] or found[:1]
        if len(found) != 1:
            raise _Stop(f"column {'.'.join(parts)} is {'ambiguous' if found else 'unknown'}")
        return found[0], self.tables.columns[found[0]][column]

    def touched(self, expr) -> set[str]:
        """Aliases of the tables whose columns `expr` refers to."""
        out: set[str] = set()

        def note(e):
            at = self.named(e)
            if at:
                out.add(at[0])
            return e if at else None

        self.replaced(expr, note)
        return out

    def local(self, expr) -> Column:
        """`expr` over the columns of its one table."""
        return self.column(self.replaced(expr, lambda e: self._attribute(at[1]) if (at := self.named(e)) else None))

    # --- FROM ---

    def read(self, node) -> list[str]:
        """The aliases below a FROM node, whose joins are noted."""
        kind, t = _kind(node), self.tables
        if kind == "SubqueryAlias":
            inner = node.child()
            if _kind(inner) != "UnresolvedRelation":
                raise _Stop("it joins a subquery")
            return [self._table(node.identifier().name(), inner)]
        if kind == "UnresolvedRelation":
            return [self._table(_list(node.multipartIdentifier())[-1], node)]
        if kind != "Join":
            raise _Stop(f"it reads from a {kind}")
        how = node.joinType()
        shape = _kind(how).removesuffix("$")
        inner = how.tpe() if shape in ("UsingJoin", "NaturalJoin") else how
        if inner.sql() not in ("INNER", "CROSS"):
            raise _Stop(f"it has a {inner.sql().lower()} join")
        left, right = self.read(node.left()), self.read(node.right())
        if shape == "UsingJoin":
            names = [c.lower() for c in _list(how.usingColumns())]
        elif shape == "NaturalJoin":
            here, there = ({c for a in side for c in t.columns[a]} for side in (left, right))
            names = sorted(here & there)
        else:
            names = []
        for name in names:
            sides = [t.owners(name, side) for side in (left, right)]
            merged = [[a for a in side if not any((b, name) in pair and (a, name) in pair for pair in t.equal for b in side if b != a)] or side[:1] for side in sides]
            if any(len(side) != 1 for side in merged):
                raise _Stop(f"column {name} of a join is {'unknown' if not all(sides) else 'ambiguous'}")
            t.equal.append(tuple((side[0], name) for side in merged))
        if not node.condition().isEmpty():
            t.conditions += _conjuncts(node.condition().get())
        return left + right

    def _table(self, alias: str, node) -> str:
        if alias in self.tables.names:
            raise _Stop(f"the table {alias} is named twice")
        name = ".".join(_list(node.multipartIdentifier()))
        found = self.spark.table(name).schema.names
        if len({c.lower() for c in found}) < len(found) or not all(re.fullmatch(r"\w+", c) for c in found):
            raise _Stop(f"{name} has column names that need quotes or differ by case only")
        self.tables.names[alias], self.tables.columns[alias] = name, {c.lower(): c for c in found}
        return alias

    def keys(self, conditions: list) -> tuple[dict[str, ForeignKey], list]:
        """(the declared key that joins each dimension's alias, the other conditions); notes the fact's alias."""
        pairs, rest = [tuple((a, self.tables.columns[a][c]) for a, c in p) for p in self.tables.equal], []
        for c in conditions:
            if len(self.touched(c)) < 2:
                rest.append(c)
            elif _kind(c) == "EqualTo" and (left := self.named(c.left())) and (right := self.named(c.right())):
                pairs.append((left, right))
            else:
                raise _Stop(f"the condition {_sql(c)} on several tables is no equality of two columns")
        between: dict[frozenset, list] = {}
        for left, right in pairs:
            between.setdefault(frozenset((left[0], right[0])), []).append((left, right))
        found: list[tuple[str, str, ForeignKey]] = []
        for equalities in between.values():
            a, b = equalities[0][0][0], equalities[0][1][0]
            for child, parent in ((a, b), (b, a)):
                columns = {tuple(x[1] for x in sorted(pair, key=lambda x: x[0] != child)) for pair in equalities}
                fk = next((k for k in self.constraints if k.parent == self.tables.names[parent] and set(zip(k.columns, k.parent_keys, strict=True)) == columns), None)
                if fk:
                    found.append((child, parent, fk))
                    break
            else:
                raise _Stop(" AND ".join(f"{x[0]}.{x[1]} = {y[0]}.{y[1]}" for x, y in equalities) + " is no declared key")
        children, parents = {c for c, _, _ in found}, [p for _, p, _ in found]
        if len(children) != 1 or len(set(parents)) != len(parents) or len(found) != len(self.tables.names) - 1 or children & set(parents):
            raise _Stop("the joins are no star around one fact table")
        if len({fk.name for _, _, fk in found}) < len(found):
            raise _Stop("two joins use one key")
        self.fact = children.pop()
        return {p: fk for _, p, fk in found}, rest

    # --- SELECT, HAVING, ORDER BY ---

    def attr(self, at: tuple[str, str]) -> Attr:
        return self.attrs.setdefault(at, Attr(at[1], None if at[0] == self.fact else self.of[at[0]].name, f"a{len(self.attrs)}"))

    def measure(self, call) -> Measure:
        name = ".".join(_list(call.nameParts())).lower()
        if call.isDistinct():
            raise _Stop(f"{name}(DISTINCT) cannot be finished from partial results")
        if name in OTHER_AGGREGATES:
            raise _Stop(f"{name} cannot be finished from partial results")
        args = _list(call.arguments())
        if len(args) != 1 or _kind(args[0]) == "UnresolvedStar" or call.ignoreNulls() or call.orderingWithinGroup().size():
            raise _Stop(f"{_sql(call)} is no aggregate of a column")
        only = [] if call.filter().isEmpty() else [call.filter().get()]
        for e in (args[0], *only):
            if self.touched(e) - {self.fact}:
                raise _Stop(f"{_sql(call)} aggregates a dimension's column")
        # Text tells literals of different types apart, the tree's own print has the filter.
        key = f"{_sql(call)} {call.toString()}"
        if key not in self.measures:
            kind, alias = AGGREGATES[name], f"m{len(self.measures)}"
            at = self.named(args[0])
            literal = _kind(args[0]) == "Literal" and args[0].value() is not None
            if kind == "count" and literal and not only:
                made = Measure("count_star", None, alias)
            elif at and not only:
                made = Measure(kind, at[1], alias)
            else:
                # An expression, or a condition on what is aggregated, becomes a column of the fact.
                value = self.local(args[0])
                value = F.when(self.local(only[0]), value) if only else value
                column = f"ra_computed_{len(self.computed)}"
                while column in self.tables.columns[self.fact]:
                    column += "_"
                self.computed[column] = value
                made = Measure(kind, column, alias)
            self.measures[key] = made
        return self.measures[key]

    def over_answer(self, expr, aggregated: bool, aliases: dict[str, object] | None = None):
        """`expr` over the columns of the answer: attributes and measures by their own names there."""

        def change(e):
            kind = _kind(e)
            if kind == "UnresolvedFunction":
                name = ".".join(_list(e.nameParts())).lower()
                if name in AGGREGATES or name in OTHER_AGGREGATES:
                    if not aggregated:
                        raise _Stop(f"{_sql(e)} stands beside plain rows")
                    return self._attribute(self.measure(e).alias)
                if not e.filter().isEmpty() or e.isDistinct():
                    raise _Stop(f"{_sql(e)} is no known aggregate")
                return None
            if kind != "UnresolvedAttribute":
                return None
            parts = _list(e.nameParts())
            if aliases is not None and len(parts) == 1 and parts[0].lower() in aliases:
                if aliases[parts[0].lower()] is None:
                    raise _Stop(f"column {parts[0]} is ambiguous")
                return aliases[parts[0].lower()]
            at = self.named(e)
            if aggregated and at not in self.grouped:
                raise _Stop(f"{at[1]} is neither grouped nor aggregated")
            return self._attribute(self.attr(at).name)

        return self.replaced(expr, change)

    def rewritten(self) -> Rewritten:
        tops, plan = [], self.plan
        while _kind(plan) in ("GlobalLimit", "LocalLimit", "Sort", "UnresolvedHaving"):
            tops.append((_kind(plan), plan))
            plan = plan.child()
        if _kind(plan) not in ("Aggregate", "Project"):
            raise _Stop(f"it has a {_kind(plan)}, no GROUP BY aggregation")
        items = _list(plan.aggregateExpressions() if _kind(plan) == "Aggregate" else plan.projectList())
        where, below = [], plan.child()
        while _kind(below) == "Filter":
            where += _conjuncts(below.condition())
            below = below.child()
        if len(self.read(below)) < 2:
            raise _Stop("it joins nothing")
        # The fact's own tables are known before conditions are read; Spark's analysis says what the query gives.
        self.of, rest = self.keys([*self.tables.conditions, *where])
        self.wanted = self.spark.sql(self.text).schema

        exprs = []
        for item in items:
            expr = item.child() if _kind(item) in ("Alias", "UnresolvedAlias") else item
            exprs.append(expr.child() if _kind(expr) == "UnresolvedAlias" else expr)
        is_call = lambda e: _kind(e) == "UnresolvedFunction" and ".".join(_list(e.nameParts())).lower() in AGGREGATES.keys() | OTHER_AGGREGATES
        calls = any(is_call(n) for e in exprs for n in _nodes(e))
        aggregated = _kind(plan) == "Aggregate" or calls
        self.grouped: list[tuple[str, str]] = []
        for g in _list(plan.groupingExpressions()) if _kind(plan) == "Aggregate" else ():
            if _kind(g) == "UnresolvedOrdinal":
                if not 0 < g.ordinal() <= len(exprs):
                    raise _Stop("a position in GROUP BY is out of range")
                g = exprs[g.ordinal() - 1]
            if _kind(g) != "UnresolvedAttribute":
                raise _Stop(f"it groups by the expression {_sql(g)}")
            at = self.named(g)
            self.grouped += [at] if at not in self.grouped else []
            self.attr(at)
        out = [self.over_answer(e, aggregated) for e in exprs]
        if not aggregated and all(a == self.fact for a, _ in self.attrs):
            raise _Stop("it has no GROUP BY aggregation and takes no column of a dimension")
        if len(out) != len(self.wanted):
            raise _Stop("its columns are not told apart")
        aliases: dict[str, object] = {}
        for f, e in zip(self.wanted.fields, out, strict=True):
            aliases[f.name.lower()] = None if f.name.lower() in aliases else e
        steps: list[Callable[[DataFrame], DataFrame]] = []
        for kind, node in reversed(tops):
            if kind == "UnresolvedHaving":
                if not aggregated:
                    raise _Stop("HAVING without an aggregate")
                steps.append(lambda df, c=self.column(self.over_answer(node.havingCondition(), True, aliases)): df.where(c))
            elif kind == "Sort":
                steps.append(lambda df, by=[self._sorted(o, aggregated, aliases, out) for o in _list(node.order())]: df.orderBy(*by))
            elif kind == "GlobalLimit":
                limit = node.limitExpr()
                if _kind(limit) != "Literal":
                    raise _Stop("its limit is no number")
                steps.append(lambda df, n=int(_sql(limit)): df.limit(n))

        if aggregated and not self.measures:
            raise _Stop("it aggregates nothing")
        low, high = None, []
        for c in rest:
            tables = self.touched(c)
            if len(tables) > 1:
                raise _Stop(f"the condition {_sql(c)} is on several tables")
            own = self.local(c)
            if tables <= {self.fact}:
                low = own if low is None else low & own
            else:
                high.append((self.of[tables.pop()].name, own))
        fact = self.spark.table(self.tables.names[self.fact])
        if self.computed:
            fact = fact.select("*", *(c.alias(n) for n, c in self.computed.items()))
        dims = {fk.parent: self.spark.table(fk.parent) for fk in self.of.values()}
        measures = tuple(self.measures.values()) or (Measure("count_star", None, "m0"),)
        star = StarQuery(fact, dims, tuple(self.of.values()), tuple(self.attrs.values()), measures, low, tuple(high))
        try:
            check_types(star)
        except TypeError as wrong:
            raise _Stop(str(wrong)) from None
        columns = [self.column(e).cast(f.dataType).alias(f.name) for e, f in zip(out, self.wanted.fields, strict=True)]

        def finish(answer: DataFrame) -> DataFrame:
            # Rows are filtered, sorted and cut before hidden columns go, as sorting may need them.
            for step in steps:
                answer = step(answer)
            return answer.select(*columns)

        return Rewritten(star, finish, not aggregated)

    def _sorted(self, order, aggregated: bool, aliases: dict, out: list) -> Column:
        child = order.child()
        if _kind(child) == "UnresolvedOrdinal":
            if not 0 < child.ordinal() <= len(out):
                raise _Stop("a position in ORDER BY is out of range")
            key = self.column(out[child.ordinal() - 1])
        elif _kind(child) == "Literal":
            raise _Stop("it sorts by a constant")
        else:
            key = self.column(self.over_answer(child, aggregated, aliases))
        up = "Ascending" in order.direction().toString()
        first = "First" in order.nullOrdering().toString()
        return (key.asc_nulls_first() if first else key.asc_nulls_last()) if up else (key.desc_nulls_first() if first else key.desc_nulls_last())
