"""Queries as SQL text. Spark's own parser gives the logical plan, and that plan is the query form that is rewritten as a whole:
each operator becomes the operation on uncertain frames that keeps lineage. Anything outside select, project, join and bag
union is refused by name. Predicates stay expressions of Spark, so comma joins are planned as joins on their conditions.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import count

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import exact
from ..operators.model import UncertainFrame, UnsupportedQueryError

#: Groups of Spark's function registry that look at more than one row, or make several.
MANY_ROWS = {"agg_funcs", "window_funcs", "generator_funcs"}
#: Expressions that hold a query or a window.
NESTED = {"ScalarSubquery", "Exists", "ListQuery", "InSubquery", "LateralSubquery", "WindowExpression", "UnresolvedWindowExpression"}

Table = Callable[[str], UncertainFrame] | DataFrame


def _kind(x) -> str:
    return x.getClass().getSimpleName().rstrip("$")


def _items(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


class _Rewrite:
    def __init__(self, spark: SparkSession, tables: dict[str, Table]):
        self.spark, self.tables, self.number = spark, tables, count(1)
        self.state = spark._jsparkSession.sessionState()

    def _check(self, e) -> None:
        if _kind(e) in NESTED:
            raise UnsupportedQueryError(f"{_kind(e)} inside an expression")
        if _kind(e) == "UnresolvedFunction":
            name = ".".join(_items(e.nameParts()))
            known = self.state.catalog().lookupFunctionInfo(self.state.sqlParser().parseFunctionIdentifier(name))
            if known.getGroup() in MANY_ROWS:
                raise UnsupportedQueryError(f"{name} takes or makes several rows")
        for child in _items(e.children()):
            self._check(child)

    def _column(self, e) -> Column:
        self._check(e)
        if _kind(e) == "UnresolvedAlias":
            e = e.child()
        return F.expr(e.sql())

    def _shown(self, e, uf: UncertainFrame) -> list[Column | str]:
        if _kind(e) != "UnresolvedStar":
            return [self._column(e)]
        if e.target().isDefined():
            raise UnsupportedQueryError("a star of one table; name its columns")
        return [f"`{c}`" for c in uf.columns]

    def _scan(self, name: str, alias: str) -> UncertainFrame:
        if name not in self.tables:
            raise ValueError(f"no table {name}")
        table = self.tables[name]
        uf = UncertainFrame(table, ()) if isinstance(table, DataFrame) else table(f"{alias}_{next(self.number)}")
        return UncertainFrame(uf.df.alias(alias), uf.lineage)

    def frame(self, plan) -> UncertainFrame:
        kind = _kind(plan)
        make = getattr(self, f"_on_{kind.lower()}", None)
        if make is None:
            raise UnsupportedQueryError(f"{kind}: only select, project, join and bag union are supported")
        return make(plan)

    def _on_unresolvedrelation(self, plan):
        name = _items(plan.multipartIdentifier())[-1]
        return self._scan(name, name)

    def _on_subqueryalias(self, plan):
        alias, child = plan.alias(), plan.child()
        if _kind(child) == "UnresolvedRelation":
            return self._scan(_items(child.multipartIdentifier())[-1], alias)
        uf = self.frame(child)
        return UncertainFrame(uf.df.alias(alias), uf.lineage)

    def _on_filter(self, plan):
        return self.frame(plan.child()).where(self._column(plan.condition()))

    def _on_project(self, plan):
        uf = self.frame(plan.child())
        return uf.project(*[c for e in _items(plan.projectList()) for c in self._shown(e, uf)])

    def _on_join(self, plan):
        left, right, how = self.frame(plan.left()), self.frame(plan.right()), _kind(plan.joinType())
        inner = how in ("Inner", "Cross")
        if how == "NaturalJoin" and _kind(plan.joinType().tpe()) == "Inner":
            return left.natural_join(right)
        if not inner:
            raise UnsupportedQueryError(f"{plan.joinType().sql()} join")
        on = plan.condition()
        return left.join(right, self._column(on.get())) if on.isDefined() else left.cross(right)

    def _on_union(self, plan):
        first, *rest = [self.frame(p) for p in _items(plan.children())]
        for other in rest:
            if len(other.columns) != len(first.columns):
                raise ValueError("branches of a union need as many columns each")
            # SQL unions go by position; frames go by name.
            other = other.project(*[F.col(f"`{b}`").alias(a) for a, b in zip(first.columns, other.columns)])
            first = first.union(other)
        return first


def from_sql(spark: SparkSession, text: str, tables: dict[str, Table]) -> UncertainFrame:
    """The query as a frame with lineage. ``tables`` maps a name to a function that annotates it under a given alias, or to a
    DataFrame whose rows are certain. A table used twice has two aliases and one name, so repeated variables are met."""
    rewrite = _Rewrite(spark, tables)
    return rewrite.frame(rewrite.state.sqlParser().parsePlan(text))


def expected_sql(spark: SparkSession, text: str, tables: dict[str, Table]) -> DataFrame:
    """Each answer of the query with its expected multiplicity."""
    uf = from_sql(spark, text, tables)
    return exact.expected_multiplicity(uf, [f"`{c}`" for c in uf.columns])
