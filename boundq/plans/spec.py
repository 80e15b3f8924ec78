"""What a query is: table, filter, joins, groups, aggregates, a condition on results, and a bound."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Agg:
    """One aggregate: kind (count, sum, avg, var, std, quantile, min, max, distinct, udf), SQL expression, name.

    p is the share of a quantile; fn the (values, weights) -> float of a user-defined aggregate.
    """

    kind: str
    expr: str
    name: str
    p: float = 0.5
    fn: Callable | None = None


@dataclass(frozen=True)
class Having:
    """A condition on an aggregate: its name, an operator (>, >=, <, <=), a value, and the columns behind it."""

    name: str
    op: str
    value: float
    columns: tuple[str, ...] = ()


@dataclass(frozen=True)
class Bound:
    """kind 'error' (relative, at coverage alpha, for every cell) or 'time' (seconds)."""

    kind: str
    value: float
    alpha: float = 0.95


@dataclass(frozen=True)
class Query:
    """Immutable builder. Filters are SQL expressions with the columns they use.

    With ``inner`` the query aggregates the results of another: its filters, groups and aggregates are on the inner
    query's groups and names.
    """

    table: str
    filters: tuple[tuple[str, tuple[str, ...]], ...] = ()
    joins: tuple[tuple[str, str, str], ...] = ()
    groups: tuple[str, ...] = ()
    aggs: tuple[Agg, ...] = ()
    bound: Bound | None = None
    inner: Query | None = None
    conditions: tuple[Having, ...] = ()

    @classmethod
    def over(cls, inner: Query) -> Query:
        """A query on the results of ``inner``."""
        return cls(inner.table, inner=inner)

    def where(self, condition: str, *columns: str) -> Query:
        return replace(self, filters=(*self.filters, (condition, columns)))

    def join(self, dimension: str, left: str, right: str) -> Query:
        """Joins a dimension table on left = right; the sampled side is the fact alone."""
        return replace(self, joins=(*self.joins, (dimension, left, right)))

    def group_by(self, *columns: str) -> Query:
        return replace(self, groups=(*self.groups, *columns))

    def agg(self, *aggs: Agg) -> Query:
        return replace(self, aggs=(*self.aggs, *aggs))

    def having(self, name: str, op: str, value: float, *columns: str) -> Query:
        return replace(self, conditions=(*self.conditions, Having(name, op, value, columns)))

    def within_error(self, error: float, alpha: float = 0.95) -> Query:
        return replace(self, bound=Bound("error", error, alpha))

    def within_time(self, seconds: float, alpha: float = 0.95) -> Query:
        return replace(self, bound=Bound("time", seconds, alpha))

    @property
    def nested(self) -> bool:
        return self.inner is not None

    def column_set(self) -> tuple[str, ...]:
        """Columns of the table in filters, groups and conditions on results, as a sorted set."""
        if self.inner is not None:
            return self.inner.column_set()
        return tuple(sorted({c for _, cols in self.filters for c in cols} | set(self.groups) | {c for h in self.conditions for c in h.columns}))

    @property
    def condition(self) -> str:
        return " AND ".join(f"({c})" for c, _ in self.filters) or "TRUE"
