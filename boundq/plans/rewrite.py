"""A query as a tree of operators, and the rewriting that puts resample weights into it as late as possible.

Rows pass unchanged through scans, filters and joins with a dimension; up to the first aggregate above them nothing
needs a weight. ``place_weights`` inserts the weights right below the lowest aggregate, so only rows that are left by then
are multiplied; all aggregates above carry the replicate's number among their groups. The tree is turned into a DataFrame
by ``run``; what happens below it is Catalyst's.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.estimators import weighted
from ..operators.resample import HOLDS, attach_weights
from .spec import Agg, Query


@dataclass(frozen=True)
class Scan:
    table: str

    def __str__(self) -> str:
        return f"scan {self.table}"


@dataclass(frozen=True)
class Filter:
    child: object
    condition: str

    def __str__(self) -> str:
        return f"filter {self.condition}"


@dataclass(frozen=True)
class DimensionJoin:
    child: object
    dimension: str
    left: str
    right: str

    def __str__(self) -> str:
        return f"join {self.dimension}"


@dataclass(frozen=True)
class Weights:
    """Resample weights for ``replicates`` resamples; replicate -1 is the sample itself."""

    child: object
    replicates: int

    def __str__(self) -> str:
        return f"weights for {self.replicates} replicates"


@dataclass(frozen=True)
class Aggregate:
    child: object
    groups: tuple[str, ...]
    aggs: tuple[Agg, ...]

    def __str__(self) -> str:
        return f"aggregate {', '.join(f'{a.kind}({a.expr})' for a in self.aggs)}" + (f" by {', '.join(self.groups)}" if self.groups else "")


#: Operators that hand on rows as they are.
PASSES = (Scan, Filter, DimensionJoin)


def tree_of(query: Query) -> Aggregate:
    child: object = tree_of(query.inner) if query.inner is not None else Scan(query.table)
    for dimension, left, right in query.joins:
        child = DimensionJoin(child, dimension, left, right)
    if query.filters:
        child = Filter(child, query.condition)
    return Aggregate(child, query.groups, query.aggs)


def chain(node) -> list:
    """The operators from the scan upwards."""
    return [*(chain(node.child) if not isinstance(node, Scan) else []), node]


def place_weights(node, replicates: int):
    """The same tree with weights below its lowest aggregate."""
    below = node.child
    if all(isinstance(x, PASSES) for x in chain(below)):
        return replace(node, child=Weights(below, replicates))
    return replace(node, child=place_weights(below, replicates))


def run(node, scan: Callable[[str], DataFrame], dimension: Callable[[str], DataFrame], mode: str = "xxhash64") -> DataFrame:
    """The tree as a DataFrame. Aggregates add __m, the rows behind a cell, and __part, those of them not kept whole.

    With weights in the tree the result has one row for each cell and replicate (__b).
    """
    if isinstance(node, Scan):
        return scan(node.table)
    rows = run(node.child, scan, dimension, mode)
    if isinstance(node, Filter):
        return rows.where(node.condition)
    if isinstance(node, DimensionJoin):
        return rows.join(dimension(node.dimension), F.col(node.left) == F.col(node.right))
    if isinstance(node, Weights):
        return attach_weights(rows, node.replicates, mode=mode, first=-1)
    keys = [*node.groups, *(["__b"] if "__b" in rows.columns else [])]
    lowest = "__rate" in rows.columns
    itself = F.col("__b") < 0 if "__b" in rows.columns else F.lit(True)
    if lowest:
        counts = [F.count(F.when(itself, 1)).alias("__m"), F.count(F.when(itself & (F.col("__rate") < 1), 1)).alias("__part")]
    else:
        counts = [F.sum("__m").alias("__m"), F.sum("__part").alias("__part")]

    def weight(a: Agg):
        if not lowest:
            return F.lit(1.0)
        if "__b" not in rows.columns:
            return 1 / F.col("__rate")
        return F.col("__w0" if a.kind in HOLDS else "__w") / F.col("__rate")

    plain = [a for a in node.aggs if a.kind != "udf"]
    out = rows.groupBy(*keys).agg(*[weighted(a.kind, F.expr(a.expr).cast("double"), weight(a), a.p).alias(a.name) for a in plain], *counts)
    for a in node.aggs:  # Spark does not mix its own and pandas aggregates
        if a.kind == "udf":
            one = rows.groupBy(*keys).agg(weighted("udf", F.expr(a.expr).cast("double"), weight(a), a.p, a.fn).alias(a.name))
            same = [F.col(f"l.{k}").eqNullSafe(F.col(f"r.{k}")) for k in keys]
            out = out.alias("l").join(one.alias("r"), same).select("l.*", f"r.{a.name}") if keys else out.crossJoin(one)
    return out
