"""Query templates of the experiment workloads, and the SQL of a query for DuckDB."""

from __future__ import annotations

from ..plans.spec import Agg, Query
from ..sources.tables import with_strata_sql

_SQL = {"count": "count({x})::DOUBLE", "sum": "sum({x})", "avg": "avg({x})", "var": "var_pop({x})", "std": "stddev_pop({x})", "min": "min({x})", "max": "max({x})", "quantile": "quantile_cont({x}, {p})"}


def exact_sql(query: Query, source: str | None = None) -> str:
    """The exact answer as a SELECT."""
    rows = f"({exact_sql(query.inner, source)})" if query.inner else source or with_strata_sql(query.table)
    joins = "".join(f" JOIN {d} ON {left} = {right}" for d, left, right in query.joins)
    items = [*query.groups, *(f"{_SQL[a.kind].format(x=a.expr, p=a.p)} AS {a.name}" for a in query.aggs)]
    group = f" GROUP BY {', '.join(query.groups)}" if query.groups else ""
    having = " HAVING " + " AND ".join(f"{h.name} {h.op} {h.value}" for h in query.conditions) if query.conditions else ""
    return f"SELECT {', '.join(items)} FROM {rows}{joins} WHERE {query.condition}{group}{having}"


def _line(qcs: str, columns: tuple[str, ...], condition: str, groups: tuple[str, ...], kind: str, expr: str, having: float | None = None) -> tuple[str, Query]:
    q = Query("lineitem").where(condition, *columns) if condition else Query("lineitem")
    q = q.group_by(*groups).agg(Agg(kind, expr, "x"))
    return qcs, q if having is None else q.having("x", ">", having, "l_quantity")


def star_templates() -> list[tuple[str, Query]]:
    """22 templates over six column sets of the fact table: (column set, query)."""
    out = []
    for year in (1993, 1994, 1995, 1996, 1997):
        out.append(_line("l_linestatus,l_returnflag,l_shipdate", ("l_shipdate",), f"l_shipdate <= TIMESTAMP '{year}-09-02'", ("l_returnflag", "l_linestatus"), ("sum", "avg")[year % 2], "l_extendedprice"))
    for k, year in enumerate((1993, 1994, 1995, 1996)):
        out.append(_line("l_discount,l_quantity,l_shipdate", ("l_discount", "l_quantity", "l_shipdate"), f"l_shipdate >= TIMESTAMP '{year}-01-01' AND l_shipdate < TIMESTAMP '{year + 1}-01-01' AND l_discount BETWEEN 0.0{2 + k} AND 0.0{4 + k} AND l_quantity < {24 + k}", (), "sum", "l_extendedprice * l_discount"))
    for k in (3, 7, 11):
        out.append(_line("l_partkey,l_quantity", ("l_partkey", "l_quantity"), f"l_partkey % {k} = 1 AND l_quantity < {5 + k}", (), "avg", "l_extendedprice"))
    for month in ("01", "04", "07", "10"):
        out.append(_line("l_shipdate,l_suppkey", ("l_shipdate",), f"l_shipdate >= TIMESTAMP '1996-{month}-01' AND l_shipdate < TIMESTAMP '1996-{month}-01' + INTERVAL 3 MONTH", ("l_suppkey",), "sum", "l_extendedprice * (1 - l_discount)"))
    out += [_line("l_orderkey,l_quantity", (), "", ("l_orderkey",), "sum", "l_quantity", limit) for limit in (150.0, 200.0, 250.0)]
    for year in (1994, 1995, 1996):
        out.append(_line("l_partkey,l_shipdate,l_suppkey", ("l_shipdate",), f"year(l_shipdate) = {year}", ("l_partkey", "l_suppkey"), "sum", "l_quantity"))
    return out


def session_templates() -> list[tuple[str, Query]]:
    """40 templates over five column sets of the events: eight constants each."""
    out, kinds = [], ("avg", "sum", "count", "std")
    for k in range(8):
        agg = Agg(kinds[k % 4], "value", "x")
        kind = ("click", "error", "purchase", "signup", "view")[k % 5]
        out.append(("event_type", Query("events").where(f"event_type >= '{kind}'", "event_type").group_by("event_type").agg(agg)))
        out.append(("user_id", Query("events").where(f"user_id % 8 = {k}", "user_id").group_by("user_id").agg(agg)))
        out.append(("day,event_type", Query("events").where(f"event_type <= '{kind}'", "event_type").group_by("event_type", "day").agg(agg)))
        out.append(("vband", Query("events").where(f"vband >= {k}", "vband").group_by("vband").agg(agg)))
        out.append(("event_type,user_id", Query("events").where(f"event_type = '{kind}' AND user_id % 5 = {k % 5}", "event_type", "user_id").group_by("user_id").agg(agg)))
    return out
