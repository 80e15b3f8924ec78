"""The experiment workloads at the size that the survey asks for, and the measures over them."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import uniform32_sql, z_of
from ..operators import accuracy, estimators, onepass, resample, strata
from ..plans import rewrite, workload
from ..plans.elp import RowClock, choose
from ..plans.engine import Engine
from ..plans.spec import Agg, Query
from ..sources.catalog import Catalog
from ..sources.tables import row_id, row_id_sql, table, with_strata_sql
from . import errors, replay, templates
from .bounds import line_sample, trimmed_mean
from .errors import base, rounded, sample_sql

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
Z = z_of(0.95)
E_SQL = with_strata_sql("events")
EID = "event_id::VARCHAR"


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLE[fn.__name__] = sql
        return fn

    return add


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


# -- W2, W3: templates, exact and on a sample of half the rows


def _template_rows(spark, d, name: str, found: list) -> DataFrame:
    """(template, qcs, cells, total, est): cells and their sum, exact and by the same tree on the sample."""
    half = strata.uniform_sample(base(spark, d, name), row_id(name), fraction=0.5, mode=replay.MODE)
    engine, out = Engine(Catalog(spark), d), []
    for k, (qcs, q) in enumerate(found):
        sums = [F.count(F.lit(1)).alias("cells"), F.round(F.sum("x"), 2).alias("total")]
        exact = engine.exact(q).agg(*sums)
        plain = rewrite.tree_of(Query(q.table, q.filters, q.joins, q.groups, q.aggs))
        est = rewrite.run(plain, lambda _: half, engine.dimension).agg(F.round(F.sum("x"), 2).alias("est"))
        out.append(exact.crossJoin(F.broadcast(est)).select(F.lit(k).alias("template"), F.lit(qcs).alias("qcs"), "cells", "total", "est"))
    return union(out)


def _template_sql(name: str, found: list) -> str:
    rid = row_id_sql(name)
    parts = []
    for k, (qcs, q) in enumerate(found):
        scaled = Agg(q.aggs[0].kind, q.aggs[0].expr, "x")
        plain = templates.exact_sql(Query(q.table, q.filters, q.joins, q.groups, (scaled,)), "half")
        up = 2 if scaled.kind in ("sum", "count") else 1
        parts.append(f"SELECT {k} AS template, '{qcs}' AS qcs, (SELECT count(*) FROM ({templates.exact_sql(q)})) AS cells, (SELECT round(sum(x), 2) FROM ({templates.exact_sql(q)})) AS total, (SELECT round(sum(x) * {up}, 2) FROM ({plain})) AS est")
    return f"WITH half AS MATERIALIZED (SELECT * FROM {with_strata_sql(name)} WHERE {uniform32_sql(rid, 'uniform')} < {1 << 31}) " + " UNION ALL ".join(parts)


@query(_template_sql("lineitem", templates.star_templates()))
def w02_query_templates(spark, d) -> DataFrame:
    """22 templates over six column sets: cells and totals, exact and from a sample."""
    return _template_rows(spark, d, "lineitem", templates.star_templates())


@query(_template_sql("events", templates.session_templates()))
def w03_session_queries(spark, d) -> DataFrame:
    """40 templates over five column sets: cells and totals, exact and from a sample."""
    return _template_rows(spark, d, "events", templates.session_templates())


# -- W4, W13, W15: events stand for a log, one entry per event; a user's queries have one column set


def event_log(spark, d, n_sets: int) -> DataFrame:
    rows = strata.numbered(table(spark, d, "events").select("event_id", "user_id"), "event_id")
    return workload.log_of(rows.withColumn("seq", F.col("__pos") + 1), n_sets)


def log_sql(n_sets: int, seed: int = 1) -> str:
    """The same log as DuckDB SQL: (seq, qcs_key, agg)."""
    sets, cuts = workload.log_sets(n_sets)
    pick = lambda salt, m, key: f"('0x' || substr(md5('{salt}-{seed}-' || {key}), 1, 8))::BIGINT % {m}"
    rank = "CASE " + " ".join(f"WHEN u < {c} THEN {k}" for k, c in enumerate(cuts[:-1])) + f" ELSE {n_sets - 1} END"
    keys = ", ".join(f"'{','.join(s)}'" for s in sets)
    aggs = ", ".join(f"'{a}'" for a in workload.LOG_AGGS)
    return f"log AS (SELECT row_number() OVER (ORDER BY event_id) AS seq, list_extract([{keys}], ({rank}) + 1) AS qcs_key, list_extract([{aggs}], ({pick('agg', 8, 'event_id')} + 1)::INT) AS agg FROM (SELECT *, {pick('set', 1_000_000, 'user_id')} AS u FROM events))"


@query(f"WITH {log_sql(42)} SELECT qcs_key, count(*) AS n FROM log GROUP BY 1")
def w04_optimiser_log(spark, d) -> DataFrame:
    """A log over 42 column sets, and their frequencies."""
    return workload.qcs_frequencies(event_log(spark, d, 42)).select("qcs_key", "n")


def _w13_sql(name: str, sets: int) -> str:
    return f"SELECT '{name}' AS log, * FROM (WITH {log_sql(sets)}, a AS (SELECT count(*) AS n FROM log), f AS (SELECT qcs_key, count(*) AS n, min(seq) AS first FROM log GROUP BY 1), c AS (SELECT row_number() OVER w / (SELECT count(*) FROM f) AS sets, sum(n) OVER (ORDER BY n DESC, qcs_key ROWS UNBOUNDED PRECEDING) / (SELECT n FROM a) AS queries FROM f WINDOW w AS (ORDER BY n DESC, qcs_key)) SELECT (SELECT round(min(queries), 8) FROM c WHERE sets >= 0.2) AS top_20_percent, (SELECT round(count(*) FILTER (WHERE first <= floor((SELECT n FROM a) * 4 / 10)) / count(*), 8) FROM f) AS sets_after_40_percent)"


@query(f"{_w13_sql('first', 40)} UNION ALL {_w13_sql('second', 90)}")
def w13_trace_analysis(spark, d) -> DataFrame:
    """Coverage and stability of two logs."""
    out = []
    for name, sets in (("first", 40), ("second", 90)):
        log = event_log(spark, d, sets)
        cover = workload.qcs_coverage_cdf(log).where(F.col("share_of_sets") >= 0.2).agg(F.round(F.min("share_of_queries"), 8).alias("top_20_percent"))
        seen = workload.qcs_stability(log).where("step = 4").select(F.round("share_of_sets", 8).alias("sets_after_40_percent"))
        out.append(cover.crossJoin(seen).withColumn("log", F.lit(name)))
    return union(out)


@query(f"WITH {log_sql(40)} SELECT agg, round(count(*) / (SELECT count(*) FROM log), 8) AS share, agg NOT IN ('count', 'sum', 'avg', 'var', 'std', 'quantile') AS needs_bootstrap FROM log GROUP BY agg")
def w15_aggregate_mix(spark, d) -> DataFrame:
    return workload.agg_mix(event_log(spark, d, 40)).withColumn("share", F.round("share", 8))


# -- W7, W8: convergence, and samples that cover a query in part

_U7, _S7 = uniform32_sql(EID, "uniform"), uniform32_sql(EID, "strata")
_W7 = f"WITH x AS (SELECT event_type, avg(value) AS est FROM events WHERE user_id = 8 GROUP BY 1), s AS MATERIALIZED (SELECT *, count(*) OVER (PARTITION BY user_id, event_type) AS n, row_number() OVER (PARTITION BY user_id, event_type ORDER BY {_S7}, {EID}) AS rank FROM events WHERE user_id = 8), u AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY {_U7}, {EID}) AS rank FROM events), r AS (SELECT 'stratified' AS kind, k, event_type, avg(value) AS est, count(*) AS n FROM s, (VALUES (4), (8), (16)) g(k) WHERE rank <= k GROUP BY 2, 3 UNION ALL SELECT 'random', k, event_type, avg(value), 0 FROM u, (VALUES (1000), (4000), (8000)) g(k) WHERE rank <= k AND user_id = 8 GROUP BY 2, 3), k(kind, k) AS (VALUES ('stratified', 4), ('stratified', 8), ('stratified', 16), ('random', 1000), ('random', 4000), ('random', 8000)) SELECT k.kind AS \"order\", CASE k.kind WHEN 'random' THEN k.k ELSE (SELECT sum(n) FROM r WHERE r.kind = k.kind AND r.k = k.k) END::BIGINT AS rows_read, round(avg(abs(r.est - x.est) / abs(x.est)), 8) AS mean_error, round(max(abs(r.est - x.est) / abs(x.est)), 8) AS max_error, count(*) FILTER (WHERE r.est IS NULL) AS missing FROM k CROSS JOIN x LEFT JOIN r ON r.kind = k.kind AND r.k = k.k AND r.event_type = x.event_type GROUP BY k.kind, k.k"


@query(_W7)
def w07_convergence(spark, d) -> DataFrame:
    """Error of AVG for one user in five event types against rows read: random order and stratified order."""
    from .comparisons import error_of

    events, mine = base(spark, d), F.col("user_id") == 8
    exact = events.where(mine).groupBy("event_type").agg(F.avg("value").alias("est"))
    strat = replay.stratified_sample(events, ["user_id", "event_type"], 64, row_id("events"))
    uniform = replay.uniform_sample(events, row_id("events"), rows=8000)
    out = []
    for order, k, part in [*(("stratified", k, strata.prefix(strat, k)) for k in (4, 8, 16)), *(("random", n, uniform.where(F.col("__rank") <= n)) for n in (1000, 4000, 8000))]:
        got = estimators.point_estimates(part.where(mine), ["event_type"], {"est": ("avg", F.col("value"))})
        read = part.where(mine).agg(F.count(F.lit(1)).alias("rows_read")) if order == "stratified" else spark.range(1).select(F.lit(k).cast("long").alias("rows_read"))
        out.append(error_of(got, exact, ["event_type"]).withColumn("order", F.lit(order)).crossJoin(read))
    return rounded(union(out), mean_error=8, max_error=8)


_W8 = (["shipmonth", "l_returnflag"], ["shipmonth", "l_suppkey"], ["shipmonth", "l_linestatus"])
_LU, _LID = uniform32_sql(row_id_sql("lineitem"), "strata"), row_id_sql("lineitem")


@query(" UNION ALL ".join(f"SELECT 'lineitem-{'-'.join(p)}-16' AS sample_id, count(*) AS read, count(*) FILTER (WHERE l_suppkey = 3 AND l_partkey < 400) AS selected FROM (SELECT l_suppkey, l_partkey, row_number() OVER (PARTITION BY {', '.join(p)} ORDER BY {_LU}, {_LID}) AS rank FROM {with_strata_sql('lineitem')}) WHERE rank <= 2" for p in _W8))
def w08_partial_samples(spark, d) -> DataFrame:
    """Selectivity of a rare cell in three samples that cover only part of its columns."""
    from ..plans.picker import probe

    catalog = Catalog(spark)
    for phi in _W8:
        catalog.add_stratified(d, "lineitem", phi, 16, mode=replay.MODE)
    q = Query("lineitem").where("l_suppkey = 3 AND l_partkey < 400", "l_suppkey", "l_partkey").agg(Agg("avg", "l_extendedprice", "mean"))
    return probe(q, list(catalog.samples.values()), 16).select("sample_id", "read", "selected")


# -- W10, W11: bounds over 20 queries

_LEVELS = (500, 1000, 2000, 4000)


def _twenty(kind: str = "avg") -> list[Query]:
    return [Query("events").where(f"user_id % 20 = {k}", "user_id").agg(Agg(kind, "value", "mean")) for k in range(20)]


_CELLS = f"{sample_sql(4000)}, r AS (SELECT user_id % 20 AS k, g.l AS level, value FROM s, (VALUES (500), (1000), (2000), (4000)) g(l) WHERE rank <= g.l), a AS (SELECT k, level, count(*)::DOUBLE AS m, avg(value) AS est FROM r GROUP BY 1, 2), z AS (SELECT k, level, any_value(m) AS m, any_value(est) AS est, sum((value - est)**2) AS z2 FROM r JOIN a USING (k, level) GROUP BY 1, 2), c AS (SELECT k, level, m, est, CASE WHEN m >= {estimators.LEAST_ROWS} THEN {Z} * sqrt(tn * tn * (1 - level / tn) / level / (level - 1) * z2) / (m * tn / level) / abs(est) END AS rel FROM z, t)"


def _events_engine(spark, d, clock=None) -> Engine:
    catalog = Catalog(spark)
    catalog.add_uniform(d, "events", 4000, mode=replay.MODE, smallest=500)
    return Engine(catalog, d, mode=replay.MODE, **({"clock": clock} if clock else {}))


@query(f"WITH {_CELLS}, known AS (SELECT k, list(level ORDER BY level) AS levels, list(rel ORDER BY level) AS rels FROM c GROUP BY k), spent AS (SELECT k, CASE WHEN rels[2] IS NOT NULL THEN 2 WHEN rels[3] IS NOT NULL THEN 3 ELSE 4 END AS probes FROM known), took AS (SELECT k, probes, (SELECT sum(0.05 + 0.0005 * l) FROM (SELECT unnest([500, 1000, 2000, 4000][1:probes]) AS l))::DOUBLE AS used FROM spent), b(seconds) AS (VALUES (1.0::DOUBLE), (1.5), (2.0), (3.0), (4.0)), p AS (SELECT seconds, k, (SELECT max(l) FROM (SELECT unnest([500, 1000, 2000, 4000]) AS l) WHERE 0.05 + 0.0005 * l <= seconds - used + 1e-12) AS level FROM b, took) SELECT seconds, coalesce(level, 0)::INT AS level, count(*) AS queries FROM p GROUP BY 1, 2")
def w10_time_bounds(spark, d) -> DataFrame:
    """20 queries under five time bounds: the level that fits into what the probe runs leave; 0 if none does. Time passes by rows read."""
    out: dict[tuple, int] = {}
    engine = _events_engine(spark, d, RowClock(0.05, 5e-4))
    found = next(iter(engine.catalog.samples.values()))
    for q in _twenty():
        began = engine.clock()
        profile, _ = engine.profile(q.within_time(1.0), found)
        used = engine.clock() - began
        for seconds in (1.0, 1.5, 2.0, 3.0, 4.0):
            p = choose([profile], "time", seconds - used + 1e-12)
            key = (seconds, p.level if p else 0)
            out[key] = out.get(key, 0) + 1
    return spark.createDataFrame([(*k, n) for k, n in out.items()], "seconds double, level int, queries long")


@query(f"WITH {_CELLS}, e AS (SELECT user_id % 20 AS k, avg(value) AS truth FROM events GROUP BY 1), b(bound) AS (VALUES (0.02::DOUBLE), (0.04), (0.08), (0.16), (0.32)), p AS (SELECT bound, k, min(level) AS level FROM b JOIN c ON rel <= bound GROUP BY 1, 2) SELECT bound, coalesce(p.level, 0)::INT AS level, count(*) AS queries, round(max(coalesce(c.rel, 0)), 6) AS claimed, round(max(coalesce(abs(c.est - truth) / truth, 0)), 6) AS true_error FROM b CROSS JOIN e LEFT JOIN p USING (bound, k) LEFT JOIN c ON c.k = e.k AND c.level = p.level GROUP BY 1, 2")
def w11_error_bounds(spark, d) -> DataFrame:
    """20 queries under bounds from 2 to 32 percent: the first level that meets the bound (0: answered exactly), largest claimed and true error."""
    engine, out = _events_engine(spark, d), {}
    found = next(iter(engine.catalog.samples.values()))
    exact = {r["k"]: r["truth"] for r in base(spark, d).groupBy((F.col("user_id") % 20).alias("k")).agg(F.avg("value").alias("truth")).collect()}
    for k, q in enumerate(_twenty()):
        profile, answers = engine.profile(q.within_error(0.1), found, probes=len(found.caps))
        for bound in (0.02, 0.04, 0.08, 0.16, 0.32):
            met = next((p for p in profile.measured if p.error <= bound), None)
            est = answers[met.level][0].first()["est"] if met else exact[k]
            key = (bound, met.level if met else 0)
            n, claimed, true = out.get(key, (0, 0.0, 0.0))
            out[key] = (n + 1, max(claimed, met.error if met else 0.0), max(true, abs(est - exact[k]) / exact[k]))
    return spark.createDataFrame([(*k, n, round(c, 6), round(t, 6)) for k, (n, c, t) in out.items()], "bound double, level int, queries long, claimed double, true_error double")


# -- W12: 40 selective and 40 bulk queries

_W12 = f"WITH k AS (SELECT unnest(range(0, 40)) AS k), s AS (SELECT *, least(10, count(*) OVER (PARTITION BY user_id, event_type))::DOUBLE / count(*) OVER (PARTITION BY user_id, event_type) AS rate, row_number() OVER (PARTITION BY user_id, event_type ORDER BY {_S7}, {EID}) AS rank FROM events QUALIFY rank <= 10), {sample_sql(2000).replace('s AS (', 'u AS (')} SELECT 'selective' AS suite, k, (SELECT count(*)::DOUBLE FROM events WHERE user_id = k + 1 AND event_type = 'error') AS n, (SELECT round(sum(value / rate) / sum(1 / rate), 6) FROM s WHERE user_id = k + 1 AND event_type = 'error') AS est, (SELECT round(avg(value), 6) FROM events WHERE user_id = k + 1 AND event_type = 'error') AS exact FROM k UNION ALL SELECT 'bulk', k, (SELECT count(*)::DOUBLE FROM events WHERE value >= k), (SELECT round(avg(value), 6) FROM u WHERE value >= k), (SELECT round(avg(value), 6) FROM events WHERE value >= k) FROM k"


@query(_W12)
def w12_selective_and_bulk(spark, d) -> DataFrame:
    """40 queries on one user and event type each, 40 on most rows: AVG exact and from a sample that suits them.

    Queries of a suite differ in a constant alone, so they are answered together: rows meet the constants they fit.
    """
    events = base(spark, d)
    constants = F.broadcast(spark.range(40).select(F.col("id").alias("k")))
    near = replay.stratified_sample(events, ["user_id", "event_type"], 10, row_id("events"))
    uniform = replay.uniform_sample(events, row_id("events"), rows=2000)
    suites = {"selective": (near, (F.col("user_id") == F.col("k") + 1) & (F.col("event_type") == "error")), "bulk": (uniform, F.col("value") >= F.col("k"))}
    out = []
    for name, (rows, fits) in suites.items():
        exact = constants.join(events, fits, "left").groupBy("k").agg(F.count("value").cast("double").alias("n"), F.round(F.avg("value"), 6).alias("exact"))
        got = estimators.point_estimates(rows.join(constants, fits), ["k"], {"est": ("avg", F.col("value"))})
        out.append(exact.join(got, "k", "left").select(F.lit(name).alias("suite"), "k", "n", F.round("est", 6).alias("est"), "exact"))
    return union(out)


# -- W14, W16 and the shares of Q8 and Q9


def _weighted_trim(values, weights):
    return estimators.repeated(trimmed_mean)(values, weights)


def _accuracy(spark, d, name: str, column: str, kinds: tuple[str, ...] = accuracy.KINDS, predicate: str | None = None, trials: int = 100) -> DataFrame:
    rows = table(spark, d, name)
    n_base = rows.count()
    condition = F.expr(predicate) if predicate else None
    bars = accuracy.trial_bars(rows, row_id(name), F.col(column), kinds, n=min(2000, n_base // 5), base_rows=n_base, trials=trials, fn=_weighted_trim, predicate=condition)
    return accuracy.classes(bars, rows, F.col(column), kinds, fn=_weighted_trim, predicate=condition)


@query()
def w14_estimation_accuracy(spark, d) -> DataFrame:
    """Bars of eight aggregates on three columns against the truth of 100 samples: right, too wide or too narrow."""
    out = [_accuracy(spark, d, t, c, predicate=p).select(F.lit(c).alias("column"), "kind", "method", F.round("wide", 4).alias("wide"), F.round("narrow", 4).alias("narrow"), "verdict") for t, c, p in (("lineitem", "l_extendedprice", "l_quantity < 30"), ("events", "value", "value > 10"), ("documents", "n_chars", "n_chars > 100"))]
    return union(out)


#: Published shares of aggregates in a social-network trace; the rest of the queries is left out.
MIX = {"min": 0.3335, "count": 0.2467, "avg": 0.1220, "sum": 0.1011, "max": 0.0287, "udf": 0.1101}


@query()
def estimation_shares(spark, d) -> DataFrame:
    """Shares of queries by method and verdict, for aggregates as often as in the published mix."""
    studied = w14_estimation_accuracy(spark, d)
    mix = F.broadcast(spark.createDataFrame(list(MIX.items()), "kind string, weight double"))
    per = studied.join(mix, "kind")
    total = studied.select("column").distinct().count() * sum(MIX.values())
    return per.groupBy("method", "verdict").agg(F.round(F.sum("weight") / total, 4).alias("share"))


_FILTERS = ("value > 0", "value > 20", "user_id % 2 = 0", "event_type <> 'view'")
_DIAG_AGGS = [Agg(k, "value", k) for k in ("avg", "sum", "count", "var", "std")] + [Agg("min", "value", "min"), Agg("max", "value", "max"), Agg("quantile", "value", "median", 0.5), Agg("quantile", "value", "p95", 0.95), Agg("udf", "value", "trimmed", fn=_weighted_trim)]


@query()
def w16_diagnostic_study(spark, d) -> DataFrame:
    """20 closed-form and 20 bootstrap queries: the one-scan verdict beside the class that 100 samples give."""
    catalog = Catalog(spark)
    found = catalog.add_uniform(d, "events", table(spark, d, "events").count() // 2)
    engine, out = Engine(catalog, d), []
    for k, condition in enumerate(_FILTERS):
        q = Query("events").where(condition, "value").agg(*_DIAG_AGGS)
        got = engine.checked(q, found, errors.part_sizes(found.n_rows, 100), 100, b=50).select("name", F.col("trusted").alias("claimed"), "method")
        truth = []
        for p, kinds, names in ((0.95, ("avg", "sum", "count", "var", "std", "min", "max", "quantile", "udf"), {"quantile": "p95", "udf": "trimmed"}), (0.5, ("quantile",), {"quantile": "median"})):
            rows = table(spark, d, "events")
            n = rows.count()
            bars = accuracy.trial_bars(rows, row_id("events"), F.col("value"), kinds, n=min(2000, n // 5), base_rows=n, trials=60, p=p, fn=_weighted_trim, predicate=F.expr(condition))
            found_classes = accuracy.classes(bars, rows, F.col("value"), kinds, p=p, fn=_weighted_trim, predicate=F.expr(condition))
            name = reduce(lambda c, x: F.when(F.col("kind") == x[0], x[1]).otherwise(c), names.items(), F.col("kind"))
            truth.append(found_classes.select(name.alias("name"), "method", (F.col("wide") + F.col("narrow") < 0.2).alias("right")))
        out.append(got.join(union(truth), ["name", "method"]).select(F.lit(k).alias("filter"), "name", "method", "claimed", "right"))
    return union(out)


@query()
def diagnostic_shares(spark, d) -> DataFrame:
    """Shares of accurate verdicts, false positives (bars called good that are not) and false negatives, by method."""
    each = w16_diagnostic_study(spark, d)
    claimed = F.coalesce("claimed", F.lit(False))
    kind = F.when(claimed & ~F.col("right"), "false positive").when(~claimed & F.col("right"), "false negative").otherwise("accurate")
    counts = each.groupBy("method", kind.alias("outcome")).agg(F.count(F.lit(1)).alias("n"))
    total = each.groupBy("method").agg(F.count(F.lit(1)).alias("all"))
    return counts.join(total, "method").select("method", "outcome", "n", F.round(F.col("n") / F.col("all"), 4).alias("share"))


# -- W17, W18: the two query sets

_POWERS = f"WITH {sample_sql(4000)}, a AS (SELECT user_id % 20 AS k, count(*)::DOUBLE AS m, avg(value) AS a, var_pop(value) AS v FROM s GROUP BY 1), z AS (SELECT a.*, z1, z2, q2 FROM a JOIN (SELECT user_id % 20 AS k, sum(value) AS z1, sum(value**2) AS z2, sum(((value - a)**2 - v)**2) AS q2 FROM s JOIN a ON a.k = user_id % 20 GROUP BY 1) USING (k)), u AS (SELECT *, tn * tn * (1 - 4000 / tn) / 4000 / 3999 AS f, m * tn / 4000 AS up FROM z, t)"


@query(f"{_POWERS} SELECT k::INT AS k, unnest(['avg', 'count', 'sum', 'std', 'var']) AS name, unnest([round(a, 4), round(up, 4), round(a * up, 0), round(sqrt(v), 4), round(v, 1)]) AS est, unnest([round({Z} * sqrt(f * v * m) / up, 4), round({Z} * sqrt(f * (m - m * m / 4000)), 4), round({Z} * sqrt(f * (z2 - z1 * z1 / 4000)), 0), round({Z} * sqrt(f * q2) / up / 2 / sqrt(v), 4), round({Z} * sqrt(f * q2) / up, 1)]) AS half FROM u")
def w17_closed_form_set(spark, d) -> DataFrame:
    """100 queries of AVG, COUNT, SUM, STDEV and VARIANCE with their bars."""
    engine = _events_engine(spark, d)
    found = next(iter(engine.catalog.samples.values()))
    out = []
    for k in range(20):
        q = Query("events").where(f"user_id % 20 = {k}", "user_id").agg(*[Agg(x, "value", x) for x in ("avg", "count", "sum", "std", "var")])
        out.append(engine.answer(q, found).select(F.lit(k).alias("k"), "name", "est", "half"))
    cut = lambda c: F.when(F.col("name") == "sum", F.round(c, 0)).when(F.col("name") == "var", F.round(c, 1)).otherwise(F.round(c, 4)).alias(c)
    return union(out).select("k", "name", cut("est"), cut("half"))


def _w18(k: int) -> dict[str, Query]:
    some = Query("events").where(f"user_id % 4 = {k}", "user_id")
    return {
        "ratio": Query.over(some.agg(Agg("sum", "CASE WHEN event_type = 'error' THEN value ELSE 0 END", "a"), Agg("sum", "value", "b"))).agg(Agg("avg", "a / b", "x")),
        "per user": Query.over(some.group_by("user_id").agg(Agg("sum", "value", "s"))).agg(Agg("avg", "s", "x")),
        "trimmed mean": some.agg(Agg("udf", "value", "x", fn=_weighted_trim)),
        "daily maximum": Query.over(some.group_by("day").agg(Agg("count", "1", "n"))).agg(Agg("max", "n", "x")),
    }


def _w18_sql() -> str:
    out = []
    for k in range(4):
        for rows, up, side in (("s", "(SELECT tn / 2000 FROM t)", "est"), (E_SQL, "1", "exact")):
            some = f"(SELECT * FROM {rows} WHERE user_id % 4 = {k})"
            out += [
                f"SELECT {k} AS k, 'ratio' AS name, '{side}' AS side, (SELECT sum(value) FILTER (WHERE event_type = 'error') / sum(value) FROM {some}) AS x",
                f"SELECT {k}, 'per user', '{side}', (SELECT avg(v) * {up} FROM (SELECT sum(value) AS v FROM {some} GROUP BY user_id))",
                f"SELECT {k}, 'trimmed mean', '{side}', (SELECT list_avg(v[len(v) // 10 + 1 : len(v) - len(v) // 10]) FROM (SELECT list_sort(list(value)) AS v FROM {some}))",
                f"SELECT {k}, 'daily maximum', '{side}', (SELECT max(n) * {up} FROM (SELECT count(*) AS n FROM {some} GROUP BY day))",
            ]
    links = "(len(html) - len(replace(html, '<a ', ''))) / 3"
    page = f"row_number() OVER (ORDER BY {uniform32_sql('page_id::VARCHAR', 'uniform')}, page_id::VARCHAR)"
    out += [f"SELECT 0, 'links of a page', 'est', (SELECT avg({links}) FROM (SELECT html, {page} AS r FROM pages QUALIFY r <= 100))", f"SELECT 0, 'links of a page', 'exact', (SELECT avg({links}) FROM pages)"]
    return f"WITH {sample_sql(2000)} SELECT k::INT AS k, name, round(max(x) FILTER (WHERE side = 'est'), 4) AS est, round(max(x) FILTER (WHERE side = 'exact'), 4) AS exact, TRUE AS bars FROM ({' UNION ALL '.join(out)}) GROUP BY 1, 2"


@query(_w18_sql())
def w18_bootstrap_set(spark, d) -> DataFrame:
    """Ratio of sums, average of per-user sums, trimmed mean, largest daily count, and a text function on pages: estimates with bootstrap bars, and the truth."""
    spark.udf.register("boundq_links", lambda html: float((html or "").count("<a ")), "double")
    catalog = Catalog(spark)
    rows = catalog.add_uniform(d, "events", 2000, mode=replay.MODE)
    pages = catalog.add_uniform(d, "pages", 100, mode=replay.MODE)
    engine, out = Engine(catalog, d, mode=replay.MODE), []
    every = [(k, name, q, rows) for k in range(4) for name, q in _w18(k).items()]
    every.append((0, "links of a page", Query("pages").agg(Agg("avg", "boundq_links(html)", "x")), pages))
    for k, name, q, found in every:
        got = engine.answer(q, found, b=30, method="bootstrap").select(F.lit(k).alias("k"), F.lit(name).alias("name"), F.round("est", 4).alias("est"), (F.col("half") > 0).alias("bars"))
        out.append(got.crossJoin(engine.exact(q).select(F.round("x", 4).alias("exact"))))
    return union(out)


# -- W20, W24, scale-up, speedups, resources


def took(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


@query()
def w20_parallelism_and_cache(spark, d) -> DataFrame:
    """Seconds of one bootstrap answer by partitions, and by the share of the samples that is in memory."""
    catalog = Catalog(spark)
    found = [catalog.add_uniform(d, "events", n) for n in (1000, 2000, 4000)]
    engine, out = Engine(catalog, d), []
    q = Query("events").agg(Agg("max", "value", "x"))
    for share in (0.0, 0.35, 0.7, 1.0):
        held = catalog.cache(share)
        for s in found:
            took(engine.answer(q, s, b=20))  # fills the cache
        for parts in (1, 4, 16):
            out.append((share, len(held), parts, sum(took(engine.answer(q, s, b=40, parallelism=parts)) for s in found)))
        catalog.uncache()
    return spark.createDataFrame(out, "cache_share double, cached_samples int, partitions int, seconds double")


@query("SELECT user_id, count(*)::DOUBLE AS est, 'error' AS bound FROM events WHERE event_type = 'error' GROUP BY 1 UNION ALL SELECT user_id, count(*)::DOUBLE, 'time' FROM events WHERE event_type = 'error' GROUP BY 1")
def w24_intro_query(spark, d) -> DataFrame:
    """COUNT of errors by user within 50 %, and within a time: the strata of the sample are the cells, so counts come out exact."""
    catalog = Catalog(spark)
    catalog.add_stratified(d, "events", ["event_type", "user_id"], 16, mode=replay.MODE)
    engine = Engine(catalog, d, RowClock(), mode=replay.MODE)
    q = Query("events").where("event_type = 'error'", "event_type").group_by("user_id").agg(Agg("count", "value", "n"))
    parts = [engine.run_bounded(x)[0].select("user_id", F.round("est", 6).alias("est"), F.lit(n).alias("bound")) for n, x in (("error", q.within_error(0.5)), ("time", q.within_time(60.0)))]
    return union(parts)


@query()
def scale_up(spark, d) -> DataFrame:
    """Seconds of a selective and a bulk query on one, two and four times the data, exact and from a sample, on disk and cached."""
    out = []
    for times in (1, 2, 4):
        rows = union([base(spark, d)] * times)
        kept = strata.uniform_sample(rows.withColumn("__copy", F.monotonically_increasing_id()), F.concat_ws("|", F.col("event_id").cast("string"), F.col("__copy").cast("string")), fraction=0.1).select("user_id", "event_type", "value", "__rate")
        for place in ("disk", "cached"):
            for name, source in (("exact", rows), ("sample", kept)):
                df = source.persist() if place == "cached" else source
                for suite, condition in (("selective", "user_id = 8 AND event_type = 'error'"), ("bulk", "value >= 0")):
                    plain = df.where(condition).agg(F.avg("value"))
                    took(plain)
                    out.append((times, place, name, suite, took(plain)))
                if place == "cached":
                    df.unpersist()
    return spark.createDataFrame(out, "times int, place string, source string, suite string, seconds double")


def _plans(spark, d, b: int = 20, p: int = 20) -> list[tuple[str, str, float, float, float]]:
    """(query, plan, query_s, error_s, diagnostics_s) of naive, consolidated and tuned plans on a stored sample."""
    engine, found = line_sample(spark, d)
    rows, x, out = found.rows, F.col("l_extendedprice"), []
    sizes = errors.part_sizes(found.n_rows, p)
    few = found.rows.coalesce(4).persist()
    few.count()
    for condition, kind in (("l_quantity < 40", "avg"), ("l_quantity < 10", "sum"), ("l_discount > 0.05", "max")):
        boot = kind not in onepass.CLOSED
        plain = lambda s, c=condition, k=kind: s.where(c).groupBy("l_returnflag").agg(estimators.weighted(k, x, 1 / F.col("__rate")).alias("est"))
        aggs = {"x": (kind, x, 0.5, None)}
        one = lambda s, parts, c=condition, a=aggs: onepass.answer_and_verdict(s, ["l_returnflag"], a, parts, p, base_rows=found.n_base, sample_rows=found.n_rows, predicate=F.expr(c), b=b)
        took(plain(rows))
        base_s = took(plain(rows))
        naive_error = took(resample.naive_replicates(rows.where(condition), ["l_returnflag"], kind, x, b)) if boot else took(estimators.closed_form(rows, kind, ["l_returnflag"], [], x, F.expr(condition)))
        part = lambda s, j, c=condition: rows.where((F.col("__rank") > j * s) & (F.col("__rank") <= (j + 1) * s)).where(c)
        each = [part(s, j) for s in sizes for j in range(p)]
        naive_diag = took(union([r.groupBy("l_returnflag").agg(estimators.weighted(kind, x, F.lit(1.0)).alias("e")) for r in each])) * (b + 1 if boot else 1)
        out.append((f"{kind} where {condition}", "naive", base_s, naive_error, naive_diag))
        for name, s in (("one scan", rows), ("one scan, cached, four tasks", few)):
            bars = took(one(s, []))
            both = took(one(s, sizes))
            out.append((f"{kind} where {condition}", name, base_s, max(0.0, bars - base_s), max(0.0, both - bars)))
    few.unpersist()
    return out


@query()
def overheads(spark, d) -> DataFrame:
    """Seconds of the query, of its bars and of the diagnostic on a stored sample, by plan.

    The naive diagnostic of bootstrap bars is one subquery per part timed once, times its replicates.
    """
    return spark.createDataFrame(_plans(spark, d), "query string, plan string, query_s double, error_s double, diagnostics_s double")


@query()
def speedups(spark, d) -> DataFrame:
    """The distribution of speedups of the one-scan plans over the naive one: (plan, speedup, share of queries at most that fast)."""
    from pyspark.sql import Window

    each = spark.createDataFrame(_plans(spark, d), "query string, plan string, query_s double, error_s double, diagnostics_s double").withColumn("total", F.col("query_s") + F.col("error_s") + F.col("diagnostics_s"))
    naive = each.where("plan = 'naive'").select("query", F.col("total").alias("naive"))
    fast = each.where("plan <> 'naive'").join(naive, "query").withColumn("speedup", F.col("naive") / F.col("total"))
    return fast.select("plan", "query", "speedup", F.cume_dist().over(Window.partitionBy("plan").orderBy("speedup")).alias("share"))


_COSTS = [(b, k, p) for b, k, p in ((100, 3, 100), (100, 1, 100), (20, 3, 20))]


@query("WITH n AS (SELECT (count(*) // 2)::BIGINT AS n FROM lineitem), c(b, k, p) AS (VALUES (100, 3, 100), (100, 1, 100), (20, 3, 20)), z AS (SELECT b, k, p, n, greatest(2, n // (4 * p))::BIGINT AS least FROM c, n) SELECT b, k, p, (b + 1 + k * p * (b + 1))::BIGINT AS naive_subqueries, (n * (b + 1) + n * k * p * (b + 1))::BIGINT AS naive_rows, 1::BIGINT AS scans, n AS rows, round((n * (b + 1) + n * k * p * (b + 1)) / n, 2) AS ratio FROM z")
def resource_cost(spark, d) -> DataFrame:
    """Subqueries and rows read by the naive plans of bootstrap and diagnostic, where each subquery reads the sample, and by one scan."""
    n = table(spark, d, "lineitem").count() // 2
    found = line_sample(spark, d)[1]
    plan = onepass.answer_and_verdict(found.rows, [], {"x": ("max", F.col("l_extendedprice"), 0.5, None)}, errors.part_sizes(n, 20), 20, base_rows=found.n_base, sample_rows=n, b=20)
    scans = plan._jdf.queryExecution().executedPlan().toString().count("FileScan")
    rows = [(b, k, p, b + 1 + k * p * (b + 1), n * (b + 1) * (1 + k * p), scans, n, round(float((b + 1) * (1 + k * p)), 2)) for b, k, p in _COSTS]
    return spark.createDataFrame(rows, "b int, k int, p int, naive_subqueries long, naive_rows long, scans long, rows long, ratio double")
