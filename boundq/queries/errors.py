"""Estimates, intervals, bootstrap, diagnostics and one-pass answers."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TWO32, poisson_weight, poisson_weight_sql, uniform32, uniform32_sql, z_of
from ..operators import diagnostic, estimators, resample, strata
from ..plans.engine import Engine
from ..plans.spec import Agg, Query
from ..sources.catalog import Catalog
from ..sources.tables import row_id, row_id_sql, table, with_strata, with_strata_sql
from . import replay

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
N, B, Z = 2000, 40, z_of(0.95)


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLE[fn.__name__] = sql
        return fn

    return add


def base(spark, d, name: str = "events") -> DataFrame:
    return with_strata(table(spark, d, name), name)


def sample(spark, d, rows: int = N, name: str = "events") -> DataFrame:
    """A uniform sample with hidden columns."""
    return replay.uniform_sample(base(spark, d, name), row_id(name), rows=rows)


def sample_sql(rows: int = N, name: str = "events") -> str:
    """CTEs t (size of the base, tn) and s (the sample: rid, rank)."""
    rid = row_id_sql(name)
    return f"t AS (SELECT count(*)::DOUBLE AS tn FROM {name}), s AS (SELECT *, {rid} AS rid, row_number() OVER (ORDER BY {uniform32_sql(rid, 'uniform')}, {rid}) AS rank FROM {with_strata_sql(name)} QUALIFY rank <= {rows})"


S = sample_sql()
UP = f"(tn / {N})"


def rounded(df: DataFrame, **digits: int) -> DataFrame:
    return df.withColumns({c: F.round(c, n) for c, n in digits.items()})


# -- point estimates


def _points(spark, d, kind: str, digits: int = 4) -> DataFrame:
    out = estimators.point_estimates(sample(spark, d), ["event_type"], {"est": (kind, F.col("value"))})
    return rounded(out, est=digits)


def _point_sql(expr: str, digits: int = 4) -> str:
    return f"WITH {S} SELECT event_type, round({expr}, {digits}) AS est FROM s, t GROUP BY event_type, tn"


@query(_point_sql(f"count(*) * {UP}"))
def est_count(spark, d) -> DataFrame:
    return _points(spark, d, "count")


@query(_point_sql(f"sum(value) * {UP}", 2))
def est_sum(spark, d) -> DataFrame:
    return _points(spark, d, "sum", 2)


@query(_point_sql("avg(value)"))
def est_avg(spark, d) -> DataFrame:
    return _points(spark, d, "avg")


@query(_point_sql("var_pop(value)"))
def est_var(spark, d) -> DataFrame:
    return _points(spark, d, "var")


@query(_point_sql("stddev_pop(value)"))
def est_std(spark, d) -> DataFrame:
    return _points(spark, d, "std")


@query(f"WITH {S} SELECT event_type, round(quantile_cont(value, 0.9), 4) AS est FROM s GROUP BY 1")
def est_quantile(spark, d) -> DataFrame:
    return rounded(estimators.quantile_interval(sample(spark, d), ["event_type"], F.col("value"), 0.9).select("event_type", "est"), est=4)


@query(f"WITH {S} SELECT event_type, min(value) AS lo, max(value) AS hi FROM s GROUP BY 1")
def est_min_max(spark, d) -> DataFrame:
    return estimators.point_estimates(sample(spark, d), ["event_type"], {"lo": ("min", F.col("value")), "hi": ("max", F.col("value"))})


@query(f"WITH {S} SELECT event_type, count(DISTINCT user_id) AS est FROM s GROUP BY 1")
def est_distinct(spark, d) -> DataFrame:
    return estimators.point_estimates(sample(spark, d), ["event_type"], {"est": ("distinct", F.col("user_id"))})


_EID = row_id_sql("events")


@query(f"WITH s AS (SELECT event_type, value, count(*) OVER (PARTITION BY event_type, user_id) AS n, row_number() OVER (PARTITION BY event_type, user_id ORDER BY {uniform32_sql(_EID, 'strata')}, {_EID}) AS rank FROM events QUALIFY rank = 1) SELECT event_type, round(sum(value * n), 2) AS total FROM s GROUP BY 1")
def bias_correction_tiny(spark, d) -> DataFrame:
    """One row kept per user and event type: each kept row stands for its whole stratum."""
    rows = replay.stratified_sample(base(spark, d), ["event_type", "user_id"], 1, row_id("events"))
    return rounded(estimators.point_estimates(rows, ["event_type"], {"total": ("sum", F.col("value"))}), total=2)


@query(f"WITH {sample_sql(200)} SELECT DISTINCT vband, event_type FROM {with_strata_sql('events')} EXCEPT SELECT vband, event_type FROM s")
def missing_groups(spark, d) -> DataFrame:
    phi = ["vband", "event_type"]
    counts = strata.group_counts(base(spark, d), phi)
    return estimators.missing_groups(sample(spark, d, 200).select(*phi).distinct(), counts, phi).select(*phi)


# -- closed forms


def _closed(spark, d, kind: str, digits: int = 3) -> DataFrame:
    out = estimators.closed_form(sample(spark, d), kind, ["event_type"], [], F.col("value"), F.col("value") > 10)
    return rounded(out, est=digits, half=digits)


_MOM = f"m AS (SELECT event_type, count(*)::DOUBLE AS m, sum(value) AS s1, sum(value**2) AS s2, sum(value**3) AS s3, sum(value**4) AS s4 FROM s WHERE value > 10 GROUP BY 1), c AS (SELECT *, s1 / m AS mu, s2 / m - (s1 / m)**2 AS va FROM m, t)"


def _closed_sql(z1: str, z2: str, est: str, scale: str, digits: int = 3) -> str:
    return f"WITH {S}, {_MOM} SELECT event_type, round({est}, {digits}) AS est, round({Z} * sqrt(tn**2 * (1 - {N} / tn) * greatest(({z2}) - ({z1})**2 / {N}, 0) / {N - 1} / {N}) / ({scale}), {digits}) AS half, m::BIGINT AS m FROM c"


@query(_closed_sql("m", "m", f"m * {UP}", "1"))
def cf_count(spark, d) -> DataFrame:
    return _closed(spark, d, "count")


@query(_closed_sql("s1", "s2", f"s1 * {UP}", "1", 2))
def cf_sum(spark, d) -> DataFrame:
    return _closed(spark, d, "sum", 2)


@query(_closed_sql("s1 - mu * m", "s2 - 2 * mu * s1 + mu**2 * m", "mu", f"m * {UP}"))
def cf_avg(spark, d) -> DataFrame:
    return _closed(spark, d, "avg")


_W1 = "s2 - 2 * mu * s1 + (mu**2 - va) * m"
_W2 = "s4 - 4 * mu * s3 + (6 * mu**2 - 2 * va) * s2 - 4 * mu * (mu**2 - va) * s1 + (mu**2 - va)**2 * m"


@query(_closed_sql(_W1, _W2, "va", f"m * {UP}", 1))
def cf_var(spark, d) -> DataFrame:
    return _closed(spark, d, "var", 1)


@query(_closed_sql(_W1, _W2, "sqrt(va)", f"m * {UP} * 2 * sqrt(va)"))
def cf_std(spark, d) -> DataFrame:
    return _closed(spark, d, "std")


@query(f"WITH {S} SELECT event_type, round(quantile_cont(value, 0.5), 4) AS est, round({Z} * 0.5 / (sqrt(count(*)) * 0.1 / (quantile_cont(value, 0.55) - quantile_cont(value, 0.45))), 4) AS half, count(*) AS m FROM s GROUP BY 1")
def cf_quantile(spark, d) -> DataFrame:
    return rounded(estimators.quantile_interval(sample(spark, d), ["event_type"], F.col("value"), 0.5), est=4, half=4)


_EU = uniform32_sql("event_id::VARCHAR", "strata")
_STRATA = f"s AS (SELECT *, event_id::VARCHAR AS rid, row_number() OVER (PARTITION BY user_id ORDER BY {_EU}, event_id::VARCHAR) AS rank, count(*) OVER (PARTITION BY user_id)::DOUBLE AS tx FROM events QUALIFY rank <= 20)"


def stratified(spark, d, k: int = 20) -> DataFrame:
    return replay.stratified_sample(base(spark, d), ["user_id"], k, row_id("events"))


@query(f"WITH {_STRATA}, p AS (SELECT user_id, count(*)::DOUBLE AS m, sum(value) AS s1, sum(value**2) AS s2, max(tx) AS tx, least(20, max(tx)) AS nx FROM s WHERE event_type = 'error' GROUP BY 1) SELECT round(sum(tx / nx * s1), 2) AS est, round({Z} * sqrt(sum(tx**2 * (1 - nx / tx) * greatest(s2 - s1**2 / nx, 0) / greatest(nx - 1, 1) / nx)), 3) AS half, sum(m)::BIGINT AS m FROM p")
def cf_stratified(spark, d) -> DataFrame:
    out = estimators.closed_form(stratified(spark, d), "sum", [], ["user_id"], F.col("value"), F.col("event_type") == "error")
    return rounded(out, est=2, half=3)


@query(lambda: f"WITH {S}, {_weights_sql()}, be AS (SELECT b, sum(value * w0) / sum(w0) AS e FROM q GROUP BY b), bh AS (SELECT {Z} * stddev_samp(e) AS h FROM be), m AS (SELECT avg(value) AS a, stddev_pop(value) AS sd, max(value) - min(value) AS r FROM events), e AS (SELECT unnest([0.02, 0.05, 0.1, 0.2]) AS e) SELECT e::DOUBLE AS error, CAST(ceil(({Z} * sd / (e * a))**2) AS BIGINT) AS closed, CAST(ceil(ln(2 / 0.05) / 2 * (r / (e * a))**2) AS BIGINT) AS hoeffding, CAST(ceil({N} * (h / (e * a))**2) AS BIGINT) AS bootstrap FROM m, e, bh")
def sizes_by_technique(spark, d) -> DataFrame:
    """Rows that each technique asks for, by relative error: the tail bound asks for orders of magnitude more."""
    m = base(spark, d).agg(F.avg("value").alias("a"), F.stddev_pop("value").alias("sd"), (F.max("value") - F.min("value")).alias("r")).first()
    rows = sample(spark, d)
    boot = resample.centred_interval(replay.replicates(rows, [], "avg", F.col("value"), B, shrink=False), rows.agg(F.avg("value").alias("est")), [], form="sigma").first()["half"]
    boot_rows = lambda e: math.ceil(N * (boot / (e * m["a"])) ** 2)  # noqa: E731  (by the law of the square root)
    return spark.createDataFrame([(e, estimators.rows_for_error(m["a"], m["sd"], e), estimators.hoeffding_rows(m["a"], m["r"], e), boot_rows(e)) for e in (0.02, 0.05, 0.1, 0.2)], "error double, closed long, hoeffding long, bootstrap long")


@query(f"WITH m AS (SELECT avg(l_extendedprice) AS a, stddev_pop(l_extendedprice) AS sd FROM lineitem) SELECT CAST(ceil(({Z} * sd / (0.05 * a))**2) AS BIGINT) AS rows FROM m")
def rows_for_error(spark, d) -> DataFrame:
    m = table(spark, d, "lineitem").agg(F.avg("l_extendedprice").alias("a"), F.stddev_pop("l_extendedprice").alias("sd")).first()
    return spark.createDataFrame([(estimators.rows_for_error(m["a"], m["sd"], 0.05),)], "rows long")


@query(f"WITH {S}, r AS (SELECT max(value) - min(value) AS r FROM events) SELECT event_type, round(avg(value), 4) AS est, count(*) AS m, round(r * sqrt(ln(2 / 0.05) / (2 * count(*))), 4) AS hoeffding, round(sqrt(2 * var_samp(value) * ln(3 / 0.05) / count(*)) + 3 * r * ln(3 / 0.05) / count(*), 4) AS bernstein, round(sqrt(ln(2 / 0.05) / 2 * count(*) * (r / count(*))**2), 4) AS mcdiarmid FROM s, r GROUP BY event_type, r")
def tail_bounds(spark, d) -> DataFrame:
    r = base(spark, d).agg(F.min("value").alias("lo"), F.max("value").alias("hi")).first()
    out = estimators.tail_bounds(sample(spark, d), ["event_type"], F.col("value"), r["lo"], r["hi"])
    return rounded(out, est=4, hoeffding=4, bernstein=4, mcdiarmid=4)


@query(f"WITH {S} SELECT round(avg((event_type = 'error')::INT), 8) AS share, round(sqrt(3 * avg((event_type = 'error')::INT) * ln(2 / 0.05) / count(*)), 8) AS half FROM s")
def chernoff(spark, d) -> DataFrame:
    m = sample(spark, d).agg(F.avg((F.col("event_type") == "error").cast("double")).alias("p"), F.count(F.lit(1)).alias("n")).first()
    return spark.createDataFrame([(round(m["p"], 8), round(estimators.chernoff(m["n"], m["p"]), 8))], "share double, half double")


# -- bootstrap


def _weights_sql(where: str = "TRUE", salt: str = "boot", b: int = B) -> str:
    u = uniform32_sql("b::VARCHAR || '|' || rid", salt)
    return f"r AS (SELECT s.*, b, {poisson_weight_sql('u')}::DOUBLE AS w0 FROM (SELECT s.*, g.b, {u} AS u FROM s, range(0, {b}) g(b) WHERE {where}) s), q AS (SELECT *, 1 + sqrt(1 - {N} / (SELECT tn FROM t)) * (w0 - 1) AS w FROM r)"


@query(f"WITH {sample_sql(300)}, w AS (SELECT {poisson_weight_sql(uniform32_sql('event_id::VARCHAR', 'p'))} AS w FROM events) SELECT w::INT AS w, count(*) AS n FROM w GROUP BY 1")
def poisson_weights(spark, d) -> DataFrame:
    w = poisson_weight(uniform32(F.col("event_id").cast("string"), "p", replay.MODE))
    return base(spark, d).select(w.alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH w AS (SELECT {poisson_weight_sql(uniform32_sql('event_id::VARCHAR', 'p'), 2.5)} AS w FROM events) SELECT w::INT AS w, count(*) AS n FROM w GROUP BY 1")
def poisson_weights_rate(spark, d) -> DataFrame:
    """Weights of another rate."""
    w = poisson_weight(uniform32(F.col("event_id").cast("string"), "p", replay.MODE), 2.5)
    return base(spark, d).select(w.alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {S}, {_weights_sql()} SELECT b::INT AS b, sum(w0)::BIGINT AS size FROM r GROUP BY 1")
def resample_sizes(spark, d) -> DataFrame:
    return replay.resample_sizes(sample(spark, d), B).select(F.col("__b").alias("b"), "size")


def _half_sql(b: str = f"{B}") -> str:
    return f"list_extract(list_sort(list(abs(e - est))), greatest(1, ceil(0.95 * count(e) - 1e-9)::INT))"


def _boot_sql(rep: str, point: str, where: str = "TRUE", digits: int = 4, keys: str = "event_type, ") -> str:
    key = keys.rstrip(", ")
    group = f"GROUP BY {keys}b" if keys else "GROUP BY b"
    centre = f"c AS (SELECT {keys}{point} AS est FROM s, t WHERE {where} GROUP BY {keys}tn)"
    join = f"JOIN c USING ({key})" if keys else "CROSS JOIN c"
    return f"WITH {S}, {_weights_sql(where)}, e AS (SELECT {keys}b, {rep} AS e FROM q, t {group}, tn), {centre} SELECT {keys}round(est, {digits}) AS est, round({_half_sql()}, {digits}) AS half FROM e {join} WHERE e IS NOT NULL GROUP BY {keys}est"


def _boot(spark, d, kind: str, where: str = "TRUE", digits: int = 4, cell: list[str] | None = None, rows: DataFrame | None = None, **options) -> DataFrame:
    cell = ["event_type"] if cell is None else cell
    kept = (sample(spark, d) if rows is None else rows).where(where)
    reps = replay.replicates(kept, cell, kind, F.col("value"), B, **options)
    centre = kept.groupBy(*cell).agg(estimators.weighted(kind, F.col("value").cast("double"), 1 / F.col("__rate")).alias("est"))
    return rounded(resample.centred_interval(reps, centre, cell).select(*cell, "est", "half"), est=digits, half=digits)


@query(_boot_sql("sum(value * w) / sum(w)", "avg(value)"))
def boot_avg(spark, d) -> DataFrame:
    return _boot(spark, d, "avg")


@query(_boot_sql(f"sum(value * w) * {UP}", f"sum(value) * {UP}", "value > 10", 2))
def boot_sum_raw(spark, d) -> DataFrame:
    return _boot(spark, d, "sum", "value > 10", 2, size="raw")


@query(_boot_sql(f"sum(w) * {UP}", f"count(*) * {UP}", "value > 10"))
def boot_count_raw(spark, d) -> DataFrame:
    return _boot(spark, d, "count", "value > 10", size="raw")


@query(f"WITH {S}, {_weights_sql()}, k AS (SELECT b, {N} / sum(w) AS f FROM q GROUP BY b), e AS (SELECT q.b, any_value(f) * sum(value * w) * any_value({UP}) AS e FROM q JOIN k USING (b), t GROUP BY q.b), c AS (SELECT sum(value) * any_value({UP}) AS est FROM s, t) SELECT round(est, 2) AS est, round({_half_sql()}, 2) AS half FROM e, c GROUP BY est")
def boot_sum_normalised(spark, d) -> DataFrame:
    """Scaled to the sample's size: without a filter raw Poisson sums claim twice the true width."""
    return _boot(spark, d, "sum", digits=2, cell=[], size="normalised", sample_rows=N)


_NORMAL = f"sqrt(-2 * ln(({uniform32_sql('b::VARCHAR', 'removed.a')} + 0.5) / {TWO32})) * cos(2 * pi() * ({uniform32_sql('b::VARCHAR', 'removed.b')} + 0.5) / {TWO32})"
_SCALED = f"WITH {S}, {_weights_sql('value > 10')}, k AS (SELECT b, sum(w) AS kept, {N} - count(*) AS gone FROM q GROUP BY b), z AS (SELECT b, {N} / (kept + greatest(0, round(gone + sqrt(gone) * {_NORMAL}))) AS f FROM k), e AS (SELECT event_type, q.b, any_value(f) * sum(w) * any_value({UP}) AS e FROM q JOIN z USING (b), t GROUP BY event_type, q.b), c AS (SELECT event_type, count(*) * any_value({UP}) AS est FROM s, t WHERE value > 10 GROUP BY 1)"


@query(f"{_SCALED} SELECT event_type, round(est, 4) AS est, round({_half_sql()}, 4) AS half FROM e JOIN c USING (event_type) GROUP BY event_type, est")
def boot_count(spark, d) -> DataFrame:
    """Normalised; the total weight of rows that the filter removed is one draw for each replicate."""
    return _boot(spark, d, "count", "value > 10", size="normalised", sample_rows=N)


@query(_boot_sql("min(CASE WHEN w0 > 0 THEN value END)", "min(value)"))
def boot_min_max(spark, d) -> DataFrame:
    return _boot(spark, d, "min")


@query(f"WITH {S}, {_weights_sql()}, e AS (SELECT event_type, b, quantile_cont(value, 0.5) AS e FROM (SELECT event_type, b, value, unnest(range(0, w0::BIGINT)) FROM r) GROUP BY 1, 2), c AS (SELECT event_type, quantile_cont(value, 0.5) AS est FROM (SELECT event_type, value, unnest(range(0, round(tn / {N})::BIGINT)) FROM s, t) GROUP BY 1) SELECT event_type, round(est, 4) AS est, round({_half_sql()}, 4) AS half FROM e JOIN c USING (event_type) GROUP BY event_type, est")
def boot_quantile(spark, d) -> DataFrame:
    return _boot(spark, d, "quantile", shrink=False)


_SBOOT = f"r AS (SELECT s.*, g.b, {uniform32_sql(chr(39) + chr(39) + ' || g.b || ' + chr(39) + '|' + chr(39) + ' || rid', 'boot')} AS u FROM s, range(0, {B}) g(b) WHERE event_type = 'error'), q AS (SELECT *, least(20, tx) / tx AS f, CASE WHEN tx <= 20 THEN 1 ELSE 1 + sqrt(1 - least(20, tx) / tx) * ({poisson_weight_sql('u')} - 1) END AS w FROM r)"


@query(f"WITH {_STRATA}, {_SBOOT}, e AS (SELECT b, sum(value * w / f) AS e FROM q GROUP BY b), c AS (SELECT sum(value * tx / least(20, tx)) AS est FROM s WHERE event_type = 'error') SELECT round(est, 2) AS est, round({_half_sql()}, 2) AS half FROM e, c GROUP BY est")
def boot_stratified(spark, d) -> DataFrame:
    """Weights shrunk by the share not kept; strata kept whole have none."""
    return _boot(spark, d, "sum", "event_type = 'error'", 2, cell=[], rows=stratified(spark, d), size="raw")


@query(f"WITH {S}, {_weights_sql()}, i AS (SELECT b, user_id, sum(value * w) AS x FROM q GROUP BY b, user_id), e AS (SELECT b, avg(x) * any_value({UP}) AS e FROM i, t GROUP BY b), c AS (SELECT avg(x) * any_value({UP}) AS est FROM (SELECT user_id, sum(value) AS x FROM s GROUP BY 1), t) SELECT round(est, 3) AS est, round({_half_sql()}, 3) AS half FROM e, c GROUP BY est")
def boot_nested(spark, d) -> DataFrame:
    """AVG over users of SUM(value): weights stand at the base, replicates are carried through both levels."""
    rows = sample(spark, d)
    inner = replay.attach_weights(rows, B).groupBy("__b", "user_id").agg(F.sum(F.col("value") * F.col("__w") / F.col("__rate")).alias("x"))
    reps = inner.groupBy("__b").agg(F.avg("x").alias("est"))
    centre = rows.groupBy("user_id").agg(F.sum(F.col("value") / F.col("__rate")).alias("x")).agg(F.avg("x").alias("est"))
    return rounded(resample.centred_interval(reps, centre, []).select("est", "half"), est=3, half=3)


_EXACT = f"n AS (SELECT *, row_number() OVER (ORDER BY rid) - 1 AS pos FROM s), g AS (SELECT i % {B} AS b, {uniform32_sql('i::VARCHAR', 'exact')} % 500 AS pos FROM range(0, {500 * B}) r(i)), e AS (SELECT b, avg(value) AS e FROM g JOIN n USING (pos) GROUP BY b)"


@query(f"WITH {sample_sql(500)}, {_EXACT}, c AS (SELECT avg(value) AS est FROM s) SELECT round(est, 4) AS est, round({_half_sql()}, 4) AS half FROM e, c GROUP BY est")
def boot_exact(spark, d) -> DataFrame:
    """Resamples of exactly n rows with replacement: the baseline for small n."""
    rows = sample(spark, d, 500)
    reps = replay.exact_resamples(rows, B, 500).groupBy("__b").agg((F.sum(F.col("value") * F.col("__w")) / F.sum("__w")).alias("est"))
    return rounded(resample.centred_interval(reps, rows.agg(F.avg("value").alias("est")), []).select("est", "half"), est=4, half=4)


@query(f"WITH {S}, {_weights_sql()}, e AS (SELECT event_type, b, sum(value * w) / sum(w) AS e FROM q GROUP BY 1, 2), c AS (SELECT event_type, avg(value) AS est FROM s GROUP BY 1) SELECT event_type, round({_half_sql()}, 4) AS by_order, round({Z} * stddev_samp(e), 4) AS by_sigma, round((quantile_cont(e, 0.975) - quantile_cont(e, 0.025)) / 2, 4) AS by_percentile FROM e JOIN c USING (event_type) GROUP BY event_type")
def centred_interval(spark, d) -> DataFrame:
    rows = sample(spark, d)
    reps = replay.replicates(rows, ["event_type"], "avg", F.col("value"), B)
    centre = rows.groupBy("event_type").agg(F.avg("value").alias("est"))
    parts = [resample.centred_interval(reps, centre, ["event_type"], form=f).select("event_type", F.round("half", 4).alias(f"by_{f}")) for f in ("order", "sigma", "percentile")]
    return reduce(lambda a, b: a.join(b, "event_type"), parts)


@query()
def auto_b(spark, d) -> DataFrame:
    rows = sample(spark, d)
    centre = rows.agg(F.avg("value").alias("est"))
    b, found = resample.choose_replicates(rows, [], "avg", F.col("value"), centre, start=25, most=100)
    return found.select(F.lit(b).alias("b"), F.round("half", 6).alias("half"))


@query(_boot_sql("sum(value * w0) / sum(w0)", "avg(value)"))
def naive_bootstrap(spark, d) -> DataFrame:
    """One subquery per resample; the same weights as the single scan without shrinking."""
    rows = sample(spark, d)
    reps = replay.naive_replicates(rows, ["event_type"], "avg", F.col("value"), B)
    centre = rows.groupBy("event_type").agg(F.avg("value").alias("est"))
    return rounded(resample.centred_interval(reps, centre, ["event_type"]).select("event_type", "est", "half"), est=4, half=4)


@query(_boot_sql("sum(value * w0) / sum(w0)", "avg(value)"))
def consolidated_bootstrap(spark, d) -> DataFrame:
    """The same answer from one scan."""
    return _boot(spark, d, "avg", shrink=False)


@query(_boot_sql("sum(value * w0) / sum(w0)", "avg(value)"))
def columns_bootstrap(spark, d) -> DataFrame:
    """The same answer with one aggregate per replicate."""
    rows = sample(spark, d)
    reps = replay.replicates_columns(rows, ["event_type"], "avg", F.col("value"), B)
    centre = rows.groupBy("event_type").agg(F.avg("value").alias("est"))
    return rounded(resample.centred_interval(reps, centre, ["event_type"]).select("event_type", "est", "half"), est=4, half=4)


@query()
def arrow_bootstrap(spark, d) -> DataFrame:
    rows = sample(spark, d)
    reps = resample.replicates_arrow(rows, ["event_type"], F.col("value"), B).select("event_type", "__b", (F.col("s") / F.col("w")).alias("est"))
    centre = rows.groupBy("event_type").agg(F.avg("value").alias("est"))
    return rounded(resample.centred_interval(reps, centre, ["event_type"]).select("event_type", "est", "half"), est=4, half=4)


@query(f"WITH {S}, {_weights_sql()} SELECT b::INT AS b, count(*) AS n, round(sum(w0), 2) AS w FROM r WHERE event_type = 'error' AND value > 50 GROUP BY 1")
def late_weights(spark, d) -> DataFrame:
    """Weights after the filter: only surviving rows are multiplied."""
    rows = sample(spark, d).where("event_type = 'error' AND value > 50")
    return replay.attach_weights(rows, B, shrink=False).groupBy(F.col("__b").alias("b")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("__w"), 2).alias("w"))


# -- truth, classes, diagnostics

_TRIALS = 60


def _truth_sql(agg: str, trials: int = _TRIALS, n: int = N) -> str:
    u = uniform32_sql("g.i::VARCHAR || '|' || event_id::VARCHAR", "trial")
    return f"tr AS (SELECT event_type, g.i, {agg} AS e FROM events, range(0, {trials}) g(i) WHERE {u} < floor({TWO32} * {n} / (SELECT count(*) FROM events))::BIGINT GROUP BY 1, 2), th AS (SELECT event_type, {agg} AS truth FROM events GROUP BY 1), ti AS (SELECT event_type, truth, list_extract(list_sort(list(abs(e - truth))), ceil(0.95 * count(e) - 1e-9)::INT) AS half FROM tr JOIN th USING (event_type) GROUP BY 1, 2)"


@query(f"WITH {_truth_sql('avg(value)')} SELECT event_type, round(truth, 4) AS truth, round(half, 4) AS half FROM ti")
def true_interval(spark, d) -> DataFrame:
    events = base(spark, d)
    return rounded(replay.true_interval(events, row_id("events"), ["event_type"], "avg", F.col("value"), N, events.count(), _TRIALS), truth=4, half=4)


def _trial_bars(spark, d, kind: str, trials: int = _TRIALS) -> DataFrame:
    """(event_type, trial, est, half, truth, true_half): normal bars for AVG or MAX-like plug-ins on independent samples."""
    events = base(spark, d)
    n = events.count()
    drawn = events.withColumn("__rid", row_id("events")).withColumn("t", F.explode(F.sequence(F.lit(0), F.lit(trials - 1)))).where(uniform32(F.concat_ws("|", F.col("t").cast("string"), F.col("__rid")), "trial", replay.MODE) < int(TWO32 * N / n))
    bars = drawn.groupBy("event_type", "t").agg(F.avg("value").alias("est"), (Z * F.stddev_samp("value") / F.sqrt(F.count("value"))).alias("half"))
    truth = replay.true_interval(events, row_id("events"), ["event_type"], kind, F.col("value"), N, n, trials)
    return bars.join(truth.withColumnRenamed("half", "true_half"), "event_type")


_BARS = f"{_truth_sql('avg(value)')}, b AS (SELECT event_type, g.i, avg(value) AS est, {Z} * stddev_samp(value) / sqrt(count(*)) AS half FROM events, range(0, {_TRIALS}) g(i) WHERE {uniform32_sql('g.i::VARCHAR || ' + repr('|') + ' || event_id::VARCHAR', 'trial')} < floor({TWO32} * {N} / (SELECT count(*) FROM events))::BIGINT GROUP BY 1, 2)"


@query(f"WITH {_BARS}, x AS (SELECT b.event_type, (b.half - ti.half) / ti.half AS delta FROM b JOIN ti USING (event_type)), y AS (SELECT event_type, avg((delta > 0.2)::INT) AS wide, avg((delta < -0.2)::INT) AS narrow FROM x GROUP BY 1) SELECT event_type, round(wide, 6) AS wide, round(narrow, 6) AS narrow, CASE WHEN wide + narrow < 0.05 THEN 'correct' WHEN wide >= narrow THEN 'pessimistic' ELSE 'optimistic' END AS verdict FROM y")
def delta_classes(spark, d) -> DataFrame:
    bars = _trial_bars(spark, d, "avg").withColumn("delta", diagnostic.deviation(F.col("half"), F.col("true_half")))
    return rounded(diagnostic.classify(bars, ["event_type"]), wide=6, narrow=6)


@query(f"WITH {_BARS} SELECT round(avg((abs(est - truth) <= b.half)::INT), 6) AS coverage FROM b JOIN ti USING (event_type)")
def coverage_rate(spark, d) -> DataFrame:
    return rounded(diagnostic.coverage_rate(_trial_bars(spark, d, "avg")), coverage=6)


P, SIZES = 20, [50, 100, 200]
_DIAG_N = 4000


def _diag_sql(e: str, h: str, centre: str, where: str = "TRUE") -> str:
    parts = f"p AS (SELECT z AS size, CAST(floor((rank - 1) / z) AS INT) AS part, count(value)::DOUBLE AS m, sum(value) AS s1, sum(value**2) AS s2, var_pop(value) AS v FROM s, (VALUES (50), (100), (200)) g(z) WHERE floor((rank - 1) / z) < {P} AND {where} GROUP BY 1, 2), k AS (SELECT size, part, {e} AS e, {h} AS h FROM p, t)"
    stat = f"x AS (SELECT size, list_extract(list_sort(list(abs(e - (SELECT {centre} FROM s, t WHERE {where})))), least(count(e), 19)::INT) AS x FROM k GROUP BY 1), y AS (SELECT k.size, any_value(x) AS x, abs(avg(h) - any_value(x)) / any_value(x) AS dev, coalesce(stddev_samp(h), 0) / any_value(x) AS spread, sum((abs(h - x) <= 0.5 * x)::INT) / {P} AS close FROM k JOIN x ON k.size = x.size GROUP BY k.size)"
    return f"WITH {sample_sql(_DIAG_N)}, {parts}, {stat}"


_AVG_DIAG = _diag_sql("s1 / m", f"{Z} * sqrt(v / m)", "avg(value)")


@query(_AVG_DIAG + " SELECT size::INT AS size, round(x, 5) AS x, round(dev, 5) AS dev, round(spread, 5) AS spread, round(close, 5) AS close FROM y")
def diagnostic_profile(spark, d) -> DataFrame:
    rows = sample(spark, d, _DIAG_N)
    parts = diagnostic.part_estimates(rows, [], "avg", F.col("value"), SIZES, P, 0)
    sizes, _ = diagnostic.verdicts(parts, rows.agg(F.avg("value").alias("est")), [], P)
    return rounded(sizes.select("size", "x", "dev", "spread", "close"), x=5, dev=5, spread=5, close=5)


@query(_AVG_DIAG + ", z AS (SELECT *, lag(dev) OVER (ORDER BY size) AS d0, lag(spread) OVER (ORDER BY size) AS s0 FROM y) SELECT bool_and(d0 IS NULL OR dev < d0 OR dev < 0.2) AND bool_and(s0 IS NULL OR spread < s0 OR spread < 0.2) AND max_by(close, size) >= 0.95 AS ok FROM z")
def diagnose_closed_form(spark, d) -> DataFrame:
    rows = sample(spark, d, _DIAG_N)
    return diagnostic.diagnose(rows, [], "avg", F.col("value"), table(spark, d, "events").count(), SIZES, P).select("ok")


def part_sizes(n: int, p: int) -> list[int]:
    """Three part sizes, doubling, of which the largest gives p parts of n rows."""
    least = max(2, n // (4 * p))
    return [least, 2 * least, 4 * least]


@query()
def diagnose_bootstrap(spark, d) -> DataFrame:
    """AVG and VARIANCE are accepted, MIN and MAX are not."""
    n = table(spark, d, "lineitem").count()
    rows = sample(spark, d, 2 * n // 3, "lineitem")
    sizes = part_sizes(2 * n // 3, 100)
    out = [diagnostic.diagnose(rows, [], kind, F.col("l_extendedprice"), n, sizes, 100, xi="bootstrap", b=40, mode="xxhash64").select(F.lit(kind).alias("kind"), "ok", "reason") for kind in ("avg", "var", "min", "max")]
    return reduce(DataFrame.unionByName, out)


@query()
def diagnose_tail_bound(spark, d) -> DataFrame:
    rows = sample(spark, d, _DIAG_N)
    return diagnostic.diagnose(rows, [], "avg", F.col("value"), 0, SIZES, P, xi="hoeffding", spread=400.0).select("ok", "reason")


@query()
def naive_diagnostic(spark, d) -> DataFrame:
    """One subquery for each part: the parts' estimates and bars as the single scan gives them."""
    rows = sample(spark, d, _DIAG_N)
    each = [rows.where((F.col("__rank") > j * 200) & (F.col("__rank") <= (j + 1) * 200)).agg(F.lit(200).alias("size"), F.lit(j).alias("part"), F.round(F.avg("value"), 6).alias("e"), F.round(Z * F.sqrt(F.var_pop("value") / F.count("value")), 6).alias("h")) for j in range(P)]
    return reduce(DataFrame.unionByName, each)


@query(f"WITH {sample_sql(_DIAG_N)} SELECT z::INT AS size, CAST(floor((rank - 1) / z) AS INT) AS part, round(avg(value), 6) AS e, round({Z} * sqrt(var_pop(value) / count(*)), 6) AS h FROM s, (VALUES (50), (100), (200)) g(z) WHERE floor((rank - 1) / z) < {P} GROUP BY 1, 2")
def consolidated_diagnostic(spark, d) -> DataFrame:
    parts = diagnostic.part_estimates(sample(spark, d, _DIAG_N), [], "avg", F.col("value"), SIZES, P, 0)
    return rounded(parts.select(F.col("__size").alias("size"), F.col("__part").alias("part"), "e", "h"), e=6, h=6)


ORACLE["naive_diagnostic"] = f"SELECT * FROM ({ORACLE['consolidated_diagnostic']}) WHERE size = 200"


@query(f"WITH {_BARS}, x AS (SELECT b.event_type, abs(b.half - ti.half) / ti.half <= 0.5 AS close FROM b JOIN ti USING (event_type)) SELECT event_type, avg(close::INT) >= 0.95 AS ok FROM x GROUP BY 1")
def ideal_diagnostic(spark, d) -> DataFrame:
    """Many samples of the base itself: too dear at scale, the yardstick for the one-scan diagnostic."""
    close = F.abs(diagnostic.deviation(F.col("half"), F.col("true_half"))) <= 0.5
    return _trial_bars(spark, d, "avg").groupBy("event_type").agg((F.avg(close.cast("double")) >= 0.95).alias("ok"))


@query()
def diagnostic_confusion(spark, d) -> DataFrame:
    """(claimed, true, n): the one-scan verdict against the ideal one, by event type."""
    rows, n = sample(spark, d, 8000), table(spark, d, "events").count()
    got = diagnostic.diagnose(rows, ["event_type"], "avg", F.col("value"), n, [100, 200, 400], P).select("event_type", F.col("ok").alias("claimed"))
    return got.join(ideal_diagnostic(spark, d).withColumnRenamed("ok", "true"), "event_type").groupBy("claimed", "true").agg(F.count(F.lit(1)).alias("n"))


# -- bounded answers


def _engine(spark, d, clock=None) -> Engine:
    catalog = Catalog(spark)
    catalog.add_uniform(d, "events", 4000, mode=replay.MODE, smallest=500)
    catalog.add_stratified(d, "events", ["event_type"], 400, mode=replay.MODE)
    return Engine(catalog, d, mode=replay.MODE, **({"clock": clock} if clock else {}))


_Q = Query("events").where("value > 10", "value").group_by("event_type").agg(Agg("avg", "value", "mean"))


@query()
def bounded_error_query(spark, d) -> DataFrame:
    return _engine(spark, d).run_bounded(_Q.within_error(0.1))[0]


@query()
def bounded_time_query(spark, d) -> DataFrame:
    return _engine(spark, d).run_bounded(_Q.within_time(1.0))[0]


@query("SELECT event_type, 'mean' AS name, round(avg(value), 6) AS est FROM events WHERE value > 10 GROUP BY 1")
def fallback_exact(spark, d) -> DataFrame:
    """A bound that no sample meets is answered from all rows."""
    out, _ = _engine(spark, d).run_bounded(_Q.within_error(1e-6))
    return out.select("event_type", "name", F.round("est", 6).alias("est"))


@query()
def step_up(spark, d) -> DataFrame:
    """Levels tried for a 6 % bound, and their worst relative error."""
    _, how = _engine(spark, d).run_bounded(_Q.within_error(0.06))
    return spark.createDataFrame([(int(a), float(b)) for a, b in how["steps"]], "level int, rel double")


@query("SELECT * FROM (VALUES ('event_type', 'events-event_type-400'), ('user_id,value', 'events-event_type-400')) t(column_set, sample_id)")
def pick_superset(spark, d) -> DataFrame:
    engine = _engine(spark, d)
    rows = [(",".join(q.column_set()), engine.pick(q).sample_id) for q in (Query("events").group_by("event_type"), Query("events").where("value > 3", "value").group_by("user_id"))]
    return spark.createDataFrame(rows, "column_set string, sample_id string")


@query(f"WITH {sample_sql(500)}, k AS (SELECT event_type, event_id::VARCHAR AS rid, value, row_number() OVER (PARTITION BY event_type ORDER BY {_EU}, event_id::VARCHAR) AS rank FROM events QUALIFY rank <= 50) SELECT 'events-uniform-4000' AS sample_id, count(*) AS read, count(*) FILTER (WHERE value > 10) AS selected FROM s UNION ALL SELECT 'events-event_type-400', count(*), count(*) FILTER (WHERE value > 10) FROM k")
def probe_selectivity(spark, d) -> DataFrame:
    from ..plans.picker import probe

    return probe(_Q, list(_engine(spark, d).catalog.samples.values()), 500).select("sample_id", "read", "selected")


@query(f"WITH {sample_sql(500)} SELECT event_type, round(avg(value), 5) AS est, round({Z} * stddev_samp(value) / (sqrt(count(*)) * abs(avg(value))), 6) AS rel FROM s WHERE value > 10 GROUP BY 1")
def error_profile(spark, d) -> DataFrame:
    from ..plans.picker import error_profile as profile

    found = next(s for s in _engine(spark, d).catalog.samples.values() if not s.phi)
    return profile(_Q, found, 500, 0.05).select("event_type", F.round("est", 5).alias("est"), F.round("rel", 6).alias("rel"))


@query(f"WITH {S} SELECT round(avg(value), 6) AS est, count(*) AS n FROM s WHERE CAST(floor({uniform32_sql('event_id::VARCHAR', 'chunk')} * 11 / {TWO32}) AS INT) < 10")
def redundant_chunks(spark, d) -> DataFrame:
    """One chunk in eleven may be left out: the first ten to end are a random sample of their own."""
    parts = replay.chunked(sample(spark, d).drop("__rank"), 11, row_id("events"))
    return parts.where(F.col("__chunk") < 10).agg(F.round(F.avg("value"), 6).alias("est"), F.count(F.lit(1)).alias("n"))


@query(f"WITH {S}, c AS (SELECT CAST((rank - 1) // 200 AS INT) AS step, sum(value) AS v, count(*) AS n, sum(value**2) AS v2 FROM s GROUP BY 1), r AS (SELECT step, sum(v) OVER w AS v, sum(n) OVER w AS n, sum(v2) OVER w AS v2 FROM c WINDOW w AS (ORDER BY step)) SELECT step, n::BIGINT AS n, round(v / n, 3) AS est, round({Z} * sqrt((v2 / n - (v / n)**2) / n), 3) AS half FROM r")
def progressive(spark, d) -> DataFrame:
    """Running answers over chunks in random order."""
    from pyspark.sql import Window

    chunks = sample(spark, d).withColumn("step", F.floor((F.col("__rank") - 1) / 200).cast("int")).groupBy("step").agg(F.sum("value").alias("v"), F.count(F.lit(1)).alias("c"), F.sum(F.pow("value", F.lit(2))).alias("v2"))
    w = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    run = chunks.select("step", *[F.sum(c).over(w).alias(c) for c in ("v", "c", "v2")])
    mean = F.col("v") / F.col("c")
    return run.select("step", F.col("c").alias("n"), F.round(mean, 3).alias("est"), F.round(Z * F.sqrt((F.col("v2") / F.col("c") - mean * mean) / F.col("c")), 3).alias("half"))


@query(f"WITH {S}, a AS (SELECT user_id, sum(value) * {UP} AS est, {Z} * sqrt(tn**2 * (1 - {N} / tn) * greatest(sum(value**2) - sum(value)**2 / {N}, 0) / {N - 1} / {N}) AS half FROM s, t GROUP BY user_id, tn), r AS (SELECT *, row_number() OVER (ORDER BY est DESC, user_id) AS place, lead(est + half) OVER (ORDER BY est DESC, user_id) AS below FROM a) SELECT place, user_id, round(est, 2) AS est, est - half <= below AS maybe_swapped FROM r WHERE place <= 5")
def topk_estimates(spark, d) -> DataFrame:
    """The five users with the largest estimated totals; marked where the interval overlaps that of the next."""
    from pyspark.sql import Window

    got = estimators.closed_form(sample(spark, d), "sum", ["user_id"], [], F.col("value"))
    first = got.orderBy(F.desc("est"), "user_id").limit(6)  # one more, for the last one's neighbour
    order = Window.orderBy(F.desc("est"), "user_id")
    ranked = first.withColumns({"place": F.row_number().over(order).cast("long"), "__below": F.lead(F.col("est") + F.col("half")).over(order)})
    return ranked.where("place <= 5").select("place", "user_id", F.round("est", 2).alias("est"), (F.col("est") - F.col("half") <= F.col("__below")).alias("maybe_swapped"))


ORACLE.update({k: q() for k, q in ORACLE.items() if callable(q)})  # those that are written with pieces from further below
