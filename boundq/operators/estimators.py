"""Point estimates from weighted rows, their closed-form intervals, and tail bounds.

All take a sample with ``__rate``; the two-level plan is always partial moments per (cell, stratum), then per cell,
so a shuffle carries states and never rows. Moments are central ones: a large mean costs no digits.

An interval needs rows: a ratio (AVG, VARIANCE, STDEV, quantile) of fewer than ``LEAST_ROWS`` sampled rows has no bar (null) unless all
its strata are whole; a lone row would otherwise claim no error at all.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import z_of

CLOSED_FORMS = ("count", "sum", "avg", "var", "std", "quantile")
LEAST_ROWS = 10
#: Quantiles take whole-number frequencies: weights are counted in this many steps.
WEIGHT_STEPS = 1024


def closed_form_applies(kind: str, nested: bool = False) -> tuple[bool, str]:
    """If an aggregate has a closed form, and why not."""
    if nested:
        return False, "nested aggregates have no known variance"
    if kind in CLOSED_FORMS:
        return True, ""
    return False, {"min": "extremes", "max": "extremes", "distinct": "distinct counts"}.get(kind, "user-defined function")


def weighted(kind: str, x: Column, w: Column, p: float = 0.5, fn: Callable | None = None) -> Column:
    """An aggregate of x under row weights w (1 / rate, times resample weights); rows without a value count for nothing.

    VARIANCE and STDEV come from covariances, which are taken around means. ``fn`` is the user-defined aggregate of kind
    ``udf``: (values, weights) -> float, on numpy arrays.
    """
    total = F.sum(F.when(x.isNotNull(), w))
    if kind == "count":
        return F.coalesce(total, F.lit(0.0))
    if kind == "sum":
        return F.sum(x * w)
    if kind == "avg":
        return F.try_divide(F.sum(x * w), total)
    if kind in ("var", "std"):
        n, drift = F.count(x), F.covar_pop(x, w)
        around = F.try_divide(n * (F.covar_pop(x, x * w) - F.avg(x) * drift), total)  # mean square distance from the plain mean
        var = F.greatest(around - F.pow(F.try_divide(n * drift, total), F.lit(2)), F.lit(0.0))
        return var if kind == "var" else F.sqrt(var)
    if kind in ("min", "max"):
        return (F.min if kind == "min" else F.max)(F.when(w > 0, x))
    if kind == "distinct":
        return F.count_distinct(F.when(w > 0, x))
    if kind == "quantile":
        return F.percentile(x, F.lit(p), F.round(w * WEIGHT_STEPS).cast("long"))
    if kind == "udf":
        return user_defined(fn)(x, w)
    raise ValueError(kind)


def user_defined(fn: Callable) -> Callable:
    """A grouped aggregate from (values, weights) -> float on numpy arrays; a group without values gives null.

    A whole group is in memory at a time: with resample weights that is one cell and replicate.
    """

    @F.pandas_udf("double")
    def run(values: pd.Series, weights: pd.Series) -> float:
        some = values.notna() & (weights > 0)
        found = fn(values[some].to_numpy(float), weights[some].to_numpy(float)) if some.any() else float("nan")
        return None if found is None or math.isnan(found) else float(found)

    return run


def repeated(fn: Callable) -> Callable:
    """(values, weights) -> float from a function of plain values: values are repeated by their weights, relative to the least one."""
    import numpy as np

    def run(values, weights):
        times = np.maximum(0, np.round(weights / weights.min())).astype(int)
        return fn(np.repeat(values, times))

    return run


def point_estimates(sample: DataFrame, group: list[str], aggs: dict[str, tuple[str, Column]], predicate: Column | None = None) -> DataFrame:
    """One row per group: aggregates {name: (kind, column)} scaled by 1 / __rate."""
    rows = sample if predicate is None else sample.where(predicate)
    return rows.groupBy(*group).agg(*[weighted(kind, x.cast("double"), 1 / F.col("__rate")).alias(name) for name, (kind, x) in aggs.items()])


def moments(sample: DataFrame, cell: list[str], strata: list[str], xs: dict[str, Column], predicate: Column | None = None) -> DataFrame:
    """(cell, stratum, n, t, and for each x a struct of m, mean and the mean central powers c2..c4) of the qualifying rows, one scan for all.

    n of the stratum's t rows are in the sample.
    """
    rows = sample if predicate is None else sample.where(predicate)
    keys = [F.col(c).alias(f"__s_{c}") for c in strata]
    return rows.groupBy(*cell, *keys).agg(F.max("__k_stratum").cast("double").alias("__n"), F.max("__n_stratum").cast("double").alias("__t"), *[central(x).alias(name) for name, x in xs.items()])


def central(x: Column) -> Column:
    """(m, mean, c2, c3, c4): rows with a value, their mean, and their mean central powers."""
    xd = x.cast("double")
    var = F.coalesce(F.var_pop(xd), F.lit(0.0))
    some = lambda c: F.when(var > 0, c).otherwise(0.0)
    return F.struct(F.count(xd).cast("double").alias("m"), F.coalesce(F.avg(xd), F.lit(0.0)).alias("mean"), var.alias("c2"), some(F.skewness(xd) * var * F.sqrt(var)).alias("c3"), some((F.kurtosis(xd) + 3) * var * var).alias("c4"))


def power_sums(state: Callable[[str], Column], centre: Column) -> list[Column]:
    """Sums of (x - centre)**k for k = 0..4, from the fields of ``central``."""
    m, c2, c3, c4, d = state("m"), state("c2"), state("c3"), state("c4"), state("mean") - centre
    return [m, m * d, m * (c2 + d * d), m * (c3 + 3 * d * c2 + d * d * d), m * (c4 + 4 * d * c3 + 6 * d * d * c2 + d * d * d * d)]


def closed_forms(sample: DataFrame, aggs: dict[str, tuple[str, Column]], cell: list[str], strata: list[str], predicate: Column | None = None, alpha: float = 0.95, least_rows: int = LEAST_ROWS) -> DataFrame:
    """(cell, name, est, half, m): estimates and half-widths of several COUNT, SUM, AVG, VARIANCE or STDEV from one scan.

    Strata kept whole have no sampling error; others have the finite-population factor. Every moment is taken over all
    rows of a stratum, those outside the cell as zeros. AVG, VARIANCE and STDEV are linearised, and have no half where
    fewer than ``least_rows`` rows of partly sampled strata stand behind them.
    """
    for kind, _ in aggs.values():
        if kind not in ("count", "sum", "avg", "var", "std"):
            raise ValueError(closed_form_applies(kind)[1] or kind)
    part = moments(sample, cell, strata, {f"__x_{name}": x for name, (_, x) in aggs.items()}, predicate)
    n, t = F.col("__n"), F.col("__t")
    each = t * t * (1 - n / t) / (n * F.greatest(n - 1, F.lit(1.0)))
    sums, kept = [], []
    # powers are taken around the mean of the cell
    up = {name: t / n * F.col(f"__x_{name}.m") for name in aggs}
    if not strata:
        part = part.withColumns({f"__c_{name}": F.col(f"__x_{name}.mean") for name in aggs})
    elif cell:
        over = Window.partitionBy(*cell)
        part = part.withColumns({f"__c_{name}": F.try_divide(F.sum(w * F.col(f"__x_{name}.mean")).over(over), F.sum(w).over(over)) for name, w in up.items()})
    else:
        part = part.crossJoin(F.broadcast(part.agg(*[F.try_divide(F.sum(w * F.col(f"__x_{name}.mean")), F.sum(w)).alias(f"__c_{name}") for name, w in up.items()])))
    for name in aggs:
        centre = F.coalesce(f"__c_{name}", F.lit(0.0))
        power = power_sums(lambda c, name=name: F.col(f"__x_{name}.{c}"), centre)
        scaled = [F.sum(t / n * power[k]).alias(f"u{k}") for k in range(3)]
        inner = [F.sum(each * power[k]).alias(f"d{k}") for k in range(5)]
        outer = [F.sum(each / n * power[i] * power[j]).alias(f"e{i}{j}") for i in range(3) for j in range(i, 3)]
        own = F.col(f"__x_{name}.m")
        sums.append(F.struct(*scaled, *inner, *outer, F.max(centre).alias("c"), F.sum(own).alias("m"), F.sum(F.when(n < t, own).otherwise(0.0)).alias("part")).alias(f"__u_{name}"))
    cells = part.groupBy(*cell).agg(*sums)
    for name, (kind, _) in aggs.items():
        g = lambda c, name=name: F.col(f"__u_{name}.{c}")
        off = F.try_divide(g("u1"), g("u0"))  # of the mean from the centre
        var = F.greatest(F.try_divide(g("u2"), g("u0")) - off * off, F.lit(0.0))
        # the linearised value of a row is a polynomial a + b y + c y**2 of its distance y from the centre
        one, none = F.lit(1.0), F.lit(0.0)
        spread = (off * off - var, -2 * off, one)
        (a, b, c), est, scale = {
            "count": ((one, none, none), g("u0"), one),
            "sum": ((g("c"), one, none), g("c") * g("u0") + g("u1"), one),
            "avg": ((-off, one, none), g("c") + off, g("u0")),
            "var": (spread, var, g("u0")),
            "std": (spread, F.sqrt(var), g("u0") * 2 * F.sqrt(var)),
        }[kind]
        squares = a * a * g("d0") + 2 * a * b * g("d1") + (b * b + 2 * a * c) * g("d2") + 2 * b * c * g("d3") + c * c * g("d4")
        means = a * a * g("e00") + b * b * g("e11") + c * c * g("e22") + 2 * (a * b * g("e01") + a * c * g("e02") + b * c * g("e12"))
        error = z_of(alpha) * F.sqrt(F.greatest(squares - means, none))
        half = F.when(error == 0, none).otherwise(F.try_divide(error, scale))
        if kind in ("avg", "var", "std"):
            half = F.when(g("part") == 0, none).when(g("part") >= least_rows, half)
        kept.append(F.struct(F.lit(name).alias("name"), est.alias("est"), half.alias("half"), g("m").cast("long").alias("m")))
    return cells.select(*cell, F.inline(F.array(*kept))).where("m > 0")


def closed_form(sample: DataFrame, kind: str, cell: list[str], strata: list[str], x: Column, predicate: Column | None = None, alpha: float = 0.95, least_rows: int = LEAST_ROWS) -> DataFrame:
    """(cell, est, half, m) of one aggregate."""
    return closed_forms(sample, {"x": (kind, x)}, cell, strata, predicate, alpha, least_rows).drop("name")


def same_cell(left: str, right: str, cell: list[str]) -> list[Column]:
    """Join conditions on the cell's columns; nulls are a value like any other."""
    return [F.col(f"{left}.{c}").eqNullSafe(F.col(f"{right}.{c}")) for c in cell]


def quantile_interval(sample: DataFrame, cell: list[str], x: Column, p: float, alpha: float = 0.95, predicate: Column | None = None, strata: list[str] | None = None, least_rows: int = LEAST_ROWS) -> DataFrame:
    """(cell, est, half, m) of a quantile: the density comes from quantiles at p - h and p + h.

    On a stratified sample quantiles are weighted, and the error of the share of rows below the quantile is that of a
    stratified ratio; a second pass over the sample counts them.
    """
    rows = (sample if predicate is None else sample.where(predicate)).withColumn("__x", x.cast("double"))
    low, high = min(max(p - 0.05, 0.0), 1.0), min(max(p + 0.05, 0.0), 1.0)
    at = lambda q: weighted("quantile", F.col("__x"), 1 / F.col("__rate"), q) if strata else F.percentile("__x", F.lit(q))
    agg = rows.groupBy(*cell).agg(F.count("__x").alias("m"), at(p).alias("est"), at(low).alias("q_low"), at(high).alias("q_high"))
    if not strata:
        error = math.sqrt(p * (1 - p)) / F.sqrt("m")
        return agg.select(*cell, "est", F.when(F.col("m") >= least_rows, z_of(alpha) * error * (F.col("q_high") - F.col("q_low")) / (high - low)).alias("half"), "m")
    both = rows.where("__x is not null").alias("r").join(agg.alias("a"), same_cell("r", "a", cell)) if cell else rows.where("__x is not null").alias("r").crossJoin(F.broadcast(agg.alias("a")))
    off = (F.col("__x") <= F.col("a.est")).cast("double") - p
    keys = [F.col(f"r.{c}").alias(f"__s_{c}") for c in strata]
    part = both.select(*[F.col(f"r.{c}").alias(c) for c in cell], *keys, "r.__k_stratum", "r.__n_stratum", F.struct("a.est", "a.q_low", "a.q_high", "a.m").alias("__a"), off.alias("__z"))
    per = part.groupBy(*cell, *[f"__s_{c}" for c in strata]).agg(F.max("__k_stratum").cast("double").alias("__n"), F.max("__n_stratum").cast("double").alias("__t"), F.max("__a").alias("__a"), F.count("__z").alias("__m"), F.sum("__z").alias("__z1"), F.sum(F.col("__z") * F.col("__z")).alias("__z2"))
    n, t = F.col("__n"), F.col("__t")
    error = F.sqrt(F.sum(t * t * (1 - n / t) / (n * F.greatest(n - 1, F.lit(1.0))) * (F.col("__z2") - F.col("__z1") * F.col("__z1") / n))) / F.sum(t / n * F.col("__m"))
    out = per.groupBy(*cell).agg(F.max("__a").alias("__a"), error.alias("__e"), F.sum(F.when(n < t, F.col("__m")).otherwise(0)).alias("__part"))
    half = F.when(F.col("__part") == 0, 0.0).when(F.col("__part") >= least_rows, z_of(alpha) * F.col("__e") * (F.col("__a.q_high") - F.col("__a.q_low")) / (high - low))
    return out.select(*cell, F.col("__a.est").alias("est"), half.alias("half"), F.col("__a.m").alias("m"))


def rows_for_error(mean: float, sd: float, error: float, alpha: float = 0.95) -> int:
    """Rows for a relative error of an average by the normal approximation."""
    return math.ceil((z_of(alpha) * sd / (error * abs(mean))) ** 2)


def hoeffding(n: float, spread: float, alpha: float = 0.95) -> float:
    """Half-width for an average of n values in a range of width ``spread``."""
    return spread * math.sqrt(math.log(2 / (1 - alpha)) / (2 * n))


def hoeffding_rows(mean: float, spread: float, error: float, alpha: float = 0.95) -> int:
    return math.ceil(math.log(2 / (1 - alpha)) / 2 * (spread / (error * abs(mean))) ** 2)


def bernstein(n: float, variance: float, spread: float, alpha: float = 0.95) -> float:
    """Empirical Bernstein half-width for an average."""
    log = math.log(3 / (1 - alpha))
    return math.sqrt(2 * variance * log / n) + 3 * spread * log / n


def chernoff(n: float, share: float, alpha: float = 0.95) -> float:
    """Half-width for a share by the multiplicative Chernoff bound (in its two-sided form)."""
    return math.sqrt(3 * share * math.log(2 / (1 - alpha)) / n)


def mcdiarmid(differences: list[float], alpha: float = 0.95) -> float:
    """Half-width for a function whose value changes by at most c_i with its i-th argument."""
    return math.sqrt(math.log(2 / (1 - alpha)) / 2 * sum(c * c for c in differences))


def tail_bounds(sample: DataFrame, cell: list[str], x: Column, low: float, high: float, alpha: float = 0.95, kind: str = "avg", strata: list[str] | None = None, predicate: Column | None = None) -> DataFrame:
    """(cell, est, m, hoeffding, bernstein, mcdiarmid) for AVG, SUM or COUNT, with the column's range in the base.

    AVG is over the qualifying rows, each with the weight of its stratum. SUM and COUNT are over all sampled rows, those
    outside the cell as zeros: a stratum of t rows, n of them sampled, adds t**2 / n. Strata kept whole add nothing. For a
    cell of a stratified sample these are the strata that can hold its rows: those of its own values of the columns
    that cell and strata share. Bernstein's bound is given where rows have equal weights.
    """
    rows = sample if predicate is None else sample.where(predicate)
    log2, log3 = math.log(2 / (1 - alpha)), math.log(3 / (1 - alpha))
    xd, w = x.cast("double"), 1 / F.col("__rate")
    one = lambda c: F.when(xd.isNotNull(), c)
    if kind == "avg":
        spread = high - low
        free = F.col("__rate") < 1
        agg = rows.groupBy(*cell).agg(F.try_divide(F.sum(xd * w), F.sum(one(w))).alias("est"), F.count(xd).alias("m"), F.var_samp(xd).alias("v"), F.try_divide(F.coalesce(F.sum(F.when(free, one(w * w))), F.lit(0.0)), F.pow(F.sum(one(w)), F.lit(2))).alias("__q"))
        half = spread * F.sqrt(F.lit(log2 / 2) * F.col("__q"))
        bernstein = F.lit(None).cast("double") if strata else F.sqrt(F.try_divide(2 * F.col("v") * log3, F.col("m"))) + F.try_divide(F.lit(3 * spread * log3), F.col("m"))
        return agg.where("m > 0").select(*cell, "est", "m", half.alias("hoeffding"), bernstein.alias("bernstein"), half.alias("mcdiarmid"))
    if kind not in ("sum", "count"):
        raise ValueError(f"no tail bound for {kind}")
    spread = 1.0 if kind == "count" else max(high, 0.0) - min(low, 0.0)
    agg = rows.groupBy(*cell).agg(weighted(kind, xd, w).alias("est"), F.count(xd).alias("m"), F.var_samp(xd).alias("v"))
    part = F.col("__t") * F.col("__t") / F.col("__n") * (F.col("__n") < F.col("__t")).cast("double")
    sizes = sample.groupBy(*(strata or [])).agg(F.max("__k_stratum").cast("double").alias("__n"), F.max("__n_stratum").cast("double").alias("__t"))
    common = [c for c in cell if c in (strata or [])]
    total = sizes.groupBy(*common).agg(F.sum(part).alias("__q"))
    joined = agg.alias("a").join(total.alias("b"), same_cell("a", "b", common)) if common else agg.alias("a").crossJoin(F.broadcast(total.alias("b")))
    half = spread * F.sqrt(F.lit(log2 / 2) * F.col("b.__q"))
    return joined.where("a.m > 0").select(*[F.col(f"a.{c}").alias(c) for c in cell], "a.est", "a.m", half.alias("hoeffding"), F.lit(None).cast("double").alias("bernstein"), half.alias("mcdiarmid"))


def missing_groups(answer: DataFrame, counts: DataFrame, phi: list[str]) -> DataFrame:
    """Groups of the base that a sample's answer lacks."""
    return counts.alias("c").join(answer.alias("a"), same_cell("c", "a", phi), "left_anti")
