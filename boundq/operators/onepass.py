"""Answer, error bars and verdict of several aggregates from one scan of a uniform sample.

A row of the sample has a random rank, so ``(rank - 1) // smallest size`` is a random part of it, larger parts are unions of
smaller ones, and all of them together are the sample. States that add up (moments, extremes, weighted sums) are hence
aggregated once for each (cell, smallest part, replicate) and rolled up to parts of every size and to the whole: the
shuffle carries states, the scan is read once, and no row is multiplied by the number of sizes. Closed-form
aggregates need no replicates; where all of them are closed-form no row is multiplied at all. Aggregates whose states don't
add up (quantiles, distinct counts, user-defined functions) multiply rows by the sizes instead, in the same single scan.

Resample weights come after the filter, and replicate -1 is the sample itself. SUM and COUNT are always closed-form here.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import z_of
from .diagnostic import judge, part_bars
from .estimators import LEAST_ROWS, central, power_sums, weighted
from .resample import attach_weights, order_half

CLOSED = ("count", "sum", "avg", "var", "std")
#: States of these are merged from part to part.
ADDING = (*CLOSED, "min", "max")


def answer_and_verdict(sample: DataFrame, cell: list[str], aggs: dict[str, tuple], sizes: list[int], p: int, *, base_rows: int, sample_rows: int, predicate: Column | None = None, alpha: float = 0.95, b: int = 100, least_rows: int = LEAST_ROWS, mode: str = "xxhash64", **limits) -> DataFrame:
    """(cell, name, est, half, m, method, replicates_used, ok, reason, profile).

    aggs: {name: (kind, column, quantile, function)}. sizes are multiples of the smallest; ``p`` parts of the largest are
    at most the sample's rows, else there is no verdict.
    """
    step = sizes[0] if sizes else 1
    if any(s % step for s in sizes):
        raise ValueError("part sizes are multiples of the smallest")
    if sizes and p * sizes[-1] > sample_rows:
        sizes = []
    closed = {n: a for n, a in aggs.items() if a[0] in CLOSED}
    boot = {n: a for n, a in aggs.items() if a[0] not in CLOSED}
    rolls = all(a[0] in ADDING for a in aggs.values())
    rows = sample if predicate is None else sample.where(predicate)
    rows = rows.select(*cell, "__rid", "__rate", "__rank", *[a[1].cast("double").alias(f"__v_{n}") for n, a in aggs.items()])
    rows = attach_weights(rows, b, mode=mode, shrink=False, first=-1) if boot else rows.withColumns({"__b": F.lit(-1), "__w0": F.lit(1.0)})
    itself = F.col("__b") < 0
    value = lambda n: F.col(f"__v_{n}")
    own = {n: F.when(itself, value(n)) for n in closed}

    if rolls:
        last = max([s // step * p for s in sizes], default=1)
        rows = rows.withColumn("__part", F.least(F.floor((F.col("__rank") - 1) / step), F.lit(last)).cast("int"))
        states = [central(own[n]).alias(f"__x_{n}") for n in closed]
        states += [(F.min if a[0] == "min" else F.max)(F.when(F.col("__w0") > 0, value(n))).alias(f"__x_{n}") for n, a in boot.items()]
        states += [F.count(F.when(itself, value(n))).alias(f"__m_{n}") for n in boot]
        small = rows.groupBy(*cell, "__part", "__b").agg(*states)
        if closed:  # power sums of all parts are taken around one mean of the cell, and then just add up
            over = Window.partitionBy(*cell) if cell else Window.partitionBy()
            m = {n: F.col(f"__x_{n}.m") for n in closed}
            small = small.withColumns({f"__c_{n}": F.coalesce(F.try_divide(F.sum(m[n] * F.col(f"__x_{n}.mean")).over(over), F.sum(m[n]).over(over)), F.lit(0.0)) for n in closed})
            small = small.withColumns({f"__p_{n}_{k}": power for n in closed for k, power in enumerate(power_sums(lambda c, n=n: F.col(f"__x_{n}.{c}"), F.col(f"__c_{n}")))})
        spread = small.withColumn("__size", F.explode(F.array(F.lit(0), *[F.lit(s) for s in sizes])))
        part = F.when(F.col("__size") == 0, F.lit(0)).otherwise(F.floor(F.col("__part") / (F.col("__size") / step)).cast("int"))
        spread = spread.withColumn("__part", part).where((F.col("__size") == 0) | (F.col("__part") < p))
        keys = [*cell, "__size", "__part"]
        sums = [F.sum(f"__p_{n}_{k}").alias(f"__p_{n}_{k}") for n in closed for k in range(5)] + [F.max(f"__c_{n}").alias(f"__c_{n}") for n in closed]
        centre = spread.groupBy(*keys, "__b").agg(*sums, *[(F.min if a[0] == "min" else F.max)(f"__x_{n}").alias(f"__e_{n}") for n, a in boot.items()], *[F.sum(f"__m_{n}").alias(f"__m_{n}") for n in boot])
        each = centre.select(*keys, "__b", *[_moments(n).alias(f"__x_{n}") for n in closed], *[F.col(f"{x}_{n}") for n in boot for x in ("__e", "__m")])
    else:
        spread = rows.withColumn("__size", F.explode(F.array(F.lit(0), *[F.lit(s) for s in sizes])))
        part = F.when(F.col("__size") == 0, F.lit(0)).otherwise(F.floor((F.col("__rank") - 1) / F.col("__size")).cast("int"))
        spread = spread.withColumn("__part", part).where((F.col("__size") == 0) | (F.col("__part") < p))
        keys = [*cell, "__size", "__part"]
        plain = [central(own[n]).alias(f"__x_{n}") for n in closed]
        plain += [weighted(a[0], value(n), F.col("__w0"), a[2], a[3]).cast("double").alias(f"__e_{n}") for n, a in boot.items() if a[0] != "udf"]
        plain += [F.count(F.when(itself, value(n))).alias(f"__m_{n}") for n in boot if boot[n][0] != "udf"]
        udfs = {n: a for n, a in boot.items() if a[0] == "udf"}
        if not udfs:
            each = spread.groupBy(*keys, "__b").agg(*plain)
        else:  # Spark does not mix its own and pandas aggregates: values and weights go to the function as arrays
            plain += [F.collect_list(F.when(value(n).isNotNull() & (F.col("__w0") > 0), F.struct(value(n).alias("x"), F.col("__w0").alias("w")))).alias(f"__l_{n}") for n in udfs]
            each = spread.groupBy(*keys, "__b").agg(*plain)
            each = each.withColumns({f"__e_{n}": _applied(a[3])(F.col(f"__l_{n}.x"), F.col(f"__l_{n}.w")) for n, a in udfs.items()} | {f"__m_{n}": F.when(F.col("__b") < 0, F.size(f"__l_{n}")).otherwise(0) for n in udfs}).drop(*[f"__l_{n}" for n in udfs])

    first = lambda c: F.max(F.when(F.col("__b") < 0, F.col(c)))
    gathered = [first(f"__x_{n}").alias(f"__x_{n}") for n in closed]
    gathered += [F.struct(first(f"__e_{n}").alias("e"), first(f"__m_{n}").alias("m"), F.collect_list(F.when(F.col("__b") >= 0, F.col(f"__e_{n}"))).alias("reps")).alias(f"__y_{n}") for n in boot]
    parts = each.groupBy(*keys).agg(*gathered)
    z, out = z_of(alpha), []
    n_rows = F.when(F.col("__size") == 0, F.lit(sample_rows)).otherwise(F.col("__size")).cast("double")
    whole = F.when(F.col("__size") == 0, math.sqrt(max(0.0, 1 - sample_rows / max(base_rows, 1)))).otherwise(1.0)  # finite population
    for n, (kind, *_) in closed.items():
        state = lambda c, n=n: F.col(f"__x_{n}.{c}")
        e, h = part_bars(kind, state, n_rows, base_rows, z)
        h = h * whole
        if kind in ("avg", "var", "std"):
            h = F.when((F.col("__size") > 0) | (state("m") >= least_rows) | (F.lit(sample_rows >= base_rows)), h)
        out.append(F.struct(F.lit(n).alias("name"), e.alias("e"), h.alias("h"), state("m").cast("long").alias("m"), F.lit("closed form").alias("method"), F.lit(0).alias("used")))
    for n in boot:
        y = lambda c, n=n: F.col(f"__y_{n}.{c}")
        h = F.when((F.col("__size") > 0) | (y("m") >= least_rows), order_half(y("reps"), y("e"), alpha))
        out.append(F.struct(F.lit(n).alias("name"), y("e").alias("e"), h.alias("h"), y("m").cast("long").alias("m"), F.lit("bootstrap").alias("method"), F.size(y("reps")).alias("used")))
    flat = parts.select(*keys, F.inline(F.array(*out))).where("m > 0")
    named = [*cell, "name"]
    judged = judge(flat, named, p, alpha=alpha, also=["e", "h", "m", "method", "used"], **limits)
    few = F.lit("too few rows for the parts") if not sizes else F.col("reason")
    return judged.select(*named, F.col("__whole.e").alias("est"), F.col("__whole.h").alias("half"), F.col("__whole.m").alias("m"), F.col("__whole.method").alias("method"), F.col("__whole.used").alias("replicates_used"), "ok", few.alias("reason"), "profile")


def _moments(name: str) -> Column:
    """The fields of ``central`` from power sums around a centre."""
    m, s1, s2, s3, s4 = (F.col(f"__p_{name}_{k}") for k in range(5))
    a1, a2, a3, a4 = (F.try_divide(s, m) for s in (s1, s2, s3, s4))
    c2 = F.greatest(a2 - a1 * a1, F.lit(0.0))
    return F.struct(m.alias("m"), (F.col(f"__c_{name}") + a1).alias("mean"), c2.alias("c2"), (a3 - 3 * a1 * a2 + 2 * a1 * a1 * a1).alias("c3"), (a4 - 4 * a1 * a3 + 6 * a1 * a1 * a2 - 3 * a1 * a1 * a1 * a1).alias("c4"))


def _applied(fn):
    """A function of (values, weights) on rows that hold both as arrays."""
    @F.pandas_udf("double")
    def run(values: pd.Series, weights: pd.Series) -> pd.Series:
        return pd.Series([float(fn(np.asarray(x, float), np.asarray(w, float))) if len(x) else None for x, w in zip(values, weights, strict=True)], dtype="float64")

    return run
