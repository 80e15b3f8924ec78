"""How good are error bars? Bars on many independent samples against the true interval, for any kind of aggregate.

All samples are drawn in one scan by salted hashes; each is then worked on by itself in numpy (its size is chosen, so it is
bounded), with closed forms and a matrix of Poisson weights for the bootstrap.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TWO32, replicate_hash, z_of
from .diagnostic import classify, deviation
from .estimators import closed_form_applies, weighted

KINDS = ("count", "sum", "avg", "var", "min", "max", "quantile", "udf")


def evaluate(kind: str, x: np.ndarray, w: np.ndarray, p: float, fn: Callable | None) -> np.ndarray:
    """The aggregate of sorted values x under each row of weights w (replicates by values); SUM and COUNT as totals of weights."""
    total = w.sum(axis=1)
    some = np.where(total > 0, total, np.nan)
    if kind == "count":
        return total.astype(float)
    if kind == "sum":
        return w @ x
    if kind == "avg":
        return (w @ x) / some
    if kind in ("var", "std"):
        off = x - x.mean()
        var = np.maximum((w @ (off * off)) / some - ((w @ off) / some) ** 2, 0)
        return var if kind == "var" else np.sqrt(var)
    if kind in ("min", "max"):
        has = w > 0
        at = has.argmax(axis=1) if kind == "min" else w.shape[1] - 1 - has[:, ::-1].argmax(axis=1)
        return np.where(has.any(axis=1), x[at], np.nan)
    if kind == "quantile":
        at = (np.cumsum(w, axis=1) < (p * total)[:, None]).sum(axis=1)
        return np.where(total > 0, x[np.minimum(at, len(x) - 1)], np.nan)
    return np.array([fn(x[row > 0], row[row > 0]) if row.any() else np.nan for row in w.astype(float)])


def closed_half(kind: str, x: np.ndarray, n: int, base_rows: int, p: float, alpha: float) -> float:
    """Half-width by closed form for the m qualifying values of a sample of n rows."""
    z, m = z_of(alpha), len(x)
    if kind == "count":
        share = min(1.0, m / n)
        return z * base_rows * math.sqrt(share * (1 - share) / n)
    if kind == "sum":
        return z * base_rows * math.sqrt(max((x @ x) / n - (x.sum() / n) ** 2, 0) / n)
    var = x.var()
    if kind == "avg":
        return z * math.sqrt(var / m)
    if kind in ("var", "std"):
        half = z * math.sqrt(max(((x - x.mean()) ** 4).mean() - var * var, 0) / m)
        return half if kind == "var" else half / (2 * math.sqrt(var))
    low, high = np.quantile(x, [max(p - 0.05, 0), min(p + 0.05, 1)])
    return z * math.sqrt(p * (1 - p) / m) * (high - low) / (min(p + 0.05, 1) - max(p - 0.05, 0))


def trial_bars(base: DataFrame, rid: Column, x: Column, kinds: tuple[str, ...], *, n: int, base_rows: int, trials: int = 100, b: int = 100, alpha: float = 0.95, p: float = 0.95, fn: Callable | None = None, predicate: Column | None = None, salt: str = "trial") -> DataFrame:
    """(kind, trial, est, closed, boot): estimate and both half-widths on independent samples of about n rows each, before the filter."""
    value = x.cast("double") if predicate is None else F.when(predicate, x.cast("double"))
    drawn = base.select(rid.alias("__rid"), value.alias("x")).withColumn("trial", F.explode(F.sequence(F.lit(0), F.lit(trials - 1))))
    drawn = drawn.where(replicate_hash(F.col("trial"), F.col("__rid"), salt) < int(TWO32 * n / base_rows)).select("trial", "x")

    def bars(part: pd.DataFrame) -> pd.DataFrame:
        n, values, trial = len(part), np.sort(part["x"].dropna().to_numpy(float)), int(part["trial"].iloc[0])
        if not len(values):
            return pd.DataFrame({"kind": [], "trial": [], "est": [], "closed": [], "boot": []})
        up = base_rows / n  # of the rows drawn, those outside the filter among them
        finite = math.sqrt(max(0.0, 1 - n / base_rows))  # factor of a finite population
        w = np.random.default_rng([7, trial]).poisson(1.0, (b, len(values)))
        scale = n / np.maximum(w.sum(axis=1) + np.random.default_rng([8, trial]).poisson(max(n - len(values), 0), b), 1)
        out = []
        for kind in kinds:
            grow = up if kind in ("count", "sum") else 1.0
            est = float(evaluate(kind, values, np.ones((1, len(values)), int), p, fn)[0]) * grow
            reps = evaluate(kind, values, w, p, fn) * grow * (scale if kind in ("count", "sum") else 1.0)
            reps = reps[~np.isnan(reps)]
            closed = closed_half(kind, values, n, base_rows, p, alpha) * finite if closed_form_applies(kind)[0] else None
            out.append((kind, trial, est, closed, float(z_of(alpha) * reps.std(ddof=1)) * finite if len(reps) > 1 else None))
        return pd.DataFrame(out, columns=["kind", "trial", "est", "closed", "boot"])

    return drawn.groupBy("trial").applyInPandas(bars, "kind string, trial int, est double, closed double, boot double")


def classes(bars: DataFrame, base: DataFrame, x: Column, kinds: tuple[str, ...], *, alpha: float = 0.95, p: float = 0.95, fn: Callable | None = None, predicate: Column | None = None) -> DataFrame:
    """(kind, method, wide, narrow, verdict): every kind of bar against the interval that the trials themselves show."""
    rows = (base if predicate is None else base.where(predicate)).select(x.cast("double").alias("x"))
    plain = [k for k in kinds if k != "udf"]
    truth = rows.agg(*[weighted(k, F.col("x"), F.lit(1.0), p).cast("double").alias(k) for k in plain])
    if "udf" in kinds:
        truth = truth.crossJoin(rows.agg(weighted("udf", F.col("x"), F.lit(1.0), p, fn).alias("udf")))
    truth = truth.unpivot([F.lit(1).alias("__one")], list(kinds), "kind", "truth").drop("__one")
    joined = bars.join(F.broadcast(truth), "kind")
    gaps = F.sort_array(F.collect_list(F.abs(F.col("est") - F.col("truth"))))
    shown = joined.groupBy("kind").agg(F.element_at(gaps, F.greatest(F.lit(1), F.ceil(alpha * F.count("est") - 1e-9)).cast("int")).alias("shown"))
    both = joined.join(F.broadcast(shown), "kind").select("kind", "shown", F.inline(F.array(*[F.struct(F.lit(m).alias("method"), F.col(c).alias("half")) for m, c in (("closed form", "closed"), ("bootstrap", "boot"))])))
    return classify(both.withColumn("delta", deviation(F.col("half"), F.col("shown"))), ["kind", "method"])
