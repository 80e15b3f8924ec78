"""Can error bars be trusted? Truth intervals, classification of bars, and a one-scan diagnostic.

The diagnostic cuts a random sample into disjoint parts of several sizes, compares the interval an estimator claims on
each part with the interval that the parts' own estimates show, and accepts if the match gets better, or is good, as
parts grow. Parts come from the sample's random rank: a projection, no sort at run time.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TWO32, poisson_weight, replicate_hash, uniform32, z_of
from .estimators import central, same_cell, weighted
from .resample import order_half


def true_interval(base: DataFrame, rid: Column, cell: list[str], kind: str, x: Column, n: int, base_rows: int, trials: int, alpha: float = 0.95, predicate: Column | None = None, salt: str = "trial", mode: str = "xxhash64", p: float = 0.5, fn=None) -> DataFrame:
    """(cell, truth, half): from independent uniform samples of about n rows, all drawn in one scan."""
    rows = base if predicate is None else base.where(predicate)
    up = base_rows / n
    marked = rows.withColumn("__rid", rid)
    drawn = marked.withColumn("__t", F.explode(F.sequence(F.lit(0), F.lit(trials - 1)))).where(replicate_hash(F.col("__t"), F.col("__rid"), salt, mode) < int(TWO32 * n / base_rows))
    trial = drawn.groupBy(*cell, "__t").agg(weighted(kind, x.cast("double"), F.lit(up), p, fn).alias("__e"))
    truth = rows.groupBy(*cell).agg(weighted(kind, x.cast("double"), F.lit(1.0), p, fn).alias("truth"))
    joined = trial.alias("t").join(truth.alias("u"), same_cell("t", "u", cell)).select("t.*", "u.truth") if cell else trial.crossJoin(F.broadcast(truth))
    gaps = F.sort_array(F.collect_list(F.abs(F.col("__e") - F.col("truth"))))
    return joined.groupBy(*cell).agg(F.max("truth").alias("truth"), F.element_at(gaps, F.greatest(F.lit(1), F.ceil(alpha * F.count("__e") - 1e-9)).cast("int")).alias("half"))


def deviation(estimated: Column, true: Column, as_printed: bool = False) -> Column:
    """Relative deviation of a claimed width from the true one; positive: too wide (as_printed turns the sign)."""
    return F.try_divide(true - estimated if as_printed else estimated - true, true)


def classify(deviations: DataFrame, by: list[str], low: float = -0.2, high: float = 0.2, tolerance: float = 0.05) -> DataFrame:
    """(by, wide, narrow, verdict): correct unless a share of at least ``tolerance`` of the trials is off; the larger side names it."""
    agg = deviations.groupBy(*by).agg(F.avg((F.col("delta") > high).cast("double")).alias("wide"), F.avg((F.col("delta") < low).cast("double")).alias("narrow"), F.count("delta").alias("n"))
    off = F.col("wide") + F.col("narrow") >= tolerance
    verdict = F.when(F.col("n") == 0, "not applicable").when(~off, "correct").when(F.col("wide") >= F.col("narrow"), "pessimistic").otherwise("optimistic")
    return agg.select(*by, "wide", "narrow", verdict.alias("verdict"))


def coverage_rate(answers: DataFrame, truth: str = "truth") -> DataFrame:
    """One row: share of intervals est +- half that hold the truth."""
    return answers.agg(F.avg((F.abs(F.col("est") - F.col(truth)) <= F.col("half")).cast("double")).alias("coverage"))


def parts_of(sample: DataFrame, sizes: list[int], p: int) -> DataFrame:
    """Adds __size and __part: p disjoint parts of each size, by the sample's random rank (1, 2, ...)."""
    size = F.explode(F.array(*[F.lit(s) for s in sizes]))
    marked = sample.withColumn("__size", size).withColumn("__part", F.floor((F.col("__rank") - 1) / F.col("__size")).cast("int"))
    return marked.where(F.col("__part") < p)


def part_estimates(sample: DataFrame, cell: list[str], kind: str, x: Column, sizes: list[int], p: int, base_rows: int, *, xi: str = "closed", b: int = 100, alpha: float = 0.95, spread: float | None = None, predicate: Column | None = None, mode: str = "xxhash64") -> DataFrame:
    """(cell, __size, __part, e, h): estimate and claimed half-width of every part; one scan for all sizes and parts.

    xi: closed (AVG, SUM, COUNT, VARIANCE), bootstrap, or hoeffding (with the range of x for AVG).
    """
    rows = parts_of(sample, sizes, p)
    rows = rows if predicate is None else rows.where(predicate)
    keys = [*cell, "__size", "__part"]
    z, xd = z_of(alpha), x.cast("double")
    up = F.lit(float(base_rows)) / F.col("__size")
    if xi == "bootstrap":
        key = F.concat_ws("|", F.col("__size").cast("string"), F.col("__rid")) if mode == "md5" else F.xxhash64("__size", "__rid")
        w = poisson_weight(replicate_hash(F.col("__b"), key, "diag", mode)).cast("double")
        reps = rows.withColumn("__b", F.explode(F.sequence(F.lit(-1), F.lit(b - 1)))).withColumn("__w", F.when(F.col("__b") < 0, F.lit(1.0)).otherwise(w))
        each = reps.groupBy(*keys, "__b").agg(weighted(kind, xd, F.col("__w")).alias("__e"))
        scale = up if kind in ("sum", "count") else F.lit(1.0)
        each = each.withColumn("__e", F.col("__e") * scale)
        held = each.groupBy(*keys).agg(F.max(F.when(F.col("__b") < 0, F.col("__e"))).alias("e"), F.collect_list(F.when(F.col("__b") >= 0, F.col("__e"))).alias("__reps"))
        return held.where("e is not null and size(__reps) > 0").select(*keys, "e", order_half(F.col("__reps"), F.col("e"), alpha).alias("h"))
    if xi == "hoeffding":
        m = rows.groupBy(*keys).agg(F.count(xd).cast("double").alias("m"), F.avg(xd).alias("e"))
        return m.select(*keys, "e", (float(spread) * F.sqrt(F.try_divide(F.lit(math.log(2 / (1 - alpha))), 2 * F.col("m")))).alias("h"))
    state = rows.groupBy(*keys).agg(central(x).alias("__x"))
    e, h = part_bars(kind, lambda c: F.col(f"__x.{c}"), F.col("__size").cast("double"), base_rows, z)
    return state.select(*keys, e.alias("e"), h.alias("h"))


def part_bars(kind: str, state, n: Column, base_rows: int, z: float) -> tuple[Column, Column]:
    """Estimate and half-width of a part of n rows from the fields of ``central``; SUM and COUNT are scaled to the base."""
    m, mean, v, fourth = state("m"), state("mean"), state("c2"), state("c4")
    some = lambda c: F.when(m > 0, c)
    share = m / n
    flat = F.coalesce(F.try_divide(fourth, v * v), F.lit(1.0))
    out = {
        "avg": (mean, z * F.sqrt(F.try_divide(v, m))),
        "sum": (mean * share * base_rows, z * base_rows * F.sqrt((share * v + share * (1 - share) * mean * mean) / n)),
        "count": (share * base_rows, z * base_rows * F.sqrt(share * (1 - share) / n)),
        "var": (v, z * F.sqrt(F.try_divide(F.greatest(flat - 1, F.lit(0.0)), m)) * v),
        "std": (F.sqrt(v), z * F.sqrt(F.try_divide(F.greatest(flat - 1, F.lit(0.0)), m)) * F.sqrt(v) / 2),
    }
    if kind not in out:
        raise ValueError(f"no closed form for {kind}")
    e, h = out[kind]
    return (some(e), some(h))


def judge(each: DataFrame, cell: list[str], p: int, *, alpha: float = 0.95, c1: float = 0.2, c2: float = 0.2, c3: float = 0.5, rho: float = 0.95, also: list[str] | None = None) -> DataFrame:
    """(cell, profile, ok, reason) from (cell, __size, __part, e, h), where size 0 is the whole sample's estimate.

    profile is an array of (size, x, dev, spread, close) by growing size. All parts of a cell (some hundred numbers) come
    together in one array, so there is one shuffle and no join. ``also``: columns of the whole sample's row to keep, as __whole. A part without a value counts as not close. A cell whose
    parts all give one value is accepted if all claim width 0. Without any part the verdict is null.
    """
    place = math.ceil(alpha * p - 1e-9)
    held = each.groupBy(*cell).agg(F.max(F.when(F.col("__size") == 0, F.col("e"))).alias("__t"), F.collect_list(F.when((F.col("__size") > 0) & F.col("e").isNotNull(), F.struct("__size", "e", "h"))).alias("__parts"), *([F.max(F.when(F.col("__size") == 0, F.struct(*also))).alias("__whole")] if also else []))
    sizes = F.array_sort(F.array_distinct(F.transform("__parts", lambda x: x["__size"])))

    def of_size(s: Column) -> Column:
        own = F.filter("__parts", lambda x: x["__size"] == s)
        gaps = F.array_sort(F.transform(own, lambda x: F.abs(x["e"] - F.col("__t"))))
        n = F.size(own)
        total = F.aggregate(own, F.lit(0.0), lambda a, x: a + x["h"])
        return F.struct(s.alias("size"), F.element_at(gaps, F.greatest(F.lit(1), F.least(n, F.lit(place)))).alias("x"), F.try_divide(total, n.cast("double")).alias("mean"), n.alias("n"), own.alias("own"))

    def measured(r: Column) -> Column:
        x, n, mean = r["x"], r["n"], r["mean"]
        flat = x == 0
        widest = F.array_max(F.transform(r["own"], lambda y: y["h"]))
        squares = F.aggregate(r["own"], F.lit(0.0), lambda a, y: a + (y["h"] - mean) * (y["h"] - mean))
        sd = F.when(n > 1, F.sqrt(F.try_divide(squares, (n - 1).cast("double")))).otherwise(0.0)
        close = F.size(F.filter(r["own"], lambda y: F.abs(y["h"] - x) <= c3 * x)) / F.lit(p)
        dev = F.when(flat, F.when(widest == 0, 0.0).otherwise(float("inf"))).otherwise(F.try_divide(F.abs(mean - x), x))
        return F.struct(r["size"].alias("size"), x.alias("x"), dev.alias("dev"), F.when(flat, 0.0).otherwise(F.try_divide(sd, x)).alias("spread"), close.cast("double").alias("close"))

    one = held.withColumn("__sized", F.transform(sizes, of_size)).withColumn("profile", F.transform("__sized", measured))
    pairs = F.zip_with(F.slice("profile", 1, F.greatest(F.size("profile") - 1, F.lit(0))), F.slice("profile", 2, F.greatest(F.size("profile") - 1, F.lit(0))), lambda a, b: F.struct(((b["dev"] < a["dev"]) | (b["dev"] < c1)).alias("dev"), ((b["spread"] < a["spread"]) | (b["spread"] < c2)).alias("spread")))
    one = one.withColumn("__pairs", pairs)
    good_dev, good_spread = F.forall("__pairs", lambda x: x["dev"]), F.forall("__pairs", lambda x: x["spread"])
    some = F.size("profile") > 0
    last = F.coalesce(F.element_at("profile", -1)["close"] >= rho, F.lit(False))
    reason = F.when(~some, "no part has a value").when(~good_dev, "deviation").when(~good_spread, "spread").when(~last, "final share").otherwise("")
    return one.select(*cell, *(["__whole"] if also else []), "profile", F.when(some, good_dev & good_spread & last).alias("ok"), reason.alias("reason"))


def verdicts(parts: DataFrame, centres: DataFrame, cell: list[str], p: int, **limits) -> tuple[DataFrame, DataFrame]:
    """(per size: cell, size, x, dev, spread, close) and (per cell: cell, ok, reason)."""
    whole = centres.select(*cell, F.lit(0).alias("__size"), F.lit(0).alias("__part"), F.col("est").cast("double").alias("e"), F.lit(None).cast("double").alias("h"))
    each = parts.select(*cell, F.col("__size").cast("int").alias("__size"), "__part", "e", "h").unionByName(whole)
    found = judge(each, cell, p, **limits)
    return found.select(*cell, F.inline("profile")), found.select(*cell, "ok", "reason")


def diagnose(sample: DataFrame, cell: list[str], kind: str, x: Column, base_rows: int, sizes: list[int], p: int = 100, *, predicate: Column | None = None, alpha: float = 0.95, xi: str = "closed", b: int = 100, spread: float | None = None, mode: str = "xxhash64", **limits) -> DataFrame:
    """(cell, ok, reason) for a uniform sample with __rank, __rate and __rid; two scans, for one aggregate."""
    rows = sample if predicate is None else sample.where(predicate)
    centres = rows.groupBy(*cell).agg(weighted(kind, x.cast("double"), 1 / F.col("__rate")).alias("est"))
    parts = part_estimates(sample, cell, kind, x, sizes, p, base_rows, xi=xi, b=b, alpha=alpha, spread=spread, predicate=predicate, mode=mode)
    return verdicts(parts, centres, cell, p, alpha=alpha, **limits)[1]
