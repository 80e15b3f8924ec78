"""Bootstrap by Poisson weights in one scan, in three engines, and the exact and the naive bootstrap it replaces.

``explode`` gives every surviving row its replicate numbers and groups by (cell, replicate); ``arrow`` keeps a matrix
of weights per batch in numpy; ``columns`` writes one aggregate per replicate. Weights are keyed hashes of row and
replicate, so all engines (and a retried task) see the same ones.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import mixed_hash, normal, poisson_weight, replicate_hash, row_hash, uniform32, z_of
from ..sources.shared import stored
from .estimators import same_cell, weighted
from .strata import numbered


#: Aggregates that look at which values a resample holds: their weights are whole numbers, never shrunk.
HOLDS = ("min", "max", "distinct", "quantile", "udf")


def attach_weights(rows: DataFrame, b: int, *, salt: str = "boot", rate: float = 1.0, mode: str = "xxhash64", shrink: bool = True, first: int = 0) -> DataFrame:
    """Adds __b (first .. b-1) and __w. Rows of strata kept whole have weight 1; others are shrunk by the share not kept.

    __w0 is the plain resample weight. first=-1 adds the rows themselves as replicate -1, with weight 1.
    """
    replicate = F.explode(F.sequence(F.lit(first), F.lit(b - 1)))
    if mode == "md5":
        reps = rows.withColumn("__b", replicate).withColumn("__u", replicate_hash(F.col("__b"), F.col("__rid"), salt, mode))
    else:  # the text is hashed once for a row, before rows are multiplied
        reps = rows.withColumn("__h", row_hash(F.col("__rid"), salt)).withColumn("__b", replicate).withColumn("__u", mixed_hash(F.col("__h"), F.col("__b"))).drop("__h")
    raw = F.when(F.col("__b") < 0, 1.0).otherwise(poisson_weight(F.col("__u"), rate).cast("double") / rate)
    reps = reps.withColumn("__w0", raw).drop("__u")
    if not shrink:
        return reps.withColumn("__w", F.col("__w0"))
    f = F.col("__rate")
    return reps.withColumn("__w", F.when((f >= 1) | (F.col("__b") < 0), F.lit(1.0)).otherwise(1 + F.sqrt(1 - f) * (F.col("__w0") - 1)))


def replicates(rows: DataFrame, cell: list[str], kind: str, x: Column, b: int, *, p: float = 0.5, fn: Callable | None = None, sample_rows: int | None = None, size: str = "normalised", **weights) -> DataFrame:
    """(cell, __b, est): the aggregate on every resample of the rows that passed the filter.

    size="normalised" scales SUM and COUNT by sample_rows over the resample's total weight; rows that the filter
    removed never get weights: their total is one Poisson draw for each replicate (a normal approximation).
    """
    reps = attach_weights(rows, b, **weights)
    value = F.col("__w0" if kind in HOLDS else "__w") / F.col("__rate")
    out = reps.groupBy(*cell, "__b").agg(weighted(kind, x.cast("double"), value, p, fn).alias("est"))
    if kind not in ("sum", "count") or size == "raw":
        return out
    if sample_rows is None:
        raise ValueError("normalised sizes need the number of rows of the sample")
    total = reps.groupBy("__b").agg(F.sum("__w").alias("__kept"), F.count(F.lit(1)).alias("__m"))
    removed = F.greatest(F.lit(0.0), F.lit(float(sample_rows)) - F.col("__m"))
    draw = F.greatest(F.lit(0.0), F.round(removed + F.sqrt(removed) * normal(F.col("__b").cast("string"), "removed", weights.get("mode", "xxhash64"))))
    scale = total.select("__b", (F.lit(float(sample_rows)) / (F.col("__kept") + draw)).alias("__scale"))
    return out.join(F.broadcast(scale), "__b").select(*cell, "__b", (F.col("est") * F.col("__scale")).alias("est"))


def replicates_columns(rows: DataFrame, cell: list[str], kind: str, x: Column, b: int, *, salt: str = "boot", mode: str = "xxhash64") -> DataFrame:
    """The same for few replicates, as one aggregate expression for each; no row is multiplied."""
    aggs = []
    for i in range(b):
        w = poisson_weight(replicate_hash(F.lit(i), F.col("__rid"), salt, mode)).cast("double")
        aggs.append(weighted(kind, x.cast("double"), w / F.col("__rate")).alias(f"r{i}"))
    wide = rows.groupBy(*cell).agg(*aggs)
    pairs = F.array(*[F.struct(F.lit(i).alias("__b"), F.col(f"r{i}").alias("est")) for i in range(b)])
    return wide.select(*cell, F.inline(pairs))


def replicates_arrow(rows: DataFrame, cell: list[str], x: Column, b: int, *, seed: int = 7) -> DataFrame:
    """SUM and AVG replicates (cell, __b, s, w): per Arrow batch a weight matrix times the values, merged by Spark.

    Weights come from a generator seeded by each row's hash, so they do not depend on batches.
    """
    import numpy as np
    import pyarrow as pa

    chosen = rows.select(*cell, x.cast("double").alias("__x"), (1 / F.col("__rate")).alias("__up"), F.xxhash64("__rid", F.lit(seed)).alias("__h"))
    kinds = {f.name: f.dataType.simpleString() for f in chosen.schema}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from ..functions.hashing import poisson_thresholds

        cuts = np.array(poisson_thresholds(), np.uint64)
        for batch in batches:
            if not batch.num_rows:
                continue
            frame = batch.to_pandas()
            for key, part in frame.groupby(cell, dropna=False) if cell else [((), frame)]:
                h = part["__h"].to_numpy(np.int64).view(np.uint64)
                rep = np.arange(b, dtype=np.uint64)
                z = (h[:, None] + (rep[None, :] + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)).astype(np.uint64)
                z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
                z = ((z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)) >> np.uint64(32)
                w = np.searchsorted(cuts, z, side="right") * part["__up"].to_numpy()[:, None]
                key = key if isinstance(key, tuple) else (key,)
                cols = [pa.array([k] * b, batch.schema.field(c).type) for c, k in zip(cell, key, strict=True)]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(range(b), pa.int32()), pa.array(part["__x"].to_numpy() @ w), pa.array(w.sum(axis=0))], names=[*cell, "__b", "s", "w"])

    ddl = ", ".join([*(f"`{c}` {kinds[c]}" for c in cell), "__b int, s double, w double"])
    return chosen.mapInArrow(run, ddl).groupBy(*cell, "__b").agg(F.sum("s").alias("s"), F.sum("w").alias("w"))


def centred_interval(reps: DataFrame, centres: DataFrame, cell: list[str], alpha: float = 0.95, form: str = "order") -> DataFrame:
    """(cell, est, half, replicates_used): the smallest symmetric interval around the estimate that holds alpha of the replicates.

    form="sigma" is z times their deviation, form="percentile" half the distance of two percentiles. Replicates without
    a value (all weights 0) are left out and counted.
    """
    joined = reps.where("est is not null").withColumnRenamed("est", "__r")
    if cell:
        joined = joined.alias("r").join(centres.alias("c"), same_cell("r", "c", cell)).select("r.*", "c.est")
    else:
        joined = joined.crossJoin(F.broadcast(centres))
    if form == "sigma":
        half = F.lit(z_of(alpha)) * F.stddev_samp("__r")
    elif form == "percentile":
        half = (F.percentile("__r", F.lit((1 + alpha) / 2)) - F.percentile("__r", F.lit((1 - alpha) / 2))) / 2
    else:
        gaps = F.sort_array(F.collect_list(F.abs(F.col("__r") - F.col("est"))))
        half = F.element_at(gaps, F.greatest(F.lit(1), F.ceil(alpha * F.count(F.lit(1)) - 1e-9)).cast("int"))
    return joined.groupBy(*cell).agg(F.max("est").alias("est"), half.alias("half"), F.count(F.lit(1)).alias("replicates_used"))


def order_half(estimates: Column, centre: Column, alpha: float) -> Column:
    """The smallest distance from the centre that holds alpha of an array of replicates; null for none."""
    gaps = F.array_sort(F.transform(estimates, lambda r: F.abs(r - centre)))
    return F.get(gaps, F.greatest(F.lit(1), F.ceil(alpha * F.size(gaps) - 1e-9)).cast("int") - 1)


def exact_resamples(rows: DataFrame, b: int, n: int, salt: str = "exact", mode: str = "xxhash64") -> DataFrame:
    """Rows with __b and __w: multinomial weights of exactly n draws for each replicate; a baseline for small n."""
    placed = numbered(rows, "__rid")
    draws = rows.sparkSession.range(n * b).select((F.col("id") % b).cast("int").alias("__b"), (uniform32(F.col("id").cast("string"), salt, mode) % n).alias("__pos"))
    return draws.groupBy("__b", "__pos").agg(F.count(F.lit(1)).cast("double").alias("__w")).join(placed, "__pos")


def naive_replicates(rows: DataFrame, cell: list[str], kind: str, x: Column, b: int, *, salt: str = "boot", mode: str = "xxhash64") -> DataFrame:
    """One subquery for each resample, united: what the single scan replaces."""
    def one(i: int) -> DataFrame:
        w = poisson_weight(replicate_hash(F.lit(i), F.col("__rid"), salt, mode)).cast("double")
        return rows.withColumn("__w", w).where("__w > 0").groupBy(*cell).agg(weighted(kind, x.cast("double"), F.col("__w") / F.col("__rate")).alias("est")).withColumn("__b", F.lit(i))

    return reduce(DataFrame.unionByName, [one(i) for i in range(b)])


def choose_replicates(rows: DataFrame, cell: list[str], kind: str, x: Column, centres: DataFrame, *, start: int = 50, most: int = 800, tolerance: float = 0.05, **options) -> tuple[int, DataFrame]:
    """Doubles the number of replicates until no half-width moves by more than the tolerance; Spark compares the cells."""
    b, last = start, None
    while True:
        found = stored(centred_interval(replicates(rows, cell, kind, x, b, **options), centres, cell), "bars")
        if b >= most:
            return b, found
        if last is not None:
            both = found.alias("a").join(last.alias("b"), same_cell("a", "b", cell)) if cell else found.alias("a").crossJoin(last.alias("b"))
            moved = both.agg(F.max(F.abs(F.col("a.half") - F.col("b.half")) - tolerance * F.col("b.half")).alias("over")).first()["over"]
            if moved is None or moved <= 0:
                return b, found
        b, last = min(most, 2 * b), found


def resample_sizes(rows: DataFrame, b: int, *, salt: str = "boot", mode: str = "xxhash64") -> DataFrame:
    """(__b, size): total weight of each Poisson resample; about n with deviation sqrt(n)."""
    return attach_weights(rows.withColumn("__rate", F.lit(0.0)), b, salt=salt, mode=mode, shrink=False).groupBy("__b").agg(F.sum("__w").cast("long").alias("size"))


def expected_size_range(n: int, deviations: float = 5.0) -> tuple[float, float]:
    return n - deviations * math.sqrt(n), n + deviations * math.sqrt(n)
