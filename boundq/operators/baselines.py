"""What the methods are compared with: other samples, exact answers, synopses."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import TWO32, uniform32
from ..sources.shared import stored
from . import strata
from .estimators import same_cell


def union_columns_sample(df: DataFrame, cols: list[str], n: int, rid: Column, mode: str = "xxhash64") -> DataFrame:
    """One sample for all groupings of ``cols``: each finest stratum gets the most that any grouping's equal shares give it, scaled to n.

    Sizes and numbers of groups of every grouping come from the finest counts, so the base is counted once; rows are cut
    to the largest cap within each task before caps are joined.
    """
    finest = stored(strata.group_counts(df, cols).withColumnRenamed("cnt", "__t"), "finest")
    want, names = finest, []
    for size in range(len(cols) + 1):
        for g in combinations(cols, size):
            totals = finest.groupBy(*g).agg(F.sum("__t").alias("__g"))
            totals = totals.crossJoin(F.broadcast(totals.agg(F.count(F.lit(1)).alias("__groups"))))
            name = f"__w{len(names)}"
            joined = want.alias("w").join(totals.alias("t"), same_cell("w", "t", list(g))) if g else want.alias("w").crossJoin(F.broadcast(totals.alias("t")))
            want = joined.select("w.*", (F.lit(n) / F.col("t.__groups") * F.col("w.__t") / F.col("t.__g")).alias(name))
            names.append(name)
    most = want.withColumn("__most", F.greatest(*names) if len(names) > 1 else F.col(names[0]))
    total = most.agg(F.sum("__most").alias("__all"))
    sized = stored(most.crossJoin(F.broadcast(total)).select(*cols, F.col("__t"), F.least("__t", F.greatest(F.lit(1), F.floor(F.col("__most") * n / F.col("__all")))).alias("__k")), "caps")
    largest = sized.agg(F.coalesce(F.max("__k"), F.lit(0)).alias("k")).first()["k"]
    order = Window.partitionBy(*cols).orderBy("__u", "__rid")
    marked = df.withColumn("__rid", rid).withColumn("__u", uniform32(F.col("__rid"), "union", mode)).withColumn("__rank", F.row_number().over(order)).where(F.col("__rank") <= int(largest))
    kept = marked.alias("m").join(sized.alias("s"), same_cell("m", "s", cols)).where(F.col("m.__rank") <= F.col("s.__k")).select("m.*", "s.__t", "s.__k")
    return kept.withColumns({"__rate": F.col("__k") / F.col("__t"), "__n_stratum": F.col("__t"), "__k_stratum": F.col("__k")}).drop("__u", "__t", "__k")


def inclusion_of_union(rates: list[Column]) -> Column:
    """1 - product of the misses, for a row with these rates in independent samples."""
    return 1 - reduce(lambda a, b: a * (1 - b), rates, F.lit(1.0))


def independent_union(df: DataFrame, columns: list[str], k: int, rid: Column, mode: str = "xxhash64") -> DataFrame:
    """Bernoulli one-column samples with rate min(1, k / group size) under own salts; each row once, rate of the union."""
    rows = df.withColumn("__rid", rid)
    hits = []
    for c in columns:
        counts = strata.group_counts(df, [c]).withColumnRenamed("cnt", f"__n_{c}")
        rows = rows.alias("r").join(counts.alias("c"), same_cell("r", "c", [c])).select("r.*", f"c.__n_{c}")
        rate = F.least(F.lit(1.0), F.lit(float(k)) / F.col(f"__n_{c}"))
        rows = rows.withColumn(f"__r_{c}", rate)
        hits.append(uniform32(F.col("__rid"), f"small-{c}", mode) < rate * TWO32)
    kept = rows.where(reduce(lambda a, b: a | b, hits))
    return kept.withColumn("__rate", inclusion_of_union([F.col(f"__r_{c}") for c in columns])).drop(*[f"__n_{c}" for c in columns], *[f"__r_{c}" for c in columns])


def workload_region_sample(df: DataFrame, predicates: list[Column], k: int, rid: Column, mode: str = "xxhash64") -> DataFrame:
    """Strata are the sets of past predicates that a row satisfies."""
    region = F.concat(*[F.when(p, "1").otherwise("0") for p in predicates])
    return strata.stratified_sample(df.withColumn("region", region), ["region"], k, rid, salt="region", mode=mode)


def impression_sample(df: DataFrame, hits: Column, fraction: float, rid: Column, most: float = 8.0, mode: str = "xxhash64") -> DataFrame:
    """Bernoulli sample with chances in proportion to 1 + how often past results held the row."""
    rate = F.least(F.lit(1.0), fraction * F.least(1 + hits, F.lit(most)).cast("double"))
    rows = df.withColumn("__rid", rid).withColumn("__rate", rate)
    return rows.where(uniform32(F.col("__rid"), "impression", mode) < F.col("__rate") * TWO32)


def slice_baseline(df: DataFrame, condition: Column, base_rows: int) -> DataFrame:
    """An ad hoc slice scaled by its share of rows; biased wherever the slice is special."""
    part = df.where(condition)
    return part.crossJoin(F.broadcast(part.agg((F.count(F.lit(1)) / base_rows).alias("__rate"))))


def haar(values: DataFrame, position: str = "pos", value: str = "v", levels: int = 3) -> DataFrame:
    """Haar coefficients of a sequence in which missing positions are zeros: (level, pos, coefficient), details per level and the last averages as level 0. Coefficients of empty stretches are left out."""
    out, now = None, values.select(F.col(position).cast("long").alias("pos"), F.col(value).cast("double").alias("v"))
    for level in range(levels, 0, -1):
        pairs = now.groupBy(F.shiftright("pos", 1).alias("pos")).agg(F.sum(F.when(F.col("pos") % 2 == 0, F.col("v")).otherwise(0.0)).alias("a"), F.sum(F.when(F.col("pos") % 2 == 1, F.col("v")).otherwise(0.0)).alias("b"))
        detail = pairs.select(F.lit(level).alias("level"), "pos", ((F.col("a") - F.col("b")) / 2).alias("coefficient"))
        out = detail if out is None else out.unionByName(detail)
        now = pairs.select("pos", ((F.col("a") + F.col("b")) / 2).alias("v"))
    return out.unionByName(now.select(F.lit(0).alias("level"), "pos", F.col("v").alias("coefficient")))
