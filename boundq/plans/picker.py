"""Which sample a query uses, how much of it, and what that will cost."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import z_of
from ..sources.catalog import StoredSample
from .spec import Query


def pick_superset(query: Query, samples: list[StoredSample]) -> StoredSample | None:
    """The stratified sample with the fewest columns among those that cover the query's columns."""
    fits = [s for s in samples if s.table == query.table and s.phi and set(query.column_set()) <= set(s.phi)]
    return min(fits, key=lambda s: (len(s.phi), s.n_rows, s.sample_id), default=None)


def probe(query: Query, samples: list[StoredSample], rows: int = 500) -> DataFrame:
    """(sample_id, read, selected, selectivity): the query's filter on a small prefix of every sample, in one job."""
    parts = [s.rows.where(F.col("__rank") <= max(1, min(s.cap, rows if not s.phi else max(1, s.cap // 8)))).select(F.lit(s.sample_id).alias("sample_id"), F.expr(query.condition).alias("hit")) for s in samples if s.table == query.table]
    tagged = reduce(DataFrame.unionByName, parts)
    return tagged.groupBy("sample_id").agg(F.count(F.lit(1)).alias("read"), F.count_if("hit").alias("selected"), (F.count_if("hit") / F.count(F.lit(1))).alias("selectivity"))


def keep_selective(probed: DataFrame, tau: float = 0.8) -> DataFrame:
    """Samples within the factor tau of the best selectivity."""
    best = probed.agg(F.max("selectivity").alias("__best"))
    return probed.crossJoin(F.broadcast(best)).where(F.col("selectivity") >= tau * F.col("__best")).drop("__best")


def error_profile(query: Query, sample: StoredSample, level: int, error: float, alpha: float = 0.95) -> DataFrame:
    """(group, name, est, rel, rows_needed): error of each cell at a level, and rows for the bound by the 1/sqrt(n) law."""
    agg = query.aggs[0]
    x = F.expr(agg.expr).cast("double")
    small = sample.level(level).where(query.condition)
    cells = small.groupBy(*query.groups).agg(F.avg(x).alias("mean"), F.stddev_samp(x).alias("sd"), F.count(x).alias("m"))
    rel = F.try_divide(z_of(alpha) * F.col("sd"), F.sqrt("m") * F.abs("mean"))
    return cells.select(*query.groups, F.col("mean").alias("est"), rel.alias("rel"), F.ceil(F.col("m") * F.pow(rel / error, 2)).cast("long").alias("rows_needed"))


@dataclass(frozen=True)
class LatencyModel:
    """seconds = fixed + slope * rows."""

    fixed: float
    slope: float

    @classmethod
    def fit(cls, points: list[tuple[int, float]]) -> LatencyModel:
        n = len(points)
        mx, my = sum(p[0] for p in points) / n, sum(p[1] for p in points) / n
        spread = sum((p[0] - mx) ** 2 for p in points)
        slope = max(0.0, sum((p[0] - mx) * (p[1] - my) for p in points) / spread) if spread else 0.0
        return cls(max(0.0, my - slope * mx), slope)

    def rows_within(self, seconds: float) -> int:
        if seconds <= self.fixed:
            return 0
        return 10**15 if self.slope == 0 else int((seconds - self.fixed) / self.slope)

    def seconds(self, rows: int) -> float:
        return self.fixed + self.slope * rows


def latency_profile(run: Callable[[int], int], levels: list[int], clock: Callable[[], float] = time.perf_counter) -> LatencyModel:
    """Times ``run(level) -> rows read`` on some levels; the clock can be injected."""
    points = []
    for level in levels:
        began = clock()
        rows = run(level)
        points.append((rows, clock() - began))
    return LatencyModel.fit(points)


def level_for_rows(sample: StoredSample, rows_per_level: dict[int, int], needed: int) -> int | None:
    """The smallest level that has enough rows."""
    return min((k for k, r in rows_per_level.items() if r >= needed), default=None)


def next_rows(rows: int, rel: float, bound: float, margin: float = 1.1) -> int:
    """Rows for the bound, from the error that ``rows`` gave."""
    return rows if rel <= bound else math.ceil(rows * (rel / bound) ** 2 * margin)
