"""Bounded queries end to end: pick, probe, profile, estimate with intervals, check, fall back."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import estimators, onepass, resample
from ..operators.estimators import same_cell
from ..sources import tables
from ..sources.catalog import Catalog, StoredSample
from ..sources.shared import stored
from . import rewrite
from .elp import Point, Profile, choose
from .picker import LatencyModel, keep_selective, next_rows, pick_superset, probe
from .spec import Agg, Query

ANSWER = ["est", "half", "lo", "hi", "rel", "method", "trusted", "n_rows", "replicates_used"]
#: Relative error of a cell without a bar, or of one that the sample may have lost.
UNKNOWN = float("inf")
#: A largest level whose predicted error exceeds the bound by no more than this factor is tried.
NEARLY = 1.5
COMPARE = {">": lambda a, b: a > b, ">=": lambda a, b: a >= b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b}


class Engine:
    """Answers queries from the samples of a catalogue.

    ``clock`` can be any callable that gives seconds; one with a method ``ran(rows, cached)`` is told what each run read.
    """

    def __init__(self, catalog: Catalog, sf_dir: str, clock: Callable[[], float] = time.perf_counter, mode: str = "xxhash64"):
        self.catalog, self.sf_dir, self.clock, self.spark, self.mode = catalog, sf_dir, clock, catalog.spark, mode
        self.rates: dict[str, LatencyModel] = {}
        self.ranges: dict[tuple[str, str], tuple[float, float]] = {}
        self.groups: dict[tuple, DataFrame] = {}
        self.held: dict[str, DataFrame] = {}

    # -- plans

    def base(self, table: str) -> DataFrame:
        return self.held.get(table) if table in self.held else tables.with_strata(tables.table(self.spark, self.sf_dir, table), table)

    @contextmanager
    def cached(self, table: str) -> Iterator[DataFrame]:
        """The base table in memory, as long as the block lasts."""
        rows = self.base(table).persist()
        self.held[table] = rows
        try:
            yield rows
        finally:
            self.held.pop(table)
            rows.unpersist()

    def dimension(self, name: str) -> DataFrame:
        """Dimensions are joined to the sampled fact; a dimension is never sampled, so sums stay unbiased."""
        return tables.table(self.spark, self.sf_dir, name)

    def joined(self, query: Query, rows: DataFrame) -> DataFrame:
        for dimension, left, right in query.joins:
            rows = rows.join(self.dimension(dimension), F.col(left) == F.col(right))
        return rows

    def exact(self, query: Query) -> DataFrame:
        """(groups, aggregates...) from all rows."""
        whole = lambda table: self.base(table).withColumn("__rate", F.lit(1.0))
        out = rewrite.run(rewrite.tree_of(query), whole, self.dimension, self.mode).drop("__m", "__part")
        for h in query.conditions:
            out = out.where(COMPARE[h.op](F.col(h.name), F.lit(h.value)))
        return out.select(*query.groups, *[a.name for a in query.aggs])

    def exact_cells(self, query: Query) -> DataFrame:
        """The same with one row per cell and aggregate: (groups, name, est)."""
        return self.exact(query).unpivot([F.col(g) for g in query.groups] or [F.lit(1).alias("__one")], [F.col(a.name).cast("double").alias(a.name) for a in query.aggs], "name", "est").drop("__one")

    def pick(self, query: Query) -> StoredSample:
        """A covering stratified sample, else the most selective one by a probe of all."""
        return min(self.candidates(query), key=lambda s: (not s.cached, s.n_rows, s.sample_id))

    def candidates(self, query: Query) -> list[StoredSample]:
        """The covering stratified sample with the fewest columns; without one, those that a probe finds selective."""
        found = pick_superset(query, list(self.catalog.samples.values()))
        if found:
            return [found]
        mine = [s for s in self.catalog.samples.values() if s.table == query.table]
        if not mine:
            raise LookupError(f"no sample of {query.table}")
        base = query.inner or query
        if len(mine) == 1 or base.joins:  # a filter on a joined column can't be probed on the fact alone
            return mine
        ids = {r["sample_id"] for r in keep_selective(probe(base, mine)).collect()}
        return [s for s in mine if s.sample_id in ids]

    # -- answers

    def answer(self, query: Query, sample: StoredSample, level: int | None = None, *, alpha: float = 0.95, b: int = 100, method: str = "auto", parallelism: int | None = None, least_rows: int = estimators.LEAST_ROWS) -> DataFrame:
        """(groups, name, est, half, lo, hi, rel, method, trusted, n_rows, replicates_used), one row per cell and aggregate.

        method: auto (closed forms where they apply, else the bootstrap), closed, bootstrap or tail. half and rel are null
        where too few rows stand behind a cell (``least_rows``: for closed forms of moments). Cells that a condition on results surely excludes are left out.
        """
        facts = sample.level(level or sample.cap)
        facts = facts.coalesce(parallelism) if parallelism else facts
        group, parts = list(query.groups), []
        closed, quantiles, tails, boots = {}, [], [], []
        for a in query.aggs:
            fits = estimators.closed_form_applies(a.kind, query.nested)[0] and method in ("auto", "closed")
            if method == "closed" and not fits:
                raise ValueError(estimators.closed_form_applies(a.kind, query.nested)[1])
            if method == "tail" and not query.nested and a.kind in ("avg", "sum", "count"):
                tails.append(a)
            elif fits and a.kind == "quantile":
                quantiles.append(a)
            elif fits:
                closed[a.name] = (a.kind, F.expr(a.expr))
            else:
                boots.append(a)
        rows, condition = self.joined(query, facts), F.expr(query.condition)
        marked = lambda df, how: df.withColumns({"method": F.lit(how), "replicates_used": F.lit(0)})
        if closed:  # one scan for all of them
            parts.append(marked(estimators.closed_forms(rows, closed, group, list(sample.phi), condition, alpha, least_rows), "closed form"))
        for a in quantiles:
            got = estimators.quantile_interval(rows, group, F.expr(a.expr), a.p, alpha, condition, list(sample.phi))
            parts.append(marked(got, "closed form").withColumn("name", F.lit(a.name)))
        for a in tails:
            low, high = (0.0, 1.0) if a.kind == "count" else self.value_range(query.table, a.expr)
            got = estimators.tail_bounds(rows, group, F.expr(a.expr), low, high, alpha, a.kind, list(sample.phi), condition)
            parts.append(marked(got.withColumn("half", F.col("hoeffding")), "tail bound").withColumn("name", F.lit(a.name)))
        if boots:
            parts.append(self._bootstrap(query, boots, facts, alpha, b))
        one = [p.select(*group, "name", "est", "half", F.col("m").cast("long").alias("n_rows"), "method", F.col("replicates_used").cast("int").alias("replicates_used")) for p in parts]
        return self._finished(query, reduce(DataFrame.unionByName, one))

    def _bootstrap(self, query: Query, boots: list[Agg], facts: DataFrame, alpha: float, b: int) -> DataFrame:
        """Estimates and bars of some aggregates from one scan: replicate -1 is the estimate."""
        plan = rewrite.place_weights(rewrite.tree_of(Query(query.table, query.filters, query.joins, query.groups, tuple(boots), inner=query.inner)), b)
        each = rewrite.run(plan, lambda _: facts, self.dimension, self.mode)
        group = list(query.groups)
        itself = F.col("__b") < 0
        held = each.groupBy(*group).agg(F.max(F.when(itself, F.col("__m"))).alias("m"), F.max(F.when(itself, F.col("__part"))).alias("__p"), *[F.struct(F.max(F.when(itself, F.col(a.name))).alias("est"), F.collect_list(F.when(~itself, F.col(a.name))).alias("reps")).alias(f"__y_{a.name}") for a in boots]).where("m > 0")
        out = []
        for a in boots:
            y = lambda c, a=a: F.col(f"__y_{a.name}.{c}")
            half = F.when(F.col("__p") == 0, 0.0).when(F.col("__p") >= estimators.LEAST_ROWS, resample.order_half(y("reps"), y("est"), alpha))
            out.append(F.struct(F.lit(a.name).alias("name"), y("est").cast("double").alias("est"), half.alias("half"), F.size(y("reps")).alias("replicates_used")))
        return held.select(*group, "m", F.inline(F.array(*out))).withColumn("method", F.lit("bootstrap")).where("est is not null")

    def _finished(self, query: Query, cells: DataFrame) -> DataFrame:
        rel = F.when(F.col("half") == 0, 0.0).otherwise(F.try_divide(F.col("half"), F.abs("est")))
        out = cells.withColumns({"lo": F.col("est") - F.col("half"), "hi": F.col("est") + F.col("half"), "rel": rel})
        for h in query.conditions:  # a cell stays unless its interval lies beyond the condition
            far = F.col("hi") if h.op in (">", ">=") else F.col("lo")
            sure = out.where((F.col("name") == h.name) & ~F.coalesce(COMPARE[h.op](far, F.lit(h.value)), F.lit(True))).select(*query.groups)
            out = out.alias("c").join(sure.alias("s"), same_cell("c", "s", list(query.groups)), "left_anti") if query.groups else out
        return out

    def value_range(self, table: str, expr: str) -> tuple[float, float]:
        """Least and largest value of an expression in the base; a scan of one column, kept for later."""
        if (table, expr) not in self.ranges:
            r = self.base(table).agg(F.min(F.expr(expr)).alias("lo"), F.max(F.expr(expr)).alias("hi")).first()
            self.ranges[table, expr] = (float(r["lo"]), float(r["hi"]))
        return self.ranges[table, expr]

    # -- verdicts

    def checked(self, query: Query, sample: StoredSample, sizes: list[int], p: int = 100, *, alpha: float = 0.95, b: int = 100, **limits) -> DataFrame:
        """The answer with a verdict per cell and aggregate, all from one scan of the uniform sample."""
        if sample.phi:
            raise ValueError("parts of a stratified sample are no random samples of the base: diagnose on a uniform one")
        aggs = {a.name: (a.kind, F.expr(a.expr), a.p, a.fn) for a in query.aggs}
        got = onepass.answer_and_verdict(self.joined(query, sample.rows), list(query.groups), aggs, sizes, p, base_rows=sample.n_base, sample_rows=sample.n_rows, predicate=F.expr(query.condition), alpha=alpha, b=b, mode=self.mode, **limits)
        cells = got.select(*query.groups, "name", "est", "half", F.col("m").alias("n_rows"), "method", "replicates_used", F.col("ok").alias("trusted"), "reason")
        return self._finished(query, cells)

    def trusted_or_exact(self, query: Query, sample: StoredSample, sizes: list[int], p: int = 100, **options) -> DataFrame:
        """The checked answer; cells without a trusted bar, and cells that the sample lost, are answered from all rows.

        With an error bound, an untrusted AVG, SUM or COUNT whose tail bound meets it keeps that bar instead. Without an untrusted
        or lost cell the base is not read, and else only rows of the groups in question.
        """
        group, keys = list(query.groups), [*query.groups, "name"]
        checked = stored(self.checked(query, sample, sizes, p, **options), "checked")
        out = ["est", "half", "method"]
        good = checked.where("trusted and half is not null").select(*keys, *out, "trusted")
        open_ = checked.where("not coalesce(trusted and half is not null, false)").select(*keys, "trusted")
        if query.bound and query.bound.kind == "error" and any(a.kind in ("avg", "sum", "count") for a in query.aggs):
            some = Query(query.table, query.filters, query.joins, query.groups, tuple(a for a in query.aggs if a.kind in ("avg", "sum", "count")))
            tail = self.answer(some, sample, alpha=query.bound.alpha, method="tail").where(F.col("rel") <= query.bound.value)
            saved = stored(open_.alias("o").join(tail.alias("t"), same_cell("o", "t", keys)).select("o.*", *[f"t.{c}" for c in out]), "tail")
            good = good.unionByName(saved.select(*good.columns))
            open_ = open_.alias("o").join(saved.alias("s"), same_cell("o", "s", keys), "left_anti")
        known = self.known_groups(query)
        lost = known.alias("k").join(checked.select(*group).distinct().alias("c"), same_cell("k", "c", group), "left_anti") if group else known.limit(0)
        wanted = stored(open_.select(*group).unionByName(lost.select(*group)).distinct(), "open") if group else open_.select(F.lit(1).alias("__one"))
        if wanted.isEmpty():
            return good
        exact = self.exact_cells(query)
        if group:
            exact = exact.alias("e").join(wanted.alias("w"), same_cell("e", "w", group), "left_semi")
        rest = exact.alias("e").join(good.alias("g"), same_cell("e", "g", keys), "left_anti")
        named = rest.alias("e").join(open_.alias("o"), same_cell("e", "o", keys), "left").select("e.*", "o.trusted")
        return good.unionByName(named.select(*keys, "est", F.lit(0.0).alias("half"), F.lit("exact").alias("method"), "trusted"))

    # -- bounds

    def known_groups(self, query: Query) -> DataFrame:
        """Values of the group columns in the base, under those filters that are on group columns alone; found once."""
        inner = query.inner or query
        key = (query.table, query.groups, inner.joins)
        if key not in self.groups:
            self.groups[key] = stored(self.joined(inner, self.base(query.table)).select(*query.groups).distinct(), "groups")
        own = [c for c, cols in inner.filters if cols and set(cols) <= set(query.groups)]
        return reduce(lambda df, c: df.where(c), own, self.groups[key])

    def worst(self, query: Query, answer: DataFrame, sample: StoredSample) -> float:
        """The largest relative error of any cell: unknown if one has no bar, or if the sample may have lost one.

        A sample that is stratified by all of the query's columns holds every cell. For others the cells are compared with
        all values of the group columns that can have rows.
        """
        r = answer.agg(F.max(F.coalesce("rel", F.lit(UNKNOWN))).alias("rel"), F.count(F.lit(1)).alias("n")).first()
        if not r["n"]:
            return UNKNOWN
        covers = set(query.column_set()) <= set(sample.phi) and not (query.inner or query).joins
        if math.isfinite(r["rel"]) and query.groups and not covers and not query.conditions:
            cells = answer.select(*query.groups).distinct()
            if not self.known_groups(query).alias("k").join(cells.alias("c"), same_cell("k", "c", list(query.groups)), "left_anti").isEmpty():
                return UNKNOWN
        return float(r["rel"])

    def timed(self, query: Query, sample: StoredSample, level: int, least_rows: int = estimators.LEAST_ROWS) -> tuple[DataFrame, Point]:
        """The stored answer at a level, and what it took."""
        began = self.clock()
        alpha = query.bound.alpha if query.bound else 0.95
        got = stored(self.answer(query, sample, level, alpha=alpha, least_rows=least_rows), "answer")
        rows = sample.level_rows[level]
        if hasattr(self.clock, "ran"):
            self.clock.ran(rows, sample.cached)
        seconds = self.clock() - began
        return got, Point(sample.sample_id, level, rows, seconds, self.worst(query, got, sample))

    def profile(self, query: Query, sample: StoredSample, probes: int = 2, *, more: bool = True, least_rows: int = estimators.LEAST_ROWS) -> tuple[Profile, dict[int, tuple[DataFrame, Point]]]:
        """A profile from the smallest levels: so many, and with ``more`` others as long as no error is known; and the answers on the way."""
        out, answers = Profile(sample), {}
        for level in sample.caps or [sample.cap]:
            if len(out.measured) >= probes and (not more or math.isfinite(out.measured[-1].error)):
                break
            answers[level] = self.timed(query, sample, level, least_rows)
            out.measured.append(answers[level][1])
        self.rates[sample.sample_id] = out.model()
        return out, answers

    def run_bounded(self, query: Query, max_steps: int = 8, fallback: str = "exact") -> tuple[DataFrame, dict]:
        """The answer within the query's bound, and how it was found: candidates, their profiles, the choice, steps up, the exact answer."""
        began, bound = self.clock(), query.bound
        samples = self.candidates(query)
        profiles, answers = [], {}
        for s in samples:
            if bound.kind == "time" and profiles and self.clock() - began > bound.value / 2:
                break  # half the time is for the answer
            profile, got = self.profile(query, s, probes=2 if bound.kind == "error" or len(samples) > 1 else 3)
            profiles.append(profile)
            answers |= {(s.sample_id, level): a for level, a in got.items()}
        by_id = {p.sample.sample_id: p.sample for p in profiles}
        how = {"profiles": profiles, "steps": [], "sample": None, "level": None}
        left = bound.value if bound.kind == "error" else bound.value - (self.clock() - began)
        found = choose(profiles, bound.kind, left)
        if bound.kind == "time":
            done = min((a[1] for a in answers.values()), key=lambda p: (p.error, p.rows))
            if found is None or done.error <= found.error:
                found = done  # an answer that is already there takes no time
            sample = by_id[found.sample_id]
            got = answers.get((found.sample_id, found.level)) or self.timed(query, sample, found.level)
            return got[0], how | {"sample": found.sample_id, "level": found.level, "model": self.rates[found.sample_id], "seconds": self.clock() - began, "chosen": found}
        if found is None:  # predictions are rough: a level that comes close is tried
            close = [p.predicted(p.sample.caps[-1]) for p in profiles]
            found = min((x for x in close if x.error <= NEARLY * bound.value), key=lambda x: (x.error, x.sample_id), default=None)
        while found is not None and len(how["steps"]) < max_steps:
            sample = by_id[found.sample_id]
            got, point = answers.get((found.sample_id, found.level)) or self.timed(query, sample, found.level)
            how["steps"].append((point.level, point.error))
            if point.error <= bound.value:
                return got.withColumn("exact", F.lit(False)), how | {"sample": point.sample_id, "level": point.level, "chosen": found}
            larger = [c for c in sample.caps if c > point.level]
            wanted = next_rows(point.rows, point.error, bound.value) if math.isfinite(point.error) else 0
            level = next((c for c in larger if sample.level_rows[c] >= wanted), larger[-1] if larger else None)
            found = Point(sample.sample_id, level, sample.level_rows[level], 0.0, point.error) if level else None
        if fallback == "raise":
            raise RuntimeError("no sample meets the bound")
        nothing = {"half": F.lit(0.0), "n_rows": F.lit(None).cast("long"), "method": F.lit("exact"), "replicates_used": F.lit(0), "lo": F.col("est"), "hi": F.col("est"), "rel": F.lit(0.0), "exact": F.lit(True)}
        return self.exact_cells(query).withColumns(nothing), how

    def explain(self, query: Query) -> dict:
        """What would run: sample, method of each aggregate, and the operators with the weights among them."""
        sample = self.pick(query)
        methods = {a.name: "closed form" if estimators.closed_form_applies(a.kind, query.nested)[0] else "bootstrap" for a in query.aggs}
        return {"sample": sample.sample_id, "methods": methods, "weights_after": weight_anchor(query), "levels": sample.caps, "plan": [str(x) for x in rewrite.chain(rewrite.place_weights(rewrite.tree_of(query), 100))]}


def weight_anchor(query: Query) -> list[str]:
    """The operators below the weights, from the scan upwards."""
    out = []
    for x in rewrite.chain(rewrite.place_weights(rewrite.tree_of(query), 1)):
        if isinstance(x, rewrite.Weights):
            return out
        out.append(str(x))
    return out
