"""Bounded answers: what counts as met, profiles, one scan for answer and verdict, nested and user-defined aggregates."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from boundq.operators import accuracy, baselines, diagnostic, estimators, onepass, resample, strata
from boundq.plans import rewrite, sqlfront
from boundq.plans.elp import Point, Profile, RowClock, choose
from boundq.plans.engine import Engine
from boundq.plans.spec import Agg, Query
from boundq.queries import bounds, errors
from boundq.sources.catalog import Catalog, StoredSample
from boundq.sources.tables import row_id, table

DATA = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def uniform(spark):
    catalog = Catalog(spark)
    return Engine(catalog, DATA), catalog.add_uniform(DATA, "events", 300, smallest=100)


def test_a_lone_row_has_no_bar(uniform):
    engine, found = uniform
    q = Query("events").group_by("user_id").agg(Agg("avg", "value", "mean"))
    rows = engine.answer(q, found).collect()
    few = [r for r in rows if r["n_rows"] < estimators.LEAST_ROWS]
    assert few
    assert all(r["half"] is None and r["rel"] is None for r in few)


def test_lost_cells_do_not_meet_a_bound(uniform):
    engine, found = uniform
    q = Query("events").where("user_id % 5 = 3", "user_id").where("value > 120", "value").group_by("user_id").agg(Agg("sum", "value", "total"))
    assert engine.worst(q, engine.answer(q, found), found) == math.inf
    answer, how = engine.run_bounded(q.within_error(0.9))
    assert how["sample"] is None
    assert answer.select("exact").distinct().first()["exact"]


def test_a_covering_sample_loses_no_cell(spark):
    catalog = Catalog(spark)
    found = catalog.add_stratified(DATA, "events", ["event_type", "user_id"], 4)
    q = Query("events").where("event_type = 'error'", "event_type").group_by("user_id").agg(Agg("count", "value", "n"))
    engine = Engine(catalog, DATA)
    assert engine.worst(q, engine.answer(q, found), found) == 0


def test_variance_of_small_differences(spark):
    rows = spark.createDataFrame([(1e9 + i % 3, w) for i in range(60) for w in (1.0, 3.0)], "x double, w double")
    got = rows.agg(estimators.weighted("var", F.col("x"), F.col("w")).alias("v"), estimators.weighted("std", F.col("x"), F.lit(2.0)).alias("s")).first()
    assert got["v"] == pytest.approx(2 / 3, rel=1e-4)
    assert got["s"] == pytest.approx(math.sqrt(2 / 3), rel=1e-6)


def test_weighted_variance_equals_numpy(spark):
    rng = np.random.default_rng(2)
    x, w = rng.exponential(size=50), rng.integers(1, 5, 50).astype(float)
    rows = spark.createDataFrame(list(zip(x.tolist(), w.tolist(), strict=True)), "x double, w double")
    got = rows.agg(estimators.weighted("var", F.col("x"), F.col("w")).alias("v")).first()["v"]
    assert got == pytest.approx(np.average((x - np.average(x, weights=w)) ** 2, weights=w))


def test_estimators_of_nothing(spark):
    """No rows, only nulls, and zeros in every denominator."""
    empty = strata.uniform_sample(table(spark, DATA, "events").where("event_id < 0"), row_id("events"), rows=10, base_rows=100)
    for kind in ("count", "sum", "avg", "var", "std"):
        assert estimators.closed_form(empty, kind, ["event_type"], [], F.col("value")).collect() == []
    zeros = spark.createDataFrame([(0.0, 0.5, 10, 20, "a")] * 10, "x double, __rate double, __k_stratum long, __n_stratum long, __rid string")
    r = estimators.closed_form(zeros, "avg", [], [], F.col("x")).first()
    assert (r["est"], r["half"]) == (0, 0)
    nulls = zeros.withColumn("x", F.lit(None).cast("double"))
    assert estimators.closed_form(nulls, "avg", [], [], F.col("x")).collect() == []
    assert nulls.agg(estimators.weighted("count", F.col("x"), F.lit(2.0)).alias("n")).first()["n"] == 0


def test_stratified_quantile_covers_the_truth(spark):
    events = table(spark, DATA, "events").withColumn("vband", F.floor(F.col("value") / 25))
    truth = events.agg(F.percentile("value", F.lit(0.5))).first()[0]
    hits = 0
    for salt in range(8):
        rows = strata.stratified_sample(events, ["vband"], 60, row_id("events"), salt=f"q{salt}")
        r = estimators.quantile_interval(rows, [], F.col("value"), 0.5, strata=["vband"]).first()
        hits += abs(r["est"] - truth) <= r["half"]
    assert hits >= 6


@pytest.mark.parametrize("kind", ["avg", "sum", "count"])
def test_tail_bounds_are_wide_and_hold(spark, kind):
    catalog = Catalog(spark)
    engine = Engine(catalog, DATA)
    for found in (catalog.add_uniform(DATA, "events", 2000), catalog.add_stratified(DATA, "events", ["event_type"], 300)):
        q = Query("events").where("value > 10", "value").group_by("event_type").agg(Agg(kind, "value", "x"))
        exact = {r["event_type"]: r["x"] for r in engine.exact(q).collect()}
        tail = {r["event_type"]: r for r in engine.answer(q, found, method="tail").collect()}
        closed = {r["event_type"]: r for r in engine.answer(q, found).collect()}
        for cell, truth in exact.items():
            assert abs(tail[cell]["est"] - truth) <= tail[cell]["half"]
            assert tail[cell]["est"] == pytest.approx(closed[cell]["est"])
            assert tail[cell]["half"] > closed[cell]["half"]


def test_profiles_and_choices():
    sample = StoredSample("s", "t", (), 4000, None, 4000, 10_000, [500, 1000, 2000, 4000], level_rows={c: c for c in (500, 1000, 2000, 4000)})
    profile = Profile(sample, [Point("s", 500, 500, 0.7, 0.2), Point("s", 1000, 1000, 1.2, 0.14)])
    assert profile.predicted(4000).seconds == pytest.approx(4.2)
    assert profile.predicted(4000).error == pytest.approx(0.07)
    assert choose([profile], "error", 0.1).level == 2000
    assert choose([profile], "time", 2.5).level == 2000
    assert choose([profile], "error", 0.01) is None
    assert Profile(sample, [Point("s", 500, 500, 0.7, math.inf)]).predicted(4000).error == math.inf


def test_faster_samples_win(spark):
    catalog = Catalog(spark)
    catalog.add_uniform(DATA, "events", 4000, smallest=500)
    held = catalog.add_stratified(DATA, "events", ["day"], 500)
    held.cached = True
    engine = Engine(catalog, DATA, RowClock())
    q = Query("events").where("value < 200", "value").agg(Agg("avg", "value", "mean"))
    how = engine.run_bounded(q.within_error(0.1))[1]
    assert how["sample"] == held.sample_id


def test_time_bounds_count_the_probes(spark):
    clock = RowClock()
    catalog = Catalog(spark)
    catalog.add_uniform(DATA, "events", 4000, smallest=500)
    q = Query("events").agg(Agg("avg", "value", "mean"))
    how = Engine(catalog, DATA, clock).run_bounded(q.within_time(9.0))[1]
    assert how["seconds"] <= 9.0
    assert how["seconds"] == pytest.approx(3 * 0.2 + 3.5 + 4.2)


def test_one_scan_for_answer_bars_and_verdict(spark):
    engine, found = bounds.line_sample(spark, DATA)
    sizes = errors.part_sizes(found.n_rows, 20)
    for aggs in ([Agg("avg", "l_extendedprice", "a"), Agg("max", "l_extendedprice", "m"), Agg("min", "l_extendedprice", "n")], [Agg("sum", "l_extendedprice", "s"), Agg("quantile", "l_extendedprice", "q", 0.9), Agg("udf", "l_extendedprice", "u", fn=bounds.log_mean)]):
        q = Query("lineitem").where("l_quantity < 40", "l_quantity").group_by("l_returnflag").agg(*aggs)
        got = engine.checked(q, found, sizes, 20, b=10)
        plan = got._jdf.queryExecution().executedPlan().toString()
        assert plan.count("FileScan") == 1
        assert "Join" not in plan
        assert {(r["name"], r["replicates_used"]) for r in got.collect()} == {(a.name, 0 if a.kind in onepass.CLOSED else 10) for a in aggs}


def test_rolled_states_equal_direct_ones(spark):
    """Parts of every size from states of the smallest parts, against moments of the parts themselves."""
    events = table(spark, DATA, "events")
    rows = strata.uniform_sample(events, row_id("events"), rows=2000)
    sizes, p = [25, 50, 100], 20
    direct = {(r["name"], r["__size"], r["__part"]): (r["e"], r["h"]) for r in _parts(rows, sizes, p)}
    aggs = {k: (k, F.col("value"), 0.5, None) for k in ("avg", "sum", "count", "var", "std")}
    found = onepass.answer_and_verdict(rows, [], aggs, sizes, p, base_rows=10_000, sample_rows=2000, predicate=F.col("value") > 20).collect()
    for r in found:
        for part in r["profile"]:
            gaps = sorted(abs(e - r["est"]) for (n, s, _), (e, _) in direct.items() if n == r["name"] and s == part["size"])
            assert part["x"] == pytest.approx(gaps[18])


def _parts(rows, sizes, p):
    out = []
    for kind in ("avg", "sum", "count", "var", "std"):
        got = diagnostic.part_estimates(rows, [], kind, F.col("value"), sizes, p, 10_000, predicate=F.col("value") > 20)
        out += got.withColumn("name", F.lit(kind)).collect()
    return out


def test_too_few_rows_give_no_verdict(spark):
    rows = strata.uniform_sample(table(spark, DATA, "events"), row_id("events"), rows=200)
    r = onepass.answer_and_verdict(rows, [], {"a": ("avg", F.col("value"), 0.5, None)}, [50, 100], 20, base_rows=10_000, sample_rows=200).first()
    assert (r["ok"], r["reason"]) == (None, "too few rows for the parts")
    assert r["half"] > 0


def test_flat_cells_are_trusted(spark):
    rows = strata.uniform_sample(table(spark, DATA, "events").withColumn("one", F.lit(1.0)), row_id("events"), rows=2000)
    r = onepass.answer_and_verdict(rows, [], {"a": ("avg", F.col("one"), 0.5, None)}, [25, 50, 100], 20, base_rows=10_000, sample_rows=2000).first()
    assert (r["ok"], r["half"]) == (True, 0)


def test_weights_go_below_the_lowest_aggregate():
    inner = Query("lineitem").where("l_quantity < 5", "l_quantity").join("orders", "l_orderkey", "o_orderkey").group_by("o_custkey").agg(Agg("sum", "l_extendedprice", "x"))
    tree = rewrite.place_weights(rewrite.tree_of(Query.over(inner).agg(Agg("avg", "x", "mean"))), 100)
    assert [str(x).split()[0] for x in rewrite.chain(tree)] == ["scan", "join", "filter", "weights", "aggregate", "aggregate"]


def test_extremes_vary_under_resampling(spark):
    """A replicate without the least row has another minimum: weights of extremes are never shrunk."""
    rows = strata.uniform_sample(table(spark, DATA, "events"), row_id("events"), rows=5000)
    lows = {r["est"] for r in resample.replicates(rows, [], "min", F.col("value"), 40).collect()}
    assert len(lows) > 1


def test_user_defined_aggregate_of_repeated_values():
    fn = estimators.repeated(bounds.trimmed_mean)
    values, weights = np.array([5.0, 1.0, 9.0]), np.array([2.0, 4.0, 2.0])
    assert fn(values, weights) == pytest.approx(np.mean([5, 1, 1, 9]))


def test_numbered_is_one_sequence(spark):
    rows = strata.numbered(table(spark, DATA, "events").repartition(7), "event_id").select("event_id", "__pos").collect()
    assert [r["__pos"] for r in sorted(rows, key=lambda r: r["event_id"])] == list(range(len(rows)))


def test_caps_by_halving_equal_those_by_prefix_sums(spark):
    counts = strata.group_counts(table(spark, DATA, "events"), ["user_id"])
    for n in (10, 1000, 5000, 10**6):
        assert strata.cap_by_shares(counts, n) == strata.cap_for_rows(counts, n).first()["cap"]


def test_union_sample_keeps_null_strata(spark):
    rows = spark.createDataFrame([(k, None if k % 3 else "a", k % 2) for k in range(60)], "k int, g string, h int")
    got = baselines.union_columns_sample(rows, ["g", "h"], 20, F.col("k").cast("string"))
    assert got.where("g is null").count() > 0
    assert got.agg(F.sum(1 / F.col("__rate"))).first()[0] == pytest.approx(60)


def test_accuracy_study_tells_averages_from_extremes(spark):
    events = table(spark, DATA, "events")
    bars = accuracy.trial_bars(events, row_id("events"), F.col("value"), ("avg", "max"), n=2000, base_rows=10_000, trials=60, b=60)
    got = {(r["kind"], r["method"]): r for r in accuracy.classes(bars, events, F.col("value"), ("avg", "max")).collect()}
    assert got["avg", "bootstrap"]["wide"] + got["avg", "bootstrap"]["narrow"] < 0.3
    assert got["max", "bootstrap"]["narrow"] > 0.3
    assert got["max", "closed form"]["verdict"] == "not applicable"


def test_sql_text():
    names = ["a", "b", "k", "x", "y"]
    q = sqlfront.parse("SELECT k, SUM(a) AS s, COUNT(DISTINCT b) FROM t JOIN d ON t.x = d.y WHERE a > 1 AND (b = 2 OR b = 3) GROUP BY k HAVING AVG(a) >= 4 BOUNDED BY ERROR 5%", names)
    assert [(a.kind, a.expr) for a in q.aggs] == [("sum", "a"), ("distinct", "b"), ("avg", "a")]
    assert (q.joins, q.groups, q.column_set()) == ((("d", "x", "y"),), ("k",), ("a", "b", "k"))
    assert (q.conditions[0].op, q.conditions[0].value, q.bound.value) == (">=", 4.0, 0.05)
    nested = sqlfront.parse("SELECT MAX(s) FROM (SELECT k, SUM(a) AS s FROM t WHERE b IN (1, 2) GROUP BY k) z", names)
    assert nested.nested
    assert nested.column_set() == ("b", "k")
    udf = sqlfront.parse("SELECT MY_MEAN(a) AS m FROM t", names, {"my_mean": bounds.log_mean})
    assert udf.aggs[0].fn is bounds.log_mean
    for bad in ("SELECT a FROM t", "SELECT SUM(a) FROM t ORDER BY 1", "SELECT SUM(a) FROM t, u", "SELECT SUM(a FROM t", "SELECT SUM(a) FROM t LEFT JOIN d ON x = y", "UPDATE t"):
        with pytest.raises(ValueError):
            sqlfront.parse(bad, names)
