"""Worked examples, exact baselines and statistical facts of the methods."""

import math
import random

import pytest
from pyspark.sql import functions as F

from boundq.functions import hashing
from boundq.operators import chooser, diagnostic, estimators, resample, strata
from boundq.plans import sqlfront
from boundq.plans.engine import Engine, weight_anchor
from boundq.plans.picker import LatencyModel, next_rows
from boundq.plans.spec import Agg, Query
from boundq.queries import comparisons, errors, studies
from boundq.sources.catalog import Catalog
from boundq.sources.tables import row_id, table

DATA = "/root/testdata/sf0.01"


def test_poisson_thresholds():
    assert hashing.poisson_thresholds()[:8] == [1580030168, 3160060337, 3950075421, 4213413783, 4279248373, 4292415291, 4294609777, 4294923276]
    assert all(a < b for a, b in zip(hashing.poisson_thresholds(2.5), hashing.poisson_thresholds(2.5)[1:]))


def test_normal_quantile():
    assert hashing.z_of(0.95) == pytest.approx(1.959963984540054, abs=1e-9)


@pytest.mark.parametrize(("k", "share"), [(10**4, 0.024), (10**5, 0.0526), (10**6, 0.114)])
def test_zipf_storage_matches_the_published_shares(k, share):
    assert strata.zipf_storage(1e9, 1.5, k, 10**6) == pytest.approx(share, rel=0.01)


def test_miss_probability_agrees_with_counting():
    assert strata.miss_probability(2, 10, 3) == pytest.approx(math.comb(8, 3) / math.comb(10, 3))
    assert strata.miss_probability(8, 10, 3) == 0


def test_cap_is_the_largest_that_fits(spark):
    rng = random.Random(5)
    for _ in range(6):
        sizes = [rng.randint(1, 40) for _ in range(rng.randint(1, 12))]
        counts = spark.createDataFrame([(i, c) for i, c in enumerate(sizes)], "g int, cnt long")
        for n in (len(sizes), sum(sizes) // 2, sum(sizes), 10_000):
            got = strata.cap_for_rows(counts, n).first()
            best = max(k for k in range(max(sizes) + 1) if sum(min(c, k) for c in sizes) <= n)
            assert (got["cap"], got["rows"]) == (best, sum(min(c, best) for c in sizes))


def test_stratified_sample_is_repeatable_and_nested(spark):
    events = table(spark, DATA, "events")
    a = strata.stratified_sample(events, ["user_id"], 8, row_id("events"))
    b = strata.stratified_sample(events.repartition(5), ["user_id"], 8, row_id("events"), prune=True)
    ids = lambda df: {r[0] for r in df.select("event_id").collect()}
    assert ids(a) == ids(b)
    assert ids(strata.prefix(a, 3)) < ids(a)


def test_null_strata_and_empty_tables(spark):
    rows = spark.createDataFrame([(1, None), (2, None), (3, "a")], "k int, g string")
    got = strata.stratified_sample(rows, ["g"], 1, F.col("k").cast("string"))
    assert sorted((r["g"] or "", r["__n_stratum"]) for r in got.collect()) == [("", 2), ("a", 1)]
    assert strata.stratified_sample(rows.where("k > 9"), ["g"], 1, F.col("k").cast("string")).count() == 0


def test_choice_is_optimal():
    rng = random.Random(3)
    names = [("a",), ("b",), ("a", "b"), ("c",), ("a", "c"), ("b", "c")]
    for _ in range(20):
        stats = {s: chooser.Stat(rng.randint(2, 50), rng.randint(1, 40), rng.randint(10, 100)) for s in names}
        freq = {s: rng.random() for s in rng.sample(names, 4)}
        budget = rng.randint(50, 250)
        exact = chooser.choose_sets(freq, stats, names, budget)
        brute = chooser.choose_sets(freq, stats, names, budget, "enumerate")
        greedy = chooser.choose_sets(freq, stats, names, budget, "greedy")
        assert exact.value == pytest.approx(brute.value)
        assert exact.rows <= budget
        assert greedy.value >= 0.5 * (1 - 1 / math.e) * brute.value - 1e-9


def test_uniform_set_counts_as_a_candidate():
    assert chooser.coverage((), ("a",), {("a",): 20}) == pytest.approx(0.05)
    assert chooser.coverage(("a", "b"), ("a",), {("a",): 20, ("a", "b"): 90}) == 1
    assert chooser.coverage(("c",), ("a",), {("a",): 20, ("c",): 9}) == 0


def test_bootstrap_size_stays_in_range(spark):
    rows = strata.uniform_sample(table(spark, DATA, "events"), row_id("events"), rows=1000)
    low, high = resample.expected_size_range(1000)
    sizes = [r["size"] for r in resample.resample_sizes(rows, 50).collect()]
    assert all(low <= s <= high for s in sizes)


def test_raw_poisson_sums_are_too_wide_and_normalised_ones_are_not(spark):
    """Without a filter a raw resample varies in size, which a sample of fixed size does not."""
    rows = strata.uniform_sample(table(spark, DATA, "lineitem"), row_id("lineitem"), rows=1000)
    centre = rows.agg((F.sum("l_extendedprice") / F.max("__rate")).alias("est"))
    half = lambda size: resample.centred_interval(resample.replicates(rows, [], "sum", F.col("l_extendedprice"), 200, size=size, sample_rows=1000), centre, [], form="sigma").first()["half"]
    closed = estimators.closed_form(rows, "sum", [], [], F.col("l_extendedprice")).first()["half"]
    assert half("raw") > 1.6 * closed
    assert half("normalised") == pytest.approx(closed, rel=0.2)


def test_engines_agree(spark):
    rows = strata.uniform_sample(table(spark, DATA, "events"), row_id("events"), rows=400)
    x = F.col("value")
    get = lambda df: {(r["event_type"], r["__b"]): r["est"] for r in df.collect()}
    one = get(resample.replicates(rows, ["event_type"], "avg", x, 6, shrink=False))
    assert one == pytest.approx(get(resample.replicates_columns(rows, ["event_type"], "avg", x, 6)))
    assert one == pytest.approx(get(resample.naive_replicates(rows, ["event_type"], "avg", x, 6)))


def test_whole_strata_have_no_error(spark):
    events = table(spark, DATA, "events")
    rows = strata.stratified_sample(events, ["user_id"], 10_000, row_id("events"))
    assert estimators.closed_form(rows, "sum", [], ["user_id"], F.col("value")).first()["half"] == 0


def test_closed_forms_do_not_apply_to_extremes():
    assert not estimators.closed_form_applies("max")[0]
    assert not estimators.closed_form_applies("avg", nested=True)[0]


def test_tail_bound_asks_for_far_more_rows():
    assert estimators.hoeffding_rows(50, 450, 0.05) > 10 * estimators.rows_for_error(50, 50, 0.05)


def test_diagnostic_accepts_averages_and_rejects_extremes(spark):
    got = {r["kind"]: r["ok"] for r in errors.diagnose_bootstrap(spark, DATA).collect()}
    assert got["avg"]
    assert not got["min"]
    assert not got["max"]


def test_classification_names_the_larger_side(spark):
    rows = spark.createDataFrame([("w", 0.5)] * 9 + [("w", 0.0)] + [("c", 0.0)] * 40 + [("c", 0.9)] + [("n", -0.4)] * 5, "q string, delta double")
    got = {r["q"]: r["verdict"] for r in diagnostic.classify(rows, ["q"]).collect()}
    assert got == {"w": "pessimistic", "c": "correct", "n": "optimistic"}


def test_latency_model_and_next_rows():
    model = LatencyModel.fit([(1000, 3.0), (2000, 5.0)])
    assert model.seconds(4000) == pytest.approx(9)
    assert model.rows_within(0.5) == 0
    assert next_rows(100, 0.2, 0.1) == pytest.approx(440, abs=1)


def test_bounds_are_met(spark):
    for r in studies.w11_error_bounds(spark, DATA).collect():
        assert r["claimed"] <= r["bound"]
        assert r["true_error"] <= 2 * r["bound"]


def test_multi_column_samples_miss_nothing(spark):
    got = {r["sample"]: r["missing"] for r in comparisons.w06_error_by_sample_type(spark, DATA).collect()}
    assert got["multi-column"] == 0 < min(got["uniform"], got["one column"])


def test_weights_come_after_filters(spark):
    q = Query("events").where("value > 3", "value").group_by("event_type").agg(Agg("avg", "value", "m"))
    assert weight_anchor(q)[-1] == "filter (value > 3)"
    rows = resample.attach_weights(table(spark, DATA, "events").withColumns({"__rid": row_id("events"), "__rate": F.lit(0.5)}), 5).where("value > 3")
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Generate") < plan.index("Filter")


def test_filters_reach_the_scan(spark):
    plan = table(spark, DATA, "lineitem").where("l_quantity < 3").select("l_tax")._jdf.queryExecution().executedPlan().toString()
    assert "LessThan(l_quantity,3.0)" in plan
    assert "ReadSchema: struct<l_quantity:double,l_tax:double>" in plan


def test_sql_bounds():
    q = sqlfront.parse("SELECT city, AVG(t) AS m, PERCENTILE(t, 0.9) FROM s WHERE d > '2020 x' GROUP BY city BOUNDED BY ERROR 10% CONFIDENCE 0.99", ["city", "t", "d", "x"])
    assert (q.bound.kind, q.bound.value, q.bound.alpha) == ("error", 0.1, 0.99)
    assert q.column_set() == ("city", "d")
    assert [a.kind for a in q.aggs] == ["avg", "quantile"]
    assert sqlfront.parse("SELECT COUNT(*) FROM s BOUNDED BY TIME 5 SECONDS", []).bound.value == 5
    with pytest.raises(ValueError, match="unknown aggregate"):
        sqlfront.parse("SELECT FOO(x) FROM s", ["x"])


def test_covering_sample_with_fewest_columns(spark):
    catalog = Catalog(spark)
    wide = catalog.add_stratified(DATA, "events", ["event_type", "user_id"], 5)
    narrow = catalog.add_stratified(DATA, "events", ["event_type"], 50)
    engine = Engine(catalog, DATA)
    assert engine.pick(Query("events").group_by("event_type")) is narrow
    assert engine.pick(Query("events").group_by("event_type", "user_id")) is wide
    assert catalog.as_table().count() == 2


def test_catalogue_is_saved_and_loaded(spark, tmp_path):
    catalog = Catalog(spark)
    catalog.add_uniform(DATA, "events", 400)
    catalog.add_stratified(DATA, "events", ["event_type"], 40)
    catalog.save(str(tmp_path))
    again = Catalog.load(spark, str(tmp_path))
    q = Query("events").group_by("event_type").agg(Agg("avg", "value", "m"))
    got = [sorted(tuple(r) for r in Engine(c, DATA).answer(q, c.samples["events-event_type-40"]).collect()) for c in (catalog, again)]
    assert [r[:2] for r in got[0]] == [r[:2] for r in got[1]]
    assert [r[2] for r in got[0]] == pytest.approx([r[2] for r in got[1]])


def test_redundant_chunks(spark):
    from boundq.operators import parallel

    assert parallel.chunks_needed(10) == 11
    r = comparisons.redundant_tasks(spark, DATA).first()
    assert r["chunks"] == 10
    truth = table(spark, DATA, "events").agg(F.avg("value")).first()[0]
    assert abs(r["est"] - truth) < 2 * r["half"]


def test_untrusted_cells_are_exact(spark):
    n = table(spark, DATA, "lineitem").count()
    catalog = Catalog(spark)
    found = catalog.add_uniform(DATA, "lineitem", n // 4, mode="xxhash64")
    q = Query("lineitem").group_by("l_returnflag").agg(Agg("max", "l_extendedprice", "top"))
    engine = Engine(catalog, DATA)
    got = {r["l_returnflag"]: r for r in engine.trusted_or_exact(q, found, errors.part_sizes(n // 4, 40), 40, b=20).collect()}
    for r in engine.exact(q).collect():
        assert got[r["l_returnflag"]]["method"] == "exact"
        assert got[r["l_returnflag"]]["est"] == r["top"]


def test_strata_are_cut_before_the_shuffle(spark):
    rows = strata.stratified_sample(table(spark, DATA, "lineitem"), ["l_suppkey"], 5, row_id("lineitem"))
    plan = rows._jdf.queryExecution().executedPlan().toString()
    first = plan.index("Final")  # read from the top: final rank, exchange, partial cut
    assert first < plan.index("Exchange", first) < plan.index("Partial", first)


def test_global_rank_is_one_sequence(spark):
    rows = strata.uniform_sample(table(spark, DATA, "events"), row_id("events"), rows=10_000)
    ranks = [r[0] for r in rows.select("__rank").collect()]
    assert sorted(ranks) == list(range(1, 10_001))


def test_several_aggregates_share_one_scan(spark):
    catalog = Catalog(spark)
    found = catalog.add_stratified(DATA, "events", ["event_type", "user_id"], 5)
    q = Query("events").where("value > 3", "value").group_by("event_type").agg(*[Agg(k, "value", k) for k in ("count", "sum", "avg", "var", "std")])
    plan = Engine(catalog, DATA).answer(q, found)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1
    assert "Join" not in plan


def test_diagnosed_parts_grow_with_the_sample(spark, monkeypatch):
    from boundq.queries import errors

    seen = []
    monkeypatch.setattr(errors.diagnostic, "diagnose", lambda rows, groups, kind, value, n, sizes, p, **_: seen.append((n, sizes[-1] * p)) or spark.createDataFrame([(True, "")], "ok boolean, reason string"))
    errors.diagnose_bootstrap(spark, "/root/testdata/sf0.1")
    assert len(seen) == 4
    assert all(2 * n // 3 - 400 < used <= 2 * n // 3 for n, used in seen)
