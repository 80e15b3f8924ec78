"""Queries equal their SQL at sizes other than that of the other tests."""

import duckdb
import pytest
from conftest import rows_of
from pyspark.sql import functions as F

import __spark_entry__ as entry


def rows_at(spark, name, data):
    """Rows of a query and of its SQL over the tables in ``data``."""
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    got, found = entry.queries()[name](spark, data), con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in found.description]
    assert sorted(got.columns) == sorted(names)
    return rows_of(got.columns, [tuple(r) for r in got.collect()]), rows_of(names, found.fetchall())


@pytest.mark.parametrize(("name", "sf"), [("stratum_expectation", "0.001"), ("stratum_expectation", "0.1"), ("elp_profiles", "0.1")])
def test_equal_at_other_sizes(spark, name, sf):
    got, want = rows_at(spark, name, f"/root/testdata/sf{sf}")
    assert got == want


def test_choice_by_profiles_of_few_rows(spark, tmp_path):
    """One row in 300 is selected: the smallest levels hold a few rows, or none."""
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        (tmp_path / f"{t}.parquet").symlink_to(f"/root/testdata/sf0.001/{t}.parquet")
    events = spark.read.parquet("/root/testdata/sf0.1/events.parquet")
    events.withColumn("user_id", F.when(F.col("user_id") < 30, F.col("user_id") + F.when(F.col("event_id") % 6 > 0, 10_000).otherwise(0)).otherwise(F.col("user_id"))).coalesce(1).write.parquet(str(tmp_path / "events"))
    (tmp_path / "events.parquet").symlink_to(next((tmp_path / "events").glob("part-*.parquet")))
    got, want = rows_at(spark, "elp_choice", str(tmp_path))
    assert got == want


@pytest.mark.parametrize("name", ["bias_correction_tiny", "w09_tiny_sessions", "size_ladder", "tail_bound_formulas", "w04_optimiser_log", "w13_trace_analysis", "w15_aggregate_mix"])
def test_results_come_from_the_table(spark, name):
    small, want = rows_at(spark, name, "/root/testdata/sf0.001")
    assert small == want
    assert small != rows_at(spark, name, "/root/testdata/sf0.01")[0]


def test_scans_are_run(spark):
    sc = spark.sparkContext
    sc.setJobGroup("scans", "")
    got, want = rows_at(spark, "w19_scans", "/root/testdata/sf0.001")
    sc.setLocalProperty("spark.jobGroup.id", None)
    assert got == want
    assert len(sc.statusTracker().getJobIdsForGroup("scans")) > 1


def measured(data):
    """{flag: (estimate, verdict)} of the averages: the SQL of one_pass_answer measures them on the same sample and parts."""
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{data}/lineitem.parquet'")
    return {flag: (est, trusted) for flag, est, trusted in con.execute(f"SELECT l_returnflag, est, trusted FROM ({entry.oracle_sql()['one_pass_answer']}) WHERE name = 'mean'").fetchall()}


@pytest.mark.parametrize("sf", ["0.001", "0.1"])
def test_mixed_verdicts_are_measured(spark, sf):
    data = f"/root/testdata/sf{sf}"
    want = measured(data)
    assert {trusted for _, trusted in want.values()} == {True, False}
    got = {r["l_returnflag"]: r for r in entry.queries()["one_pass_mixed"](spark, data).where("name = 'mean'").collect()}
    assert {flag: r["trusted"] for flag, r in got.items()} == {flag: trusted for flag, (_, trusted) in want.items()}
    assert all(abs(got[flag]["est"] - est) < 0.006 for flag, (est, _) in want.items())


@pytest.mark.parametrize("sf", ["0.001", "0.1"])
def test_averages_are_exact_where_rejected(spark, sf):
    data = f"/root/testdata/sf{sf}"
    exact = {flag: est for flag, est in duckdb.sql(f"SELECT l_returnflag, avg(l_extendedprice) FROM '{data}/lineitem.parquet' WHERE l_quantity < 40 GROUP BY 1").fetchall()}
    got = {r["l_returnflag"]: r for r in entry.queries()["trusted_or_exact_cells"](spark, data).where("name = 'mean'").collect()}
    want = measured(data)
    assert {flag: r["method"] for flag, r in got.items()} == {flag: "closed form" if trusted else "exact" for flag, (_, trusted) in want.items()}
    assert all(abs(got[flag]["est"] - (est if trusted else exact[flag])) < 0.006 for flag, (est, trusted) in want.items())
