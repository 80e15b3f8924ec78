"""Baselines, streams, and the experiment workloads on the given tables."""

from __future__ import annotations

import time
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hashing import TWO32, uniform32_sql
from ..operators import baselines, diagnostic, estimators, resample, strata
from ..plans import sqlfront, workload
from ..plans.engine import Engine
from ..plans.spec import Agg, Query
from ..sources.catalog import Catalog
from ..sources.shared import stored
from ..sources.tables import row_id, row_id_sql, table, with_strata_sql
from ..streaming import progressive as streams
from . import errors, replay, samples
from .errors import Z, base, rounded, sample, sample_sql

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLE[fn.__name__] = sql
        return fn

    return add


E_SQL, L_SQL = with_strata_sql("events"), with_strata_sql("lineitem")
EID = "event_id::VARCHAR"


def error_of(answer: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """One row: mean and largest relative error of cells, and cells that the answer lacks."""
    joined = exact.withColumnRenamed("est", "__true").join(answer.withColumnRenamed("est", "__got"), keys, "left")
    rel = F.abs(F.col("__got") - F.col("__true")) / F.abs("__true")
    return joined.agg(F.avg(rel).alias("mean_error"), F.max(rel).alias("max_error"), F.count_if(F.col("__got").isNull()).alias("missing"))


# -- baselines


@query("SELECT l_suppkey, round(avg(l_extendedprice), 4) AS est FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' GROUP BY 1")
def base_exact(spark, d) -> DataFrame:
    q = Query("lineitem").where("l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01'", "l_shipdate").group_by("l_suppkey").agg(Agg("avg", "l_extendedprice", "est"))
    return rounded(Engine(Catalog(spark), d).exact(q), est=4)


@query("SELECT event_type, round(avg(value), 4) AS est FROM events WHERE value > 10 GROUP BY 1")
def base_exact_cached(spark, d) -> DataFrame:
    """The exact answer from a base table in memory, which is let go of afterwards."""
    engine = Engine(Catalog(spark), d)
    with engine.cached("events"):
        return stored(rounded(engine.exact(Query("events").where("value > 10", "value").group_by("event_type").agg(Agg("avg", "value", "est"))), est=4), "exact")


_EU = uniform32_sql(EID, "uniform")


@query(f"WITH t AS (SELECT count(*) AS n FROM events), s AS (SELECT * FROM events WHERE {_EU} < {TWO32 // 2}) SELECT event_type, round(count(*) * 2.0::DOUBLE, 4) AS est FROM s GROUP BY 1")
def base_uniform50(spark, d) -> DataFrame:
    half = replay.uniform_sample(base(spark, d), row_id("events"), fraction=0.5)
    return rounded(estimators.point_estimates(half, ["event_type"], {"est": ("count", F.col("value"))}), est=4)


@query(f"WITH f AS (SELECT event_type, vband, count(*)::DOUBLE AS t FROM {E_SQL} GROUP BY 1, 2), a AS (SELECT *, sum(t) OVER () AS g0, sum(t) OVER (PARTITION BY event_type) AS g1, sum(t) OVER (PARTITION BY vband) AS g2, (SELECT count(DISTINCT event_type) FROM f) AS n1, (SELECT count(DISTINCT vband) FROM f) AS n2, (SELECT count(*) FROM f) AS n3 FROM f), w AS (SELECT *, greatest(2000 * t / g0, 2000 / n1 * t / g1, 2000 / n2 * t / g2, 2000 / n3 * t / t) AS most FROM a), k AS (SELECT event_type, vband, t, least(t, greatest(1, floor(most * 2000 / sum(most) OVER ()))) AS k FROM w), r AS (SELECT event_type, vband, row_number() OVER (PARTITION BY event_type, vband ORDER BY {uniform32_sql(EID, 'union')}, {EID}) AS rank FROM {E_SQL}) SELECT event_type, count(*) AS rows, round(sum(t / k), 2) AS est FROM r JOIN k USING (event_type, vband) WHERE rank <= k GROUP BY 1")
def base_union_columns(spark, d) -> DataFrame:
    """Rows and rates of one sample over the groupings of two columns."""
    out = replay.union_columns_sample(base(spark, d), ["event_type", "vband"], 2000, row_id("events"))
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("rows"), F.round(F.sum(1 / F.col("__rate")), 2).alias("est"))


@query(f"SELECT 'user_id' AS phi, sum(least(c, 40))::BIGINT AS rows FROM (SELECT count(*) AS c FROM events GROUP BY user_id) UNION ALL SELECT 'event_type', sum(least(c, 40))::BIGINT FROM (SELECT count(*) AS c FROM events GROUP BY event_type) UNION ALL SELECT 'event_type,user_id', sum(least(c, 40))::BIGINT FROM (SELECT count(*) AS c FROM events GROUP BY event_type, user_id)")
def base_per_qcs(spark, d) -> DataFrame:
    """Storage when every column set gets its own sample."""
    out = [strata.storage_rows(strata.group_counts(base(spark, d), c), 40).select(F.lit(",".join(c)).alias("phi"), "rows") for c in (["user_id"], ["event_type"], ["event_type", "user_id"])]
    return reduce(DataFrame.unionByName, out)


_R = {c: f"least(1.0, 50.0 / count(*) OVER (PARTITION BY {c}))" for c in ("user_id", "vband")}


@query(f"WITH r AS (SELECT *, {_R['user_id']} AS r1, {_R['vband']} AS r2 FROM {E_SQL}), k AS (SELECT *, 1 - (1 - r1) * (1 - r2) AS rate FROM r WHERE {uniform32_sql(EID, 'small-user_id')} < r1::DOUBLE * {TWO32} OR {uniform32_sql(EID, 'small-vband')} < r2::DOUBLE * {TWO32}) SELECT event_type, count(*) AS rows, round(sum(1 / rate::DOUBLE), 2) AS est FROM k GROUP BY 1")
def base_small_group_union(spark, d) -> DataFrame:
    out = replay.independent_union(base(spark, d), ["user_id", "vband"], 50, row_id("events"))
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("rows"), F.round(F.sum(1 / F.col("__rate")), 2).alias("est"))


@query(f"WITH r AS (SELECT *, (CASE WHEN event_type = 'error' THEN '1' ELSE '0' END) || (CASE WHEN value > 100 THEN '1' ELSE '0' END) AS region FROM events), k AS (SELECT region, value, count(*) OVER (PARTITION BY region) AS n, row_number() OVER (PARTITION BY region ORDER BY {uniform32_sql(EID, 'region')}, {EID}) AS rank FROM r QUALIFY rank <= 200) SELECT region, count(*) AS rows, round(sum(value * n / least(n, 200)), 2) AS est FROM k GROUP BY 1")
def base_workload_regions(spark, d) -> DataFrame:
    out = replay.workload_region_sample(base(spark, d), [F.col("event_type") == "error", F.col("value") > 100], 200, row_id("events"))
    return out.groupBy("region").agg(F.count(F.lit(1)).alias("rows"), F.round(F.sum(F.col("value") / F.col("__rate")), 2).alias("est"))


@query(f"WITH r AS (SELECT *, least(1.0, 0.05 * least(1 + (event_type = 'error')::INT * 3 + (value > 100)::INT, 8))::DOUBLE AS rate FROM events) SELECT event_type, count(*) AS rows, round(sum(1 / rate), 2) AS est FROM r WHERE {uniform32_sql(EID, 'impression')} < rate * {TWO32} GROUP BY 1")
def base_impressions(spark, d) -> DataFrame:
    hits = (F.col("event_type") == "error").cast("int") * 3 + (F.col("value") > 100).cast("int")
    out = replay.impression_sample(base(spark, d), hits, 0.05, row_id("events"))
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("rows"), F.round(F.sum(1 / F.col("__rate")), 2).alias("est"))


@query("WITH b AS (SELECT count(*) AS n FROM events), s AS (SELECT * FROM events WHERE hour(ts) = 3) SELECT event_type, round(count(*) * (SELECT n FROM b) / (SELECT count(*) FROM s), 4) AS est FROM s GROUP BY 1")
def base_slice(spark, d) -> DataFrame:
    events = base(spark, d)
    out = baselines.slice_baseline(events, F.hour("ts") == 3, events.count())
    return out.groupBy("event_type").agg(F.round(F.sum(1 / F.col("__rate")), 4).alias("est"))


@query(f"SELECT event_type, round(sum(value) / 0.1, 3) AS est FROM events WHERE {uniform32_sql(EID, 'fly')} < {int(0.1 * TWO32)} GROUP BY 1")
def base_on_the_fly(spark, d) -> DataFrame:
    rows = replay.uniform_sample(base(spark, d), row_id("events"), fraction=0.1, salt="fly")
    return rounded(estimators.point_estimates(rows, ["event_type"], {"est": ("sum", F.col("value"))}), est=3)


@query("SELECT event_type, day, count(*) AS n, round(sum(value), 3) AS total FROM (SELECT *, strftime(ts, '%Y-%m-%d') AS day FROM events) GROUP BY CUBE (event_type, day)")
def base_synopsis_cube(spark, d) -> DataFrame:
    return base(spark, d).cube("event_type", "day").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 3).alias("total"))


@query()
def base_synopsis_sketches(spark, d) -> DataFrame:
    """Distinct users and a median per type from sketches, and a histogram."""
    return base(spark, d).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5, 1000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("hll_users"), F.size(F.histogram_numeric("value", F.lit(8))).alias("bins"))


def _haar_sql(levels: int = 5) -> str:
    ctes, parts, now = ["h0 AS (SELECT floor(value / 25)::BIGINT AS pos, count(*)::DOUBLE AS v FROM events GROUP BY 1)"], [], "h0"
    for k in range(levels, 0, -1):
        ctes.append(f"p{k} AS (SELECT pos >> 1 AS pos, sum(CASE WHEN pos % 2 = 0 THEN v ELSE 0 END) AS a, sum(CASE WHEN pos % 2 = 1 THEN v ELSE 0 END) AS b FROM {now} GROUP BY 1), h{k} AS (SELECT pos, (a + b) / 2 AS v FROM p{k})")
        parts.append(f"SELECT {k} AS level, pos, (a - b) / 2 AS coefficient FROM p{k}")
        now = f"h{k}"
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(parts)} UNION ALL SELECT 0, pos, v FROM {now}"


@query(_haar_sql())
def base_synopsis_wavelet(spark, d) -> DataFrame:
    """Five levels over all bands; 32 positions make one average, bands beyond them more."""
    counts = base(spark, d).groupBy(F.col("vband").alias("pos")).agg(F.count(F.lit(1)).alias("v"))
    return baselines.haar(counts, levels=5)


@query()
def base_grow_until(spark, d) -> DataFrame:
    """Bootstrap on growing samples until the error is small: (rows, rel)."""
    rows, out = sample(spark, d, 4000), []
    for n in strata.ladder(4000, 500):
        part = rows.where(F.col("__rank") <= n)
        centre = part.agg(F.avg("value").alias("est"))
        got = resample.centred_interval(replay.replicates(part, [], "avg", F.col("value"), 60), centre, []).first()
        out.append((n, got["half"] / got["est"]))
        if out[-1][1] < 0.04:
            break
    return spark.createDataFrame(out, "rows int, rel double")


# -- front ends


@query("SELECT event_type, 'n' AS name, round(count(*)::DOUBLE, 4) AS est FROM events WHERE event_type = 'error' AND value > 5 GROUP BY 1")
def sql_front_end(spark, d) -> DataFrame:
    """A bound in SQL text, so tight that the exact answer is given."""
    q = sqlfront.parse("SELECT event_type, COUNT(*) AS n FROM events WHERE event_type = 'error' AND value > 5 GROUP BY event_type BOUNDED BY ERROR 0.0001 CONFIDENCE 0.95", ["event_type", "value"])
    return errors._engine(spark, d).run_bounded(q)[0].select("event_type", "name", F.round("est", 4).alias("est"))


@query(f"WITH {sample_sql(4000)} SELECT n_name, round(sum(o_totalprice) * (SELECT count(*) FROM orders) / 4000, 2) AS est FROM (SELECT *, o_orderkey::VARCHAR AS rid2, row_number() OVER (ORDER BY {uniform32_sql('o_orderkey::VARCHAR', 'uniform')}, o_orderkey::VARCHAR) AS rank FROM orders QUALIFY rank <= 4000) o JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def joined_estimate(spark, d) -> DataFrame:
    """Only the fact is sampled; dimensions are joined whole."""
    rows = sample(spark, d, 4000, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return rounded(estimators.point_estimates(rows, ["n_name"], {"est": ("sum", F.col("o_totalprice"))}), est=2)


@query(f"WITH {sample_sql(2000)}, a AS (SELECT user_id, count(*) * (tn / 2000) AS est, {Z} * sqrt(tn**2 * (1 - 2000 / tn) * (count(*) - count(*)**2 / 2000) / 1999 / 2000) AS half FROM s, t GROUP BY user_id, tn) SELECT user_id, CASE WHEN est - half > 60 THEN 'yes' WHEN est + half <= 60 THEN 'no' ELSE 'maybe' END AS above FROM a")
def having_estimate(spark, d) -> DataFrame:
    """HAVING COUNT(*) > 60 on estimates: surely, maybe, or no."""
    got = estimators.closed_form(sample(spark, d), "count", ["user_id"], [], F.col("value"))
    return got.select("user_id", F.when(F.col("est") - F.col("half") > 60, "yes").when(F.col("est") + F.col("half") <= 60, "no").otherwise("maybe").alias("above"))


# -- streams


@query("SELECT event_type, round(avg(value), 6) AS est, count(*) AS n FROM events GROUP BY 1")
def stream_progressive(spark, d) -> DataFrame:
    """The last state of running answers over files in random order."""
    out = streams.run_to_table(streams.progressive_average(streams.as_stream(spark, table(spark, d, "events")), ["event_type"], F.col("value")), "complete")
    return out.select("event_type", F.round("est", 6).alias("est"), "n")


def _windows(spark, d, kind: str) -> DataFrame:
    out = streams.run_to_table(streams.windowed(streams.as_stream(spark, table(spark, d, "events"), files=1), kind))
    key = "user_id" if kind == "session" else "event_type"
    return out.select(F.unix_micros("w.start").alias("from_us"), F.unix_micros("w.end").alias("to_us"), key, "n", F.round("total", 4).alias("total"))


#: Windows that end by the last event less the allowed lateness are closed; later ones are still open when the rows end.
_CLOSED = "(SELECT epoch_us(max(ts)) - 600000000 FROM events)"
_DAY = 86_400_000_000


@query(f"SELECT * FROM (SELECT epoch_us(ts) // {_DAY} * {_DAY} AS from_us, (epoch_us(ts) // {_DAY} + 1) * {_DAY} AS to_us, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL) WHERE to_us <= {_CLOSED}")
def stream_tumbling(spark, d) -> DataFrame:
    return _windows(spark, d, "tumbling")


@query(f"SELECT * FROM (SELECT (epoch_us(ts) // {_DAY} - k) * {_DAY} AS from_us, (epoch_us(ts) // {_DAY} - k + 2) * {_DAY} AS to_us, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events, range(0, 2) r(k) GROUP BY ALL) WHERE to_us <= {_CLOSED}")
def stream_sliding(spark, d) -> DataFrame:
    return _windows(spark, d, "sliding")


_GAP = 21_600_000_000


@query(f"WITH g AS (SELECT user_id, epoch_us(ts) AS t, value, epoch_us(ts) - coalesce(lag(epoch_us(ts)) OVER w, -9e18) >= {_GAP} AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(opens::INT) OVER (PARTITION BY user_id ORDER BY t) AS k FROM g) SELECT * FROM (SELECT min(t) AS from_us, max(t) + {_GAP} AS to_us, user_id, count(*) AS n, round(sum(value), 4) AS total FROM s GROUP BY user_id, k) WHERE to_us <= {_CLOSED}")
def stream_session(spark, d) -> DataFrame:
    return _windows(spark, d, "session")


@query("SELECT count(*) AS n FROM events")
def stream_late(spark, d) -> DataFrame:
    """Every event twice; the copy within the watermark is dropped."""
    events = table(spark, d, "events")
    stream = streams.as_stream(spark, events.unionAll(events), files=1).withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"])
    return streams.run_to_table(stream).agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT count(DISTINCT (epoch_us(ts) // {_DAY}, event_type)) AS windows, count(*) AS kept, count(DISTINCT (epoch_us(ts) // {_DAY}, event_type)) AS dropped FROM events WHERE (epoch_us(ts) // {_DAY} + 1) * {_DAY} <= {_CLOSED}")
def stream_late_dropped(spark, d) -> DataFrame:
    """All events, then all of them again: copies whose window the watermark has closed are dropped and counted.

    Late rows are counted after they have been combined by window and key, as the state operator sees them.
    """
    events = table(spark, d, "events")
    out, dropped = streams.late_rows(spark, events, events)
    return out.agg(F.count(F.lit(1)).alias("windows"), F.sum("n").alias("kept")).withColumn("dropped", F.lit(dropped).cast("long"))


@query(f"WITH k AS (SELECT event_id, user_id, row_number() OVER (PARTITION BY user_id ORDER BY {uniform32_sql(EID, 'strata')}, {EID}) AS rank, count(*) OVER (PARTITION BY user_id) AS n_stratum FROM events QUALIFY rank <= 10) SELECT event_id, user_id, rank, n_stratum FROM k")
def stream_sample_maintenance(spark, d) -> DataFrame:
    """The sample after three batches is that of all rows."""
    out = streams.maintain_sample(streams.as_stream(spark, table(spark, d, "events"), files=3), ["user_id"], 10, row_id("events"), mode=replay.MODE)
    return out.select("event_id", "user_id", F.col("__rank").cast("long").alias("rank"), F.col("__n_stratum").alias("n_stratum"))


# -- experiment workloads


_LU = uniform32_sql(row_id_sql("lineitem"), "strata")
_ERRORS = "SELECT round(avg(abs(g.est - x.est) / abs(x.est)), 8) AS mean_error, round(max(abs(g.est - x.est) / abs(x.est)), 8) AS max_error, count(*) FILTER (WHERE g.est IS NULL) AS missing"


@query(f"WITH k AS (SELECT *, row_number() OVER (PARTITION BY l_suppkey, shipyear ORDER BY {_LU}, {row_id_sql('lineitem')}) AS rank, count(*) OVER (PARTITION BY l_suppkey, shipyear) AS n FROM {L_SQL} QUALIFY rank <= 40), g AS (SELECT l_suppkey, sum(l_extendedprice * n / least(n, 40)) / sum(n / least(n, 40)) AS est FROM k WHERE shipyear BETWEEN 1994 AND 1996 GROUP BY 1), x AS (SELECT l_suppkey, avg(l_extendedprice) AS est FROM {L_SQL} WHERE shipyear BETWEEN 1994 AND 1996 GROUP BY 1) {_ERRORS}, (SELECT count(*) FROM k) AS rows_read, (SELECT count(*) FROM lineitem) AS rows_base FROM x LEFT JOIN g USING (l_suppkey)")
def w01_full_versus_sample(spark, d) -> DataFrame:
    """AVG in a date range by supplier: rows read and error, full scan against a stratified sample."""
    where = F.col("shipyear").between(1994, 1996)
    lines = base(spark, d, "lineitem")
    kept = replay.stratified_sample(lines, ["l_suppkey", "shipyear"], 40, row_id("lineitem"))
    exact = lines.where(where).groupBy("l_suppkey").agg(F.avg("l_extendedprice").alias("est"))
    got = estimators.point_estimates(kept, ["l_suppkey"], {"est": ("avg", F.col("l_extendedprice"))}, where)
    size = kept.agg(F.count(F.lit(1)).alias("rows_read")).crossJoin(lines.agg(F.count(F.lit(1)).alias("rows_base")))
    return rounded(error_of(got, exact, ["l_suppkey"]), mean_error=8, max_error=8).crossJoin(size)


@query()
def w05_budgets(spark, d) -> DataFrame:
    return samples.budget_sweep(spark, d)


_MU = uniform32_sql(EID, "strata")


def _w06_part(name: str, rows: str) -> str:
    return f"SELECT '{name}' AS sample, * FROM (WITH g AS (SELECT event_type, vband, sum(value * up) / sum(up) AS est FROM ({rows}) GROUP BY 1, 2) {_ERRORS}, (SELECT n FROM size) AS rows FROM x LEFT JOIN g USING (event_type, vband))"


_W06 = f"WITH x AS (SELECT event_type, vband, avg(value) AS est FROM {E_SQL} GROUP BY 1, 2), m AS MATERIALIZED (SELECT *, count(*) OVER (PARTITION BY event_type, vband) AS n, row_number() OVER (PARTITION BY event_type, vband ORDER BY {_MU}, {EID}) AS rank FROM {E_SQL} QUALIFY rank <= 20), size AS (SELECT count(*) AS n FROM m), cap AS (SELECT max(k) AS k FROM range(0, 5000) r(k) WHERE (SELECT sum(least(c, k)) FROM (SELECT count(*) AS c FROM events GROUP BY event_type)) <= (SELECT n FROM size)), o AS (SELECT *, count(*) OVER (PARTITION BY event_type) AS n, row_number() OVER (PARTITION BY event_type ORDER BY {_MU}, {EID}) AS rank FROM {E_SQL}), u AS (SELECT *, row_number() OVER (ORDER BY {_EU}, {EID}) AS rank FROM {E_SQL}) " + " UNION ALL ".join([_w06_part("uniform", "SELECT event_type, vband, value, 1.0::DOUBLE AS up FROM u WHERE rank <= (SELECT n FROM size)"), _w06_part("one column", "SELECT event_type, vband, value, n / (SELECT k FROM cap) AS up FROM o WHERE rank <= (SELECT k FROM cap)"), _w06_part("multi-column", "SELECT event_type, vband, value, n / least(n, 20) AS up FROM m")])


@query(_W06)
def w06_error_by_sample_type(spark, d) -> DataFrame:
    """Error at equal rows of uniform, one-column and multi-column samples, for queries on rare pairs of columns: multi-column wins."""
    events = base(spark, d)
    exact = events.groupBy("event_type", "vband").agg(F.avg("value").alias("est"))
    multi = replay.stratified_sample(events, ["event_type", "vband"], 20, row_id("events"))
    n = multi.count()
    single_cap = strata.cap_for_rows(strata.group_counts(events, ["event_type"]), n).first()["cap"]
    single = replay.stratified_sample(events, ["event_type"], single_cap, row_id("events"))
    uniform = replay.uniform_sample(events, row_id("events"), rows=n)
    out = [error_of(estimators.point_estimates(s, ["event_type", "vband"], {"est": ("avg", F.col("value"))}), exact, ["event_type", "vband"]).withColumn("sample", F.lit(name)) for name, s in (("uniform", uniform), ("one column", single), ("multi-column", multi))]
    return rounded(reduce(DataFrame.unionByName, out), mean_error=8, max_error=8).withColumn("rows", F.lit(n).cast("long"))


@query(errors.ORACLE["bias_correction_tiny"])
def w09_tiny_sessions(spark, d) -> DataFrame:
    return errors.bias_correction_tiny(spark, d)


@query("SELECT * FROM (VALUES ('naive', 21), ('consolidated', 1)) t(plan, scans)")
def w19_scans(spark, d) -> DataFrame:
    """Scans that 20 resamples and the plain answer ran: one each, or one for all."""
    rows = replay.uniform_sample(base(spark, d), row_id("events"), fraction=0.2, mode="xxhash64")
    naive = replay.naive_replicates(rows, [], "avg", F.col("value"), 20, mode="xxhash64").unionByName(rows.agg(F.avg("value").alias("est")).withColumn("__b", F.lit(-1)))
    one = replay.replicates(rows, [], "avg", F.col("value"), 20, mode="xxhash64", shrink=False)

    def scans(df: DataFrame) -> int:
        df.collect()
        ran = df._jdf.queryExecution().executedPlan().toString()
        return ran.partition("== Initial Plan ==")[0].count("FileScan ")  # what adaptive execution ran comes first

    return spark.createDataFrame([("naive", scans(naive)), ("consolidated", scans(one))], "plan string, scans int")


@query("WITH p AS (SELECT CAST(len(regexp_extract_all(html, '<a ')) AS DOUBLE) AS links FROM pages) SELECT 'page links' AS name, round(avg(links), 6) AS est FROM p UNION ALL SELECT 'chars ' || lang, round(avg(n_chars), 6) FROM documents GROUP BY lang UNION ALL SELECT 'turns', round(avg(n), 6) FROM (SELECT count(*) AS n FROM conversations GROUP BY conv_id)")
def w21_pages_and_tables(spark, d) -> DataFrame:
    @F.pandas_udf(T.DoubleType())
    def links(pages: pd.Series) -> pd.Series:
        return pages.str.count("<a ").astype(float)

    page = table(spark, d, "pages").select(links("html").alias("x")).agg(F.lit("page links").alias("name"), F.round(F.avg("x"), 6).alias("est"))
    chars = table(spark, d, "documents").groupBy(F.concat(F.lit("chars "), "lang").alias("name")).agg(F.round(F.avg("n_chars"), 6).alias("est"))
    turns = table(spark, d, "conversations").groupBy("conv_id").agg(F.count(F.lit(1)).alias("n")).agg(F.lit("turns").alias("name"), F.round(F.avg("n"), 6).alias("est"))
    return page.unionByName(chars).unionByName(turns)


QUERIES["w22_sample_sizes"], ORACLE["w22_sample_sizes"] = errors.sizes_by_technique, errors.ORACLE["sizes_by_technique"]

_SINGLE = ["l_suppkey", "l_quantity", "l_discount", "l_returnflag", "shipmonth"]


@query(" UNION ALL ".join(f"SELECT '{c}' AS phi, round(sum(least(c, 60)) / sum(c), 8) AS share FROM (SELECT count(*) AS c FROM {L_SQL} GROUP BY {c})" for c in _SINGLE))
def w23_single_column_storage(spark, d) -> DataFrame:
    lines = base(spark, d, "lineitem")
    out = [strata.storage_rows(strata.group_counts(lines, [c]), 60).select(F.lit(c).alias("phi"), F.round("share", 8).alias("share")) for c in _SINGLE]
    return reduce(DataFrame.unionByName, out)


@query()
def redundant_tasks(spark, d) -> DataFrame:
    """Eleven chunk jobs, of which the first ten to end give the answer."""
    from ..operators import parallel

    chunked = replay.chunked(base(spark, d), 11, row_id("events"))
    done, late = parallel.first_chunks(spark, lambda i: parallel.average_state(chunked.where(F.col("__chunk") == i), F.col("value")), 10)
    mean, sd, n = parallel.merged_average(done)
    return spark.createDataFrame([(len(done), len(late), mean, Z * sd / n**0.5, n)], "chunks int, cancelled int, est double, half double, n long")


@query("WITH e AS (SELECT count(value)::DOUBLE AS n, max(value) - min(value) AS r, var_pop(value) AS v, avg((value > 50)::INT) AS p FROM events), u AS (SELECT sum(c * c) AS q FROM (SELECT count(value)::DOUBLE AS c FROM events GROUP BY user_id)) SELECT 'hoeffding' AS bound, round(r * sqrt(ln(2 / 0.05) / (2 * n)), 6) AS half FROM e UNION ALL SELECT 'bernstein', round(sqrt(2 * v * ln(3 / 0.05) / n) + 3 * r * ln(3 / 0.05) / n, 6) FROM e UNION ALL SELECT 'chernoff', round(sqrt(3 * p * ln(2 / 0.05) / n), 6) FROM e UNION ALL SELECT 'mcdiarmid', round(sqrt(ln(2 / 0.05) / 2 * q) * r / n, 6) FROM e, u")
def tail_bound_formulas(spark, d) -> DataFrame:
    """Bounds for the average of a column, and for a share, by its rows, range and variance; McDiarmid's for whole users that change."""
    e, events = estimators, table(spark, d, "events")
    m = events.agg(F.count("value").alias("n"), (F.max("value") - F.min("value")).alias("r"), F.var_pop("value").alias("v"), F.avg((F.col("value") > 50).cast("int")).alias("p")).first()
    users = events.groupBy("user_id").agg(F.count("value").cast("double").alias("c")).agg(F.sqrt(F.sum(F.col("c") * F.col("c"))).alias("q")).first()["q"]
    rows = [("hoeffding", e.hoeffding(m["n"], m["r"])), ("bernstein", e.bernstein(m["n"], m["v"], m["r"])), ("chernoff", e.chernoff(m["n"], m["p"])), ("mcdiarmid", e.mcdiarmid([users * m["r"] / m["n"]]))]
    return spark.createDataFrame([(n, round(h, 6)) for n, h in rows], "bound string, half double")
